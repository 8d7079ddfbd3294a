import re

import pytest
from kbtools import kb_of, rows

from propbounds.functions import aggregates
from propbounds.operators.kb import union_kb
from propbounds.plans.dictionary import decode, encode
from propbounds.sources import ntriples, storage
from propbounds.sources.mapping import COLUMNS, TRIPLES


def tricky(spark):
    return spark.createDataFrame(
        [
            ("a", "p", 'say "hi"\n\tand \\n', "iri", "literal", "string", None),
            ("_:b1", "p", "a", "bnode", "iri", None, None),
            ("a", "p", "_:b1", "iri", "bnode", None, None),
            ("a", "q", "grün", "iri", "literal", None, "de"),
            ("a", "q", "plain", "iri", "literal", None, None),
        ],
        TRIPLES,
    )


def test_lines_round_trip_and_rejects(spark, tmp_path):
    triples = tricky(spark)
    ntriples.write_ntriples(triples, str(tmp_path / "nt"))
    (tmp_path / "nt" / "more.txt").write_text("# remark\n\n<urn:kb:x> <urn:kb:p> .\nnonsense\n")
    good, bad = ntriples.read_ntriples(spark, str(tmp_path / "nt"))
    assert rows(good.fillna("")) == rows(triples.select(*COLUMNS).fillna(""))
    assert rows(bad) == [("<urn:kb:x> <urn:kb:p> .",), ("nonsense",)]


def test_escapes_of_other_writers_and_nul(spark):
    lines = [
        (r'<urn:kb:a> <urn:kb:p> "gr\u00FCn \U0001F600 \\u0041 \\\u0041" .', "grün 😀 \\u0041 \\A"),
        (r'<urn:kb:a> <urn:kb:p> "it\'s\b\f\\n" .', "it's\b\f\\n"),
        ('<urn:kb:a> <urn:kb:p> "a\x00b\\\\c\\tq" .', "a\x00b\\c\tq"),
    ]
    good, bad = ntriples.parse_lines(spark.createDataFrame([(x,) for x, _ in lines], "value string"))
    assert sorted(r["o"] for r in good.collect()) == sorted(w for _, w in lines) and bad.count() == 0
    assert [ntriples.parse_one(x)["o"] for x, _ in lines] == [w for _, w in lines]


def test_describe_tells_languages_apart(spark):
    from propbounds.operators.kb import KnowledgeBase

    kb = KnowledgeBase(
        spark.createDataFrame(
            [("a", "type", "T", "iri", "iri", None, None), ("a", "q", "x", "iri", "literal", None, "en"), ("a", "q", "x", "iri", "literal", None, "fr")],
            TRIPLES,
        )
    )
    assert kb.describe("T").first()["profile"] == {"q": 2}


def test_data_source(spark, tmp_path):
    ntriples.write_ntriples(tricky(spark), str(tmp_path / "nt"))
    spark.dataSource.register(ntriples.NTriplesSource)
    read = spark.read.format("ntriples").load(str(tmp_path / "nt"))
    assert rows(read.fillna("")) == rows(tricky(spark).select(*COLUMNS).fillna(""))


def test_dictionary_round_trip(spark):
    assert rows(decode(*encode(tricky(spark))).select(*COLUMNS).fillna("")) == rows(tricky(spark).select(*COLUMNS).fillna(""))


@pytest.mark.parametrize("format", ["parquet", "orc", "json", "csv"])
def test_storage_formats(spark, tmp_path, format):
    kb = kb_of(spark, [("a", "p", "x"), ("a", "type", "T"), ("b", "q", "1, \"2\"", "literal")])
    path = str(tmp_path / format)
    storage.save(kb, path, format, by_predicate=format in ("parquet", "orc"))
    assert rows(storage.load(spark, path, format).triples.select("s", "p", "o")) == rows(kb.triples.select("s", "p", "o"))


def test_partitioned_by_predicate_prunes(spark, tmp_path):
    from propbounds.plans.checks import plan_text

    kb = kb_of(spark, [("a", "p", "x"), ("a", "q", "y")])
    storage.save(kb, str(tmp_path / "kb"))
    text = plan_text(storage.load(spark, str(tmp_path / "kb")).triples_of("p"))
    assert re.search(r"PartitionFilters: \[[^\]]*\(p#\d+ = p\)", text)


def test_union_and_patterns(spark):
    a, b = kb_of(spark, [("a", "p", "x"), ("a", "type", "T")]), kb_of(spark, [("a", "p", "x"), ("b", "type", "T"), ("x", "q", "z")])
    kb = union_kb(a, b)
    assert kb.triples.count() == 4
    assert rows(kb.match(p="p").select("s", "o")) == [("a", "x")]
    assert rows(kb.bgp([("?s", "p", "?o"), ("?o", "q", "?z")]).select("s", "o", "z")) == [("a", "x", "z")]
    assert rows(kb.optional([("?s", "type", "T")], ("?s", "p", "?o")).select("s", "o").fillna("-")) == [("a", "x"), ("b", "-")]
    assert rows(kb.having("T", "p")) == [("a",)] and rows(kb.without("T", "p")) == [("b",)]
    assert rows(kb.types()) == [("T", 2)]
    assert kb.profile().first().asDict() == {"triples": 4, "types": 1, "properties": 2, "equality_axioms": 0}
    with pytest.raises(ValueError, match="share a variable"):
        kb.bgp([("?a", "p", "?b"), ("?c", "q", "?d")])


def test_sampling_keeps_entities_whole(spark):
    kb = kb_of(spark, [(f"e{i}", "p", f"v{k}") for i in range(50) for k in range(3)])
    taken = kb.sample_entities(300, seed=5)
    per = {s: n for s, n in rows(taken.triples.groupBy("s").count())}
    assert 0 < len(per) < 50 and set(per.values()) == {3}


def test_sql_surface(spark):
    aggregates.register_sql(spark)
    aggregates.register_table_functions(spark)
    got = spark.sql("SELECT box_bounds(v) AS b FROM VALUES (1), (2), (2), (3), (3), (25) AS t(v)").first()["b"]
    assert list(got) == [1, 3]
    assert spark.sql("SELECT format_bound('p', 'T', 1, NULL)").first()[0] == "card({p},T)=(1,∞)"
    assert rows(spark.sql("SELECT s, o FROM parse_ntriples('<urn:kb:a> <urn:kb:p> \"x\" .')")) == [("a", "x")]
