"""Plans, not results: exchanges, pushed filters and read schemas."""

from propbounds.operators import bounds as B
from propbounds.operators.cardinality import count_values
from propbounds.operators.normalise import as_set, heavy_subjects, rewrite
from propbounds.plans.checks import exchanges, read_schemas
from propbounds.sources.kbs import load_kb

SF = "/root/testdata/sf0.001"


def test_distinct_and_count_share_one_exchange(spark):
    kb = load_kb(spark, SF, "customer")
    counts = kb.with_triples(as_set(kb.facts())).facts().groupBy("s", "p").count()
    assert exchanges(counts) == 1


def test_base_without_axioms_needs_fewer_exchanges(spark):
    with_axioms = load_kb(spark, SF, "part")
    plain = exchanges(count_values(B.prepared(with_axioms, "una")[0], "Part"))
    merged = exchanges(count_values(B.prepared(with_axioms, "una2", "star")[0], "Part"))
    assert plain <= merged


def test_scans_read_only_what_a_mapping_names(spark):
    kb = load_kb(spark, SF, "customer")
    schemas = read_schemas(kb.triples_of("placed"))
    assert schemas and not any("o_totalprice" in s or "o_comment" in s for s in schemas)


def _triples(spark, rows):
    from propbounds.sources.mapping import TRIPLES

    return spark.createDataFrame([(s, p, o, "iri", k, None, None) for s, p, o, k in rows], TRIPLES)


def test_heavy_subjects_are_dealt_over_tasks_and_lose_nothing(spark):
    rows = [("hub", "p", f"v{i % 700}", "literal") for i in range(1400)] + [(f"s{i}", "p", "v", "literal") for i in range(300)]
    t = _triples(spark, rows)
    heavy = heavy_subjects(t, share=0.05, part=1.0)
    assert heavy == ["hub"]
    dealt = as_set(t, None, heavy)
    joined = "spark.sql.adaptive.coalescePartitions.enabled"
    spark.conf.set(joined, "false")  # small partitions would be put together again
    try:
        holding = dealt.where("s = 'hub'").selectExpr("spark_partition_id() AS i").distinct().count()
    finally:
        spark.conf.unset(joined)
    assert holding > 1
    assert sorted(map(tuple, dealt.groupBy("s").count().collect())) == sorted(map(tuple, as_set(t).groupBy("s").count().collect()))
    assert exchanges(as_set(t, None)) == 1  # small bases are not looked through


def test_literals_are_spread_where_cliques_are_shuffled(spark):
    t = _triples(spark, [("a", "p", "b", "iri"), ("a", "p", "b", "literal"), ("b", "p", "x", "literal")])
    groups = spark.createDataFrame([("a", "a"), ("b", "a")], "member string, rep string")
    want = [("a", "p", "a", "iri"), ("a", "p", "b", "literal"), ("a", "p", "x", "literal")]
    for limit in (0, 100):
        assert sorted(map(tuple, rewrite(t, groups, limit=limit).select("s", "p", "o", "o_kind").collect())) == want
