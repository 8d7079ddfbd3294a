import random

import pytest
from brute import components, merged
from hypothesis import given, settings
from hypothesis import strategies as st
from kbtools import kb_of, rows

from propbounds.operators import equality
from propbounds.operators.cardinality import count_values
from propbounds.operators.normalise import diff, normalise, rewrite_stats

EQUAL_PAIR = [
    ("A", "p1", "B"), ("D", "p1", "C"), ("A", "type", "C1"), ("D", "type", "C1"), ("A", "p2", "E"), ("D", "equals", "A"),
]


def edges_of(spark, pairs):
    return spark.createDataFrame(pairs, "a string, b string")


@pytest.mark.parametrize("method", ["local", "min_label", "star", "recursive"])
def test_cliques_agree_with_union_find(spark, method):
    pairs = [("b", "a"), ("b", "c"), ("x", "y"), ("part/10", "part/2"), ("q", "q"), ("b", "a")]
    found = dict(rows(equality.cliques(edges_of(spark, pairs), method)))
    assert found == components(pairs)
    assert found["part/2"] == "part/10"  # byte order, never numbers


@pytest.mark.parametrize("method", ["local", "min_label", "star"])
@pytest.mark.parametrize("shape", ["chain", "star", "cycle", "random"])
def test_clique_shapes(spark, method, shape):
    rng = random.Random(4)
    name = lambda i: f"n{i}"
    pairs = {
        "chain": [(name(i), name(i + 1)) for i in range(20)],
        "star": [(name(9), name(i)) for i in range(20)],
        "cycle": [(name(i), name((i + 1) % 15)) for i in range(15)],
        "random": [(name(rng.randrange(60)), name(rng.randrange(60))) for _ in range(40)],
    }[shape]
    rng.shuffle(pairs)
    flipped = [(b, a) if rng.random() < 0.5 else (a, b) for a, b in pairs]
    assert dict(rows(equality.cliques(edges_of(spark, flipped), method))) == components(pairs)


@pytest.mark.parametrize("shape", ["hub_first", "hub_last", "chain", "cycle", "dense", "random", "none"])
def test_recursive_statements_end_on_any_shape(spark, shape):
    rng = random.Random(7)
    pairs = {
        "hub_first": [("a", f"n{i}") for i in range(1200)],  # 1.4 million paths: more rows than the session's guard allows
        "hub_last": [("z", f"n{i}") for i in range(1200)],
        "chain": [(f"n{i:03}", f"n{i + 1:03}") for i in range(104)],  # deeper than the session's guard allows
        "cycle": [(f"n{i * 7 % 15}", f"n{(i + 1) * 7 % 15}") for i in range(15)],
        "dense": [(f"n{i}", f"n{k}") for i in range(14) for k in range(i)],
        "random": [(f"n{rng.randrange(80)}", f"n{rng.randrange(80)}") for _ in range(120)],
        "none": [],
    }[shape]
    guard = spark.conf.get("spark.sql.cteRecursionRowLimit")
    found = rows(equality.cliques(edges_of(spark, pairs), "recursive"))
    assert len(found) == len(dict(found))
    assert dict(found) == components(pairs)
    assert spark.conf.get("spark.sql.cteRecursionRowLimit") == guard


def test_cascade_misses_a_member_of_another_clique(spark):
    pairs = [("a", "c"), ("b", "c")]
    literal = rows(equality.cliques(edges_of(spark, pairs), "cascade_literal"))
    assert {r for m, r in literal if m == "c"} == {"a", "b"}
    assert {r for _, r in rows(equality.cliques(edges_of(spark, pairs), "local"))} == {"a"}


def test_empty_axioms(spark):
    none = edges_of(spark, [])
    for method in ("local", "min_label", "star"):
        assert rows(equality.cliques(none, method)) == []


def test_equal_pair(spark):
    kb = kb_of(spark, EQUAL_PAIR)
    plain = {(t, p, e): v for t, p, e, v in rows(count_values(normalise(kb, spark.createDataFrame([], equality.CLIQUES)), "C1"))}
    assert plain["C1", "p1", "A"] == 1 and kb.typed().count() == 2
    g = normalise(kb)
    found = {(t, p, e): v for t, p, e, v in rows(count_values(g, "C1"))}
    assert found["C1", "p1", "A"] == 2 and g.typed().count() == 1
    assert {s for s, *_ in rows(g.triples.select("s"))} == {"A"}


def test_sides_and_literals(spark):
    triples = [("a", "p", "x"), ("b", "p", "y"), ("y", "equals", "x"), ("b", "equals", "a"), ("a", "note", "y", "literal")]
    kb = kb_of(spark, triples)
    spo = lambda g: set(rows(g.triples.select("s", "p", "o")))
    assert spo(normalise(kb, sides=("s",))) == {("a", "p", "x"), ("a", "p", "y"), ("a", "note", "y")}
    assert spo(normalise(kb, sides=("o",))) == {("a", "p", "x"), ("b", "p", "x"), ("a", "note", "y")}
    assert spo(normalise(kb)) == {("a", "p", "x"), ("a", "note", "y")}


def test_axioms_leave_out_literals_loops_and_repeats(spark):
    kb = kb_of(spark, [("a", "equals", "a"), ("a", "equals", "b"), ("a", "equals", "b"), ("c", "equals", "d", "literal")])
    assert rows(equality.axioms(kb)) == [("a", "b")]


@settings(max_examples=6, deadline=None)
@given(st.data())
def test_normalising_is_idempotent_and_matches_brute_force(spark, data):
    ids = st.sampled_from([f"e{i}" for i in range(8)])
    triples = data.draw(
        st.lists(st.tuples(ids, st.sampled_from(["p", "q", "equals"]), ids).map(lambda t: (*t, "iri")), min_size=1, max_size=25)
    )
    kb = kb_of(spark, triples)
    g = normalise(kb)
    assert set(rows(g.triples.select("s", "p", "o"))) == {t[:3] for t in merged(triples)}
    again = normalise(g)
    assert set(rows(again.triples.select("s", "p", "o"))) == set(rows(g.triples.select("s", "p", "o")))


def test_without_axioms_nothing_changes(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("a", "p", "x"), ("b", "p", "x")])
    assert rows(diff(kb, normalise(kb))) == []


def test_rewrite_stats_and_clique_stats(spark):
    kb = kb_of(spark, EQUAL_PAIR)
    g = normalise(kb)
    assert rows(rewrite_stats(kb, g, "C1")) == [("C1", 5, 4)]
    groups = equality.cliques(equality.axioms(kb))
    assert rows(equality.clique_stats(kb, groups, "C1")) == [(1, 2, 2)]


def test_in_place_copy_loses_the_axioms(spark, tmp_path):
    kb = kb_of(spark, EQUAL_PAIR)
    stored = normalise(kb, materialise=str(tmp_path / "copy"))
    assert stored.triples.where("p = 'equals'").count() == 0
    assert set(rows(stored.triples.select("s", "p", "o"))) == set(rows(normalise(kb).triples.select("s", "p", "o")))


def test_synthetic_shapes_stay_within_blocks(spark):
    keys = spark.range(60).withColumnRenamed("id", "k")
    for shape in equality.SHAPES:
        got = rows(equality.synth_axioms(keys, "k", "n/", shape))
        size = 2 if shape == "pair" else 5
        assert got and all(int(a[2:]) // size == int(b[2:]) // size for a, b in got)


def test_rounds_that_do_not_suffice_are_an_error(spark, monkeypatch):
    from propbounds.operators import components

    monkeypatch.setattr(components, "MAX_ROUNDS", 1)
    chain = spark.createDataFrame([(f"n{k:03d}", f"n{k + 1:03d}") for k in range(60)], "a string, b string")
    for method in (components.star_components, components.min_label_components):
        with pytest.raises(components.NotConverged):
            method(chain)
