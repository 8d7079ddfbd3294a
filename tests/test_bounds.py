import pytest
from brute import bounds as brute_bounds
from hypothesis import given, settings
from hypothesis import strategies as st
from kbtools import kb_of, rows, values_kb

from propbounds.operators import bounds as B
from propbounds.operators import cardinality, outliers
from propbounds.operators.bounds import format_bound, mine, mine_set, parse_bound
from propbounds.operators.nested import mine_nested


def mined(df):
    return {r["properties"][0]: (r["lower"], r["upper"]) for r in df.collect()}


def test_walkthrough(spark):
    kb = values_kb(spark, {"p1": [1, 2, 2, 3, 3], "p2": [1, 2, 2, 3, 3, 25]})
    found = mine(kb, "T").collect()
    assert {r["properties"][0]: (r["lower"], r["upper"], r["outliers_above"]) for r in found} == {"p1": (1, 3, 0), "p2": (1, 3, 1)}


def test_flat_counts(spark):
    kb = values_kb(spark, {"p": [4] * 7})
    for rule in outliers.RULES.values():
        r = mine(kb, "T", outliers=rule).first()
        assert (r["lower"], r["upper"], r["outliers_above"], r["outliers_below"]) == (4, 4, 0, 0)


def test_a_rule_may_keep_nothing(spark):
    kb = values_kb(spark, {"p": [1, 1, 9, 9]})
    r = mine(kb, "T", outliers=outliers.Hampel(t=0.5)).first()
    assert (r["lower"], r["upper"], r["status"], r["inliers"]) == (None, None, "empty", 0)
    assert (r["lo"], r["hi"]) == (3.0, 7.0)


@settings(max_examples=8, deadline=None)
@given(values=st.lists(st.integers(1, 12), min_size=1, max_size=30))
def test_rules_match_brute_force(spark, values):
    counts = spark.createDataFrame([("T", "p", f"e{i}", v) for i, v in enumerate(values)], "type string, p string, entity string, v long")
    histo = cardinality.histogram(counts)
    for rule in ("esd", "hampel", "boxplot"):
        r = B.bounds_from(histo, outliers.summarise(histo, outliers.RULES[rule]), rule).first()
        assert (r["lower"], r["upper"]) == brute_bounds(values, rule), rule


def test_missing_values_and_zero_fill(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("b", "type", "T"), ("c", "type", "T"), ("a", "p", "x"), ("b", "p", "y")])
    none = outliers.NoFilter()
    assert mined(mine(kb, "T", outliers=none)) == {"p": (1, 1)}
    assert mined(mine(kb, "T", outliers=none, zero_fill=True)) == {"p": (0, 1)}
    g, _ = B.prepared(kb)
    filled = cardinality.count_values(g, "T", zero_fill=True)
    assert ("T", "p", "c", 0) in rows(filled)


def test_clique_and_member_typing(spark):
    kb = kb_of(spark, [("x", "type", "T"), ("x", "p", "1"), ("y", "p", "2"), ("y", "equals", "x")])
    assert mined(mine(kb, "T")) == {"p": (2, 2)}
    assert mined(mine(kb, "T", typing="member")) == {"p": (1, 1)}


def test_entity_of_two_types_and_clique_across_types(spark):
    kb = kb_of(
        spark,
        [("a", "type", "T"), ("a", "type", "U"), ("b", "type", "U"), ("a", "p", "1"), ("b", "p", "2"), ("c", "p", "3"),
         ("b", "equals", "c")],
    )
    found = {(r["type"], r["lower"], r["upper"], r["support"]) for r in mine(kb).collect()}
    assert found == {("T", 1, 1, 1), ("U", 1, 2, 2)}


def test_terms_differ_by_language_and_datatype(spark):
    from propbounds.operators.kb import KnowledgeBase
    from propbounds.sources.mapping import TRIPLES

    rows_ = [("a", "type", "T", "iri", "iri", None, None)] + [
        ("a", "p", "1", "iri", "literal", d, lang) for d, lang in (("int", None), ("string", None), (None, "en"), (None, "de"), (None, "de"))
    ]
    assert mined(mine(KnowledgeBase(spark.createDataFrame(rows_, TRIPLES)), "T")) == {"p": (4, 4)}


def test_unknown_type_and_empty_base(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("a", "p", "x")])
    assert mine(kb, "Nothing").count() == 0
    assert mine(kb.with_triples(kb.triples.limit(0))).count() == 0


def test_unqualified_and_domain(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("a", "p", "1"), ("z", "p", "1"), ("z", "p", "2")])
    none = outliers.NoFilter()
    assert mined(mine(kb, None, outliers=none)) == {"p": (1, 2)}
    assert mined(mine(kb, "T", outliers=none)) == {"p": (1, 1)}
    assert mined(mine(kb, "T", outliers=none, domain="all_subjects")) == {"p": (1, 2)}


def test_sets_of_properties(spark):
    kb = values_kb(spark, {"p": [1, 1, 2], "q": [3, 0, 1]})
    none = outliers.NoFilter()
    get = lambda m, **o: tuple(mine_set(kb, ("p", "q"), "T", m, outliers=none, **o).select("lower", "upper").first())
    assert get("each") == (1, 3)
    assert get("each", zero_fill=True) == (0, 3)
    assert get("total") == (1, 4)
    assert get("present") == (1, 2)


def test_open_upper_policies(spark):
    kb = values_kb(spark, {"p": [1, 2, 2, 3, 3, 25]})
    assert mined(mine(kb, "T", open_upper="if_outliers_above")) == {"p": (1, None)}
    assert mined(mine(kb, "T", open_upper=("if_support_below", 7))) == {"p": (1, None)}
    assert mined(mine(kb, "T", open_upper=("if_support_below", 6))) == {"p": (1, 3)}
    with pytest.raises(ValueError, match="unknown policy"):
        mine(kb, "T", open_upper=("sometimes", 1))


def test_statements_round_trip(spark):
    text = spark.createDataFrame([(s,) for s in (*("card({a},T)=(0,3)", "card({a, b},T)=(2,2)", "card({b},U)=(4,∞)", "card({c})=(0,∞)"), "no statement", "card({p})=(0,2)")], "text string")
    got = parse_bound(text)
    assert {r[0] for r in got.select(format_bound()).collect()} == {*("card({a},T)=(0,3)", "card({a, b},T)=(2,2)", "card({b},U)=(4,∞)", "card({c})=(0,∞)"), "card({p})=(0,2)"}
    assert [r["upper"] for r in got.where("properties[0] = 'c'").collect()] == [None]


def test_nested_statement_equals_parallel_variant(spark):
    kb = kb_of(
        spark,
        [("a", "type", "T"), ("b", "type", "T"), ("c", "type", "T"), ("a", "p", "x"), ("b", "p", "y"), ("c", "p", "x"),
         ("b", "equals", "a"), ("y", "equals", "x"), ("y", "equals", "z"), ("a", "q", "1", "literal"), ("b", "q", "1", "literal")],
    )
    g, groups = B.prepared(kb)
    assert rows(mine_nested(kb, "T")) == rows(cardinality.count_values(g, "T"))
    assert rows(mine_nested(kb, "T", closure=groups)) == rows(cardinality.count_values(g, "T"))
    assert rows(cardinality.count_values(g, "T", typing="member", raw=kb, groups=groups)) == rows(cardinality.count_values(g, "T"))


def test_intervals_are_nested_and_noise_is_dropped(spark):
    kb = values_kb(spark, {"p": [2, 3, 3, 4, 3, 2, 3, 4, 90, 80]})
    assert mined(mine(kb, "T")) == {"p": (2, 4)}
    last = (None, None)
    for t in (0.5, 1.0, 3.0, 100.0):
        low, high = mined(mine(kb, "T", outliers=outliers.Hampel(t=t)))["p"]
        if last[0] is not None:
            assert low <= last[0] and high >= last[1]
        last = (low, high)


def test_sketch_quartiles_on_few_values(spark):
    kb = values_kb(spark, {"p": [1, 2, 2, 3, 3, 25]})
    assert mined(mine(kb, "T", outliers=outliers.Boxplot(approx=1000)))["p"][0] == 1


def test_sum_of_members_bounds_merged_counts(spark):
    kb = kb_of(spark, [("a", "type", "T"), ("a", "p", "1"), ("a", "p", "2"), ("b", "p", "2"), ("b", "p", "3"), ("b", "equals", "a")])
    assert mined(mine(kb, "T"))["p"] == (3, 3)  # at least 2, at most 4


def test_sketch_sees_the_zeros_and_works_in_sets_and_comparisons(spark):
    kb = values_kb(spark, {"p": [1] * 3 + [0] * 9, "q": [1, 2, 3, 4] * 3})
    exact = B.mine(kb, "T", zero_fill=True, outliers=outliers.Boxplot())
    rough = B.mine(kb, "T", zero_fill=True, outliers=outliers.Boxplot(approx=1000))
    key = lambda df: sorted((r["properties"][0], r["lower"], r["upper"], r["support"]) for r in df.collect())
    assert key(exact) == key(rough)
    assert B.mine_set(kb, ("p", "q"), "T", "total", outliers=outliers.Boxplot(approx=1000)).first()["upper"] == 4
    _, histo = B.mined_histogram(kb, "T")
    assert B.compare_rules(histo, [outliers.Boxplot(approx=1000), outliers.ESD()]).count() == 4


def test_sketch_quartiles_are_within_their_error(spark):
    import random

    rng = random.Random(0)
    vs = sorted(int(rng.paretovariate(0.5)) + 1 for _ in range(500))
    histo = spark.createDataFrame([("T", "p", v, vs.count(v)) for v in set(vs)], "type string, p string, v long, freq long")
    row = outliers.summarise(histo, outliers.Boxplot(approx=50)).first()
    for name, share in (("q1", 0.25), ("median", 0.5), ("q3", 0.75)):
        want = vs[-(-int(len(vs) * share * 100) // 100) - 1]
        assert abs(row[name] - want) <= want / 50 + 0.5


def test_no_filter_is_the_hull_without_statistics(spark):
    kb = values_kb(spark, {"p": [1] * 20 + [50]})
    row = B.mine(kb, "T", outliers=outliers.NoFilter()).first()
    assert (row["lower"], row["upper"], row["inliers"], row["lo"], row["rule"]) == (1, 50, 21, None, "none")


def test_nested_statement_merges_linked_trees_and_large_cliques(spark):
    kb = kb_of(
        spark,
        [(f"e{i}", "type", "T") for i in range(1100)] + [(f"e{i}", "p", f"v{i % 3}") for i in range(1100)]
        + [(f"e{i}", "equals", "e0") for i in range(1, 1100)]  # more paths than the session's guard allows
        + [("v0", "equals", "w1"), ("w1", "equals", "w0"), ("w0", "equals", "v1")],  # two trees, linked
    )
    g, _ = B.prepared(kb)
    assert rows(mine_nested(kb, "T")) == rows(cardinality.count_values(g, "T")) == [("T", "p", "e0", 2)]
