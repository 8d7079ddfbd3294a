import random

import numpy as np
from helpers import DOCS, docs_of, odd_docs
from hypothesis import given, settings
from hypothesis import strategies as st

from propbounds.llm import ngram_join as J


def sets_of(texts):
    out = {}
    for i, t in enumerate(texts):
        w = (t or "").encode().lower().split()
        out[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()
    return out


def brute(sets, percent=80):
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def texts(seed=0):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(3))
    passage = [word() for _ in range(60)]
    out = []
    for _ in range(25):
        own = [word() for _ in range(rng.choice([3, 4, 5, 8, 40, 150, 400]))]
        out.append(" ".join(own))
        for _ in range(rng.randint(0, 4)):
            copy = list(own)
            for _ in range(rng.randint(0, max(1, len(copy) // 60))):
                copy[rng.randrange(len(copy))] = word()
            out.append("  ".join(copy).upper() if rng.random() < 0.3 else " ".join(copy))
        out.append(" ".join(own[:20] + passage))
    return out + [None, "", "  ", "one", "one", "ONE two", "one two"]


def test_matches_brute_force(spark, monkeypatch):
    for seed in (0, 1):
        given_texts = texts(seed)
        docs = docs_of(spark, given_texts)
        want = brute(sets_of(given_texts))
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in J.similar_documents(docs).collect()}
        assert got == {i: (len(s), want[i]) for i, s in sets_of(given_texts).items()}
        monkeypatch.setattr(J, "BLOCK_SHINGLES", 300)  # the same by pairs of blocks
        monkeypatch.setattr(J, "BLOCK_DOCS", 3)


def test_stage_keeps_one_of_each_component(spark):
    docs = docs_of(spark, texts(2))
    want = brute(sets_of(texts(2)))
    kept = J.one_of_each(docs)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.select("doc_id").collect()} == set(want.values())


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sets(st.integers(0, 14), min_size=1, max_size=14), min_size=1, max_size=14), st.sampled_from([50, 80, 100]))
def test_prefix_tree_alone(raw, percent):
    sets = [np.array(sorted(s), np.uint64) for s in raw]
    parent = list(range(len(sets)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in J.join_sets(sets, None, percent):
        both = len(raw[a] & raw[b])
        assert 100 * both >= percent * len(raw[a] | raw[b])
        parent[max(find(a), find(b))] = min(find(a), find(b))
    assert {i: find(i) for i in range(len(sets))} == brute(dict(enumerate(raw)), percent)


def test_odd_rows(spark):
    docs = odd_docs(spark)
    got = J.similar_documents(docs)
    assert got.count() == docs.count()
    by = {r["doc_id"]: r["component_id"] for r in got.collect() if r["doc_id"] is not None}
    assert by[8] == 7 and by[7] == 7 and by[0] == 0 and by[1] == 1
    assert J.one_of_each(docs).columns == docs.columns
    assert J.similar_documents(docs.limit(0)).count() == 0


def test_rows_without_an_id_link_and_leave(spark):
    w = [f"w{k}" for k in range(60)]
    # b is near a and c, which are not near each other; d and e are a family without ids.
    a, b, c = w[:50], w[4:54], w[8:58]
    d, e = [x + "d" for x in a], [x + "d" for x in b]
    pairs = [(3, a), (None, b), (8, c), (None, d), (None, e), (None, d), (2**63 - 1, ["lone"] * 9), (None, ["solo", "one"]), (None, []), (None, [])]
    pairs += [(20, ["one", "id"]), (20, ["two", "texts"]), (11, ["two", "texts"]), (12, ["one", "id"])]
    docs = spark.createDataFrame([(i, " ".join(t), "en", "s", 1) for i, t in pairs], DOCS)
    got = sorted((str(r["doc_id"]), str(r["component_id"])) for r in J.similar_documents(docs).collect())
    want = [(3, 3), (None, 3), (8, 3), *[(None, None)] * 6, (2**63 - 1, 2**63 - 1), (20, 11), (20, 11), (11, 11), (12, 11)]
    assert got == sorted((str(i), str(c)) for i, c in want)
    kept = sorted((str(r["doc_id"]), r["text"].split(" ")[-1]) for r in J.one_of_each(docs).collect())
    assert [k for k in kept if k[0] != "None"] == [("11", "texts"), ("3", "w49"), (str(2**63 - 1), "lone")]
    none = [k[1] for k in kept if k[0] == "None"]
    assert sorted(none[:2]) == ["", ""] and len(none) == 4 and none[2] == "one" and none[3] in ("w49d", "w53d")


def test_sets_tested_in_part_may_share_what_was_not_tested():
    n = np.array([65, 65, 65, 64, 64, 3, 0])
    tests = np.array([7, 13, 14, 64, 64, 3, 0])
    common = np.array([0, 0, 0, 0, 52, 0, 0])
    assert J.still_open(n, tests, common, 80).tolist() == [True, True, False, False, True, False, False]
