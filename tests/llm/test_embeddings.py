import numpy as np

from propbounds.llm import embedding_dedup as E


def usable(v):
    if v is None or not len(v) or any(x is None or not np.isfinite(x) for x in v) or not any(v):
        return None
    x = np.asarray(v, np.float64)
    return x / np.sqrt(x @ x)


def brute(rows):
    unit = {i: usable(v) for i, v in rows}
    ids = sorted(unit)
    links = {i: 0 for i in ids}
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            u, v = unit[a], unit[b]
            if u is not None and v is not None and len(u) == len(v) and float(u @ v) >= 0.9:
                links[a] += 1
                links[b] += 1
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (links[i], find(i), find(i) == i) for i in ids}


def vectors(seed=0, n=300, d=16):
    rng = np.random.default_rng(seed)
    base = rng.normal(size=(n, d))
    near = np.concatenate([base[k] + rng.normal(scale=0.12, size=(6, d)) for k in range(12)])
    rows = [(i, v.astype(np.float32).tolist()) for i, v in enumerate(np.concatenate([base, near]))]
    rows += [(1000, rows[3][1]), (1001, rows[3][1]), (1002, (np.array(rows[4][1]) * 7).tolist())]
    return rows


def test_matches_brute_force_with_odd_vectors(spark):
    rows = vectors() + [(2000, None), (2001, []), (2002, [0.0] * 16), (2003, [float("nan")] * 16), (2004, [None] * 16), (2005, [1.0, 2.0]), (2006, [2.0, 4.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {r[0]: tuple(r[1:]) for r in E.near_duplicates(df).collect()}
    want = brute([(i, v) for i, v in rows])
    found = sum(v[0] for v in got.values())
    assert found >= 0.9 * sum(v[0] for v in want.values())
    assert all(got[i][0] <= want[i][0] for i in want)
    assert got[2006] == (1, 2005, False) and got[2003] == (0, 2003, True)
    assert got == want


def test_blocks_give_the_same_counts(spark, monkeypatch):
    monkeypatch.setattr(E, "BLOCK", 20)
    rows = vectors(1)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {r[0]: tuple(r[1:]) for r in E.near_duplicates(df).collect()}
    assert got == brute(rows)


def test_empty_table(spark):
    assert E.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_two_levels_of_centres_reach_the_recall(spark, monkeypatch):
    monkeypatch.setattr(E, "MAX_CENTRES", 8)
    rows = vectors(2, n=500)
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    index = E.Index(E.unit(np.array([v for _, v in rows if v])), len(rows))
    assert len(index.fine) > 1 and all((index.probes(E.unit(np.array([rows[0][1]])), 5, 0.9)[0] >= 0).tolist())
    got = {r[0]: tuple(r[1:]) for r in E.near_duplicates(df).collect()}
    want = brute(rows)
    assert all(got[i][0] <= want[i][0] for i in want)
    assert sum(v[0] for v in got.values()) >= 0.9 * sum(v[0] for v in want.values())


def test_lists_that_are_left_out_hold_no_partner():
    rng = np.random.default_rng(5)
    x = E.unit(rng.normal(size=(400, 8)))
    index = E.Index(x, 400)
    probed = index.probes(x, len(index.centres), 0.9)
    for a, b in zip(*np.nonzero(x @ x.T >= 0.9), strict=True):
        assert probed[b, 0] in probed[a]
    assert (probed < 0).any()


def test_null_and_repeated_ids_are_vectors_of_their_own(spark):
    a, b, c = [1.0, 0.0, 0.0], [1.0, 0.1, 0.0], [0.0, 0.0, 1.0]
    rows = [(None, a, 1), (7, a, 2), (7, c, 3), (9, b, 4), (None, [0.0, 1.0, 0.0], 5), (None, c, 6), (3, None, 7), (None, None, 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, n_links int")
    got = sorted((str(r[0]), r[1], str(r[2]), r[3]) for r in E.near_duplicates(df).collect())
    assert got == sorted([
        ("None", 2, "7", False), ("7", 2, "7", True), ("9", 2, "7", False), ("7", 1, "7", True), ("None", 1, "7", False),
        ("None", 0, "None", True), ("3", 0, "3", True), ("None", 0, "None", True),
    ])
