"""Near-duplicate embeddings by product quantisation.

An index of coarse inverted lists is trained on a bounded sample; every vector, whatever its
label, goes to its nearest list, and its residual is coded by subspaces, once. There are about
twice as many lists as the root of the number of vectors: beyond ``MAX_CENTRES`` of them a list is
a centre together with one of a second set of centres for what the first ones leave.

As a query a vector probes its nearest lists: a table of its inner products with all subspace
codewords gives the approximate cosine of each member by look-ups in its code. The length of
what the code misses is kept with each member, so the approximate cosine has a proven error
and no pair above the threshold is lost inside a probed list; survivors are reranked by exact
cosine in double precision. Of the ``PROBES`` nearest lists those are left out that cannot hold a
partner, since the plane between two centres is farther away than partners are. So pairs are
lost only where neither vector probes the other's list for want of probes.

Links are counted, not listed: a list gives each vector the number of its links there and
a local root, so a group of many copies costs rows in proportion to its members. A pair seen
from one side only is credited to both, hence counts are symmetric. Equal vectors are
searched once with their number. Lists with many members or many visitors are dealt out in
blocks of bounded size. Vectors travel as they came (four bytes a component where they are floats).

Defined results: vectors that are null, zero, or hold null or non-finite components have no
links and are their own component; vectors are compared with those of the same length only;
rows that repeat, with or without the same ``vec_id``, are vectors of their own; a null ``vec_id``
takes part, and a component has the smallest id that is not null, or null; other columns are
not read; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.llm.texts import table
from propbounds.operators.components import star_components
from propbounds.plans.scratch import stored

THRESHOLD = 0.9
TRAIN_VECTORS = 20_000
SUBSPACES = 8
CODEWORDS = 256
PROBES = 24
#: Fewest lists, and most centres of either level.
MIN_LISTS, MAX_CENTRES = 16, 4096
#: Most members, and most visitors, of a block of a list (on average; blocks are dealt by hash).
BLOCK = 3000
SEED = 9


def unit(x: np.ndarray) -> np.ndarray:
    """Rows scaled to length one; scaling by the largest component first keeps squares in range."""
    x = x.astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def kmeans(x: np.ndarray, k: int, rng: np.random.Generator, rounds: int = 12) -> np.ndarray:
    k = min(k, len(x))
    centres = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        nearest = np.concatenate(
            [np.argmax(part @ centres.T - 0.5 * (centres**2).sum(1), axis=1) for part in np.array_split(x, max(1, len(x) // 4096))]
        )
        n = np.bincount(nearest, minlength=k)
        sums = np.zeros_like(centres)
        np.add.at(sums, nearest, x)
        full = n > 0
        centres[full] = sums[full] / n[full, None]
        if (~full).any():
            centres[~full] = x[rng.choice(len(x), int((~full).sum()))]
    return centres


class Index:
    """Coarse centres, subspace codewords and the probing rule; of bounded size."""

    def __init__(self, sample: np.ndarray, n: int):
        rng = np.random.default_rng(SEED)
        lists = int(max(MIN_LISTS, 2 * np.sqrt(n)))
        self.centres = kmeans(sample, min(lists, MAX_CENTRES), rng)
        self.fine = np.zeros((1, sample.shape[1]))
        if lists > MAX_CENTRES:
            left = sample - self.centres[self._order(sample, self.centres, 1)[:, 0]]
            self.fine = kmeans(left, min(MAX_CENTRES, -(-lists // MAX_CENTRES)), rng)
        residual = sample - self.centre(self.nearest(sample, 1)[:, 0])
        self.cuts = np.linspace(0, sample.shape[1], min(SUBSPACES, sample.shape[1]) + 1).astype(int)
        self.books = [kmeans(residual[:, a:b], CODEWORDS, rng) for a, b in zip(self.cuts, self.cuts[1:], strict=False)]

    @staticmethod
    def _order(x: np.ndarray, centres: np.ndarray, k: int) -> np.ndarray:
        """The ``k`` nearest centres, nearest first."""
        k = min(k, len(centres))
        away = 0.5 * (centres**2).sum(1) - x @ centres.T
        part = np.argpartition(away, k - 1, axis=1)[:, :k] if k < away.shape[1] else np.tile(np.arange(k), (len(x), 1))
        order = np.argsort(np.take_along_axis(away, part, 1), axis=1, kind="stable")
        return np.take_along_axis(part, order, 1)

    def centre(self, lists) -> np.ndarray:
        return self.centres[lists // len(self.fine)] + self.fine[lists % len(self.fine)]

    def nearest(self, x: np.ndarray, k: int) -> np.ndarray:
        """The ``k`` nearest lists; the first is the vector's own."""
        coarse = self._order(x, self.centres, k)
        m = len(self.fine)
        if m == 1:
            return coarse
        # A vector's own list is the nearest part of its nearest centre; others are ranked by what is left.
        ids, away = [], []
        for c in coarse[:, : max(1, min(k, 8))].T:
            left = x - self.centres[c]
            parts = self._order(left, self.fine, k)
            ids.append(c[:, None] * m + parts)
            away.append(((left[:, None, :] - self.fine[parts]) ** 2).sum(2))
        ids, away = np.concatenate(ids, 1), np.concatenate(away, 1)
        away[:, 0] = -1.0
        return np.take_along_axis(ids, np.argsort(away, axis=1, kind="stable")[:, :k], 1)

    def probes(self, x: np.ndarray, k: int, threshold: float) -> np.ndarray:
        """The lists to search, the own one first; -1 where a list cannot hold a partner."""
        out = np.full((len(x), k), -1, np.int64)
        near = self.nearest(x, k)
        out[:, : near.shape[1]] = near
        if len(self.fine) == 1:
            reach = np.sqrt(2.0 - 2.0 * threshold) + 1e-9
            for a in range(0, len(x), 1024):
                own = self.centres[near[a : a + 1024, :1]]
                other = self.centres[near[a : a + 1024]]
                part = x[a : a + 1024, None, :]
                beyond = ((part - other) ** 2).sum(2) - ((part - own) ** 2).sum(2)
                apart = np.sqrt(((other - own) ** 2).sum(2))
                out[a : a + 1024, : near.shape[1]][beyond > 2.0 * reach * apart + 1e-9] = -1
        return out

    def code(self, residual: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Codes and the length of what they miss."""
        codes = np.empty((len(residual), len(self.books)), np.uint8)
        missed = np.zeros(len(residual))
        for m, (book, a, b) in enumerate(zip(self.books, self.cuts, self.cuts[1:], strict=False)):
            part = residual[:, a:b]
            codes[:, m] = np.argmax(part @ book.T - 0.5 * (book**2).sum(1), axis=1)
            missed += ((part - book[codes[:, m]]) ** 2).sum(1)
        return codes, np.sqrt(missed)

    def tables(self, queries: np.ndarray) -> list[np.ndarray]:
        return [queries[:, a:b] @ book.T for book, a, b in zip(self.books, self.cuts, self.cuts[1:], strict=False)]


class _Forest:
    """Union-find over positions; the root is always the smaller position."""

    def __init__(self, n: int):
        self.parent = np.arange(n)

    def roots(self) -> np.ndarray:
        while True:
            up = self.parent[self.parent]
            if (up == self.parent).all():
                return up
            self.parent = up

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        """Many pairs at once: only pairs of different trees are walked one by one."""
        roots = self.roots()
        ra, rb = roots[a], roots[b]
        apart = ra != rb
        if not apart.any():
            return
        pairs = np.unique(np.stack([np.minimum(ra[apart], rb[apart]), np.maximum(ra[apart], rb[apart])], 1), axis=0)
        parent = self.parent
        for x, y in pairs.tolist():
            while parent[x] != x:
                x = parent[x]
            while parent[y] != y:
                y = parent[y]
            if x != y:
                parent[max(x, y)] = min(x, y)


def search_block(index: Index, here: int, base: pd.DataFrame, visitors: pd.DataFrame, threshold: float, dtype: str):
    """Links between members of one list and vectors that probe it.

    Gives ``(rep, links, root)`` for every vector with a link; ``links`` counts vectors.
    """
    ids = np.concatenate([base["rep"].to_numpy(np.int64), visitors["rep"].to_numpy(np.int64)])
    unique, node = np.unique(ids, return_inverse=True)
    nb = len(base)
    y = unit(np.frombuffer(b"".join(base["raw"]), dtype).reshape(nb, -1))
    q_all = unit(np.frombuffer(b"".join(visitors["raw"]), dtype).reshape(len(visitors), -1))
    codes = np.frombuffer(b"".join(base["code"]), np.uint8).reshape(nb, -1)
    missed = base["missed"].to_numpy(np.float64)
    weight_b, weight_q = base["n"].to_numpy(np.int64), visitors["n"].to_numpy(np.int64)
    home = visitors["home"].to_numpy(np.int64)
    probes = np.stack(base["probes"].to_numpy())
    centre = index.centre(here)
    links = np.zeros(len(unique), np.int64)
    forest = _Forest(len(unique))
    step = max(1, 4_000_000 // max(nb, 1))
    for a in range(0, len(q_all), step):
        q = q_all[a : a + step]
        near = np.repeat((q @ centre)[:, None], nb, 1)
        for m, t in enumerate(index.tables(q)):
            near += t[:, codes[:, m]]
        qi, bi = np.nonzero(near >= threshold - missed - 1e-9)
        for c in range(0, len(qi), 1_000_000):
            x, z = qi[c : c + 1_000_000], bi[c : c + 1_000_000]
            exact = np.einsum("ij,ij->i", q[x], y[z])
            real = (exact >= threshold) & (node[nb + a + x] != node[z])
            x, z = x[real] + a, z[real]
            np.add.at(links, node[nb + x], weight_b[z])
            # A member that does not probe the visitor's list would never count this link.
            unseen = ~(probes[z] == home[x][:, None]).any(axis=1)
            np.add.at(links, node[z[unseen]], weight_q[x[unseen]])
            forest.join(node[nb + x], node[z])
    roots = forest.roots()
    told = (links > 0) | (roots != np.arange(len(unique)))
    told |= np.isin(np.arange(len(unique)), roots[told])
    return unique[told], links[told], unique[roots[told]]


def _linked(classes: DataFrame, dim: int, dtype: str, threshold: float, probes: int) -> DataFrame:
    """``(rep, links, root)`` parts for the classes of one vector length."""
    spark = classes.sparkSession
    n = classes.count()
    rows = (
        classes.where(F.pmod(F.xxhash64(F.lit(SEED), F.col("rep")), F.lit(1_000_000)) < F.lit(1.5e6 * TRAIN_VECTORS / max(n, 1)))
        .orderBy(F.xxhash64(F.lit(SEED), F.col("rep")))
        .limit(TRAIN_VECTORS)
        .select("raw")
        .toPandas()
    )
    sample = unit(np.frombuffer(b"".join(map(bytes, rows["raw"])), dtype).reshape(-1, dim))
    index = spark.sparkContext.broadcast(Index(sample, n))

    def assign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            x = unit(np.frombuffer(b"".join(pdf["raw"]), dtype).reshape(len(pdf), -1))
            lists = index.value.probes(x, probes, threshold)
            codes, missed = index.value.code(x - index.value.centre(lists[:, 0]))
            pdf["probes"], pdf["code"], pdf["missed"] = list(lists.astype(np.int32)), [c.tobytes() for c in codes], missed
            yield pdf

    assigned = stored(
        classes.select("rep", "n", "raw").mapInPandas(assign, "rep long, n long, raw binary, probes array<int>, code binary, missed double"),
        "vectors",
    ).withColumn("home", F.get("probes", 0))
    visiting = assigned.withColumn("list", F.explode(F.array_distinct("probes"))).where("list >= 0")
    cut = lambda name: F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias(name)
    # A row for each list with members; their number grows with the root of the vectors.
    cuts = stored(
        assigned.groupBy(F.col("home").alias("list")).agg(cut("b")).join(visiting.groupBy("list").agg(cut("v")), "list"), "blocks"
    )
    part = F.xxhash64(F.lit(SEED + 1), F.col("rep"))
    base = (
        assigned.withColumn("list", F.col("home"))
        .join(cuts, "list")
        .withColumn("bb", F.pmod(part, F.col("b")).cast("int"))
        .withColumn("vb", F.explode(F.sequence(F.lit(0), F.col("v") - 1)))
        .select("list", "bb", "vb", F.lit(True).alias("member"), "rep", "n", "raw", "home", "probes", "code", "missed")
    )
    asking = (
        visiting.join(cuts, "list")
        .withColumn("vb", F.pmod(part, F.col("v")).cast("int"))
        .withColumn("bb", F.explode(F.sequence(F.lit(0), F.col("b") - 1)))
        .select(
            "list", "bb", "vb", F.lit(False).alias("member"), "rep", "n", "raw", "home", F.lit(None).cast("array<int>").alias("probes"),
            F.lit(None).cast("binary").alias("code"), F.lit(None).cast("double").alias("missed"),
        )
    )

    def search(pdf: pd.DataFrame) -> pd.DataFrame:
        here = int(pdf["list"].iloc[0])
        mask = pdf["member"].to_numpy(bool)
        if not mask.any() or mask.all():
            return pd.DataFrame({"rep": [], "links": [], "root": []})
        ids, links, roots = search_block(index.value, here, pdf[mask], pdf[~mask], threshold, dtype)
        return pd.DataFrame({"rep": ids, "links": links, "root": roots})

    both = base.unionByName(asking)
    return both.groupBy("list", "bb", "vb").applyInPandas(search, "rep long, links long, root long")


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD, probes: int = PROBES) -> DataFrame:
    """``vectors(vec_id, embedding)`` → ``vec_id, n_links, component_id, kept``."""
    kind = vectors.schema["embedding"].dataType.elementType.simpleString()
    dtype = "<f4" if kind == "float" else "<f8"

    def normal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            raw = [np.asarray(v, dtype) for v in pdf["embedding"]]  # only usable vectors come here
            same = pd.Series(raw).groupby(pdf["dim"].to_numpy(), sort=False)
            vec = pd.Series([b""] * len(pdf), dtype=object)
            for _, own in same:
                vec.loc[own.index] = [v.tobytes() for v in unit(np.stack(own.to_list()))]
            yield pd.DataFrame({"vec_id": pdf["vec_id"], "dim": pdf["dim"], "vec": vec, "raw": [v.tobytes() for v in raw]})

    own = F.col("embedding")
    sound = F.forall(own, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists(own, lambda v: v != 0)
    usable = F.coalesce(sound, F.lit(False))
    slim = vectors.select(F.col("vec_id").cast("long"), own.cast("array<double>" if dtype == "<f8" else "array<float>"))
    ready = stored(
        slim.where(usable)
        .select("vec_id", F.size("embedding").alias("dim"), "embedding")
        .mapInPandas(normal, "vec_id long, dim int, vec binary, raw binary"),
        "normal",
    )
    alone = slim.where(~usable).select(
        "vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept")
    )
    # A class of equal vectors has a number of its own, since ids may be null or repeat.
    classes = stored(
        ready.groupBy("vec", "dim")
        .agg(F.min("vec_id").alias("least"), F.count(F.lit(1)).alias("n"), F.min("raw").alias("raw"))
        .withColumn("rep", F.monotonically_increasing_id()),
        "classes",
    )
    dims = [r["dim"] for r in classes.select("dim").distinct().orderBy("dim").collect()]
    parts = None
    for dim in dims:
        found = _linked(classes.where(F.col("dim") == dim), dim, dtype, threshold, probes)
        parts = found if parts is None else parts.unionByName(found)
    if parts is None:
        return alone
    parts = stored(parts, "links")
    counted = parts.groupBy("rep").agg(F.sum("links").alias("links"))
    component = star_components(parts.select(F.col("rep").alias("a"), F.col("root").alias("b")))
    told = (
        classes.select("vec", "dim", "rep", "n", "least")
        .join(counted, "rep", "left")
        .join(component.select(F.col("member").alias("rep"), F.col("rep").alias("root")), "rep", "left")
        .withColumn("root", F.coalesce("root", "rep"))
    )
    names = told.groupBy("root").agg(F.min("least").alias("component_id"))
    by_class = told.join(names, "root").select("vec", "dim", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), "component_id")
    linked = ready.select("vec_id", "vec", "dim").join(by_class, ["vec", "dim"]).select(
        "vec_id", F.col("n_links").cast("long").alias("n_links"), "component_id", F.col("vec_id").eqNullSafe(F.col("component_id")).alias("kept")
    )
    return linked.unionByName(alone)


def op9_embedding_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))


#: Brute force over all pairs, for tables small enough to bear it.
OP9_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE embedding IS NOT NULL AND len(embedding) > 0
  AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
      WHERE list_cosine_similarity(a.e, b.e) >= 0.9),
cl(m, n) AS (SELECT DISTINCT x, x FROM l UNION SELECT cl.m, l.y FROM cl JOIN l ON cl.n = l.x),
c AS (SELECT m, min(n) AS r FROM cl GROUP BY m),
k AS (SELECT x, count(*) AS n FROM l GROUP BY x)
SELECT vec_id, coalesce(k.n, 0) AS n_links, coalesce(c.r, vec_id) AS component_id, coalesce(c.r, vec_id) = vec_id AS kept
FROM embeddings LEFT JOIN c ON c.m = vec_id LEFT JOIN k ON k.x = vec_id
"""
