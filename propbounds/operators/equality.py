"""Equality axioms and the cliques they induce.

A clique is a class of the reflexive, symmetric and transitive closure of the axioms, its
representative the smallest member in byte order. ``CLIQUES(member, rep)`` holds only members
of classes of two or more.
"""

from __future__ import annotations

from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from propbounds.operators.components import MAX_ROUNDS, NotConverged, min_label_components, star_components
from propbounds.operators.kb import KnowledgeBase
from propbounds.plans.scratch import stored

#: Up to so many axioms ``auto`` builds cliques in one task.
LOCAL_AXIOMS = 200_000
CLIQUES = "member string, rep string"


def axioms(kb: KnowledgeBase, predicates: tuple[str, ...] | None = None) -> DataFrame:
    """``(a, b)``: what the equality predicates state between two different entities."""
    stated = F.col("p").isin(*(predicates or kb.equality))
    entity = F.col("o_kind").isin("iri", "bnode")
    return (
        kb.triples.where(stated & entity & (F.col("s") != F.col("o")))
        .select(F.col("s").alias("a"), F.col("o").alias("b"))
        .distinct()
    )


def _union_find(pairs: pd.DataFrame) -> pd.DataFrame:
    parent: dict[str, str] = {}

    def find(x: str) -> str:
        root = x
        while parent.setdefault(root, root) != root:
            root = parent[root]
        while parent[x] != root:
            parent[x], x = root, parent[x]
        return root

    for a, b in zip(pairs["a"], pairs["b"], strict=True):
        a, b = find(a), find(b)
        if a != b:
            low, high = (a, b) if a.encode() < b.encode() else (b, a)
            parent[high] = low
    return pd.DataFrame([(x, find(x)) for x in parent], columns=["member", "rep"])


def _cascade(pairs: pd.DataFrame) -> pd.DataFrame:
    """The ablation: the smaller side represents the larger, and takes over whom that one
    represented. It does not see that the larger one may itself be represented already."""
    members: dict[str, set[str]] = {}
    for a, b in sorted(zip(pairs["a"], pairs["b"], strict=True)):
        low, high = (a, b) if a.encode() < b.encode() else (b, a)
        own = members.setdefault(low, set())
        own.add(high)
        own |= members.pop(high, set()) - {low}
    rows = sorted({(m, rep) for rep, ms in members.items() for m in ms} | {(rep, rep) for rep in members})
    return pd.DataFrame(rows, columns=["member", "rep"])


def _in_one_task(edges: DataFrame, fn) -> DataFrame:
    return edges.groupBy(F.lit("all").alias("_all")).applyInPandas(lambda pdf: fn(pdf), CLIQUES)


#: Trees over the axioms: every name hangs below its least neighbour, and since two steps along these
#: never lead to a larger name, each tree ends in two names that are each other's least neighbour, of which the
#: smaller is the least of the tree. The walk comes down from there over the names that others hang
#: below, each once. Trees that axioms still link are left to another round.
TREES = """
walk(root, node) AS (
  SELECT name, name FROM {near} WHERE top
  UNION ALL
  SELECT walk.root, near.name FROM walk JOIN {near} AS near ON near.least = walk.node AND near.holds AND NOT near.top),
tree AS (SELECT near.name, walk.root FROM {near} AS near JOIN walk ON near.least = walk.node)
"""


def least_neighbours(edges: DataFrame) -> DataFrame:
    """``(name, least, holds, top)``: whether others hang below a name, and whether it is the least of its tree."""
    both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    near = both.groupBy(F.col("a").alias("name")).agg(F.min("b").alias("least"))
    below = near.select(F.col("least").alias("name"), F.lit(True).alias("_holds")).distinct()
    back = near.select(F.col("name").alias("least"), F.col("least").alias("_back"))
    return stored(
        near.join(below, "name", "left")
        .join(back, "least")
        .select("name", "least", F.coalesce("_holds", F.lit(False)).alias("holds"), ((F.col("_back") == F.col("name")) & (F.col("name") < F.col("least"))).alias("top")),
        "near",
    )


@contextmanager
def unguarded(spark: SparkSession):
    """Runs recursive statements to their end: a walk over trees meets each name once, so it needs
    no guard against endless recursion, and that of the session counts the rows and levels of whole tables."""
    guards = ("spark.sql.cteRecursionRowLimit", "spark.sql.cteRecursionLevelLimit")
    before = {g: spark.conf.get(g) for g in guards}
    try:
        for g in guards:
            spark.conf.set(g, "-1")
        yield
    finally:
        for g, limit in before.items():
            spark.conf.set(g, limit)


def trees(near: DataFrame) -> DataFrame:
    """``(name, root)``: one round of the recursive method, written to the shared folder."""
    spark = near.sparkSession
    with unguarded(spark):
        return stored(spark.sql(f"WITH RECURSIVE {TREES} SELECT name, root FROM tree", near=near), "trees")


def bonds(edges: DataFrame, found: DataFrame) -> DataFrame:
    """``(a, b)``: roots of different trees that an edge links."""
    a, b = found.select(F.col("name").alias("a"), F.col("root").alias("ra")), found.select(F.col("name").alias("b"), F.col("root").alias("rb"))
    return edges.join(a, "a").join(b, "b").where("ra <> rb").select(F.col("ra").alias("a"), F.col("rb").alias("b")).distinct()


def recursive_components(edges: DataFrame) -> DataFrame:
    """The same result by recursive statements. Every tree has two names or more, so that
    the rounds are at most the logarithm of a clique; one is enough for stars and for chains in order."""
    edges = stored(edges, "edges")
    found = trees(least_neighbours(edges))
    for _ in range(MAX_ROUNDS):
        edges = stored(bonds(edges, found), "bonds")
        if edges.isEmpty():
            return found.select(F.col("name").alias("member"), F.col("root").alias("rep"))
        above = trees(least_neighbours(edges)).select(F.col("name").alias("root"), F.col("root").alias("top"))
        found = stored(found.join(above, "root", "left").select("name", F.coalesce("top", "root").alias("root")), "trees")
    raise NotConverged(f"trees are still linked after {MAX_ROUNDS} rounds")


def cliques(edges: DataFrame, method: str = "auto") -> DataFrame:
    """Axioms ``(a, b)`` → ``CLIQUES``.

    ``local`` in one task, ``min_label`` and ``star`` by distributed rounds, ``recursive`` by recursive
    SQL statements over trees, ``cascade_literal`` the ablation, ``auto`` local up to ``LOCAL_AXIOMS`` pairs and star beyond.
    """
    edges = edges.where(F.col("a") != F.col("b"))
    if method == "auto":
        few = edges.limit(LOCAL_AXIOMS + 1).count() <= LOCAL_AXIOMS
        method = "local" if few else "star"
    if method == "local":
        return _in_one_task(edges, _union_find)
    if method == "cascade_literal":
        return _in_one_task(edges, _cascade)
    if method == "min_label":
        return min_label_components(edges)
    if method == "star":
        return star_components(edges)
    if method == "recursive":
        return recursive_components(edges)
    raise ValueError(f"unknown method {method!r}")


def clique_stats(kb: KnowledgeBase, groups: DataFrame, type_: str) -> DataFrame:
    """Cliques with a member of the type, their members and the largest size."""
    typed = kb.typed().where(F.col("type") == type_).select(F.col("s").alias("member"))
    touched = groups.join(typed, "member", "left_semi").select("rep").distinct()
    sizes = groups.join(touched, "rep", "left_semi").groupBy("rep").agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(
        F.count(F.lit(1)).alias("cliques"),
        F.coalesce(F.sum("n"), F.lit(0)).alias("members"),
        F.coalesce(F.max("n"), F.lit(0)).alias("largest"),
    )


SHAPES = ("pair", "chain", "star", "cycle")


def synth_axioms(rows: DataFrame, key: str, prefix: str, shape: str, size: int = 5, seed: int = 0) -> DataFrame:
    """Seeded equality pairs over keys: blocks of ``size`` keys linked in a shape.

    Keys are dealt to blocks by a hash of ``key div size``, about a third of the blocks take part.
    """
    if shape not in SHAPES:
        raise ValueError(f"unknown shape {shape!r}")
    n = 2 if shape == "pair" else size
    k = F.col(key).cast("long")
    block, place = F.floor(k / n), k % n
    in_use = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), block.cast("string"))), 1, 2), 16, 10).cast("int") % 3 == 0
    name = lambda c: F.concat(F.lit(prefix), c.cast("string"))
    start = block * n
    if shape in ("pair", "chain"):
        other, keep = k + 1, place < n - 1
    elif shape == "star":
        other, keep = start, place > 0
    else:
        other, keep = start + (place + 1) % n, F.lit(True)
    return rows.where(in_use & keep).select(name(k).alias("a"), name(other).alias("b"))
