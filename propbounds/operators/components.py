"""Connected components of an edge list by distributed rounds.

Both methods work on any orderable id type and give every vertex the smallest id of its
component. Each round ends in a table in the shared folder, so plans stay short and a lost
executor costs no more than one round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.plans.scratch import Rounds, stored

#: Rounds grow with the logarithm of a component; more than this many mean that something is wrong.
MAX_ROUNDS = 100


class NotConverged(RuntimeError):
    """Labels still changed in the last round that is allowed."""


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _signature(edges: DataFrame) -> tuple:
    """Number of edges and two order-free sums of their hashes.

    A round that changes nothing leaves it as it is. That one which changes something does so too
    has a chance of about ``2**-80``, since all three numbers must agree.
    """
    h = F.xxhash64("a", "b")
    row = edges.agg(
        F.count(F.lit(1)).alias("n"), F.sum((h % 1_000_003).cast("long")).alias("s"), F.bit_xor(h).alias("x")
    ).first()
    return tuple(row)


def star_components(edges: DataFrame) -> DataFrame:
    """``edges(a, b)`` → ``(member, rep)`` for every vertex of an edge between two different ids.

    Rounds of two star operations: every vertex hands its larger neighbours to the smallest
    vertex it knows, then its smaller neighbours and itself. Edges only ever shrink towards
    stars, and the number of rounds grows with the logarithm of the component size.
    """
    rounds = Rounds(edges.sparkSession, "stars")
    current = rounds.keep(
        edges.where(F.col("a") != F.col("b"))
        .select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        .distinct()
    )
    seen = _signature(current)
    for _ in range(MAX_ROUNDS):
        if not seen[0]:
            break
        sym = _both_ways(current)
        least = sym.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = (
            sym.join(least, "a")
            .where((F.col("b") > F.col("a")) & (F.col("b") != F.col("m")))
            .select(F.col("b").alias("a"), F.col("m").alias("b"))
            .distinct()
        )
        lowest = large.groupBy("a").agg(F.min("b").alias("m"))
        small = (
            large.join(lowest, "a")
            .select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e"))
            .select("e.a", "e.b")
            .where(F.col("a") != F.col("b"))
            .distinct()
        )
        current = rounds.keep(small)
        now = _signature(current)
        if now == seen:
            break
        seen = now
    else:
        raise NotConverged(f"stars still change after {MAX_ROUNDS} rounds")
    roots = current.select(F.col("b").alias("member"), F.col("b").alias("rep")).distinct()
    return current.select(F.col("a").alias("member"), F.col("b").alias("rep")).unionAll(roots)


def min_label_components(edges: DataFrame) -> DataFrame:
    """The same result by iterated neighbour minimum with pointer jumping."""
    rounds = Rounds(edges.sparkSession, "labels")
    sym = stored(_both_ways(edges.where(F.col("a") != F.col("b"))).distinct(), "edges")
    labels = rounds.keep(sym.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("l")))
    for _ in range(MAX_ROUNDS):
        near = (
            sym.join(labels.select(F.col("a").alias("b"), F.col("l").alias("bl")), "b")
            .groupBy("a")
            .agg(F.min("bl").alias("n"))
        )
        stepped = labels.join(near, "a").select("a", F.col("l").alias("old"), F.least("l", "n").alias("l"))
        jump = labels.select(F.col("a").alias("l"), F.col("l").alias("j"))
        moved = rounds.keep(
            stepped.join(jump, "l", "left").select("a", "old", F.least("l", F.coalesce("j", "l")).alias("l"))
        )
        changed = moved.where(F.col("l") != F.col("old")).limit(1).count()
        labels = moved.select("a", "l")
        if not changed:
            break
    else:
        raise NotConverged(f"labels still change after {MAX_ROUNDS} rounds")
    return labels.select(F.col("a").alias("member"), F.col("l").alias("rep"))
