"""Exact dedup against a minimal perfect hash over the digests seen before.

The history is a table of distinct SHA-256 digests with the document that won and the
number of copies. It is cut into shards by digest; each shard becomes a minimal perfect
hash (a cascade of bit arrays in which every key is the only one to hit its bit, ranked by
population count) whose slots hold the full digest, the winner and the count. A lookup is
true only if all 32 bytes in the slot agree, so a stranger that lands on a slot is never
taken for a member. New documents are first reduced to one row per digest, members update
their slot's winner, and digests that no slot holds are groups of their own.

Defined results: null texts count as empty ones and are copies of each other; null ids lose
against any id (a group of null ids only has no ``keep_id``, and its rows count as kept); rows
that repeat both id and text share one decision, of which ``keep_first_copies`` leaves a single
row; an empty history or table is allowed.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from propbounds.llm.texts import table
from propbounds.plans.scratch import stored

#: Digests per shard aimed at, and the least number of shards (so that few keys still spread).
SHARD_KEYS = 250_000
MIN_SHARDS = 64
#: Bits per key of each level of the perfect hash.
GAMMA = 2.0

INDEX_SCHEMA = "shard int, n long, levels binary, sizes array<long>, digests binary, winners binary, counts binary"
FOUND_SCHEMA = "digest binary, keep_id long, group_size long, member boolean"
_NONE = np.int64(-(2**63))


def text_digest(text: Column) -> Column:
    return F.unhex(F.sha2(F.coalesce(text, F.lit("")), 256))


class PerfectHash:
    """Minimal perfect hash over distinct 32-byte keys held as an ``(n, 4)`` uint64 array."""

    def __init__(self, sizes: np.ndarray, bits: np.ndarray):
        self.sizes, self.bits = sizes, bits
        self.starts = np.concatenate([[0], np.cumsum(sizes)])[:-1]
        self.rank = np.concatenate([[0], np.cumsum(bits, dtype=np.int64)])

    @staticmethod
    def _place(keys: np.ndarray, level: int, size: int) -> np.ndarray:
        mult = np.uint64((0x9E3779B97F4A7C15 * (2 * level + 1)) & (2**64 - 1))
        with np.errstate(over="ignore"):
            x = (keys[:, 0] ^ (keys[:, 1] * mult)) + keys[:, 2] * np.uint64(level + 1)
            x ^= x >> np.uint64(31)
            x *= np.uint64(0xBF58476D1CE4E5B9)
            x ^= x >> np.uint64(29)
        return (x % np.uint64(size)).astype(np.int64)

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        sizes, levels, left, level = [], [], keys, 0
        while len(left):
            size = max(8, int(len(left) * GAMMA))
            at = cls._place(left, level, size)
            hits = np.bincount(at, minlength=size)
            levels.append(hits == 1)
            sizes.append(size)
            left, level = left[hits[at] != 1], level + 1
            if level > 200:
                raise ValueError("keys of a perfect hash must be distinct")
        bits = np.concatenate(levels) if levels else np.zeros(0, bool)
        return cls(np.asarray(sizes, np.int64), bits)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """A slot for each key, -1 where no level has one."""
        out = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        for level, size in enumerate(self.sizes):
            if not len(todo):
                break
            bit = self.starts[level] + self._place(keys[todo], level, int(size))
            hit = self.bits[bit]
            out[todo[hit]] = self.rank[bit[hit]]
            todo = todo[~hit]
        return out

    def dumps(self) -> bytes:
        return np.packbits(self.bits).tobytes()

    @classmethod
    def loads(cls, sizes, packed: bytes) -> PerfectHash:
        sizes = np.asarray(sizes, np.int64)
        return cls(sizes, np.unpackbits(np.frombuffer(packed, np.uint8))[: int(sizes.sum())].astype(bool))


def _as_keys(digests) -> np.ndarray:
    return np.frombuffer(b"".join(digests), dtype="<u8").reshape(-1, 4)


def _shard(digest: Column, shards: int) -> Column:
    return F.pmod(F.conv(F.hex(F.substring(digest, 29, 4)), 16, 10).cast("long"), F.lit(shards)).cast("int")


def digest_groups(docs: DataFrame) -> DataFrame:
    """``(digest, keep_id, group_size)``: the largest id and the number of rows of each text."""
    return (
        docs.select(text_digest(F.col("text")).alias("digest"), "doc_id")
        .groupBy("digest")
        .agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    )


def build_index(groups: DataFrame, shards: int) -> DataFrame:
    """Historical groups → one row per shard with its perfect hash and slots."""

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        keys = _as_keys(pdf["digest"])
        mph = PerfectHash.build(keys)
        order = np.argsort(mph.slots(keys))
        winners = np.array([_NONE if pd.isna(x) else int(x) for x in pdf["keep_id"]], np.int64)
        return pd.DataFrame(
            [
                {
                    "shard": int(pdf["shard"].iloc[0]),
                    "n": len(keys),
                    "levels": mph.dumps(),
                    "sizes": mph.sizes.tolist(),
                    "digests": keys[order].tobytes(),
                    "winners": winners[order].tobytes(),
                    "counts": pdf["group_size"].to_numpy(np.int64)[order].tobytes(),
                }
            ]
        )

    sharded = groups.withColumn("shard", _shard(F.col("digest"), shards))
    return sharded.groupBy("shard").applyInPandas(build, INDEX_SCHEMA)


def look_up(groups: DataFrame, index: DataFrame, shards: int) -> DataFrame:
    """New groups against the index: winner and size with history, and whether a member.

    Also returns the historical digests that no new group touches, so that the result covers
    both sides.
    """

    def probe(new: pd.DataFrame, slots: pd.DataFrame) -> pd.DataFrame:
        keys = _as_keys(new["digest"])
        ids = np.array([_NONE if pd.isna(x) else int(x) for x in new["keep_id"]], np.int64)
        sizes = new["group_size"].to_numpy(np.int64)
        member = np.zeros(len(keys), bool)
        rest: list[tuple] = []
        if len(slots):
            row = slots.iloc[0]
            held = np.frombuffer(row["digests"], "<u8").reshape(-1, 4)
            winners = np.frombuffer(row["winners"], np.int64)
            counts = np.frombuffer(row["counts"], np.int64)
            at = PerfectHash.loads(row["sizes"], row["levels"]).slots(keys)
            safe = np.where(at < 0, 0, at)
            member = (at >= 0) & (held[safe] == keys).all(axis=1)
            ids = np.where(member, np.maximum(ids, winners[safe]), ids)
            sizes = sizes + np.where(member, counts[safe], 0)
            untouched = np.ones(len(held), bool)
            untouched[at[member]] = False
            rest = [(held[i].tobytes(), winners[i], counts[i], True) for i in np.flatnonzero(untouched)]
        rows = list(zip(new["digest"], ids, sizes, member, strict=True)) + rest
        out = pd.DataFrame(rows, columns=["digest", "keep_id", "group_size", "member"])
        out["keep_id"] = pd.array([None if x == _NONE else int(x) for x in out["keep_id"]], dtype="Int64")
        return out

    left = groups.withColumn("shard", _shard(F.col("digest"), shards)).groupBy("shard")
    return left.cogroup(index.groupBy("shard")).applyInPandas(probe, FOUND_SCHEMA)


def shards_for(n_digests: int) -> int:
    return max(MIN_SHARDS, -(-n_digests // SHARD_KEYS))


def dedup_groups(history: DataFrame, new: DataFrame) -> DataFrame:
    """Groups over history and new documents, each digest once."""
    past = stored(digest_groups(history), "digests")
    shards = shards_for(past.count())
    index = build_index(past, shards)
    return look_up(digest_groups(new), index, shards)


def halves(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The earlier and the later half of the id range: what was held before, what arrives."""
    row = docs.agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).first()
    middle = 0 if row["a"] is None else (row["a"] + row["b"]) // 2
    early = F.coalesce(F.col("doc_id") <= middle, F.lit(False))
    return docs.where(early), docs.where(~early)


def exact_dedup(docs: DataFrame, history: DataFrame | None = None) -> DataFrame:
    """Decisions for every row of ``docs``: ``keep_id, group_size, kept, text_sha256``.

    Without a history the earlier half of the id range is the history of the later half, and
    the rows of both are decided. With one, its rows take part but are not returned.
    """
    slim = docs.select("doc_id", "text")
    past, new = halves(slim) if history is None else (history.select("doc_id", "text"), slim)
    groups = dedup_groups(past, new)
    rows = slim.select("doc_id", text_digest(F.col("text")).alias("digest"))
    decided = rows.join(groups, "digest").withColumn("kept", F.col("doc_id").eqNullSafe(F.col("keep_id")))
    return decided.select(
        "doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"), "member"
    )


def keep_first_copies(docs: DataFrame) -> DataFrame:
    """The documents that stay, all columns kept, one row per text.

    A row is told by its id together with the digest of its text: rows of one id (or of none)
    with different texts are decided one by one.
    """
    names = docs.columns
    own = "_digest"
    while own in names:
        own += "_"
    decided = exact_dedup(docs).select(F.col("doc_id").alias("_id"), F.unhex("text_sha256").alias("_sha"), "kept")
    rows = docs.withColumn(own, text_digest(F.col("text")))

    def same(side: DataFrame) -> Column:
        return rows["doc_id"].eqNullSafe(side["_id"]) & (rows[own] == side["_sha"])

    gone = decided.where(~F.col("kept")).select("_id", "_sha").distinct()
    stay = rows.join(gone, same(gone), "left_anti")
    # Rows that repeat one id with one text survive the anti join together.
    twice = (
        decided.where("kept").groupBy("_id", "_sha").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("_id", "_sha")
    )
    marked = stay.join(twice, same(twice), "left_semi")
    number = own + "n"
    while number in names:
        number += "_"
    first = W.partitionBy("doc_id", own).orderBy("doc_id")
    single = stay.join(twice, same(twice), "left_anti").select(*names)
    again = marked.withColumn(number, F.row_number().over(first)).where(F.col(number) == 1).select(*names)
    return single.unionByName(again)


def op6_exact_dedup(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return exact_dedup(docs).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


OP6_SQL = """
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size,
       doc_id = max(doc_id) OVER same AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW same AS (PARTITION BY coalesce(text, ''))
"""
