"""N-gram Jaccard join with prefix trees, exact at any size.

A document is its set of distinct word shingles, each a 64-bit hash. The join has three
steps, none of which lists all pairs of a group:

1. *Which documents can have a partner at all?* A shingle in one document only cannot be
   shared. Counting a hash-range sample of shingles over all documents (all shingles of
   short ones) tells how many of a document's may be shared; if more are private than a
   partner of the wanted similarity could lack, the document is finished. This loses nothing: a
   partner lacks at most ``n - needed`` shingles, sampled or not.
2. *Which documents can be partners?* The rest are ordered by how many documents hold each
   shingle, rarest first. Two partners share one of the first ``n - needed + 1``, so
   documents that share none are never compared. What these shingles connect is a cell.
3. *Who is linked?* Inside a cell the sets stand in a prefix tree, most common shingle first,
   so that copies share their path and a visitor computes the overlap with all of them at
   once. A subtree is left when the rest of the visitor or of the tree below is too short for
   the overlap needed, and when all of it already belongs to the visitor's component.

Equal sets are one class from the start. Cells beyond ``BLOCK_SHINGLES`` or ``BLOCK_DOCS`` are cut into
bands of sizes and dealt out as pairs of blocks. Links give components; a component's id is its smallest
document. Shingles are told apart by 64-bit hashes: two of ``n`` different ones share one with chance
``n / 2**64`` each, so a result is exact but for that chance.

Defined results: null texts and texts without words have empty sets, are linked with nothing
and are their own component; a text of one to four words has its whole sequence as its only
shingle; rows that repeat a ``doc_id`` are one component under that id; a null ``doc_id``
keeps a null component unless linked with a document that has one. Where ids are missing, the
rows are numbered in the order of their ids, those without one last, and the join runs over
the numbers; so they link and are linked like any other, and one of a family without any id
stays.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.llm import exchange as X
from propbounds.llm.texts import table
from propbounds.operators.components import star_components
from propbounds.plans.scratch import stored

WORDS = 5
PERCENT = 80
#: Documents with at most so many shingles are tested with all of them, others with the
#: sampled part of the hash range.
SHORT = 64
SAMPLED = 0.3
#: Shingles aimed at in a shard of counts, and most shingles and documents of a block of a cell.
SHARD_KEYS = 1_000_000
MIN_SHARDS = 64
BLOCK_SHINGLES = 250_000
BLOCK_DOCS = 400
#: Up to so many ids of open documents are broadcast to the scan of their texts; more are joined by shuffle.
BROADCAST_IDS = 2_000_000

CHUNK_SCHEMA = "chunk long, docs binary, valid binary, n binary, digests binary, lens binary, tokens binary"
STATE_SCHEMA = "doc_id long, n_shingles long, digest binary, open boolean"
SET_SCHEMA = "rep long, n long, keys array<long>, tokens binary"


def _multipliers(n: int) -> np.ndarray:
    return X.mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def needed(n: int | np.ndarray, percent: int):
    """Least overlap of a set of size ``n`` with any partner: the ceiling of percent of n."""
    return -(-n * percent // 100)


def still_open(n: np.ndarray, tests: np.ndarray, common: np.ndarray, percent: int) -> np.ndarray:
    """Whether sets of ``n`` shingles, ``common`` of ``tests`` tested ones shared, may have a partner.

    A set tested in part may share all that was not tested, so only a whole one must share a tested one.
    """
    return (n > 0) & ((common > 0) | (n > SHORT)) & (tests - common <= n - needed(n, percent))


def shingle_sets(texts: list[str | None], words: int = WORDS) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every text."""
    vocabulary = X.Words()
    ids = [vocabulary.ids(t) if isinstance(t, str) else np.zeros(0, np.int32) for t in texts]
    hashes = vocabulary.hashes()
    mult = _multipliers(words)
    out = []
    with np.errstate(over="ignore"):
        for own in ids:
            n = len(own)
            if not n:
                out.append(np.zeros(0, np.uint64))
                continue
            h = hashes[own]
            if n < words:
                whole = (h * mult[:n]).sum(dtype=np.uint64) + np.uint64(n)
                out.append(X.mix(np.array([whole], np.uint64)))
                continue
            s = h[: n - words + 1] * mult[0]
            for k in range(1, words):
                s = s + h[k : n - words + 1 + k] * mult[k]
            out.append(np.unique(X.mix(s)))
    return out


def _sampled(tokens: np.ndarray) -> np.ndarray:
    return tokens[: np.searchsorted(tokens, np.uint64(int(SAMPLED * 2**64)))]


def _flat(parts: list[np.ndarray], dtype) -> np.ndarray:
    return np.concatenate(parts) if parts else np.zeros(0, dtype)


def _chunks(docs: DataFrame, words: int, percent: int) -> DataFrame:
    """Chunks of documents with the shingles that step 1 counts."""
    limit = SHORT * 100 // percent

    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for number, pdf in enumerate(X.in_chunks(batches)):
            sets = shingle_sets(pdf["text"].tolist(), words)
            n = np.fromiter(map(len, sets), np.int64, len(sets))
            counted = [s if len(s) <= limit else _sampled(s) for s in sets]
            valid = pdf["doc_id"].notna().to_numpy()
            yield pd.DataFrame(
                [
                    (
                        X.chunk_id(number),
                        X.pack(pdf["doc_id"].fillna(0).to_numpy(np.int64)),
                        X.pack(valid.astype(np.uint8)),
                        X.pack(n.astype(np.uint32)),
                        b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets),
                        X.pack(np.fromiter(map(len, counted), np.uint32, len(counted))),
                        X.pack(_flat(counted, np.uint64)),
                    )
                ],
                columns=["chunk", "docs", "valid", "n", "digests", "lens", "tokens"],
            )

    slim = docs.select(F.col("doc_id").cast("long"), "text")
    return stored(slim.mapInPandas(build, CHUNK_SCHEMA), "shingles")


def _distinct_in_chunk(row) -> tuple[np.ndarray, np.ndarray]:
    """Keys of a chunk and in how many of its different sets each occurs."""
    tokens, lens = X.unpack(row["tokens"]), X.unpack(row["lens"]).astype(np.int64)
    digests = np.frombuffer(row["digests"], "V16")
    _, first = np.unique(digests, return_index=True)
    chosen = np.zeros(len(lens), bool)
    chosen[first] = True
    return np.unique(tokens[np.repeat(chosen, lens)], return_counts=True)


def _counts(chunks: DataFrame, shards: int) -> DataFrame:
    def ask(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for _, row in pdf.iterrows():
                keys, n = _distinct_in_chunk(row)
                yield pd.DataFrame(X.asks(row["chunk"], keys, n, shards), columns=X.ASK_COLUMNS)

    asked = chunks.select("chunk", "digests", "lens", "tokens").mapInPandas(ask, X.ASK_SCHEMA)
    return X.answer(asked).select("chunk", "kind", "shard", "totals")


def _states(chunks: DataFrame, counts: DataFrame, percent: int) -> DataFrame:
    """Size, digest and whether a partner is still possible, for every document."""

    def settle(row, told: pd.DataFrame) -> pd.DataFrame:
        ids, valid = X.unpack(row["docs"]), X.unpack(row["valid"]).astype(bool)
        n, lens = X.unpack(row["n"]).astype(np.int64), X.unpack(row["lens"]).astype(np.int64)
        keys, _ = _distinct_in_chunk(row)
        df = X.collect_totals(told)
        tokens = X.unpack(row["tokens"])
        doc = np.repeat(np.arange(len(n)), lens)
        tested = (n[doc] <= SHORT) | (tokens < np.uint64(int(SAMPLED * 2**64)))
        shared = np.zeros(len(tokens), bool)
        if len(tokens):
            shared = df[np.searchsorted(keys, tokens)] >= 2
        tests = np.bincount(doc[tested], minlength=len(n))
        common = np.bincount(doc[tested & shared], minlength=len(n))
        still = still_open(n, tests, common, percent)
        digests = [row["digests"][16 * i : 16 * i + 16] if n[i] else None for i in range(len(n))]
        return pd.DataFrame(
            {
                "doc_id": pd.array([int(i) if v else None for i, v in zip(ids, valid, strict=True)], dtype="Int64"),
                "n_shingles": n,
                "digest": digests,
                "open": still,
            }
        )

    return X.meet(chunks, counts, settle, STATE_SCHEMA)


def _shards_for(docs: DataFrame) -> int:
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return max(MIN_SHARDS, int(size / 6 * SAMPLED / SHARD_KEYS))


def _open_sets(docs: DataFrame, reps: DataFrame, words: int, percent: int) -> DataFrame:
    """Step 2: ``(rep, n, keys, tokens)`` with the rarest-first keys of each set still open."""
    ids = reps.select(F.col("rep").alias("doc_id"))
    if ids.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    wanted = docs.select(F.col("doc_id").cast("long"), "text").join(ids, "doc_id", "left_semi")
    whole = _whole_chunks(wanted, words)
    shards = _shards_for(wanted) * 4
    counts = stored(_counts(whole, shards), "shared")

    def order(row, told: pd.DataFrame) -> pd.DataFrame:
        ids, lens = X.unpack(row["docs"]), X.unpack(row["lens"]).astype(np.int64)
        keys, _ = _distinct_in_chunk(row)
        tokens = X.unpack(row["tokens"])
        df = X.collect_totals(told)[np.searchsorted(keys, tokens)].astype(np.int64) if len(tokens) else np.zeros(0, np.int64)
        rows, start = [], 0
        for doc, n in zip(ids.tolist(), lens.tolist(), strict=True):
            own, often = tokens[start : start + n], df[start : start + n]
            start += n
            if (often >= 2).sum() < needed(n, percent):
                continue
            first = np.lexsort((own, often))[: n - needed(n, percent) + 1]
            own_keys = own[first][often[first] >= 2]
            if len(own_keys):
                rows.append((doc, n, own_keys.view(np.int64), own.tobytes()))
        return pd.DataFrame(rows, columns=["rep", "n", "keys", "tokens"])

    return stored(X.meet(whole, counts, order, SET_SCHEMA), "open-sets")


def _whole_chunks(docs: DataFrame, words: int) -> DataFrame:
    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for number, pdf in enumerate(X.in_chunks(batches)):
            sets = shingle_sets(pdf["text"].tolist(), words)
            lens = np.fromiter(map(len, sets), np.uint32, len(sets))
            yield pd.DataFrame(
                [
                    (
                        X.chunk_id(number),
                        X.pack(pdf["doc_id"].to_numpy(np.int64)),
                        b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets),
                        X.pack(lens),
                        X.pack(_flat(sets, np.uint64)),
                    )
                ],
                columns=["chunk", "docs", "digests", "lens", "tokens"],
            )

    return stored(docs.mapInPandas(build, "chunk long, docs binary, digests binary, lens binary, tokens binary"), "whole-sets")


class PrefixTree:
    """Sets as paths; every node knows the sizes below it and, if there is one, its component."""

    __slots__ = ("nodes", "find", "percent", "visited")

    # A node: [path part, children by first token, sets ending here, least size, largest size,
    #          longest rest below the path part, a member if all below are one component]
    def __init__(self, find, percent: int):
        self.nodes = [[], {}, [], 1 << 60, 0, 0, None]
        self.find, self.percent, self.visited = find, percent, 0

    def insert(self, name: int, path: list[int]) -> None:
        node, at, n = self.nodes, 0, len(path)
        while True:
            node[3], node[4], node[5] = min(node[3], n), max(node[4], n), max(node[5], n - at)
            # None: nothing below yet; -1: several components.
            if node[6] is None:
                node[6] = name
            elif node[6] != -1 and self.find(node[6]) != self.find(name):
                node[6] = -1
            if at == n:
                node[2].append(name)
                return
            child = node[1].get(path[at])
            if child is None:
                node[1][path[at]] = [path[at:], {}, [name], n, n, 0, name]
                return
            part = child[0]
            same, most = 1, min(len(part), n - at)
            while same < most and part[same] == path[at + same]:
                same += 1
            if same < len(part):
                lower = [part[same:], child[1], child[2], child[3], child[4], child[5], child[6]]
                upper = [part[:same], {part[same]: lower}, [], child[3], child[4], child[5] + len(part) - same, child[6]]
                node[1][path[at]] = child = upper
            node, at = child, at + same

    def links(self, name: int, path: list[int], union) -> None:
        """Join ``name`` with every component that holds a partner of it."""
        n, percent = len(path), self.percent
        stack = [(self.nodes, 0, 0)]
        while stack:
            node, i, overlap = stack.pop()
            if node[6] is not None and node[6] != -1 and self.find(node[6]) == self.find(name):
                continue
            self.visited += 1
            # overlap / (n + size - overlap) >= percent  <=>  overlap * (100 + percent) >= percent * (n + size)
            least = -(-percent * (n + node[3]) // (100 + percent))
            if percent * node[4] and (percent * n > 100 * node[4] or percent * node[3] > 100 * n):
                continue
            part = node[0]
            rest = len(part) + node[5]
            if overlap + min(n - i, rest) < least:
                continue
            gone = 0
            for t in part:
                while i < n and path[i] < t:
                    i += 1
                if i == n:
                    break
                if path[i] == t:
                    overlap += 1
                    i += 1
                else:
                    gone += 1
                    if overlap + rest - gone < least and overlap + min(n - i, rest - gone) < least:
                        break
            if overlap + min(n - i, node[5]) < least:
                continue
            for other in node[2]:
                size = self.sizes[other]
                if overlap * (100 + percent) >= percent * (n + size):
                    union(name, other)
            ahead = node[1].get(path[i]) if i < n else None
            for child in node[1].values():
                if child is not ahead:
                    stack.append((child, i, overlap))
            if ahead is not None:  # on top, so that a copy is met first and its component is left out afterwards
                stack.append((ahead, i, overlap))


class _Tree(PrefixTree):
    __slots__ = ("sizes",)


def join_sets(sets: list[np.ndarray], left: np.ndarray | None = None, percent: int = PERCENT) -> list[tuple[int, int]]:
    """Edges of a forest over positions of ``sets`` whose trees are the linked components.

    With ``left`` (a mask) sets outside of it are compared with those inside, not with each other. Those
    inside are joined first, so that a tree knows what belongs together and is not searched further.
    """
    parent = list(range(len(sets)))
    edges: list[tuple[int, int]] = []

    def find(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    def union(x: int, y: int) -> None:
        a, b = find(x), find(y)
        if a != b:
            parent[max(a, b)] = min(a, b)
            edges.append((x, y))

    flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
    distinct, at, often = np.unique(flat, return_inverse=True, return_counts=True)
    rank = np.empty(len(distinct), np.int64)
    rank[np.lexsort((distinct, -often))] = np.arange(len(distinct))
    ranks = rank[at]
    bounds = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(int)
    order = sorted(range(len(sets)), key=lambda k: len(sets[k]))
    tree = _Tree(find, percent)
    tree.sizes = [len(s) for s in sets]
    for k in order if left is None else [k for k in order if left[k]]:
        path = np.sort(ranks[bounds[k] : bounds[k + 1]]).tolist()
        tree.links(k, path, union)
        tree.insert(k, path)
    if left is not None:
        for k in order:
            if not left[k]:
                tree.links(k, np.sort(ranks[bounds[k] : bounds[k + 1]]).tolist(), union)
    return edges


def _cells(sets: DataFrame) -> DataFrame:
    """``(rep, cell)``: what the keys of step 2 connect."""
    keyed = sets.select("rep", F.explode("keys").alias("key"))
    hubs = keyed.groupBy("key").agg(F.min("rep").alias("hub"), F.count(F.lit(1)).alias("c")).where("c > 1")
    edges = keyed.join(hubs, "key").where(F.col("rep") != F.col("hub")).select(F.col("rep").alias("a"), F.col("hub").alias("b"))
    return stored(
        star_components(edges.distinct()).select(F.col("member").alias("rep"), F.col("rep").alias("cell")), "cells"
    )


def _blocks(members: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """Members of cells that fit into one task, and those of larger ones dealt out as pairs of blocks.

    Partners differ in size by ``100 / percent`` at most, so a larger cell is cut into bands of sizes of
    which only neighbours can meet, and every band into blocks by hash. A pair of blocks of one
    band, or of a band and the next, is a task of bounded size.
    """
    sizes = members.groupBy("cell").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("docs"))
    # Only larger cells are written, a row for each, so members meet a table of known size.
    larger = stored(
        sizes.where((F.col("total") > BLOCK_SHINGLES) | (F.col("docs") > BLOCK_DOCS)).select("cell", F.lit(False).alias("fits")), "larger"
    )
    dealt = members.join(larger, "cell", "left").withColumn("fits", F.coalesce("fits", F.lit(True)))
    band = F.floor(F.log(F.col("n").cast("double")) / F.lit(math.log(100 / percent) * (1 + 1e-9))) if percent < 100 else F.col("n")
    large = dealt.where("not fits").drop("fits").withColumn("band", band.cast("long"))
    count = F.greatest(F.ceil(F.sum("n") / BLOCK_SHINGLES), F.ceil(F.count(F.lit(1)) / BLOCK_DOCS)).cast("int")
    own = stored(large.groupBy("cell", "band").agg(count.alias("nb")), "bands")
    beside = lambda d, name: own.select("cell", (F.col("band") + d).alias("band"), F.col("nb").alias(name))
    known = own.join(beside(1, "below"), ["cell", "band"], "left").join(beside(-1, "above"), ["cell", "band"], "left")
    placed = large.join(known.fillna(0, ["below", "above"]), ["cell", "band"]).withColumn(
        "block", F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int")
    )
    # (lower band, its block, upper band, its block, whether this row is on the first side)
    pairs = F.expr(
        """flatten(array(
          transform(sequence(0, nb - 1), o -> named_struct('b', band, 'i', least(o, block), 'c', band, 'j', greatest(o, block), 'first', block <= o)),
          if(above = 0, array(), transform(sequence(0, above - 1), o -> named_struct('b', band, 'i', block, 'c', band + 1, 'j', o, 'first', true))),
          if(below = 0, array(), transform(sequence(0, below - 1), o -> named_struct('b', band - 1, 'i', o, 'c', band, 'j', block, 'first', false)))
        ))"""
    )
    return dealt.where("fits").drop("fits"), placed.withColumn("p", F.explode(pairs))


def _link_cells(sets: DataFrame, percent: int) -> DataFrame:
    """Step 3: forest edges ``(a, b)`` between class representatives."""
    members = stored(sets.select("rep", "n", "tokens").join(_cells(sets), "rep"), "members")
    total = members.agg(F.sum("n")).first()[0] or 0
    rooms = max(MIN_SHARDS, -(-total // BLOCK_SHINGLES) * 4)
    whole, paired = _blocks(members, percent)
    none = F.lit(0).cast("long")
    small = whole.select(
        F.lit(False).alias("paired"), F.pmod(F.xxhash64("cell"), F.lit(rooms)).cast("long").alias("room"),
        none.alias("b"), F.lit(0).alias("i"), none.alias("c"), F.lit(0).alias("j"), "cell", F.lit(True).alias("first"), "rep", "tokens",
    )
    large = paired.select(
        F.lit(True).alias("paired"), F.col("cell").alias("room"), "p.b", "p.i", "p.c", "p.j", "cell", "p.first", "rep", "tokens"
    )

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        across = bool(pdf["paired"].iloc[0]) and (pdf["b"].iloc[0], pdf["i"].iloc[0]) != (pdf["c"].iloc[0], pdf["j"].iloc[0])
        found = []
        for _, own in pdf.groupby("cell", sort=False):
            reps = own["rep"].to_numpy(np.int64)
            sets = [np.frombuffer(b, np.uint64) for b in own["tokens"]]
            left = own["first"].to_numpy(bool) if across else None
            found += [(reps[x], reps[y]) for x, y in join_sets(sets, left, percent)]
        return pd.DataFrame(found, columns=["a", "b"])

    return small.unionByName(large).groupBy("paired", "room", "b", "i", "c", "j").applyInPandas(link, "a long, b long")


def _join_with_ids(slim: DataFrame, words: int, percent: int, same: DataFrame | None = None) -> DataFrame:
    """The join where every row has an id; ``same(a, b)`` are ids that belong together anyway."""
    chunks = _chunks(slim, words, percent)
    counts = stored(_counts(chunks, _shards_for(slim)), "counts")
    states = stored(_states(chunks, counts, percent), "states")
    classes = stored(
        states.where("digest is not null")
        .groupBy("digest")
        .agg(F.min("doc_id").alias("rep"), F.bool_or("open").alias("open")),
        "classes",
    )
    sets = _open_sets(slim, classes.where("open"), words, percent)
    edges = stored(_link_cells(sets, percent), "links")
    # Rows of one id with several texts are one document for the result.
    same_id = states.join(classes.select("digest", "rep"), "digest").where("doc_id <> rep").select(
        F.col("doc_id").alias("a"), F.col("rep").alias("b")
    )
    twice = states.groupBy("doc_id").agg(F.count_distinct("digest").alias("k")).where("k > 1").select("doc_id")
    if same is not None:
        edges = edges.unionByName(same)
        twice = twice.union(same.select("a")).union(same.select("b")).distinct()
    bridges = same_id.join(twice, same_id["a"] == twice["doc_id"], "left_semi")
    component = star_components(edges.unionByName(bridges))
    rooted = classes.join(component.select(F.col("member").alias("rep"), F.col("rep").alias("root")), "rep", "left").select(
        "digest", F.coalesce("root", "rep").alias("root")
    )
    return states.join(rooted, "digest", "left").select(
        "doc_id", "n_shingles", F.coalesce("root", "doc_id").alias("component_id")
    )


def _numbered(docs: DataFrame, row: str) -> DataFrame:
    """``docs`` with the number ``row``: rising with the ids, rows without an id last."""
    order = [F.col("doc_id").asc_nulls_last(), F.xxhash64("text"), F.monotonically_increasing_id()]
    return stored(docs.orderBy(*order).withColumn(row, F.monotonically_increasing_id()), "numbered")


def _join_numbered(numbered: DataFrame, row: str, words: int, percent: int) -> DataFrame:
    """``row, root, doc_id, n_shingles, component_id``: the join over the numbers of the rows."""
    ids = numbered.select(F.col(row).alias("row"), F.col("doc_id").cast("long"))
    first = ids.where("doc_id is not null").groupBy("doc_id").agg(F.min("row").alias("b"), F.count(F.lit(1)).alias("c"))
    same = ids.join(first.where("c > 1"), "doc_id").where("row <> b").select(F.col("row").alias("a"), "b")
    joined = _join_with_ids(numbered.select(F.col(row).alias("doc_id"), "text"), words, percent, stored(same, "same-id"))
    told = joined.select(F.col("doc_id").alias("row"), "n_shingles", F.col("component_id").alias("root"))
    roots = ids.select(F.col("row").alias("root"), F.col("doc_id").alias("component_id"))
    return told.join(ids, "row").join(roots, "root")


def similar_documents(docs: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """``doc_id, n_shingles, component_id`` for every row of ``docs``."""
    slim = docs.select("doc_id", "text")
    if slim.where("doc_id is null").isEmpty():
        return _join_with_ids(slim, words, percent)
    return _join_numbered(_numbered(slim, "row"), "row", words, percent).select("doc_id", "n_shingles", "component_id")


def one_of_each(docs: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """The documents with one of each component: the smallest id. All columns are kept.

    Of a component without any id one row stays.
    """
    if docs.where("doc_id is null").isEmpty():
        decided = similar_documents(docs, words, percent)
        gone = decided.where("component_id <> doc_id").select(F.col("doc_id").alias("_gone"))
        return docs.join(gone, docs["doc_id"] == gone["_gone"], "left_anti")
    row = "_row"
    while row in docs.columns:
        row += "_"
    numbered = _numbered(docs, row)
    decided = _join_numbered(numbered, row, words, percent)
    gone = decided.where("if(doc_id is null, row <> root, component_id <> doc_id)").select(F.col("row").alias("_gone"))
    return numbered.join(gone, numbered[row] == gone["_gone"], "left_anti").select(*docs.columns)


def op10_ngram_join(spark, sf_dir: str) -> DataFrame:
    return similar_documents(table(spark, sf_dir, "documents").select("doc_id", "text"))


OP10_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                                    '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT doc_id, CASE WHEN len(ws) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
         ELSE list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) END AS sh FROM w),
e AS (SELECT doc_id, unnest(sh) AS g FROM s),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS o FROM e a JOIN e b ON a.g = b.g WHERE a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM p JOIN s u ON u.doc_id = x JOIN s v ON v.doc_id = y WHERE 100 * o >= 80 * (len(u.sh) + len(v.sh) - o)),
ed AS (SELECT x, y FROM l UNION SELECT y, x FROM l),
cl(m, n) AS (SELECT x, x FROM ed UNION SELECT cl.m, ed.y FROM cl JOIN ed ON cl.n = ed.x)
SELECT s.doc_id, CAST(len(s.sh) AS BIGINT) AS n_shingles, coalesce(c.r, s.doc_id) AS component_id
FROM s LEFT JOIN (SELECT m, min(n) AS r FROM cl GROUP BY m) c ON c.m = s.doc_id
"""
