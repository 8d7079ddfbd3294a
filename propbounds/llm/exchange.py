"""Totals of 64-bit keys over a whole corpus, asked for and answered in blocks.

A corpus is held as chunks: rows of a few megabytes with the arrays of many documents. Each
chunk asks once for each distinct key that it holds; keys are dealt over shards by their
value, a shard adds up what all chunks sent and answers each of them in the order it asked.
So a key costs a few bytes for each chunk that has it, however often it occurs, no key is
hot, and nothing gathers on the driver.

Keys are hashes. Words and shingles keep all 64 bits: two of ``n`` different ones share a value with
chance ``n / 2**64`` each, a millionth at 10**13 keys. Longer n-grams, of which only statistics are
made, keep ``key_bits`` of them, for which that chance is ``2**-SPARE_BITS`` at any size. The number
of requests is chunks times shards, so beyond some ten TB chunks have to grow with the input.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import xxhash
import zstandard as zstd
from pyspark.sql import DataFrame

#: Texts are gathered into a chunk until it has so many characters.
CHUNK_CHARS = 5_000_000
#: Bits of a key beyond the logarithm of the number of keys.
SPARE_BITS = 20
ASK_SCHEMA = "kind int, shard int, chunk long, keys binary, counts binary"
ASK_COLUMNS = ["kind", "shard", "chunk", "keys", "counts"]
TOTAL_SCHEMA = (
    "chunk long, kind int, shard int, totals binary, n long, total long, ones long, twos long, powers array<double>"
)


def pack(a: np.ndarray) -> bytes:
    """Compress an integer array by byte planes."""
    a = np.ascontiguousarray(a)
    planes = a.view(np.uint8).reshape(len(a), a.dtype.itemsize).T.tobytes()
    return a.dtype.str.encode().ljust(4) + zstd.ZstdCompressor(level=1).compress(planes)


def unpack(b: bytes) -> np.ndarray:
    dtype = np.dtype(b[:4].decode().strip())
    planes = np.frombuffer(zstd.ZstdDecompressor().decompress(b[4:]), np.uint8)
    return np.ascontiguousarray(planes.reshape(dtype.itemsize, -1).T).view(dtype).reshape(-1)


def pack_sorted(keys: np.ndarray) -> bytes:
    return pack(np.diff(keys, prepend=np.uint64(0)))


def unpack_sorted(b: bytes) -> np.ndarray:
    return np.cumsum(unpack(b), dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads a 64-bit value over all bits."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> np.uint64(32))
        x = x * np.uint64(0xD6E8FEB86659FD93)
        x = x ^ (x >> np.uint64(32))
        x = x * np.uint64(0xD6E8FEB86659FD93)
        return x ^ (x >> np.uint64(32))

TOTAL_COLUMNS = [c.split()[0] for c in TOTAL_SCHEMA.split(", ")]


def key_bits(n: int) -> int:
    """Bits at which a key meets another of ``n`` by chance once in ``2**SPARE_BITS``."""
    return min(64, max(1, int(n)).bit_length() + SPARE_BITS)


def shortened(keys: np.ndarray, bits: int) -> np.ndarray:
    """Keys with only their first ``bits``; the rest is zero and packs to nothing."""
    return keys & np.uint64(2**64 - 2 ** (64 - bits))


class Words(dict):
    """Ids of words in order of first sight."""

    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self)
        return n

    def ids(self, text: str) -> np.ndarray:
        """Lower-cased words: bytes split at the six ASCII blanks, A-Z only."""
        words = text.encode().lower().split()
        return np.fromiter(map(self.__getitem__, words), np.int32, len(words))

    def hashes(self) -> np.ndarray:
        return np.fromiter(map(xxhash.xxh3_64_intdigest, self), np.uint64, len(self))


def in_chunks(batches: Iterator[pd.DataFrame], column: str = "text") -> Iterator[pd.DataFrame]:
    """Regroup Arrow batches by number of characters."""
    held: list[pd.DataFrame] = []
    size = 0
    for pdf in batches:
        lengths = pdf[column].str.len().fillna(0).to_numpy()
        start = 0
        for end in range(1, len(pdf) + 1):
            size += lengths[end - 1]
            if size >= CHUNK_CHARS:
                held.append(pdf.iloc[start:end])
                yield pd.concat(held, ignore_index=True)
                held, size, start = [], 0, end
        if start < len(pdf):
            held.append(pdf.iloc[start:])
    if held:
        yield pd.concat(held, ignore_index=True)


def chunk_id(number: int) -> int:
    """Different for every chunk of a stored table."""
    from pyspark import TaskContext

    return (TaskContext.get().partitionId() << 32) + number


def asks(chunk: int, keys: np.ndarray, counts: np.ndarray, shards: int, kind: int = 0) -> list[tuple]:
    """Request rows for sorted ``keys`` of one kind; shard ``k`` has the ``k``-th range of values."""
    cuts = shard_cuts(keys, shards)
    return [
        (kind, k, chunk, pack_sorted(keys[a:b]), pack(counts[a:b].astype(np.uint32)))
        for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False))
        if b > a
    ]


def shard_cuts(keys: np.ndarray, shards: int) -> np.ndarray:
    bounds = np.array([(k * 2**64) // shards for k in range(1, shards)], np.uint64)
    return np.concatenate([[0], np.searchsorted(keys, bounds), [len(keys)]]).astype(np.int64)


def answer(requests: DataFrame, exponents: tuple[float, ...] = ()) -> DataFrame:
    """Totals for every request, and for each shard (chunk -1) statistics of its keys.

    They are the number of keys, their total, how many occur once and twice, and the sums of
    the totals' powers with the given exponents.
    """

    def total(pdf: pd.DataFrame) -> pd.DataFrame:
        kind, shard = int(pdf["kind"].iloc[0]), int(pdf["shard"].iloc[0])
        keys = [unpack_sorted(b) for b in pdf["keys"]]
        counts = np.concatenate([unpack(b) for b in pdf["counts"]]).astype(np.float64)
        distinct, at = np.unique(np.concatenate(keys), return_inverse=True)
        sums = np.bincount(at, weights=counts, minlength=len(distinct)).astype(np.int64)
        known = sums[sums > 0]
        powers = [float((known.astype(np.float64) ** e).sum()) for e in exponents]
        rows = [(-1, kind, shard, b"", len(known), int(known.sum()), int((known == 1).sum()), int((known == 2).sum()), powers)]
        start = 0
        for chunk, k in zip(pdf["chunk"], keys, strict=True):
            rows.append((chunk, kind, shard, pack(sums[at[start : start + len(k)]].astype(np.uint64)), 0, 0, 0, 0, None))
            start += len(k)
        return pd.DataFrame(rows, columns=TOTAL_COLUMNS)

    return requests.groupBy("kind", "shard").applyInPandas(total, TOTAL_SCHEMA)


def collect_totals(answers: pd.DataFrame, kind: int = 0) -> np.ndarray:
    """A chunk's answers of one kind, in the order of its keys."""
    own = answers[answers["kind"] == kind].sort_values("shard")
    return np.concatenate([unpack(b) for b in own["totals"]]) if len(own) else np.zeros(0, np.uint64)


def meet(chunks: DataFrame, answers: DataFrame, fn: Callable, schema: str) -> DataFrame:
    """``fn(chunk row, its answers)`` for every chunk; gives a DataFrame of ``schema``."""

    def run(own: pd.DataFrame, told: pd.DataFrame) -> pd.DataFrame:
        return fn(own.iloc[0], told)

    return chunks.groupBy("chunk").cogroup(answers.where("chunk >= 0").groupBy("chunk")).applyInPandas(run, schema)
