"""Token counts of whole texts, however long, with a public byte-level BPE.

Texts up to ``CHUNK_CHARS`` are encoded whole. The splitter of the model puts white space
only at the start of a word or in a word of its own, so a blank after other text is always a
boundary and what lies between two such boundaries is encoded alike wherever it stands: the
library encodes each distinct unit once and a text's count is the sum over its units. (A
text with other white space than blanks and line feeds is encoded in one piece.) A huge text is encoded in overlapping
chunks with offsets. The splitter of a byte-level BPE looks only ahead, so two encodings
that both begin a word at the same place agree on everything that follows; a place near the
end of the left chunk does not count, because the cut may have changed the last words. The
chunks are spliced at the first such common place, and where an overlap holds none (one
word may be longer than the overlap) the right chunk starts earlier and the overlap is
encoded again at twice the width.

The library cuts a text at the strings of added tokens before it looks for words. Such a
string without white space lies inside one unit, so units stay as they are; one that holds
white space or takes in the blanks beside it has its text encoded in one piece. The end of a
chunk that does not count is at least as long as the longest of these strings, so that one
cut in two is never taken apart.

Defined results: a null or empty text has 0 bytes and 0 tokens; the string of an added token,
special or not, is that one token, as the library has it by default; nothing is truncated or
padded.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.llm.texts import table

MODEL = "byte_bpe_50k.json"
CHUNK_CHARS = 32_768
OVERLAP_CHARS = 512
#: A splice keeps this many characters of the left chunk unread at its end.
GUARD_CHARS = 16
LIMIT = 1024
BATCH_CHARS = 4_000_000
#: Units remembered by a worker; beyond that it starts afresh.
MEMO_UNITS = 800_000

#: A word with the blanks before it, for texts whose only white space is blanks and line feeds.
_UNITS = re.compile(r"[ \n]*[^ \n]+|[ \n]+")
_OTHER_BLANKS = re.compile(r"[^\S \n]")

SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def load_tokenizer(name: str = MODEL):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from propbounds import _tokenizer_assets
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(_tokenizer_assets.path(name))
    tokenizer.no_truncation()
    tokenizer.no_padding()
    return tokenizer


def _starts(encoding, base: int) -> tuple[np.ndarray, np.ndarray]:
    """Start of every token in the whole text, and whether a word begins with it."""
    at = np.fromiter((o[0] for o in encoding.offsets), np.int64, len(encoding.ids)) + base
    words = np.fromiter(encoding.word_ids, np.int64, len(encoding.ids))
    return at, np.concatenate([[True], words[1:] != words[:-1]]) if len(words) else np.zeros(0, bool)


def encode_huge(
    tokenizer, text: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS, guard: int = GUARD_CHARS
) -> list[int]:
    """Ids of the whole text from overlapping chunks."""
    guard = max([guard, *(len(t.content) for t in tokenizer.get_added_tokens_decoder().values())])

    def encode(begin: int, end: int, floor: int):
        """Ids, their starts in the text and word marks, from ``floor`` on."""
        encoding = tokenizer.encode(text[begin:end], add_special_tokens=False)
        starts, words = _starts(encoding, begin)
        keep = starts >= floor
        return np.asarray(encoding.ids, np.int64)[keep], starts[keep], words[keep]

    begin, end, floor = 0, min(len(text), chunk), 0
    ids, starts, words = encode(begin, end, floor)
    out: list[np.ndarray] = []
    while end < len(text):
        width, next_end = overlap, min(len(text), end + chunk)
        while True:
            right_begin = end - width
            if right_begin <= begin:  # nothing to splice at: both chunks as one, from where the left one began
                ids, starts, words = encode(begin, next_end, floor)
                break
            r_ids, r_starts, r_words = encode(right_begin, next_end, right_begin)
            # A chunk that begins inside a word has a piece of it first, so its own start proves nothing.
            common = np.intersect1d(starts[words], r_starts[r_words])
            common = common[(common > right_begin) & (common <= end - guard)]
            if len(common):
                begin, floor = right_begin, int(common[0])
                out.append(ids[starts < floor])
                keep = r_starts >= floor
                ids, starts, words = r_ids[keep], r_starts[keep], r_words[keep]
                break
            width *= 2
        end = next_end
    return np.concatenate([*out, ids]).tolist()


class Counter:
    """Counts for many texts; remembers the counts of units between stable boundaries."""

    def __init__(self, tokenizer):
        self.tokenizer = tokenizer
        self.memo: dict[str, int] = {}
        #: Added tokens that reach over blanks, where units end.
        self.across = [
            t.content
            for t in tokenizer.get_added_tokens_decoder().values()
            if t.lstrip or t.rstrip or re.search(r"\s", t.content)
        ]

    def _encode(self, texts: list[str]) -> list[int]:
        return [len(e) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def __call__(self, texts: list[str]) -> list[int]:
        counts = [0] * len(texts)
        whole: list[int] = []
        units: dict[int, list[str]] = {}
        held = 0
        for i, text in enumerate(texts):
            if len(text) > CHUNK_CHARS:
                counts[i] = len(encode_huge(self.tokenizer, text))
            elif _OTHER_BLANKS.search(text) or any(s in text for s in self.across):
                whole.append(i)
            elif text:
                units[i] = _UNITS.findall(text)
                held += len(text)
                if held > BATCH_CHARS:
                    self._settle(units, counts)
                    held = 0
        self._settle(units, counts)
        for k in range(0, len(whole), 64):
            for i, n in zip(whole[k : k + 64], self._encode([texts[i] for i in whole[k : k + 64]]), strict=True):
                counts[i] = n
        return counts

    def _settle(self, units: dict[int, list[str]], counts: list[int]) -> None:
        new = list(set().union(*units.values()) - self.memo.keys()) if units else []
        if len(self.memo) + len(new) > MEMO_UNITS:
            self.memo.clear()
            new = list(set().union(*units.values()))
        for k in range(0, len(new), 20_000):
            part = new[k : k + 20_000]
            self.memo.update(zip(part, self._encode(part), strict=True))
        known = self.memo.__getitem__
        for i, parts in units.items():
            counts[i] = sum(map(known, parts))
        units.clear()


_COUNTERS: dict[str, Counter] = {}


def counter(model: str = MODEL) -> Counter:
    """One counter a worker, so that its memory of units outlives a task."""
    if model not in _COUNTERS:
        _COUNTERS[model] = Counter(load_tokenizer(model))
    return _COUNTERS[model]


def token_counts(docs: DataFrame, model: str = MODEL, limit: int = LIMIT) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from propbounds.llm.token_counts import counter

        count = counter(model)
        for pdf in batches:
            n = np.asarray(count([t if isinstance(t, str) else "" for t in pdf["text"]]), np.int64)
            yield pd.DataFrame(
                {"doc_id": pdf["doc_id"], "n_bytes": pdf["n_bytes"], "n_tokens": n, "over_limit": n > limit}
            )

    slim = docs.select(
        F.col("doc_id").cast("long"), F.octet_length(F.coalesce("text", F.lit(""))).cast("long").alias("n_bytes"), "text"
    )
    return slim.mapInPandas(run, SCHEMA)


def op4_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents").select("doc_id", "text"))
