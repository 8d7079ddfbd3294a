"""Language identification by compression.

For every language a raw-content zstandard dictionary is made from labelled text. A text is
normalised to its letters, cut into short blocks and every block is compressed with every
dictionary; the language whose dictionary gives the fewest bytes over the whole text wins.
Short blocks keep a text from being its own dictionary, so the choice reflects the language
however long the text is. A short text alone may not compress at all, so it is measured by what it
adds to pieces of each language's own dictionary. A decision is rejected where the margin to the second language is
narrow or the text has no letter.

Letters are the code points of the Unicode categories L; combining marks (M) after a letter belong
to its word, digits and other signs do not.

Training reads at most ``SAMPLE_DOCS`` documents a language and ``DICT_BYTES`` bytes of them,
picked by a seeded hash of id and text among those that are not held out, of the ``MAX_LANGS``
languages with the most labels. Text and label are all that is learned from.

Defined results: ``und`` with score 0, rejected, for null or letterless texts; ties go to the
language first in code-point order and are rejected; without any labelled document every
text is ``und``; null ids count as the empty id for the held-out rule; rows that repeat are
identified each for itself; other columns are not read (``accepted`` keeps them, whatever their
names); an empty table gives an empty result. Texts are read whole.
"""

from __future__ import annotations

import re
import sys
import unicodedata
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
import zstandard as zstd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from propbounds.llm.texts import table

SAMPLE_DOCS = 512
MAX_LANGS = 512
SAMPLE_CHARS = 1000
DICT_BYTES = 131_072
BLOCK_BYTES = 1024
LEVEL = 6
#: Texts with fewer bytes of letters are appended to so many pieces of a dictionary of this length.
SHORT_BYTES, CARRIERS, CARRIER_BYTES = 512, 4, 200
#: A margin below this share of the second-best size is narrow.
MIN_MARGIN = 0.002
SEED = 20

SCHEMA = "doc_id long, held_out boolean, lang_pred string, score double, margin double, rejected boolean"


def remainder(doc_id: Column, modulus: int) -> Column:
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


#: What Python calls a word character, without digits and the underscore: letters, and a few signs that are none.
_SIMPLE = re.compile(r"[^\W\d_]+")


@cache
def _patterns() -> tuple[re.Pattern, re.Pattern]:
    """Words of a letter and the letters and marks after it, and signs for which the simple pattern differs."""
    marked, letters, other = [], [], []
    for c in range(128, sys.maxunicode + 1):
        kind = unicodedata.category(chr(c))[0]
        if kind == "L":
            letters.append(c)
        elif kind == "M":
            marked.append(c)
        elif _SIMPLE.match(chr(c)):
            other.append(c)

    def ranges(codes: list[int]) -> str:
        ends = [(c, d) for c, d in zip([None, *codes], [*codes, None]) if c is None or d is None or d != c + 1]  # noqa: B905
        starts, stops = [d for _, d in ends[:-1]], [c for c, _ in ends[1:]]
        return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in zip(starts, stops, strict=True))

    letter = "a-zA-Z" + ranges(letters)
    return re.compile(f"[{letter}][{letter}{ranges(marked)}]*"), re.compile(f"[{ranges(marked)}{ranges(other)}]")


def words_of(text: str) -> list[str]:
    if text.isascii():
        return _SIMPLE.findall(text)
    words, special = _patterns()
    return (words if special.search(text) else _SIMPLE).findall(text)


def letters_of(text: str) -> bytes:
    """Lower-case words of letters; a word that repeats at once counts once, since it says nothing new."""
    words = words_of(text.lower())
    once = [b for a, b in zip([None, *words], words, strict=False) if a != b]
    return (" " + " ".join(once) + " ").encode() if once else b""


def training_sample(docs: DataFrame, modulus: int = 4, held_out: int = 2) -> DataFrame:
    """``(lang, text)``: at most ``SAMPLE_DOCS`` slices of documents for each language."""
    labelled = docs.where(
        F.col("lang").isNotNull() & F.col("text").isNotNull() & (remainder(F.col("doc_id"), modulus) != held_out)
    )
    by_lang = labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    sizes = {r["lang"]: r["n"] for r in by_lang.orderBy(F.desc("n"), "lang").limit(MAX_LANGS).collect()}
    if not sizes:
        return labelled.select("lang", "text").limit(0)
    # Thin out before ranking, so that the window sees a few thousand rows a language.
    share = F.create_map(*[x for k, n in sizes.items() for x in (F.lit(k), F.lit(4.0 * SAMPLE_DOCS / n))])
    drawn = F.xxhash64(F.lit(SEED), F.col("doc_id"), F.col("text"))
    near = labelled.withColumn("_h", drawn).where(F.pmod("_h", F.lit(1_000_000)) < share[F.col("lang")] * 1e6)
    start = F.lit(1) + F.pmod(F.abs(F.hash("doc_id", "text")), F.greatest(F.lit(1), F.char_length("text") - SAMPLE_CHARS))
    rank = F.row_number().over(W.partitionBy("lang").orderBy("_h", "doc_id"))
    return (
        near.select("lang", "_h", "doc_id", F.substr("text", start, F.lit(SAMPLE_CHARS)).alias("text"))
        .withColumn("_rank", rank)
        .where(F.col("_rank") <= SAMPLE_DOCS)
        .select("lang", "_rank", "text")
    )


def train(docs: DataFrame, modulus: int = 4, held_out: int = 2) -> dict[str, bytes]:
    """Language → raw dictionary content; bounded by languages times ``DICT_BYTES``."""
    content: dict[str, bytes] = {}
    for row in training_sample(docs, modulus, held_out).orderBy("lang", "_rank").collect():
        held = content.get(row["lang"], b"")
        if len(held) < DICT_BYTES:
            content[row["lang"]] = held + letters_of(row["text"])
    return {k: v[-DICT_BYTES:] for k, v in content.items() if len(v) >= 8}


class CompressionClassifier:
    def __init__(self, content: dict[str, bytes]):
        self.langs = sorted(content)
        options = zstd.ZstdCompressionParameters.from_level(
            LEVEL, write_content_size=0, write_checksum=0, write_dict_id=0, format=zstd.FORMAT_ZSTD1_MAGICLESS
        )
        self.compressors = [
            zstd.ZstdCompressor(
                dict_data=zstd.ZstdCompressionDict(content[k], dict_type=zstd.DICT_TYPE_RAWCONTENT),
                compression_params=options,
            ).compress
            for k in self.langs
        ]
        self.carriers = []
        for k, compress in zip(self.langs, self.compressors, strict=True):
            step = max(1, (len(content[k]) - CARRIER_BYTES) // CARRIERS)
            own = [content[k][i * step : i * step + CARRIER_BYTES] for i in range(CARRIERS)]
            self.carriers.append([(piece, len(compress(piece))) for piece in own])

    def sizes(self, letters: bytes) -> list[int]:
        if len(letters) < SHORT_BYTES:
            return [
                sum(len(compress(piece + letters)) - alone for piece, alone in own)
                for compress, own in zip(self.compressors, self.carriers, strict=True)
            ]
        blocks = [letters[i : i + BLOCK_BYTES] for i in range(0, len(letters), BLOCK_BYTES)]
        return [sum(map(len, map(compress, blocks))) for compress in self.compressors]

    def classify(self, text: str | None) -> tuple[str, float, float, bool]:
        letters = letters_of(text) if text else b""
        if not letters or not self.langs:
            return "und", 0.0, 0.0, True
        sizes = self.sizes(letters)
        best = int(np.argmin(sizes))
        if len(sizes) == 1:
            return self.langs[best], 1.0, 1.0, False
        second = min(s for i, s in enumerate(sizes) if i != best)
        margin = (second - sizes[best]) / max(second, 1)
        scale = 0.01 * max(sizes[best], 0) + 0.5
        score = 1.0 / sum(np.exp(np.clip((sizes[best] - s) / scale, -50, 0)) for s in sizes)
        return self.langs[best], float(score), margin, margin < MIN_MARGIN


def identify(docs: DataFrame, content: dict[str, bytes], modulus: int = 4, held_out: int = 2) -> DataFrame:
    """``SCHEMA`` for every document; only ids and texts go to the workers."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        model = CompressionClassifier(content)
        for pdf in batches:
            found = [model.classify(t if isinstance(t, str) else None) for t in pdf["text"]]
            out = pd.DataFrame(found, columns=["lang_pred", "score", "margin", "rejected"])
            out.insert(0, "doc_id", pdf["doc_id"].to_numpy())
            out.insert(1, "held_out", pdf["held_out"].to_numpy())
            yield out

    slim = docs.select(
        F.col("doc_id").cast("long"), (remainder(F.col("doc_id"), modulus) == held_out).alias("held_out"), "text"
    )
    return slim.mapInPandas(run, SCHEMA)


def accepted(docs: DataFrame) -> DataFrame:
    """Documents whose language is identified; rejected ones go. All columns are kept."""
    content = train(docs)

    def keep(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        model = CompressionClassifier(content)
        for texts in batches:
            yield pd.Series([not model.classify(t if isinstance(t, str) else None)[3] for t in texts])

    return docs.where(F.pandas_udf(keep, "boolean", F.PandasUDFType.SCALAR_ITER)(F.col("text")))


def op2_language_id(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return identify(docs, train(docs))
