"""SentencePiece encoding and decoding by a streaming Viterbi.

Text is read left to right over a lattice of vocabulary pieces. Only a window as long as
the longest piece is held: each place in it has one best way back, and as soon as the ways
back from every place in the window meet in one boundary, the ids up to it are final and
leave the window.

For a unigram model an arc weighs its piece's log-probability and the heaviest path wins.
For a merge (BPE) model, like the public ``piece_bpe_32k.model``, an arc is admissible only
if merging the two neighbouring pieces' characters gives exactly those two pieces again;
the merge result of every prefix ends in one admissible piece, so each place has exactly
one way back and the path is the result of the merges. Characters outside the vocabulary
are arcs of their own and become byte pieces.

No piece of the model has its word mark after another character, nor punctuation after a letter
(found on loading), so these places are boundaries where every path meets: words are
independent and their ids can be remembered. Longer words, or texts without blanks, just stream.

Defined results: null and empty texts have no ids; decoding gives the text back exactly,
except for texts that hold the word mark U+2581 itself, which reads as a blank.
"""

from __future__ import annotations

import hashlib
import re
import struct
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from propbounds.llm.texts import table

MODEL = "piece_bpe_32k.model"
MARK = "▁"
#: Words in each of the two generations that a worker remembers; a word in use moves to the younger.
MEMO_WORDS = 700_000
#: The same where workers share an executor with other stages: slower, with a third of the memory.
FRUGAL_WORDS = 120_000
MEMO_PAIRS = 600_000

#: Rows encoded and handed back at a time, so that ids of a whole Arrow batch are never held.
SLICE_ROWS = 512

SCHEMA = "doc_id long, n_pieces long, ids_sha256 string, decoded_sha256 string, round_trip boolean"


#: Letters and punctuation between which words may be cut, if the vocabulary allows (fixed values).
LETTERS = "A-Za-zÀ-ÖØ-öø-ÿ"
PUNCTUATION = "!\"#$%&()*+,./:;<=>?@[\\]^`{|}~\n-"
CUT = "\x00"
_UNITS = re.compile(f"{MARK}*[^{MARK}{CUT}]+|{MARK}+")


def _cuts(pieces) -> re.Pattern | None:
    """Places between a letter and punctuation that no piece lies across."""
    joined = {b for p in pieces for a, b in zip(p, p[1:], strict=False) if re.match(f"[{LETTERS}]", a)}
    free = [re.escape(c) for c in PUNCTUATION if c not in joined]
    return re.compile(f"([{LETTERS}])(?=[{''.join(free)}])") if free else None


class PieceModel:
    """Vocabulary of a model file: pieces, scores, byte pieces and the kind of model."""

    def __init__(self, pieces: dict[str, int], scores: list[float], bytes_of: list[int], unigram: bool, size: int, unknown: int = 0):
        self.ids, self.scores, self.byte_ids, self.unigram = pieces, scores, bytes_of, unigram
        self.unknown = unknown
        self.longest = max(map(len, pieces))
        self.marks_first = all(MARK not in p.lstrip(MARK) for p in pieces)
        self.cuts = _cuts(pieces)
        self.text_of = [b""] * size
        for piece, i in pieces.items():
            self.text_of[i] = piece.replace(MARK, " ").encode()
        for value, i in enumerate(bytes_of):
            self.text_of[i] = bytes([value])
        self._pairs: dict[tuple[str, str], bool] = {}
        self._stable: dict[int, bool] = {}
        self.names = [""] * size
        for piece, i in pieces.items():
            self.names[i] = piece
        #: Letters to (id or -1, deeper letters): the vocabulary as a tree.
        self.tree: dict = {}
        for piece, i in pieces.items():
            node = self.tree
            for c in piece[:-1]:
                node = node.setdefault(c, [-1, {}])[1]
            node.setdefault(piece[-1], [-1, {}])[0] = i

    @classmethod
    def load(cls, name: str = MODEL) -> PieceModel:
        from propbounds import _tokenizer_assets
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(name))
        size = sp.get_piece_size()
        usable = {
            sp.id_to_piece(i): i
            for i in range(size)
            if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) or sp.is_byte(i))
        }
        byte_ids = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        from sentencepiece import sentencepiece_model_pb2 as proto

        spec = proto.ModelProto()
        spec.ParseFromString(sp.serialized_model_proto())
        return cls(usable, [sp.get_score(i) for i in range(size)], byte_ids, spec.trainer_spec.model_type == 1, size, sp.unk_id())

    def merged(self, text: str) -> list[str]:
        """Plain merging of a short string: best-scored neighbour pair first, leftmost on ties."""
        parts = list(text)
        while True:
            best, at = None, -1
            for k in range(len(parts) - 1):
                i = self.ids.get(parts[k] + parts[k + 1])
                if i is not None and (best is None or self.scores[i] > best):
                    best, at = self.scores[i], k
            if at < 0:
                return parts
            parts[at : at + 2] = [parts[at] + parts[at + 1]]

    def admissible(self, left: str, right: str) -> bool:
        found = self._pairs.get((left, right))
        if found is None:
            if len(self._pairs) > 50_000:
                self._pairs.clear()
            found = self._pairs[left, right] = self.keeps_apart(left, right)
        return found

    def keeps_apart(self, left: str, right: str) -> bool:
        return self.merged(left + right) == ([left, right] if left else [right])


class StreamingViterbi:
    """Characters in, committed pieces out; holds no more than the open window."""

    def __init__(self, model: PieceModel):
        self.m = model
        self.text = ""  # uncommitted characters
        self.back = [-1]  # start of the best piece ending at each place
        self.best = [0.0]
        self.last = [""]  # the committed piece before the window
        self.peak = 0

    def _extend(self) -> None:
        m, text = self.m, self.text
        j = len(self.back)
        choice, weight = -1, -np.inf
        for i in range(max(0, j - m.longest), j):
            if self.back[i] == -2:
                continue
            piece = text[i:j]
            k = m.ids.get(piece)
            if k is None:
                if j - i > 1:
                    continue
                score = -1e6
            else:
                score = m.scores[k]
            if m.unigram:
                w = self.best[i] + score
                if w > weight:
                    choice, weight = i, w
            elif m.admissible(self.last[i], piece):
                choice, weight = i, 0.0
                break
        self.back.append(choice if choice >= 0 else -2)
        self.best.append(weight)
        self.last.append(text[choice:j] if choice >= 0 else "")

    def push(self, chars: str) -> list[str]:
        out: list[str] = []
        for c in chars:
            self.text += c
            self._extend()
            self.peak = max(self.peak, len(self.text))
            if len(self.text) >= 2 * self.m.longest:
                out += self._commit()
        return out

    def _path(self, j: int) -> list[int]:
        places = [j]
        while places[-1] > 0:
            places.append(self.back[places[-1]])
        return places[::-1]

    def _commit(self) -> list[str]:
        """Give out everything before the last boundary that all live places share."""
        n = len(self.text)
        live = [j for j in range(max(0, n - self.m.longest + 1), n + 1) if self.back[j] != -2]
        shared = set(self._path(live[0]))
        for j in live[1:]:
            shared &= set(self._path(j))
        at = max(shared)
        if at == 0:
            return []
        path = self._path(at)
        pieces = [self.text[a:b] for a, b in zip(path, path[1:], strict=False)]
        self.text = self.text[at:]
        base = self.best[at]
        self.back = [-1] + [b - at if b >= at else -2 for b in self.back[at + 1 :]]
        self.best = [b - base for b in self.best[at:]]
        self.last = self.last[at:]
        return pieces

    def finish(self) -> list[str]:
        path = self._path(len(self.text))
        return [self.text[a:b] for a, b in zip(path, path[1:], strict=False)]


def short_word(model: PieceModel, word: str) -> list[int] | None:
    """Ids of a word that fits into one window, by the same lattice held in flat lists.

    None where a character is not in the vocabulary or the model weighs its arcs.
    """
    n = len(word)
    last = [-1] * (n + 1)
    back = [-1] * (n + 1)
    stable, names, size = model._stable, model.names, len(model.names)
    tree = model.tree
    for i in range(n):
        left = last[i]
        if i and left < 0:
            continue
        node = tree
        for j in range(i, n):
            step = node.get(word[j])
            if step is None:
                break
            right, node = step
            if right >= 0 and last[j + 1] < 0:
                pair = (left + 1) * size + right
                ok = stable.get(pair)
                if ok is None:
                    if len(stable) > MEMO_PAIRS:
                        stable.clear()
                    ok = stable[pair] = model.keeps_apart(names[left] if left >= 0 else "", names[right])
                if ok:
                    last[j + 1], back[j + 1] = right, i
    if last[n] < 0:
        return None
    ids = []
    while n:
        ids.append(last[n])
        n = back[n]
    return ids[::-1]


class Encoder:
    def __init__(self, model: PieceModel, memo_words: int = MEMO_WORDS):
        self.m, self.memo_words = model, memo_words
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _word(self, word: str) -> bytes:
        packed = self.older.get(word)
        if packed is None:
            packed = self._fresh(word)
        if len(word) <= 64:
            if len(self.memo) >= self.memo_words:
                # The same dictionary object is looked at by a running loop.
                self.older = dict(self.memo)
                self.memo.clear()
            self.memo[word] = packed
        return packed

    def _fresh(self, word: str) -> bytes:
        known = short_word(self.m, word) if len(word) <= 2 * self.m.longest and not self.m.unigram else None
        ids: list[int] = known or []
        viterbi = StreamingViterbi(self.m)
        for piece in [] if known else viterbi.push(word) + viterbi.finish():
            i = self.m.ids.get(piece)
            if i is not None:
                ids.append(i)
            elif self.m.byte_ids:
                ids += [self.m.byte_ids[b] for b in piece.encode()]
            else:
                ids.append(self.m.unknown)
        return struct.pack(f"<{len(ids)}i", *ids)

    def encode(self, text: str) -> np.ndarray:
        if not text:
            return np.zeros(0, "<i4")
        marked = MARK + text.replace(" ", MARK)
        if not self.m.marks_first or CUT in text:
            units = [marked]
        else:
            units = _UNITS.findall(self.m.cuts.sub("\\1" + CUT, marked) if self.m.cuts else marked)
        memo, word = self.memo, self._word
        return np.frombuffer(b"".join([memo.get(u) or word(u) for u in units]), "<i4")

    def decode(self, ids: np.ndarray) -> str:
        text = b"".join(map(self.m.text_of.__getitem__, ids.tolist())).decode()
        return text[1:] if len(ids) else text


_ENCODERS: dict[str, Encoder] = {}


def encoder(name: str = MODEL, memo_words: int = MEMO_WORDS) -> Encoder:
    """One encoder a worker, so that its memory of words outlives a task."""
    if name not in _ENCODERS:
        _ENCODERS[name] = Encoder(PieceModel.load(name))
    _ENCODERS[name].memo_words = memo_words
    return _ENCODERS[name]


def encode_documents(docs: DataFrame, model: str = MODEL, memo_words: int = FRUGAL_WORDS) -> DataFrame:
    """Adds ``ids ARRAY<INT>`` to the documents; a column of that name is replaced."""
    docs = docs.drop("ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from propbounds.llm.sentence_pieces import encoder

        coder = encoder(model, memo_words)
        for batch in batches:
            for start in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(start, SLICE_ROWS)
                found = [coder.encode(t or "") for t in part.column("text").to_pylist()]
                offsets = np.concatenate([[0], np.cumsum([len(x) for x in found])]).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(found)))
                yield pa.RecordBatch.from_arrays([*part.columns, ids], [*part.schema.names, "ids"])

    schema = T.StructType([*docs.schema.fields, T.StructField("ids", T.ArrayType(T.IntegerType()))])
    return docs.mapInArrow(run, schema)


def decode_documents(encoded: DataFrame, model: str = MODEL) -> DataFrame:
    """Adds ``decoded`` from ``ids``."""

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        from propbounds.llm.sentence_pieces import encoder

        coder = encoder(model)
        for lists in batches:
            yield pd.Series([coder.decode(np.asarray([] if x is None else x, "<i4")) for x in lists])

    return encoded.withColumn("decoded", F.pandas_udf(run, "string", F.PandasUDFType.SCALAR_ITER)(F.col("ids")))


def piece_digests(docs: DataFrame, model: str = MODEL) -> DataFrame:
    """Number and digest of the ids of every text, and of the text that they decode to."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from propbounds.llm.sentence_pieces import encoder

        coder = encoder(model)
        for pdf in batches:
            rows = []
            for t in pdf["text"]:
                text = t if isinstance(t, str) else ""
                ids = coder.encode(text)
                back = coder.decode(ids)
                rows.append(
                    (
                        len(ids),
                        hashlib.sha256(ids.tobytes()).hexdigest(),
                        hashlib.sha256(back.encode()).hexdigest(),
                        back == text,
                    )
                )
            out = pd.DataFrame(rows, columns=["n_pieces", "ids_sha256", "decoded_sha256", "round_trip"])
            out.insert(0, "doc_id", pdf["doc_id"].to_numpy())
            yield out

    return docs.select(F.col("doc_id").cast("long"), "text").mapInPandas(run, SCHEMA)


def op5_sentence_pieces(spark, sf_dir: str) -> DataFrame:
    """Ids are 4-byte little-endian integers in their digest."""
    return piece_digests(table(spark, sf_dir, "documents").select("doc_id", "text"))
