"""Language-model scores by a weighted backoff automaton of order three.

Training counts of words, pairs and triples become an automaton. Its states are contexts: the
root, a word that was seen, the start of a text, and a pair that was seen. A state has an arc
for every word seen after its context and a failure arc to the context without its first word;
the root has an arc for every known word and one for all unknown words. A text is read once
from left to right: in each state the arc of the next word is taken if there is one, else the
failure arc and the search goes on there; log probabilities add up on the way, and the arc
leads to the longest context that the automaton has for what was read.

Weights interpolate. The root spreads an absolute discount over known and unknown words. In
a context seen ``n`` times the failure arc has the mass ``b(n) = D n**(D - 1) / gamma(1 + D)``, the
rate at which a Poisson-Dirichlet process of discount ``D`` meets something new; an arc has
``(1 - b) c / n + b p(word)``, with ``p`` of the state that the failure arc leads to. ``D`` is the value at
which such processes, one for each context as often as it occurs, would have met as many
different pairs (or triples) as the corpus holds. In every state the probabilities of all known
words, the end and the one unknown word sum to one.

The model is never gathered in one place. Each chunk of documents asks for the counts of its
own words, pairs and triples (``exchange``), builds the part of the automaton that it can reach,
and walks its texts through it, many at a time: texts are cut into lanes, and a lane that
begins inside a text reads the two words before it first, after which it is in the very state
in which the text would have come there. Only a few totals reach the driver.

Defined results: a null text is an empty one, whose only token is its end; with no training
document every token is unknown; null ids count as the empty id for the held-out rule; rows
that repeat count and are scored as often as they stand; other columns of the documents are
not read, and an empty table gives an empty result. Texts of any length are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import gamma

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from propbounds.llm import exchange as X
from propbounds.llm.language_id import remainder
from propbounds.llm.texts import table
from propbounds.plans.scratch import stored

#: No word can hold a blank, so these name the end and the start.
END, START = b"\n", b" "
SHARD_KEYS = 1_000_000
MIN_SHARDS = 64
#: Kinds of counts: words, pairs of which the second is a word, pairs with the end, triples.
WORD, PAIR, LAST, TRIPLE = range(4)
#: Expected share of different ones among all tokens, for the number of shards.
DIFFERENT = {WORD: 0.15, PAIR: 0.7, LAST: 0.05, TRIPLE: 0.9}
#: Tokens that a lane scores.
LANE = 256

#: Discounts of pairs and triples that are tried; between two of them the fit is linear.
EXPONENTS = tuple(round(0.5 + 0.02 * k, 2) for k in range(25))

CHUNK_SCHEMA = "chunk long, docs binary, valid binary, train binary, lens binary, ids binary, hashes binary"
SCORE_SCHEMA = (
    "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
)


def discount(ones: int, twos: int) -> float:
    """Share of a count that is held back for what was never seen."""
    return min(0.98, max(0.02, ones / (ones + 2 * twos))) if ones else 0.5


def context_discount(arcs: int, powers: list[float]) -> float:
    """The discount at which ``sum n**D / gamma(1 + D)`` over all contexts equals the number of arcs."""
    met = [x / gamma(1.0 + d) for x, d in zip(powers, EXPONENTS, strict=True)]
    return float(np.interp(arcs, met, EXPONENTS))


def failure_mass(seen: np.ndarray, d: float) -> np.ndarray:
    """What a context seen so often leaves to its failure arc; all of it if never seen."""
    with np.errstate(divide="ignore"):
        return np.where(seen > 0, np.minimum(1.0, d * seen ** (d - 1.0) / gamma(1.0 + d)), 1.0)


class BackoffAutomaton:
    """The part of the automaton that the words of a chunk can reach.

    States are numbers: words ``0..n-1``, the start ``n``, the root ``n + 1``, then the local pairs.
    ``count[w]`` is the training count of word ``w`` and ``end`` the word that ends texts. Pairs are
    given by sorted codes ``state << 32 | word`` with their counts, triples by codes
    ``pair << 32 | word``, where ``pair`` is the place among the pairs. Only what has a count is an arc.
    """

    def __init__(self, count, end, pair_code, pair_count, triple_code, triple_count, totals):
        count, pair_count = np.asarray(count, np.float64), np.asarray(pair_count, np.float64)
        triple_count = np.asarray(triple_count, np.float64)
        pair_code, triple_code = np.asarray(pair_code, np.int64), np.asarray(triple_code, np.int64)
        n, v = max(totals["n"], 0), totals["v"]
        self.start, self.root = len(count), len(count) + 1
        first_pair = self.root + 1
        d1 = discount(totals["ones"], totals["twos"])
        d2 = context_discount(totals["pairs"], totals["word_powers"])
        d3 = context_discount(totals["triples"], totals["pair_powers"])
        if n:
            held = d1 * v / n / (v + 1)
            at_root = np.where(count > 0, (count - d1) / n, 0.0) + held
        else:
            at_root = np.ones(len(count))
        # The start is seen as often as the end; nothing is read after the end.
        seen = np.concatenate([count, [count[end], 0.0], pair_count])
        mass = np.concatenate([failure_mass(seen[:first_pair], d2), failure_mass(pair_count, d3)])
        self.log_root = np.log10(at_root)
        self.log_failure = np.log10(mass)
        words, before = pair_code & 0xFFFFFFFF, pair_code >> 32
        self.failure = np.full(len(seen), self.root)
        self.failure[first_pair:] = words
        # Interpolated weights: an arc's own share and what comes by the failure arc.
        through = mass[before] * at_root[words]
        own = np.divide((1.0 - mass[before]) * pair_count, seen[before], out=np.zeros(len(words)), where=pair_count > 0)
        pair_weight = own + through
        context, last = triple_code >> 32, triple_code & 0xFFFFFFFF
        step_code = words[context] << 32 | last  # the pair that a triple ends with
        lower = np.searchsorted(pair_code, step_code)
        left = mass[first_pair + context]
        is_arc = triple_count > 0
        own = np.divide((1.0 - left) * triple_count, pair_count[context], out=np.zeros(len(last)), where=is_arc)
        triple_weight = own[is_arc] + left[is_arc] * pair_weight[lower[is_arc]]
        arc = pair_count > 0
        keys = np.concatenate([pair_code[arc], (first_pair + context[is_arc]) << 32 | last[is_arc]])
        self.arcs = np.append(keys, np.int64(2**62))  # sorted, since pairs come after words
        self.weights = np.log10(np.append(np.concatenate([pair_weight[arc], triple_weight]), 1.0))
        self.targets = np.append(
            np.concatenate([first_pair + np.flatnonzero(arc), first_pair + lower[is_arc]]), self.root
        )
        self.from_root = np.where(count > 0, np.arange(len(count)), self.root)

    def step(self, state: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Read one word in each of many states: log probabilities and the states they lead to."""
        total = np.zeros(len(state))
        target = np.empty(len(state), np.int64)
        todo = np.arange(len(state))
        state = state.copy()
        while len(todo):
            s, w = state[todo], word[todo]
            at_root = s == self.root
            done = todo[at_root]
            total[done] += self.log_root[word[done]]
            target[done] = self.from_root[word[done]]
            todo, s, w = todo[~at_root], s[~at_root], w[~at_root]
            key = s << 32 | w
            at = np.searchsorted(self.arcs, key)
            hit = self.arcs[at] == key
            total[todo[hit]] += self.weights[at[hit]]
            target[todo[hit]] = self.targets[at[hit]]
            todo, s = todo[~hit], s[~hit]
            total[todo] += self.log_failure[s]
            state[todo] = self.failure[s]
        return total, target

    def traverse(self, ids: np.ndarray, starts: np.ndarray, lens: np.ndarray, lane: int = LANE) -> np.ndarray:
        """Scores of texts laid end to end in ``ids``, each read from left to right."""
        pieces = -(-lens // lane)
        text = np.repeat(np.arange(len(lens)), pieces)
        part = np.arange(len(text)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        warm = np.minimum(part * lane, 2)  # tokens read before the lane counts
        begin = starts[text] + part * lane - warm
        size = np.minimum(lane, lens[text] - part * lane) + warm
        order = np.argsort(-size, kind="stable")
        text, warm, begin, size = text[order], warm[order], begin[order], size[order]
        state = np.where(begin == starts[text], self.start, self.root)
        score = np.zeros(len(text))
        for k in range(int(size[0]) if len(size) else 0):
            live = int(np.searchsorted(-size, -k, side="left"))
            told, state[:live] = self.step(state[:live], ids[begin[:live] + k])
            score[:live] += np.where(k >= warm[:live], told, 0.0)
        return np.bincount(text, weights=score, minlength=len(lens))


def _chunks(docs: DataFrame, modulus: int, held_out: int) -> DataFrame:
    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for number, pdf in enumerate(X.in_chunks(batches)):
            words = X.Words()
            end = words[END]
            parts = []
            for text in pdf["text"]:
                if isinstance(text, str) and text:
                    parts.append(words.ids(text))
                parts.append(np.array([end], np.int32))
            hashes = words.hashes()
            order = np.argsort(hashes)
            place = np.empty(len(order), np.int32)
            place[order] = np.arange(len(order), dtype=np.int32)
            ids = place[np.concatenate(parts)]
            ends = np.flatnonzero(ids == place[end])
            yield pd.DataFrame(
                [
                    (
                        X.chunk_id(number),
                        X.pack(pdf["doc_id"].fillna(0).to_numpy(np.int64)),
                        X.pack(pdf["doc_id"].notna().to_numpy().astype(np.uint8)),
                        X.pack(pdf["train"].to_numpy().astype(np.uint8)),
                        X.pack(np.diff(ends, prepend=-1).astype(np.uint32)),
                        X.pack(ids.astype(np.uint32)),
                        X.pack_sorted(hashes[order]),
                    )
                ],
                columns=["chunk", "docs", "valid", "train", "lens", "ids", "hashes"],
            )

    slim = docs.select(
        F.col("doc_id").cast("long"), "text", (remainder(F.col("doc_id"), modulus) != held_out).alias("train")
    )
    return stored(slim.mapInPandas(build, CHUNK_SCHEMA), "lm-chunks")


class _Local:
    """What a chunk row says about its words, pairs and triples.

    ``keys[kind]`` are the sorted keys that it asks for and ``order[kind]`` the pairs (or triples)
    they belong to.
    """

    def __init__(self, row, bits: int):
        self.lens = X.unpack(row["lens"]).astype(np.int64)
        self.ids = X.unpack(row["ids"]).astype(np.int64)
        self.hashes = X.unpack_sorted(row["hashes"])
        self.train = np.repeat(X.unpack(row["train"]).astype(bool), self.lens)
        self.starts = np.concatenate([[0], np.cumsum(self.lens)[:-1]]).astype(np.int64)
        start = len(self.hashes)
        self.end = self.ids[self.starts[0] + self.lens[0] - 1]
        before = np.concatenate([[start], self.ids[:-1]])
        before[self.starts] = start
        self.pairs, steps = np.unique((before << 32) | self.ids, return_inverse=True)
        self.pair_count = np.bincount(steps[self.train], minlength=len(self.pairs))
        # A triple ends at every token but the first of a text.
        later = np.ones(len(self.ids), bool)
        later[self.starts] = False
        third = np.flatnonzero(later)
        self.triples, at = np.unique((steps[third - 1] << 32) | self.ids[third], return_inverse=True)
        self.triple_count = np.bincount(at[self.train[third]], minlength=len(self.triples))
        with np.errstate(over="ignore"):
            first = np.append(self.hashes, X.mix(np.array([0x5354], np.uint64)))
            whole = X.mix(
                first[self.pairs >> 32] * np.uint64(0x9E3779B97F4A7C15)
                + self.hashes[self.pairs & 0xFFFFFFFF] * np.uint64(0xC2B2AE3D27D4EB4F)
            )
            triple = X.mix(
                whole[self.triples >> 32] * np.uint64(0x165667B19E3779F9)
                + self.hashes[self.triples & 0xFFFFFFFF] * np.uint64(0xD6E8FEB86659FD93)
            )
        ends = (self.pairs & 0xFFFFFFFF) == self.end
        self.order, self.keys = {}, {WORD: self.hashes}
        for kind, keys, own in ((PAIR, whole, np.flatnonzero(~ends)), (LAST, whole, np.flatnonzero(ends)),
                                (TRIPLE, triple, np.arange(len(triple)))):
            own = own[np.argsort(keys[own])]
            self.order[kind], self.keys[kind] = own, X.shortened(keys[own], bits)

    def counts(self, kind: int) -> np.ndarray:
        if kind == WORD:
            return np.bincount(self.ids[self.train], minlength=len(self.hashes))
        return (self.triple_count if kind == TRIPLE else self.pair_count)[self.order[kind]]


def _answers(chunks: DataFrame, tokens: float, bits: int) -> DataFrame:
    shards = {kind: max(MIN_SHARDS if kind != LAST else 1, int(share * tokens / SHARD_KEYS)) for kind, share in DIFFERENT.items()}

    def ask(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for _, row in pdf.iterrows():
                own = _Local(row, bits)
                for kind, number in shards.items():
                    rows = X.asks(row["chunk"], own.keys[kind], own.counts(kind), number, kind)
                    yield pd.DataFrame(rows, columns=X.ASK_COLUMNS)

    asked = chunks.select("chunk", "train", "lens", "ids", "hashes").mapInPandas(ask, X.ASK_SCHEMA)
    return stored(X.answer(asked, EXPONENTS), "lm-counts")


def _totals(answers: DataFrame) -> dict:
    """Tokens ``n``, distinct words ``v``, words seen once and twice, distinct pairs and triples, sums of powers."""
    kind = F.col("kind")
    total = lambda c, which: F.coalesce(F.sum(F.when(which, c)), F.lit(0))
    powers = lambda which: F.array(*[total(F.get("powers", k), which) for k in range(len(EXPONENTS))])
    row = answers.where("chunk = -1").agg(
        total(F.col("total"), kind == WORD).alias("n"),
        total(F.col("n"), kind == WORD).alias("v"),
        total(F.col("ones"), kind == WORD).alias("ones"),
        total(F.col("twos"), kind == WORD).alias("twos"),
        total(F.col("n"), kind.isin(PAIR, LAST)).alias("pairs"),
        total(F.col("n"), kind == TRIPLE).alias("triples"),
        powers(kind == WORD).alias("word_powers"),
        powers(kind == PAIR).alias("pair_powers"),  # pairs with the end are no contexts
    )
    return row.first().asDict()


def score_documents(docs: DataFrame, modulus: int = 7, held_out: int = 2) -> DataFrame:
    """``SCORE_SCHEMA`` for every document, learned from those not held out."""
    tokens = (docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0) / 6
    bits = X.key_bits(tokens)
    chunks = _chunks(docs, modulus, held_out)
    answers = _answers(chunks, tokens, bits)
    totals = _totals(answers)

    def score(row, told: pd.DataFrame) -> pd.DataFrame:
        own = _Local(row, bits)
        count = X.collect_totals(told, WORD).astype(np.int64)
        pair, triple = np.empty(len(own.pairs), np.int64), np.empty(len(own.triples), np.int64)
        for kind, held in ((PAIR, pair), (LAST, pair), (TRIPLE, triple)):
            held[own.order[kind]] = X.collect_totals(told, kind).astype(np.int64)
        automaton = BackoffAutomaton(count, own.end, own.pairs, pair, own.triples, triple, totals)
        c = count[own.ids]
        base = np.log10((c + 1.0) / (totals["n"] + totals["v"] + 1.0))
        valid = X.unpack(row["valid"]).astype(bool)
        return pd.DataFrame(
            {
                "doc_id": pd.array(
                    [int(i) if v else None for i, v in zip(X.unpack(row["docs"]), valid, strict=True)], dtype="Int64"
                ),
                "held_out": ~X.unpack(row["train"]).astype(bool),
                "n_tokens": own.lens,
                "n_known": np.add.reduceat((c > 0).astype(np.int64), own.starts),
                "train_tokens": np.full(len(own.lens), totals["n"]),
                "base_score": np.add.reduceat(base, own.starts),
                "score": automaton.traverse(own.ids, own.starts, own.lens),
            }
        )

    return X.meet(chunks, answers.select("chunk", "kind", "shard", "totals"), score, SCORE_SCHEMA)


def op3_lm_scoring(spark, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents").select("doc_id", "text"))
