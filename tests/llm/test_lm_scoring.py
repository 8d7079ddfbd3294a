import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from helpers import ODD_TEXTS, docs_of, odd_docs

from propbounds.llm import exchange as X
from propbounds.llm import lm_scoring as M


def corpus(n=120, seed=0):
    rng = random.Random(seed)
    words = [f"w{k}" for k in range(40)]
    return [" ".join(words[min(39, int(rng.expovariate(0.15)))] for _ in range(rng.randint(0, 60))) for _ in range(n)] + [None, "", "W1 w1\tunseen"]


def model_of(tokens):
    """The model from its definition, with dictionaries: counts and a step that goes word by word."""
    c, b, t = Counter(), Counter(), Counter()
    for w in tokens:
        c.update(w)
        b.update(zip([M.START, *w], w))  # noqa: B905
        t.update(zip([M.START, *w], w, w[1:]))  # noqa: B905
    n, v = sum(c.values()), len(c)
    seen = Counter(c)
    seen[M.START] = c[M.END]
    times = lambda counts, k: sum(x == k for x in counts.values())
    d1 = M.discount(times(c, 1), times(c, 2))
    d2 = M.context_discount(len(b), [sum(x**e for x in c.values()) for e in M.EXPONENTS])
    d3 = M.context_discount(len(t), [sum(x**e for (_, w), x in b.items() if w != M.END) for e in M.EXPONENTS])
    root = lambda w: (max(c[w] - d1, 0) / n + d1 * v / n / (v + 1)) if n else 1.0
    mass = lambda k, d: min(1.0, d * k ** (d - 1) / math.gamma(1 + d)) if k else 1.0

    def pair(h, w):
        f = mass(seen[h], d2)
        return ((1 - f) * b[h, w] / seen[h] if seen[h] else 0.0) + f * root(w)

    def step(g, h, w):
        """After ``g, h``; ``g`` is None where ``h`` is the start."""
        if g is None:
            return pair(h, w)
        f = mass(b[g, h], d3)
        return ((1 - f) * t[g, h, w] / b[g, h] if b[g, h] else 0.0) + f * pair(h, w)

    return step, c, n, v


def direct(texts):
    """Rows straight from the definition."""
    tokens = {i: (t or "").encode().lower().split() + [M.END] for i, t in enumerate(texts)}
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in tokens}
    step, c, n, v = model_of([w for i, w in tokens.items() if not held[i]])
    rows = {}
    for i, w in tokens.items():
        rows[i] = (
            held[i], len(w), sum(c[x] > 0 for x in w), n,
            sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w),
            sum(math.log10(step(g, h, x)) for g, h, x in zip([None, M.START, *w], [M.START, *w], w)),  # noqa: B905
        )
    return rows, step, c


def check(rows, want):
    got = {r["doc_id"]: tuple(r[1:]) for r in rows}
    assert set(got) == set(want)
    for i, w in want.items():
        assert got[i][:4] == w[:4] and got[i][4:] == pytest.approx(w[4:])


def test_scores_equal_the_definition(spark, monkeypatch):
    monkeypatch.setattr(X, "CHUNK_CHARS", 2000)  # many chunks
    texts = corpus()
    want, _, _ = direct(texts)
    check(M.score_documents(docs_of(spark, texts).repartition(3)).collect(), want)


def test_scores_equal_the_definition_beyond_100_000_pairs_and_for_a_long_text(spark):
    rng = random.Random(5)
    texts = [" ".join(f"w{int(rng.paretovariate(0.15)) % 5000}" for _ in range(rng.randint(0, 900))) for _ in range(400)]
    texts += texts[:20] + [" ".join(f"w{int(rng.paretovariate(0.15)) % 5000}" for _ in range(60_000))]
    tokens = [(t or "").split() for t in texts]
    assert len({p for w in tokens for p in zip(w, w[1:])}) > 100_000  # noqa: B905
    want, _, _ = direct(texts)
    check(M.score_documents(docs_of(spark, texts)).collect(), want)


def test_every_state_of_the_definition_is_a_distribution():
    _, step, c = direct(corpus())
    for g in [None, M.START, *list(c)[:6], b"never seen"]:
        for h in [M.START] if g is None else [*list(c)[:6], b"never seen"]:
            assert sum(step(g, h, w) for w in c) + step(g, h, b"never seen") == pytest.approx(1.0)


def small_automaton(texts):
    """An automaton over one chunk with a word that training never saw."""
    tokens = [t.encode().split() + [M.END] for t in texts]
    words = sorted({w for t in tokens for w in t} | {b"unseen"})
    ids = {w: k for k, w in enumerate(words)}
    c, b, t = Counter(), Counter(), Counter()
    for w in tokens:
        w = [ids[x] for x in w]
        c.update(w)
        b.update(zip([len(words), *w], w))  # noqa: B905
        t.update(zip([len(words), *w], w, w[1:]))  # noqa: B905
    pairs = np.array(sorted(g << 32 | h for g, h in b))
    at = {int(p): k for k, p in enumerate(pairs)}
    triples = np.array(sorted(at[g << 32 | h] << 32 | w for g, h, w in t))
    totals = {
        "n": sum(c.values()), "v": len(c), "ones": sum(x == 1 for x in c.values()), "twos": sum(x == 2 for x in c.values()),
        "pairs": len(b), "triples": len(t), "word_powers": [sum(x**e for x in c.values()) for e in M.EXPONENTS],
        "pair_powers": [sum(x**e for (_, w), x in b.items() if w != ids[M.END]) for e in M.EXPONENTS],
    }
    back = {k: (int(p >> 32), int(p & 0xFFFFFFFF)) for k, p in enumerate(pairs)}
    a = M.BackoffAutomaton(
        np.array([c[k] for k in range(len(words))]), ids[M.END], pairs, [b[back[k]] for k in range(len(pairs))], triples,
        [t[(*back[int(x >> 32)], int(x & 0xFFFFFFFF))] for x in triples], totals,
    )
    return a, words, tokens


def test_every_state_of_the_automaton_is_a_distribution():
    a, words, _ = small_automaton(corpus(40)[:40])
    everything = np.arange(len(words))
    end = words.index(M.END)  # nothing follows it, so neither it nor pairs with it are contexts
    states = [s for s in range(len(a.failure)) if end not in (s, a.failure[s])]
    for s in states:
        told, _ = a.step(np.full(len(words), s), everything)
        assert (10**told).sum() == pytest.approx(1.0)


def test_lanes_carry_the_state_of_the_whole_text():
    a, words, tokens = small_automaton(corpus(40)[:40])
    at = {w: k for k, w in enumerate(words)}
    step, *_ = model_of(tokens)
    texts = [*tokens, [b"unseen", *tokens[1]], tokens[0][:-1] * 9 + [M.END]]
    ids = np.concatenate([[at[x] for x in w] for w in texts])
    lens = np.array([len(w) for w in texts])
    starts = np.cumsum(lens) - lens
    want = [sum(math.log10(step(g, h, x)) for g, h, x in zip([None, M.START, *w], [M.START, *w], w)) for w in texts]  # noqa: B905
    for lane in (1, 2, 3, 7, 256):
        assert a.traverse(ids, starts, lens, lane) == pytest.approx(want)


def test_held_out_gain_over_the_base(spark):
    texts = corpus(400, 3)
    r = M.score_documents(docs_of(spark, texts + texts)).where("held_out").selectExpr("sum(score) AS s", "sum(base_score) AS b").first()
    assert r["s"] > r["b"]


def test_packing_round_trips():
    rng = np.random.default_rng(0)
    for a in (np.zeros(0, np.uint64), rng.integers(0, 2**63, 500, dtype=np.uint64), np.arange(9, dtype=np.uint32)):
        assert (X.unpack(X.pack(a)) == a).all()
        keys = np.sort(a.astype(np.uint64))
        assert (X.unpack_sorted(X.pack_sorted(keys)) == keys).all()


def test_odd_rows(spark):
    docs = odd_docs(spark)
    got = M.score_documents(docs)
    assert got.count() == docs.count() and got.where("score IS NULL OR isnan(score)").count() == 0
    by = {r["doc_id"]: r["n_tokens"] for r in got.collect()}
    assert by[0] == 1 and by[4] == 5001 and len(ODD_TEXTS) <= got.count()
    assert M.score_documents(docs.limit(0)).count() == 0
