import random

import numpy as np
import pytest
from helpers import ODD_TEXTS, docs_of, odd_docs
from hypothesis import given, settings
from hypothesis import strategies as st

from propbounds.llm import sentence_pieces as S
from propbounds.llm import token_counts as T

ALPHABET = "abcdeé日 \n\t.,!'01s\U0001f600"


@pytest.fixture(scope="module")
def tokenizer():
    t = T.load_tokenizer()
    t.encode_special_tokens = True
    return t


@settings(max_examples=60, deadline=None)
@given(text=st.text(alphabet=ALPHABET, min_size=1, max_size=300), chunk=st.integers(20, 120), overlap=st.integers(1, 30))
def test_spliced_chunks_equal_the_whole(tokenizer, text, chunk, overlap):
    want = tokenizer.encode(text, add_special_tokens=False).ids
    assert T.encode_huge(tokenizer, text, chunk, overlap) == want


def test_overlaps_widen_over_one_long_word(tokenizer):
    for text in ("a" * 3000 + " b", " " * 2000 + "x", "we'll " * 300, "<|endoftext|>" * 200):
        assert T.encode_huge(tokenizer, text, 256, 16) == tokenizer.encode(text, add_special_tokens=False).ids


def test_counter_equals_library(tokenizer):
    rng = random.Random(2)
    texts = ["".join(rng.choice(ALPHABET + "\xa0\x1c") for _ in range(rng.randint(0, 90))) for _ in range(1500)]
    texts += ["", " ", "  a", "a  ", "\n\n a", "a\tb  c", "long " * 20_000]
    counted = T.Counter(tokenizer)(texts)
    assert counted == [len(e) for e in tokenizer.encode_batch(texts, add_special_tokens=False)]


def test_token_counts_of_odd_rows(spark, tokenizer):
    docs = odd_docs(spark)
    got = {r["doc_id"]: (r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in T.token_counts(docs).collect()}
    for i, t in enumerate(ODD_TEXTS):
        n = len(tokenizer.encode(t or "", add_special_tokens=False).ids)
        assert got[i] == (len((t or "").encode()), n, n > 1024)
    assert T.token_counts(docs.limit(0)).count() == 0


SPECIAL = "<|endoftext|>"


def with_specials(rng, n):
    parts = [SPECIAL, SPECIAL, "<|endof", "text|>", "|>", "<|", " ", "\n", "!!", "ab", "é", "  c", "\t"]
    return "".join(rng.choice(parts) for _ in range(n))


def test_special_strings_are_counted_as_by_default(spark):
    plain = T.load_tokenizer()
    assert not plain.encode_special_tokens
    rng = random.Random(4)
    texts = [f"Hello {SPECIAL} world", SPECIAL, f"a\n\n {SPECIAL}  b", SPECIAL * 1000, SPECIAL * 1025]
    texts += [with_specials(rng, rng.randint(1, 40)) for _ in range(300)] + [with_specials(rng, 20_000)]
    want = [len(plain.encode(t, add_special_tokens=False).ids) for t in texts]
    rows = T.token_counts(docs_of(spark, texts)).collect()
    assert {r["doc_id"]: (r["n_tokens"], r["over_limit"]) for r in rows} == {i: (n, n > 1024) for i, n in enumerate(want)}
    assert want[0] == 4 and want[3:5] == [1000, 1025]


def test_chunks_never_end_inside_a_special_string():
    plain = T.load_tokenizer()
    rng = random.Random(6)
    for _ in range(150):
        text = with_specials(rng, rng.randint(20, 80))
        for chunk, overlap, guard in ((rng.randint(20, 90), rng.randint(1, 30), 16), (rng.randint(20, 90), rng.randint(1, 30), 1)):
            assert T.encode_huge(plain, text, chunk, overlap, guard) == plain.encode(text, add_special_tokens=False).ids


def test_added_tokens_that_reach_over_blanks():
    from tokenizers import AddedToken

    wide = T.load_tokenizer()
    wide.add_tokens([AddedToken("<sep>", lstrip=True, rstrip=True), AddedToken("new line")])
    texts = ["a  <sep>  b", "a new line b", "a\n\n<sep>\n b new  line", "new line" * 3]
    assert T.Counter(wide)(texts) == [len(wide.encode(t, add_special_tokens=False).ids) for t in texts]


@pytest.fixture(scope="module")
def library():
    from propbounds import _tokenizer_assets
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(S.MODEL))


@settings(max_examples=80, deadline=None)
@given(text=st.text(alphabet=ALPHABET + "thernig", max_size=200))
def test_ids_equal_the_library_and_round_trip(library, text):
    coder = S.encoder()
    ids = coder.encode(text)
    assert ids.tolist() == library.encode(text)
    assert coder.decode(ids) == text


def test_streaming_window_stays_small_and_agrees(library):
    rng = random.Random(1)
    model = S.encoder().m
    for text in ("x" * 500, "ab" * 300, "".join(rng.choice("internationalize") for _ in range(800))):
        viterbi = S.StreamingViterbi(model)
        pieces = []
        for c in S.MARK + text:
            pieces += viterbi.push(c)
        pieces += viterbi.finish()
        assert [model.ids[p] for p in pieces] == library.encode(text)
        assert viterbi.peak <= 20 * model.longest


def brute_unigram(pieces, text):
    best = [(0.0, [])] + [None] * len(text)
    for j in range(1, len(text) + 1):
        for i in range(j):
            if best[i] is not None and text[i:j] in pieces:
                w = best[i][0] + pieces[text[i:j]]
                if best[j] is None or w > best[j][0]:
                    best[j] = (w, best[i][1] + [text[i:j]])
    return best[-1]


def test_unigram_models_take_the_heaviest_path():
    rng = random.Random(5)
    weights = {c: -rng.uniform(3, 6) for c in "abc"} | {
        "".join(rng.choice("abc") for _ in range(k)): -rng.uniform(2, 9) for k in (2, 2, 2, 3, 3, 4, 4)
    }
    ids = {p: i for i, p in enumerate(weights)}
    model = S.PieceModel(ids, list(weights.values()), [], True, len(ids))
    for _ in range(40):
        text = "".join(rng.choice("abc") for _ in range(rng.randint(1, 120)))
        viterbi = S.StreamingViterbi(model)
        pieces = viterbi.push(text) + viterbi.finish()
        assert "".join(pieces) == text
        assert sum(weights[p] for p in pieces) == pytest.approx(brute_unigram(weights, text)[0])


def test_pieces_of_odd_rows(spark, library):
    docs = odd_docs(spark)
    encoded = S.encode_documents(docs)
    got = {r["doc_id"]: list(r["ids"]) for r in encoded.collect()}
    for i, t in enumerate(ODD_TEXTS):
        assert got[i] == library.encode(t or "")
    back = {r["doc_id"]: r["decoded"] for r in S.decode_documents(encoded).collect()}
    assert all(back[i] == (t or "") for i, t in enumerate(ODD_TEXTS))
    assert S.piece_digests(docs).where("NOT round_trip").count() == 0
    assert S.encode_documents(docs.limit(0)).count() == 0
    assert np.zeros(0).size == len(S.encoder().encode(""))
