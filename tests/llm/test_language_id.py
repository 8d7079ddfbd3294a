import random

from helpers import docs_of, odd_docs

from propbounds.llm import language_id as L

SYLLABLES = {"aa": ["ka", "to", "mi", "re", "su"], "bb": ["sch", "ung", "eit", "ver", "ich"], "cc": ["eau", "oir", "que", "ent", "ment"]}


def sentences(lang, n, seed):
    rng = random.Random(f"{lang}{seed}")
    return [" ".join("".join(rng.choices(SYLLABLES[lang], k=rng.randint(1, 3))) for _ in range(rng.randint(8, 80))) for _ in range(n)]


def corpus(spark, n=60):
    out = None
    for k, lang in enumerate(SYLLABLES):
        one = docs_of(spark, sentences(lang, n, 1), start=1000 * k, lang=lang)
        out = one if out is None else out.unionByName(one)
    return out


def test_held_out_accuracy(spark):
    docs = corpus(spark)
    found = L.identify(docs, L.train(docs)).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert found.count() > 20
    assert found.where("lang = lang_pred").count() >= 0.98 * found.count()
    assert found.where("score < 0 OR score > 1").count() == 0


def test_training_leaves_held_out_documents_alone(spark):
    docs = corpus(spark, 20)
    poisoned = docs.selectExpr(
        "doc_id", "CASE WHEN pmod(crc32(CAST(CAST(doc_id AS STRING) AS BINARY)), 4) = 2 THEN 'zzz zzz' ELSE text END AS text", "lang"
    )
    assert L.train(poisoned) == L.train(docs.select("doc_id", "text", "lang"))


def test_words_are_letters_and_their_marks():
    import unicodedata

    def direct(text):
        out, open_ = [], False
        for c in text:
            kind = unicodedata.category(c)[0]
            if kind == "L" and open_ or kind == "M" and open_:
                out[-1] += c
            elif kind == "L":
                out.append(c)
            open_ = kind == "L" or (kind == "M" and open_)
        return out

    rng = random.Random(4)
    signs = "abz AZ09_½²ⅷ٣éßñ\u0301\u0915\u093f\u094d日本\U0001d7d8\U00010400\U000e0100-.\n"
    for _ in range(500):
        text = "".join(rng.choices(signs, k=rng.randint(0, 20)))
        assert L.words_of(text) == direct(text)
    every = " ".join(map(chr, [c for c in range(0x11000) if not 0xD800 <= c < 0xE000]))
    assert L.words_of(every) == direct(every)
    model = L.CompressionClassifier({"x": b" alpha beta ", "y": b" gamma delta "})
    assert all(model.classify(t)[0] == "und" for t in ("½ ²", "\u0301", "12_", "Ⅷ"))


def plain_bytes(content, langs, text):
    """Sizes as the definition has them, one block after the other, with a compressor of its own."""
    import zstandard as zstd

    letters = L.letters_of(text)
    out = []
    for k in langs:
        params = zstd.ZstdCompressionParameters.from_level(
            L.LEVEL, write_content_size=0, write_checksum=0, write_dict_id=0, format=zstd.FORMAT_ZSTD1_MAGICLESS
        )
        held = zstd.ZstdCompressionDict(content[k], dict_type=zstd.DICT_TYPE_RAWCONTENT)
        size = lambda b: len(zstd.ZstdCompressor(dict_data=held, compression_params=params).compress(b))  # noqa: B023, E731
        if len(letters) >= L.SHORT_BYTES:
            out.append(sum(size(letters[i : i + L.BLOCK_BYTES]) for i in range(0, len(letters), L.BLOCK_BYTES)))
        else:
            step = max(1, (len(content[k]) - L.CARRIER_BYTES) // L.CARRIERS)
            carriers = [content[k][i * step : i * step + L.CARRIER_BYTES] for i in range(L.CARRIERS)]
            out.append(sum(size(c + letters) - size(c) for c in carriers))
    return out


def test_query_against_plain_sizes_and_labels_on_the_given_table(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    content = L.train(docs)
    langs = sorted(content)
    found = {r["doc_id"]: r for r in L.op2_language_id(spark, sf).collect()}
    rows = docs.collect()
    assert len(found) == len(rows)
    right = held = 0
    for n, r in enumerate(rows):
        got = found[r["doc_id"]]
        if not r["text"] or not L.letters_of(r["text"]):
            assert got["lang_pred"] == "und"
            continue
        if n % 5 == 0:
            sizes = plain_bytes(content, langs, r["text"])
            assert got["lang_pred"] == langs[sizes.index(min(sizes))]
        if got["held_out"] and r["lang"] is not None:
            held += 1
            right += got["lang_pred"] == r["lang"]
    assert held > 100 and right >= 0.97 * held


def test_repeated_and_null_ids_are_all_read(spark):
    docs = corpus(spark, 20).selectExpr("CAST(NULL AS LONG) AS doc_id", "text", "lang", "text AS lang_pred", "1 AS score")
    assert sorted(L.train(docs)) == sorted(SYLLABLES)
    found = L.identify(docs.unionByName(docs), L.train(docs))
    assert found.count() == 120 and found.columns[0] == "doc_id"


def test_odd_rows(spark):
    docs = odd_docs(spark)
    content = L.train(corpus(spark, 20))
    found = L.identify(docs, content)
    by = {(r["doc_id"], r["lang_pred"]) for r in found.collect()}
    assert {(0, "und"), (1, "und"), (2, "und")} <= by and found.count() == docs.count()
    assert {r["lang_pred"] for r in L.identify(docs, {}).collect()} == {"und"}
    assert L.identify(docs.limit(0), content).count() == 0


def test_a_tie_is_rejected():
    same = L.letters_of("alpha beta gamma delta " * 50)
    model = L.CompressionClassifier({"x": same, "y": same})
    lang, _, margin, rejected = model.classify("alpha beta")
    assert (lang, margin, rejected) == ("x", 0.0, True)


def test_long_text_is_read_to_its_end():
    model = L.CompressionClassifier({k: L.letters_of(" ".join(sentences(k, 40, 2))) for k in SYLLABLES})
    short, long = " ".join(sentences("aa", 2, 3)), " ".join(sentences("bb", 400, 3))
    assert model.classify(short)[0] == "aa" and model.classify(short + " " + long)[0] == "bb"


def test_stage_keeps_clean_documents(spark):
    docs = corpus(spark, 20)
    kept = L.accepted(docs.unionByName(docs_of(spark, ["12345 !!", None], start=9000)))
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.select("doc_id").collect()} == {r["doc_id"] for r in docs.select("doc_id").collect()}
