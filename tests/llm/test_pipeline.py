import random

from helpers import DOCS
from pyspark.sql import functions as F

import corpus_pipeline as P


def test_stages_in_order_on_a_small_corpus(spark, tmp_path):
    rng = random.Random(0)
    syllables = {"en": ["the", "ing", "and", "her"], "de": ["sch", "ung", "eit", "ich"]}
    rows, i = [], 0
    for lang, parts in syllables.items():
        for _ in range(80):
            words = ["".join(rng.choices(parts, k=rng.randint(1, 3))) for _ in range(rng.randint(60, 120))]
            rows.append((i, " ".join(words), lang, f"s{i % 3}", 0))
            i += 1
            if rng.random() < 0.2:  # a copy, and a near copy
                rows.append((i, " ".join(words), lang, "s0", 0))
                words[5] = "changed"
                rows.append((i + 1, " ".join(words), lang, "s1", 0))
                i += 2
    rows += [(i, "12 34 !!", "en", "s0", 0), (i + 1, None, "en", "s0", 0)]
    path = str(tmp_path / "documents.parquet")
    spark.createDataFrame(rows, DOCS).coalesce(2).write.parquet(path)
    docs = spark.read.parquet(path)
    sizes = []
    for name, stage in P.STAGES[:-1]:
        out = stage(spark, docs, str(tmp_path))
        assert out.columns == docs.columns, name
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        sizes.append(docs.count())
    assert sizes[0] == len(rows) - 2  # only what has no language goes
    assert sizes[2] == 160  # one of each family
    last = P.STAGES[-1][1](spark, docs, str(tmp_path))
    assert last.count() == sizes[3] and last.where(F.size("ids") != F.col("n_pieces")).count() == 0


def test_run(spark):
    out = P.run(spark, "/root/testdata/sf0.001")
    assert out.columns == ["doc_id", "source", "n_pieces", "ids"] and out.count() > 0
