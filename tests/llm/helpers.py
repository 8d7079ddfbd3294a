"""Small document tables with every odd case."""

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, start=0, source="s", lang="en"):
    rows = [(start + i, t, lang, source, None if t is None else len(t)) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


ODD_TEXTS = [None, "", " \n\t ", "a", "word " * 5000, "ünïcödé 日本語 \U0001f600", "A\nb\n\nA", "same text here", "same text here", "\x00 nul"]


def odd_docs(spark):
    """Nulls in every column, empty and long texts, copies, a repeated row and clashing columns."""
    from pyspark.sql import functions as F

    rows = [(i, t, "en", "s", 1) for i, t in enumerate(ODD_TEXTS)]
    rows += [(None, "null id", None, None, None), (7, "same text here", "en", "s", 1), (50, "lone", None, None, None)]
    df = spark.createDataFrame(rows, DOCS)
    for name in ("size", "target", "kept", "digest", "ids", "n_lines", "score", "reps", "member", "_key"):
        df = df.withColumn(name, F.lit("mine"))
    return df
