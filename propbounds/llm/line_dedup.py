"""Line dedup with DataFrame functions only.

Lines are exploded and normalised, their keys hashed to 128 bits, and the hashes grouped
with the smallest and the largest document that hold them: a key is shared exactly when
the two differ, so a hot key costs one partial row per task and no distinct set is kept.
The lines of shared keys meet their group again in an equi join salted by document, and the
positions to drop go back to their documents.

Defined results: a null text is one empty line; an empty table gives an empty result; rows
with the same ``doc_id`` count as one document and are each cleaned by the union of the
positions dropped; null ids together count as one document that comes after all others.
Extra columns are kept unless they have the name of a result column, which wins.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from propbounds.llm.texts import BLANKS, ascii_lower, table
from propbounds.plans.scratch import stored

MIN_KEY_CHARS = 10
#: Parts that the lines of one key are dealt into.
SALTS = 8


def line_key(line: Column) -> Column:
    key = F.btrim(line, F.lit(BLANKS))
    # All-ASCII lines take the fast way to the same result.
    return F.when(F.octet_length(key) == F.char_length(key), F.lower(key)).otherwise(ascii_lower(key))


def _lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def dropped_positions(docs: DataFrame, min_chars: int = MIN_KEY_CHARS) -> DataFrame:
    """``(doc_id, _drop ARRAY<INT>)``: the lines whose key an earlier document holds."""
    hashed = stored(
        docs.select("doc_id", F.posexplode(_lines_of(F.col("text"))).alias("_pos", "_line"))
        .where(F.char_length(F.btrim("_line", F.lit(BLANKS))) >= min_chars)
        .select("doc_id", "_pos", F.unhex(F.md5(line_key(F.col("_line")))).alias("_h")),
        "line-keys",
    )
    last = F.max(F.struct(F.col("doc_id").isNull().alias("n"), F.col("doc_id").alias("d")))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("n"), F.col("doc_id").alias("d")))
    shared = (
        hashed.groupBy("_h")
        .agg(first.alias("_first"), last.alias("_last"))
        .where(F.col("_first") != F.col("_last"))
        .select("_h", F.col("_first.d").alias("_keeper"))
        .withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    )
    salt = F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).cast("int")
    return (
        hashed.withColumn("_salt", salt)
        .join(shared, ["_h", "_salt"])
        .where(~F.col("doc_id").eqNullSafe(F.col("_keeper")))
        .groupBy("doc_id")
        .agg(F.sort_array(F.collect_set("_pos")).alias("_drop"))
    )


def _kept_lines(lines: Column, drop: Column) -> Column:
    """Linear in the number of lines: the sorted positions become a mask, then an array."""
    gaps = F.transform(
        drop,
        lambda p, i: F.concat(
            F.repeat(F.lit("0"), p - F.when(i == 0, F.lit(-1)).otherwise(F.get(drop, i - 1)) - 1), F.lit("1")
        ),
    )
    mask = F.split(F.array_join(gaps, ""), "")
    return F.transform(
        F.filter(
            F.arrays_zip(lines.alias("l"), mask.alias("m")),
            lambda x: x["l"].isNotNull() & F.coalesce(x["m"] != "1", F.lit(True)),
        ),
        lambda x: x["l"],
    )


def dedup_lines(docs: DataFrame, min_chars: int = MIN_KEY_CHARS) -> DataFrame:
    """Documents with ``text`` cleaned, and ``n_lines``, ``n_dropped``."""
    taken = {"n_lines", "n_dropped", "_drop", "_lines", "_id"}
    docs = docs.select(*[c for c in docs.columns if c not in taken])
    drops = dropped_positions(docs, min_chars).withColumnRenamed("doc_id", "_id")
    joined = docs.join(drops, docs["doc_id"].eqNullSafe(drops["_id"]), "left").withColumn(
        "_lines", _lines_of(F.col("text"))
    )
    kept = F.array_join(_kept_lines(F.col("_lines"), F.col("_drop")), "\n")
    return (
        joined.withColumn("n_lines", F.size("_lines").cast("long"))
        .withColumn("n_dropped", F.when(F.col("_drop").isNull(), F.lit(0)).otherwise(F.size("_drop")).cast("long"))
        .withColumn(
            "text", F.when(F.col("_drop").isNull(), F.coalesce(F.col("text"), F.lit(""))).otherwise(kept)
        )
        .drop("_drop", "_lines", "_id")
    )


def op7_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


OP7_SQL = r"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents),
keyed AS (
  SELECT doc_id, pos, line,
         translate(regexp_replace(regexp_replace(line, '^[\x20\x09-\x0D]+', ''), '[\x20\x09-\x0D]+$', ''),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM lines),
shared AS (
  SELECT k, min(doc_id) AS keeper FROM keyed WHERE length(k) >= 10
  GROUP BY k HAVING count(DISTINCT doc_id) >= 2),
marked AS (
  SELECT x.doc_id, x.pos, x.line, s.k IS NOT NULL AND x.doc_id <> s.keeper AS gone
  FROM keyed x LEFT JOIN shared s ON x.k = s.k)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
