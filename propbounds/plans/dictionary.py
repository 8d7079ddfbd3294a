"""Dictionary form of triples: terms as numbers.

Ids are hashes of the whole term, so that both sides can be encoded without a join and equal
terms of different loads meet. A collision is found when the dictionary is built: two
different terms under one id stop the encoding.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _id(value: Column, kind: Column, datatype: Column, lang: Column) -> Column:
    return F.xxhash64(value, kind, F.coalesce(datatype, F.lit("")), F.coalesce(lang, F.lit("")))


def encode(triples: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``(ENCODED(s, p, o, o_entity), DICT(id, term, kind, datatype, lang))``."""
    none = F.lit(None).cast("string")
    s = _id(F.col("s"), F.col("s_kind"), none, none)
    p = _id(F.col("p"), F.lit("predicate"), none, none)
    o = _id(F.col("o"), F.col("o_kind"), F.col("o_datatype"), F.col("o_lang"))
    encoded = triples.select(s.alias("s"), p.alias("p"), o.alias("o"), (F.col("o_kind") != "literal").alias("o_entity"))
    terms = triples.select(
        F.explode(
            F.array(
                F.struct(s.alias("id"), F.col("s").alias("term"), F.col("s_kind").alias("kind"), none.alias("datatype"), none.alias("lang")),
                F.struct(p.alias("id"), F.col("p").alias("term"), F.lit("predicate").alias("kind"), none.alias("datatype"), none.alias("lang")),
                F.struct(o.alias("id"), F.col("o").alias("term"), F.col("o_kind").alias("kind"), F.col("o_datatype").alias("datatype"), F.col("o_lang").alias("lang")),
            )
        ).alias("t")
    ).select("t.*").distinct()
    one = F.count(F.lit(1)).over(_by_id())
    checked = terms.withColumn("_n", one).withColumn(
        "id", F.when(F.col("_n") > 1, F.raise_error(F.lit("two terms share an id"))).otherwise(F.col("id"))
    )
    return encoded, checked.drop("_n")


def _by_id():
    from pyspark.sql import Window

    return Window.partitionBy("id")


def decode(encoded: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Triples again."""
    d = dictionary
    s = d.select(F.col("id").alias("s"), F.col("term").alias("s_term"), F.col("kind").alias("s_kind"))
    p = d.where("kind = 'predicate'").select(F.col("id").alias("p"), F.col("term").alias("p_term"))
    o = d.select(
        F.col("id").alias("o"), F.col("term").alias("o_term"), F.col("kind").alias("o_kind"),
        F.col("datatype").alias("o_datatype"), F.col("lang").alias("o_lang"),
    )
    return encoded.join(o, "o").join(s, "s").join(p, "p").select(
        F.col("s_term").alias("s"), F.col("p_term").alias("p"), F.col("o_term").alias("o"),
        "s_kind", "o_kind", "o_datatype", "o_lang",
    )
