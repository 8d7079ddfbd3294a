import duckdb
import pytest
from helpers import docs_of, odd_docs
from pyspark.sql import functions as F

from propbounds.llm import mixing
from propbounds.llm.texts import n_words


def water(sizes, weights, budget=1.5, epochs=2):
    """Clamp and pour again until nothing is above its cap."""
    total = budget * sum(sizes.values())
    capped = {}
    while True:
        free = {k: weights[k] for k in sizes if k not in capped}
        rest = total - sum(capped.values())
        share = {k: rest * w / sum(free.values()) for k, w in free.items()}
        over = {k for k, x in share.items() if x > epochs * sizes[k]}
        if not over:
            return {**capped, **share}
        capped |= {k: float(epochs * sizes[k]) for k in over}


@pytest.mark.parametrize("sizes", [{"a": 10, "b": 1000, "c": 300}, {"a": 5, "b": 5, "c": 5, "d": 900, "e": 1}, {"x": 7}])
def test_water_fill_matches_the_loop(spark, sizes):
    src = spark.createDataFrame([(k, v) for k, v in sizes.items()], "source string, source_size long")
    filled = {r["source"]: r["target"] for r in mixing.water_fill(mixing.cyclic_weights(src)).collect()}
    weights = {k: (5, 2, 1)[i % 3] for i, k in enumerate(sorted(sizes))}
    assert filled == pytest.approx(water(sizes, weights))


def test_takes_come_near_targets_and_repeat(spark):
    docs = docs_of(spark, ["w " * (1 + i % 37) for i in range(800)], source="a").unionByName(
        docs_of(spark, ["w " * 9] * 60, start=1000, source="b")
    )
    sizes = docs.select("doc_id", "source", n_words(F.col("text")).alias("size"))
    plan = mixing.plan_mix(sizes)
    took = mixing.repetitions(sizes, plan).withColumn("taken", F.col("size") * F.col("reps"))
    for r in took.groupBy("source").agg(F.sum("taken").alias("t"), F.first("target").alias("w"), F.max("size").alias("m")).collect():
        assert abs(r["t"] - r["w"]) <= r["m"]
    assert took.where("taken > 2 * size").count() == 0
    again = mixing.repetitions(sizes.repartition(7), mixing.plan_mix(sizes.repartition(5)))
    key = lambda df: sorted((r["doc_id"], r["reps"]) for r in df.collect())
    assert key(again) == key(took)


def test_mix_of_odd_rows(spark):
    docs = odd_docs(spark)
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns and mixed.where("size <> 'mine'").count() == 0
    assert mixing.mix(docs.limit(0)).count() == 0


def test_query_equals_sql(spark, tmp_path):
    odd_docs(spark).select("doc_id", "text", "lang", "source", "n_chars").distinct().coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    got = sorted(map(tuple, mixing.op1_mixing(spark, str(tmp_path)).collect()), key=str)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = sorted((tuple(r) for r in con.execute(mixing.OP1_SQL).fetchall()), key=str)
    assert got == want
