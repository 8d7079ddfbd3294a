"""Streams of several micro-batches, and streams that bring nothing."""

from propbounds.streaming import events as streams


def _files(spark, folder, batches, schema):
    for rows in batches:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(folder)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)


def test_bounds_after_every_batch(spark, tmp_path):
    one = [("a",), ("b",), ("c",), ("c",)]
    two = [("a",), ("d",), ("d",), ("d",)]
    found = streams.running_bounds(_files(spark, f"{tmp_path}/in", [one, two], "entity string"), "T", "p")
    rows = {r["batch"]: (r["lower"], r["upper"], r["support"]) for r in found.collect()}
    # Counts 1, 1, 2 and then 2, 1, 2, 3.
    assert rows == {0: (1, 2, 3), 1: (1, 3, 4)}


def test_alerts_count_distinct_values_and_speak_once(spark, tmp_path):
    one = [("a", "1"), ("a", "1"), ("b", "1"), ("b", None)]
    two = [("a", "2"), ("b", "1"), ("a", "1")]
    three = [("a", "3"), ("a", "4"), ("b", "2")]
    four = [("a", "5")]
    told = streams.alerts(_files(spark, f"{tmp_path}/in", [one, two, three, four], "entity string, value string"), 2)
    assert [tuple(r) for r in told.collect()] == [("a", 2)]


def test_axioms_of_later_batches_join_earlier_cliques(spark, tmp_path):
    facts = _files(spark, f"{tmp_path}/facts", [[("a", "p", "1"), ("b", "p", "1")], [("c", "p", "2"), ("d", "p", "9")]], "entity string, p string, o string")
    equal = _files(spark, f"{tmp_path}/equal", [[("b", "c")], [("a", "b")]], "a string, b string")
    assert sorted(map(tuple, streams.late_axioms(facts, equal).collect())) == [("a", "p", 2), ("d", "p", 1)]


def test_streams_without_rows(spark, tmp_path):
    import duckdb

    duckdb.sql(f"COPY (SELECT * FROM '/root/testdata/sf0.001/events.parquet' LIMIT 0) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    for name in ("tumbling_user", "running_bounds_user", "alerts_user", "late_axioms_user", "late_rows_user"):
        assert getattr(streams, name)(spark, str(tmp_path)).count() == 0
