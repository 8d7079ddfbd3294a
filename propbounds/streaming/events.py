"""Counts and bounds over a stream of events.

The sources here are files; any source with the same columns will do. Time-zone-free
timestamps become timestamps first, since watermarks need them. Every query ends by itself
(``availableNow``) and returns what its sink table holds.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from propbounds.operators.bounds import filtered
from propbounds.operators.cardinality import histogram
from propbounds.operators.equality import cliques, synth_axioms
from propbounds.plans.scratch import checkpoint_dir, stored
from propbounds.sources.catalog import read_table

_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def _values(raw: DataFrame) -> DataFrame:
    """``(event_id, ts, entity, p, o)``: a property value of a user each."""
    return raw.select(
        "event_id",
        F.col("ts").cast("timestamp").alias("ts"),
        F.concat(F.lit("user/"), F.col("user_id").cast("string")).alias("entity"),
        F.lit("eventType").alias("p"),
        F.col("event_type").alias("o"),
    )


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _values(spark.readStream.schema(_SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir))


def _paths(spark: SparkSession, name: str) -> tuple[str, str]:
    base = f"{checkpoint_dir(spark).rstrip('/')}/stream-{name}-{uuid.uuid4().hex}"
    return f"{base}/out", f"{base}/state"


def _written(spark: SparkSession, path: str, schema) -> DataFrame:
    """What a sink wrote; empty where no batch came."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    if not where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where):
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(path)


def _run(writer, state: str, out: str | None = None) -> None:
    writer.option("checkpointLocation", state).trigger(availableNow=True).start(*([out] if out else [])).awaitTermination()


@contextmanager
def _rocksdb(spark: SparkSession) -> Iterator[None]:
    """The state store that stateful processors need, for the time of a query."""
    name = "spark.sql.streaming.stateStore.providerClass"
    held = spark.conf.get(name, None)
    spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        yield
    finally:
        spark.conf.unset(name) if held is None else spark.conf.set(name, held)


def _to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    spark = stream.sparkSession
    out, state = _paths(spark, name)
    _run(stream.writeStream.outputMode(mode).format("parquet"), state, out)
    return _written(spark, out, stream.schema)


def _epoch(c: str):
    return F.unix_micros(F.col(c)).alias(c.rsplit(".", 1)[-1] + "_us")


def tumbling_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user by day; only closed days are given out."""
    counted = (
        event_stream(spark, sf_dir)
        .withWatermark("ts", "1 hour")
        .groupBy(F.window("ts", "1 day"), "entity")
        .agg(F.count(F.lit(1)).alias("v"))
        .select(_epoch("window.start"), "entity", "v")
    )
    return _to_table(counted, "tumbling")


_CLOSED = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
TUMBLING_SQL = f"""
SELECT epoch_us(date_trunc('day', ts)) AS start_us, concat('user/', user_id) AS entity, count(*) AS v FROM events
GROUP BY 1, 2 HAVING max(date_trunc('day', ts)) + INTERVAL 1 DAY <= {_CLOSED}
"""


def sliding_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user in days that begin every six hours."""
    counted = (
        event_stream(spark, sf_dir)
        .withWatermark("ts", "1 hour")
        .groupBy(F.window("ts", "1 day", "6 hours"), "entity")
        .agg(F.count(F.lit(1)).alias("v"))
        .select(_epoch("window.start"), "entity", "v")
    )
    return _to_table(counted, "sliding")


SLIDING_SQL = f"""
WITH w AS (SELECT time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR AS start, user_id FROM events, range(4) r(k))
SELECT epoch_us(start) AS start_us, concat('user/', user_id) AS entity, count(*) AS v FROM w
WHERE start + INTERVAL 1 DAY <= {_CLOSED} GROUP BY 1, 2
"""


def session_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions: events of a user with gaps under half an hour."""
    counted = (
        event_stream(spark, sf_dir)
        .withWatermark("ts", "1 hour")
        .groupBy(F.session_window("ts", "30 minutes"), "entity")
        .agg(F.count(F.lit(1)).alias("v"))
        .select(_epoch("session_window.start"), "entity", "v")
    )
    return _to_table(counted, "session")


SESSION_SQL = f"""
WITH a AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM a)
SELECT epoch_us(min(ts)) AS start_us, concat('user/', user_id) AS entity, count(*) AS v FROM b
GROUP BY user_id, session HAVING max(ts) + INTERVAL 30 MINUTE <= {_CLOSED}
"""


def dedup_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream as a set of triples: each (entity, property, value) once within the watermark."""
    once = (
        event_stream(spark, sf_dir)
        .withWatermark("ts", "365 days")
        .dropDuplicatesWithinWatermark(["entity", "p", "o"])
        .select("entity", "p", "o")
    )
    return _to_table(once, "dedup")


DEDUP_SQL = "SELECT DISTINCT concat('user/', user_id) AS entity, 'eventType' AS p, event_type AS o FROM events"


class _Steps(StatefulProcessor):
    """Keeps the number of values of an entity and tells each step from one number to the next."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "v long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        was = self.count.get()[0] if self.count.exists() else 0
        now = was + sum(len(pdf) for pdf in rows)
        self.count.update((now,))
        yield pd.DataFrame({"was": [was], "now": [now]})

    def close(self) -> None:
        pass


def running_bounds(stream: DataFrame, type_: str, p: str) -> DataFrame:
    """``(batch, type, p, lower, upper, support, outliers_above)``: bounds on rows an entity after every micro-batch.

    The state store holds a number for each entity. A batch gives only the steps of the entities that it touches; they
    move frequencies of the histogram, which has a row for each distinct count, and bounds come from that. So a batch costs
    what it brings and not what came before. A batch that is repeated overwrites its own rows.
    """
    spark = stream.sparkSession
    out, state = _paths(spark, "bounds")
    moves = "v long, d long, batch int"
    found = "type string, p string, lower long, upper long, support long, outliers_above long, batch int"

    def after(batch: DataFrame, number: int) -> None:
        moved = F.explode(F.array(F.struct(F.col("was").alias("v"), F.lit(-1).alias("d")), F.struct(F.col("now").alias("v"), F.lit(1).alias("d"))))
        steps = batch.select(moved.alias("m")).select("m.*").where("v > 0").groupBy("v").agg(F.sum("d").alias("d"))
        steps.write.mode("overwrite").parquet(f"{out}/moves/batch={number}")
        histo = (
            _written(batch.sparkSession, f"{out}/moves", moves)
            .where(F.col("batch") <= number)
            .groupBy(F.lit(type_).alias("type"), F.lit(p).alias("p"), "v")
            .agg(F.sum("d").alias("freq"))
            .where("freq > 0")
        )
        bounds = filtered(histo).select("type", F.get("properties", 0).alias("p"), "lower", "upper", "support", "outliers_above")
        bounds.write.mode("overwrite").parquet(f"{out}/bounds/batch={number}")

    with _rocksdb(spark):
        steps = stream.groupBy("entity").transformWithStateInPandas(_Steps(), "was long, now long", "Update", "None")
        _run(steps.writeStream.outputMode("update").foreachBatch(after), state)
    return _written(spark, f"{out}/bounds", found)


def running_bounds_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bounds on events a user, as the last micro-batch leaves them."""
    every = running_bounds(event_stream(spark, sf_dir), "User", "event")
    last = every.agg(F.max("batch").alias("batch"))
    return every.join(F.broadcast(last), "batch").select("type", "lower", "upper", "support", "outliers_above")


BOUNDS_SQL = """
WITH c AS (SELECT user_id, count(*) AS v FROM events GROUP BY 1),
q AS (SELECT quantile_cont(v, 0.25) AS q1, quantile_cont(v, 0.75) AS q3 FROM c),
i AS (SELECT q1 - 1.5 * (q3 - q1) AS lo, q3 + 1.5 * (q3 - q1) AS hi FROM q)
SELECT 'User' AS type, min(v) FILTER (WHERE v BETWEEN lo AND hi) AS lower, max(v) FILTER (WHERE v BETWEEN lo AND hi) AS upper,
       count(*) AS support, count(*) FILTER (WHERE v > hi) AS outliers_above FROM c, i
"""

class _Alerts(StatefulProcessor):
    """Keeps the distinct values of an entity up to the maximum and speaks once, when it passes it.

    So the state of an entity has at most as many values as are accepted, and one mark after that.
    """

    def __init__(self, limit: int):
        self.limit = limit

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.values = handle.getListState("values", "value string")
        self.told = handle.getValueState("told", "told boolean")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        fresh = {v for pdf in rows for v in pdf["value"].dropna()}
        if self.told.exists():
            return
        held = {r[0] for r in self.values.get()}
        fresh -= held
        if len(held) + len(fresh) > self.limit:
            self.values.clear()
            self.told.update((True,))
            yield pd.DataFrame({"entity": [key[0]], "limit": [self.limit]})
        elif fresh:
            self.values.appendList([(v,) for v in sorted(fresh)])

    def close(self) -> None:
        pass


def alerts(stream: DataFrame, limit: int) -> DataFrame:
    """Entities of a stream ``(entity, value)`` with more than ``limit`` distinct values, each told once.

    Null values count for nothing. State has no expiry: by the clock it would keep a query that ends by itself from ending.
    """
    with _rocksdb(stream.sparkSession):
        told = stream.groupBy("entity").transformWithStateInPandas(_Alerts(limit), "entity string, limit long", "Update", "None")
        return _to_table_update(told, "alerts")


def alerts_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users who pass the maximum of purchases that is mined from the table as it stands."""
    bought = _values(read_table(spark, sf_dir, "events")).where("o = 'purchase'")
    counts = bought.groupBy(F.lit("User").alias("type"), F.lit("purchase").alias("p"), "entity").agg(F.count_distinct("event_id").alias("v"))
    mined = filtered(stored(histogram(counts), "purchases")).first()
    values = event_stream(spark, sf_dir).where("o = 'purchase'").select("entity", F.col("event_id").cast("string").alias("value"))
    if mined is None or mined["upper"] is None:
        return spark.createDataFrame([], "entity string, limit long")
    return alerts(values, mined["upper"])


def _to_table_update(stream: DataFrame, name: str) -> DataFrame:
    spark = stream.sparkSession
    out, state = _paths(spark, name)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    _run(stream.writeStream.outputMode("update").foreachBatch(keep), state)
    return _written(spark, out, stream.schema).select(*stream.columns)


ALERTS_SQL = """
WITH c AS (SELECT user_id, count(DISTINCT event_id) AS v FROM events WHERE event_type = 'purchase' GROUP BY 1),
q AS (SELECT quantile_cont(v, 0.25) AS q1, quantile_cont(v, 0.75) AS q3 FROM c),
l AS (SELECT max(v) AS "limit" FROM c, q WHERE v BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1))
SELECT concat('user/', user_id) AS entity, "limit" FROM c, l WHERE v > "limit"
"""

#: One event in so many comes only after all others.
LATE_EVERY = 50


def late_rows_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user by day where one event in ``LATE_EVERY`` comes after all others.

    The stream is stopped after the rows in time and started again on its state for those that are late: rows of days
    that the watermark has closed are left out, others still count.
    """
    events = read_table(spark, sf_dir, "events")
    late = F.col("event_id") % LATE_EVERY == 0
    base = _paths(spark, "late-rows")[0]
    source, out, state = f"{base}/in", f"{base}/out", f"{base}/state"
    counted = None
    for number, rows in enumerate((events.where(~F.coalesce(late, F.lit(False))), events.where(late))):
        rows.write.parquet(f"{source}/step={number}")
        counted = (
            _values(spark.readStream.schema(f"{_SCHEMA}, step int").parquet(source))
            .withWatermark("ts", "1 hour")
            .groupBy(F.window("ts", "1 day"), "entity")
            .agg(F.count(F.lit(1)).alias("v"))
            .select(_epoch("window.start"), "entity", "v")
        )
        _run(counted.writeStream.outputMode("append").format("parquet"), state, out)
    return _written(spark, out, counted.schema)


LATE_ROWS_SQL = f"""
WITH w AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events WHERE event_id % {LATE_EVERY} <> 0),
e AS (SELECT date_trunc('day', ts) AS day, user_id FROM events, w
      WHERE event_id % {LATE_EVERY} <> 0 OR date_trunc('day', ts) + INTERVAL 1 DAY > mark)
SELECT epoch_us(day) AS start_us, concat('user/', user_id) AS entity, count(*) AS v FROM e
WHERE day + INTERVAL 1 DAY <= {_CLOSED} GROUP BY 1, 2
"""


def late_axioms(facts: DataFrame, equal: DataFrame) -> DataFrame:
    """``(entity, p, v)`` after two streams: facts ``(entity, p, o)``, and axioms ``(a, b)`` that come when they will.

    Merging changes counts that were right before, so counts are never kept, only sets by raw name. Every batch of
    axioms joins the cliques known before: their members are linked to their representatives, so the axioms
    of earlier batches are not read again.
    """
    spark = facts.sparkSession
    out, state = _paths(spark, "late")

    def keep(batch: DataFrame, number: int) -> None:
        batch.select("entity", "p", "o").distinct().write.mode("overwrite").parquet(f"{out}/sets/batch={number}")

    def join(batch: DataFrame, number: int) -> None:
        known = _cliques_before(batch.sparkSession, f"{out}/cliques", number)
        links = batch.select("a", "b").unionByName(known.where("member <> rep").select(F.col("member").alias("a"), F.col("rep").alias("b")))
        cliques(stored(links.distinct(), "late-axioms")).write.mode("overwrite").parquet(f"{out}/cliques/batch={number}")

    _run(facts.writeStream.foreachBatch(keep), f"{state}/facts")
    _run(equal.writeStream.foreachBatch(join), f"{state}/axioms")
    sets = _written(spark, f"{out}/sets", "entity string, p string, o string, batch int").select("entity", "p", "o").distinct()
    groups = _cliques_before(spark, f"{out}/cliques", None)
    # Both are written tables, so the join broadcasts cliques only if their size allows it.
    merged = sets.join(groups, sets["entity"] == groups["member"], "left").select(
        F.coalesce("rep", "entity").alias("entity"), "p", "o"
    )
    return merged.distinct().groupBy("entity", "p").agg(F.count(F.lit(1)).alias("v"))


def _cliques_before(spark: SparkSession, path: str, number: int | None) -> DataFrame:
    """Cliques as the last batch before ``number`` left them, or the last of all."""
    every = _written(spark, path, "member string, rep string, batch int")
    if number is not None:
        every = every.where(F.col("batch") < number)
    last = every.agg(F.max("batch")).first()[0]
    return every.where(F.col("batch") == F.lit(last)).select("member", "rep")


def late_axioms_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Values a user, where equality between users arrives as a stream of its own after the facts."""
    users = read_table(spark, sf_dir, "events").select(F.col("user_id").alias("k")).where("k IS NOT NULL").distinct()
    source = f"{_paths(spark, 'late-source')[0]}/axioms"
    synth_axioms(users, "k", "user/", "pair").write.parquet(source)
    equal = spark.readStream.schema("a string, b string").option("maxFilesPerTrigger", 8).parquet(source)
    return late_axioms(event_stream(spark, sf_dir), equal)


LATE_SQL = """
WITH k AS (SELECT DISTINCT user_id AS k FROM events),
ax AS (SELECT k AS a, k + 1 AS b FROM k WHERE k % 2 = 0 AND CAST('0x' || substr(md5(concat('0:', k // 2)), 1, 2) AS INT) % 3 = 0),
m AS (SELECT concat('user/', a) AS x, concat('user/', b) AS y FROM ax),
r AS (SELECT x AS member, least(x, y) AS rep FROM m UNION SELECT y, least(x, y) FROM m),
s AS (SELECT DISTINCT coalesce(rep, concat('user/', user_id)) AS entity, event_type AS o FROM events
      LEFT JOIN r ON member = concat('user/', user_id))
SELECT entity, 'eventType' AS p, count(*) AS v FROM s GROUP BY entity
"""
