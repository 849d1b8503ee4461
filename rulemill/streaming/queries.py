"""Structured Streaming over events, each run with AvailableNow so that its end can be compared with the batch result."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulemill.session import delete, scratch_path
from rulemill.sources.views import table

QUERIES: dict = {}
ORACLE: dict[str, str] = {}
SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
BASKET_GAP = "30 minutes"


def add(name: str, sql: str):
    def put(f):
        QUERIES[f"stream_{name}"], ORACLE[f"stream_{name}"] = f, sql
        return f

    return put


def source(s: SparkSession, d: str) -> DataFrame:
    """events as a stream of files with a fixed schema, ts with a time zone, as watermarks ask for."""
    rows = s.readStream.schema(SCHEMA).parquet(f"{d}/events.parque[t]")  # a pattern, since a stream's plain path must be a folder
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def finish(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end of what is available and return what the sink holds, which is Parquet. Complete results are written whole by each batch, by the tasks, and the last one stays."""
    s, path = df.sparkSession, scratch_path(df.sparkSession, "stream")
    if mode == "complete":
        held: list[str] = []

        def replace(batch: DataFrame, batch_id: int) -> None:
            now = f"{path}/batch-{batch_id}"
            batch.write.mode("overwrite").parquet(now)
            for old in held:
                if old != now:
                    delete(s, old)
            held[:] = [now]

        writer = df.writeStream.outputMode(mode).foreachBatch(replace)
        writer.option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start().awaitTermination()
        delete(s, f"{path}-checkpoint")
        return s.read.schema(df.schema).parquet(*held) if held else s.createDataFrame([], df.schema)
    df.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema(df.schema).parquet(path)


def _micros(c: str):
    return F.unix_micros(c)


@add("tumbling", "SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01')) AS w, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _(s, d):
    rows = source(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day"), "event_type").count()
    return finish(rows, "complete").select(_micros("window.start").alias("w"), "event_type", F.col("count").alias("n"))


@add("sliding", "SELECT epoch_us(time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '1970-01-01')) - h * 43200000000 AS w, count(*) AS n FROM events, (VALUES (0), (1)) v(h) GROUP BY 1")
def _(s, d):
    rows = source(s, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "24 hours", "12 hours")).count()
    return finish(rows, "complete").select(_micros("window.start").alias("w"), F.col("count").alias("n"))


_SESSIONS = """WITH g AS (SELECT user_id, ts, sum(CASE WHEN ts > p + INTERVAL 30 MINUTE OR p IS NULL THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS k
  FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events)) SELECT user_id, epoch_us(min(ts)) AS t, count(*) AS n FROM g GROUP BY user_id, k"""


@add("session", _SESSIONS)
def _(s, d):
    """A session of a user is a basket."""
    rows = source(s, d).withWatermark("ts", "1 day").groupBy(F.session_window("ts", BASKET_GAP), "user_id").count()
    return finish(rows, "complete").select("user_id", _micros("session_window.start").alias("t"), F.col("count").alias("n"))


@add("dedup", "SELECT DISTINCT user_id, event_type, epoch_us(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01')) AS w FROM events")
def _(s, d):
    """First events of a kind by user and day: the state of a day goes when the watermark has passed it."""
    rows = source(s, d).withWatermark("ts", "1 day").select(F.window("ts", "1 day").alias("day"), "user_id", "event_type")
    return finish(rows.dropDuplicates(["user_id", "event_type", "day"]).select("user_id", "event_type", _micros("day.start").alias("w")))


@add("static_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def _(s, d):
    c = table(s, d, "customer").select("c_custkey", "c_mktsegment")
    return finish(source(s, d).join(c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@add("interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def _(s, d):
    a = source(s, d).where("event_type = 'view'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("t0")).withWatermark("t0", "1 day")
    b = source(s, d).where("event_type = 'purchase'").select(F.col("event_id").alias("b"), "user_id", "ts").withWatermark("ts", "1 day")
    return finish(a.join(b, F.expr("u = user_id AND ts > t0 AND ts <= t0 + INTERVAL 1 HOUR")).select("a", "b"))


def add_pairs(batch: DataFrame, batch_id: int, path: str) -> None:
    """Counts the pairs of items that baskets gain by a batch (tid, item). Baskets may span batches: what earlier ones brought is stored by batch, and a pair
    counts where at least one of its items is new. A batch that is run again replaces what it wrote."""
    spark = batch.sparkSession
    before = spark.read.schema("tid bigint, item string, batch bigint").parquet(f"{path}/baskets").where(F.col("batch") < batch_id).select("tid", "item")
    fresh = batch.select("tid", "item").dropna().distinct().join(before, ["tid", "item"], "left_anti")
    fresh.write.mode("overwrite").parquet(f"{path}/baskets/batch={batch_id}")
    fresh = spark.read.schema("tid bigint, item string").parquet(f"{path}/baskets/batch={batch_id}")
    every = fresh.withColumn("new", F.lit(True)).unionByName(before.join(fresh.select("tid").distinct(), "tid", "left_semi").withColumn("new", F.lit(False)))
    a, b = every.select("tid", F.col("item").alias("i1"), F.col("new").alias("n1")), every.select("tid", F.col("item").alias("i2"), F.col("new").alias("n2"))
    pairs = a.join(b, "tid").where("i1 < i2 AND (n1 OR n2)")
    pairs.groupBy("i1", "i2").agg(F.count("*").alias("cnt")).write.mode("overwrite").parquet(f"{path}/pairs/batch={batch_id}")


@add("incremental_pairs", "WITH b AS (SELECT DISTINCT user_id AS tid, event_type AS item FROM events) SELECT a.item AS i1, c.item AS i2, count(*) AS cnt FROM b a JOIN b c ON a.tid = c.tid AND a.item < c.item GROUP BY 1, 2")
def _(s, d):
    """Events in five files by time, a batch for each, so that users' baskets span batches; thresholds apply when the counts are read."""
    path = scratch_path(s, "pair-counts")
    events = table(s, d, "events").select(F.col("user_id").alias("tid"), F.col("event_type").alias("item"), "ts")
    events.repartitionByRange(5, "ts").write.parquet(f"{path}/in")
    s.createDataFrame([], "tid bigint, item string").write.parquet(f"{path}/baskets/batch=-1")
    stream = s.readStream.schema("tid bigint, item string").option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    query = stream.writeStream.foreachBatch(lambda batch, batch_id: add_pairs(batch, batch_id, path))
    query.option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema("i1 string, i2 string, cnt bigint, batch bigint").parquet(f"{path}/pairs").groupBy("i1", "i2").agg(F.sum("cnt").alias("cnt"))


@add("stateful", "SELECT user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS items FROM events GROUP BY 1")
def _(s, d):
    """An open basket for each user: the items seen so far are the state, and each batch emits the basket as it stands."""

    def grow(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen = set(state.get[0].split(",")) if state.exists else set()
        for f in frames:
            seen |= set(f["event_type"])
        state.update((",".join(sorted(seen)),))
        yield pd.DataFrame({"user_id": [key[0]], "items": [",".join(sorted(seen))]})

    rows = source(s, d).select("user_id", "event_type").groupBy("user_id").applyInPandasWithState(grow, "user_id bigint, items string", "items string", "update", "NoTimeout")
    name = f"stream_{uuid.uuid4().hex}"
    rows.writeStream.outputMode("update").format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
    return s.table(name).groupBy("user_id").agg(F.max_by("items", F.length("items")).alias("items"))


_LATE = "SELECT count(*) AS n FROM events WHERE epoch_us(ts) <= (SELECT epoch_ms(max(ts)) - 172800000 FROM events) * 1000"


@add("late", _LATE)
def _(s, d):
    """Rows that come after the watermark has passed them: a second delivery of all rows, of which the stream reports how many it dropped as late."""
    folder, path = scratch_path(s, "late"), scratch_path(s, "late-out")
    rows = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    schema, dropped = rows.schema, 0
    for delivery in (1, 2):
        rows.write.parquet(f"{folder}/{delivery}")
        kept = s.readStream.schema(schema).parquet(f"{folder}/*").withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id")
        query = kept.writeStream.outputMode("append").format("parquet").option("path", path).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()
        query.awaitTermination()
        dropped = sum(o.numRowsDroppedByWatermark for p in query.recentProgress for o in p.stateOperators)
    return s.createDataFrame([(dropped,)], "n bigint")
