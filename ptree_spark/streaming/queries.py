"""Streams of records: windows, watermarks, dedup, state and joins with tables; each runs what is available and gives its rows."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark import api, fixtures
from ptree_spark.shipping import fresh_path, ship

Q: dict = {}
SQL: dict[str, str] = {}
SCHEMA = "event_id long, ts string, user_id long, event_type string, value double, props string"


def op(sql: str | None = None):
    def put(fn):
        Q[f"op_stream_{fn.__name__}"] = fn
        if sql is not None:
            SQL[f"op_stream_{fn.__name__}"] = sql
        return fn

    return put


def event_stream(spark: SparkSession, sf: str) -> DataFrame:
    """Events through the engine's own stream of files."""
    api.install(spark)
    d = spark.readStream.format("ptree_json").schema(SCHEMA).option("path", fixtures.document(spark, sf, "events.d")).option("queries", "[*]").option("format", "lines").load()
    return d.withColumn("ts", F.col("ts").cast("timestamp"))


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All rows the stream gives for what is there now, written as Parquet; of mode complete the last batch has them all."""
    spark = stream.sparkSession
    state = fresh_path(spark, "stream-state")
    w = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", state)
    out = fresh_path(spark, "stream-out")
    if mode == "append":
        w.format("parquet").option("path", out).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    batches: list[int] = []

    def put(d: DataFrame, i: int) -> None:
        d.write.mode("overwrite").parquet(f"{out}/batch={i}")  # a batch that is run again replaces its own rows
        batches.append(i)

    w.foreachBatch(put).start().awaitTermination()
    if not batches:
        return spark.createDataFrame([], stream.schema)
    last = max(batches)
    return spark.read.schema(stream.schema).parquet(*[f"{out}/batch={i}" for i in ([last] if mode == "complete" else sorted(set(batches)))])


_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d')"


@op(f"SELECT {_DAY} AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling(spark, sf):
    s = event_stream(spark, sf).withWatermark("ts", "400 days").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return finished(s, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@op("SELECT strftime(date_trunc('day', ts) - INTERVAL 1 DAY * k, '%Y-%m-%d') AS day, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1")
def sliding(spark, sf):
    s = event_stream(spark, sf).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n"))
    return finished(s, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


@op("""WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS b FROM events),
s AS (SELECT user_id, sum(b) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e) SELECT user_id, count(DISTINCT g) AS sessions, count(*) AS n FROM s GROUP BY user_id""")
def session(spark, sf):
    s = event_stream(spark, sf).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("n"))
    d = finished(s, "complete")
    return d.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


@op("""WITH d AS (SELECT ts, date_trunc('day', (SELECT max(ts) FROM events)) - INTERVAL 10 DAY AS since FROM events)
SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n FROM d WHERE ts >= since GROUP BY 1""")
def late(spark, sf):
    """The events of ten days come first and those of the last day second, which moves the watermark; the earlier ones come third, days
    behind it, and are dropped."""
    api.install(spark)
    folder, state, out = (fresh_path(spark, n) for n in ("late-in", "stream-state", "stream-out"))
    e = spark.read.parquet(f"{sf}/events.parquet")
    last = e.agg(F.max(F.to_date("ts")).alias("d")).first().d
    age = F.datediff(F.lit(last), F.to_date("ts"))
    rows = e.select("event_id", F.date_format("ts", "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("ts"), F.when(age > 10, 2).when(age > 0, 0).otherwise(1).alias("run"))
    for run in range(3):
        rows.where(F.col("run") == run).select("event_id", "ts").coalesce(1).write.mode("append").json(folder)
        s = spark.readStream.format("ptree_json").schema("event_id long, ts string").options(path=folder, queries="[*]", format="lines").load()
        s = s.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
        s.writeStream.outputMode("update").foreachBatch(lambda d, i: d.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n").write.mode("append").parquet(out)).trigger(availableNow=True).option("checkpointLocation", state).start().awaitTermination()
    return spark.read.schema("day string, n long").parquet(out).groupBy("day").agg(F.max("n").alias("n"))


@op("""SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM events""")
def late_file(spark, sf):
    """Files that come in three runs, the second one stamped long before the first: every row once."""
    import os

    api.install(spark)
    folder, state, out = (fresh_path(spark, n) for n in ("files-in", "stream-state", "stream-out"))
    here = folder.removeprefix("file://")
    e = spark.read.parquet(f"{sf}/events.parquet")
    for k in range(3):
        before = set(os.listdir(here)) if k else set()
        e.where(F.col("event_id") % 3 == k).select("event_id").coalesce(2).write.mode("append").json(folder)
        if k == 1:
            for name in set(os.listdir(here)) - before:
                os.utime(os.path.join(here, name), (1_000_000, 1_000_000))
        s = spark.readStream.format("ptree_json").schema("event_id long").options(path=folder, queries="[*]", format="lines").load()
        s.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("event_id long").parquet(out).agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))


@op("SELECT count(DISTINCT (user_id, event_type)) AS n FROM events")
def dedup(spark, sf):
    s = event_stream(spark, sf).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return finished(s.select("user_id", "event_type")).agg(F.count("*").alias("n"))


@op("SELECT user_id, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY user_id")
def stateful(spark, sf):
    """Own state for each user, carried from batch to batch."""
    ship(spark)

    def step(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n, total = n + len(f), total + float(f["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    s = event_stream(spark, sf).groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, total double", "n long, total double", "update", "NoTimeout")
    d = finished(s, "update")
    return d.groupBy("user_id").agg(F.max("n").alias("n"), F.round(F.max_by("total", "n"), 2).alias("total"))


@op("SELECT c_mktsegment AS segment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def static_join(spark, sf):
    c = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_mktsegment")
    s = event_stream(spark, sf).join(c, F.col("user_id") == F.col("c_custkey")).select(F.col("c_mktsegment").alias("segment"))
    return finished(s).groupBy("segment").agg(F.count("*").alias("n"))


@op("SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def foreach_batch(spark, sf):
    """Each batch is written by a function of its own."""
    out = fresh_path(spark, "batches")
    state = fresh_path(spark, "stream-state")
    q = event_stream(spark, sf).writeStream.foreachBatch(lambda d, i: d.select("event_type").write.mode("overwrite").parquet(f"{out}/batch={i}")).trigger(availableNow=True).option("checkpointLocation", state).start()
    q.awaitTermination()
    return spark.read.schema("event_type string").parquet(f"{out}/*").groupBy("event_type").agg(F.count("*").alias("n"))
