"""Contracts over streams: file streams run to their end and read from a sink."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.functions.times import instant
from contractflow.sources.io import shared_folder, table

QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = (f, sql)
        return f

    return add


def stream(spark: SparkSession, sf_dir: str, name: str = "events") -> DataFrame:
    """The table's files as a stream; times are cast, as watermarks need zoned ones."""
    schema = table(spark, sf_dir, name).schema
    df = spark.readStream.schema(schema).parquet(f"{sf_dir}/{name}.parquet*")
    return df.withColumn("ts", instant("ts")) if "ts" in df.columns else df


def finished(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all there is and read what it wrote."""
    spark = df.sparkSession
    place = shared_folder(spark, f"stream-{uuid.uuid4().hex}")
    if mode == "append":
        df.writeStream.format("parquet").option("path", f"{place}/out").option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{place}/out")

    def keep(batch: DataFrame, number: int) -> None:
        """Each batch holds the whole result so far, or the rows that changed, written as files of its own."""
        batch.write.mode("overwrite").parquet(f"{place}/out/batch={number}")

    df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start().awaitTermination()
    written = spark.read.schema(df.schema.add("batch", "long")).parquet(f"{place}/out")
    if mode == "complete":
        written = written.where(F.col("batch") == written.agg(F.max("batch")).first()[0])
    return written.drop("batch")


query("stream_map", "SELECT event_id, user_id FROM events WHERE event_type = 'click'")(lambda s, d: finished(stream(s, d).where("event_type = 'click'").select("event_id", "user_id")))


@query("stream_tumbling", "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _tumbling(s, d):
    w = stream(s, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return finished(w.select(F.col("w.start").cast("long").alias("day"), "event_type", "n"), "complete")


@query("stream_sliding", "SELECT h * 43200 AS start, count(*) AS n FROM (SELECT unnest([floor(epoch(ts) / 43200)::BIGINT, floor(epoch(ts) / 43200)::BIGINT - 1]) AS h FROM events) GROUP BY 1")
def _sliding(s, d):
    w = stream(s, d).groupBy(F.window("ts", "1 day", "12 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return finished(w.select(F.col("w.start").cast("long").alias("start"), "n"), "complete")


@query("stream_static_match", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def _static(s, d):
    return finished(stream(s, d).join(table(s, d, "customer").select("c_custkey", "c_mktsegment"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@query("stream_dedup", "SELECT DISTINCT user_id, event_type, CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS day FROM events")
def _dedup(s, d):
    """Once a day: the day is a key with a watermark, so what is remembered of days gone by is let go."""
    days = stream(s, d).select("user_id", "event_type", F.date_trunc("day", "ts").alias("day")).withWatermark("day", "2 days")
    return finished(days.dropDuplicates(["user_id", "event_type", "day"]).withColumn("day", F.col("day").cast("long")))


@query("stream_foreach_batch", """SELECT l_orderkey, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_custkey % 10 = 3 GROUP BY 1""")
def _foreach(s, d):
    """Partial sums of each batch are kept; their sum is the answer so far."""
    place = shared_folder(s, f"stream-{uuid.uuid4().hex}")
    orders = table(s, d, "orders").where("o_custkey % 10 = 3").select("o_orderkey")

    def keep(batch: DataFrame, number: int) -> None:
        part = batch.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_orderkey").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).alias("part"))
        part.write.mode("overwrite").parquet(f"{place}/out/batch={number}")

    lines = s.readStream.schema(table(s, d, "lineitem").schema).parquet(f"{d}/lineitem.parquet*")
    lines.writeStream.foreachBatch(keep).option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start().awaitTermination()
    return s.read.parquet(f"{place}/out").groupBy("l_orderkey").agg(F.sum("part").cast("double").alias("revenue"))


@query("stream_session", """SELECT user_id, min(t) AS start, count(*) AS n FROM (SELECT user_id, t, sum(fresh) OVER (PARTITION BY user_id ORDER BY t) AS part FROM
(SELECT user_id, CAST(floor(epoch(ts)) AS BIGINT) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) < 3600000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, part""")
def _session(s, d):
    w = stream(s, d).groupBy(F.session_window("ts", "1 hour").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return finished(w.select("user_id", F.col("w.start").cast("long").alias("start"), "n"), "complete")


@query("stream_stream_match", """SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR
WHERE c.event_type = 'click' AND p.event_type = 'purchase'""")
def _stream_stream(s, d):
    """Both sides bounded by watermarks, so old state is let go."""
    c = stream(s, d).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("t1")).withWatermark("t1", "1 day")
    p = stream(s, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("t2")).withWatermark("t2", "1 day")
    return finished(c.join(p, F.expr("u = user_id AND t2 >= t1 AND t2 <= t1 + INTERVAL 1 HOUR")).select("click", "purchase"))


@query("stream_left_outer", """SELECT c.event_id AS click, p.event_id AS purchase FROM events c LEFT JOIN events p ON c.user_id = p.user_id AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR
WHERE c.event_type = 'click' AND (p.event_id IS NOT NULL OR c.ts + INTERVAL 25 HOUR < (SELECT least(max(ts) FILTER (event_type = 'click'), max(ts) FILTER (event_type = 'purchase')) FROM events))""")
def _left_outer(s, d):
    """A click without a purchase is given once the watermark of both sides has passed its hour."""
    c = stream(s, d).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("t1")).withWatermark("t1", "1 day")
    p = stream(s, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("t2")).withWatermark("t2", "1 day")
    return finished(c.join(p, F.expr("u = user_id AND t2 >= t1 AND t2 <= t1 + INTERVAL 1 HOUR"), "left_outer").select("click", "purchase"))


@query("sink_stream", "SELECT event_id, event_type FROM events WHERE value > 50")
def _sink(s, d):
    """An append-only stream into a folder of files, read back as a table."""
    return finished(stream(s, d).where("value > 50").select("event_id", "event_type"))


@query("stream_watermark_late", """SELECT day, event_type, n FROM (SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2)
WHERE day + 86400 <= (SELECT max(epoch(ts)) FROM events) - 3600""")
def _late(s, d):
    """Windows that the watermark has closed; the last day stays open."""
    w = stream(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return finished(w.select(F.col("w.start").cast("long").alias("day"), "event_type", "n"))


def _totals(key, parts, state):
    import pandas as pd

    n = state.get[0] if state.exists else 0
    for p in parts:
        n += len(p)
    state.update((n,))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n]})


@query("stream_stateful", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def _stateful(s, d):
    """A count per user in state of our own; one batch here, so one row per user."""
    return finished(stream(s, d).select("user_id").groupBy("user_id").applyInPandasWithState(_totals, "user_id long, n long", "n long", "append", "NoTimeout"))
