"""Use of processors and network over time, from the event log of a run.

The log must be written without compression (spark.eventLog.compress=false), as Spark's JSON reader does
not know the codec of the log. A path may be a log's file or folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_TASK_END = """Event string,
`Task Info` struct<`Launch Time`: bigint, `Finish Time`: bigint>,
`Task Metrics` struct<`Executor CPU Time`: bigint,
  `Shuffle Read Metrics`: struct<`Remote Bytes Read`: bigint, `Local Bytes Read`: bigint>,
  `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: bigint>>"""


def curves(spark: SparkSession, path: str, cores: int, seconds: int = 1) -> DataFrame:
    """For each interval in which a task ran: start (seconds since 1970), cpu_share (0 to 1 of all cores), read_bytes and written_bytes of shuffles.

    A task's figures are spread evenly over its time; those of a task without metrics count as 0.
    """
    width = seconds * 1000
    ended = spark.read.schema(_TASK_END).json(path).where("Event = 'SparkListenerTaskEnd'")
    metrics = F.col("Task Metrics")
    read = metrics["Shuffle Read Metrics"]
    tasks = ended.select(
        F.col("Task Info")["Launch Time"].alias("began"),
        F.greatest(F.col("Task Info")["Finish Time"], F.col("Task Info")["Launch Time"] + 1).alias("ended"),
        F.coalesce(metrics["Executor CPU Time"], F.lit(0)).alias("cpu"),
        (F.coalesce(read["Remote Bytes Read"], F.lit(0)) + F.coalesce(read["Local Bytes Read"], F.lit(0))).alias("read"),
        F.coalesce(metrics["Shuffle Write Metrics"]["Shuffle Bytes Written"], F.lit(0)).alias("written"),
    )
    spread = tasks.withColumn("i", F.explode(F.sequence(F.floor(F.col("began") / width), F.floor((F.col("ended") - 1) / width))))
    overlap = F.least("ended", (F.col("i") + 1) * width) - F.greatest("began", F.col("i") * width)
    share = overlap / (F.col("ended") - F.col("began"))
    return spread.groupBy((F.col("i") * seconds).alias("start")).agg(
        (F.sum(F.col("cpu") * share) / (1e9 * seconds * cores)).alias("cpu_share"),
        F.sum(F.col("read") * share).alias("read_bytes"),
        F.sum(F.col("written") * share).alias("written_bytes"),
    )
