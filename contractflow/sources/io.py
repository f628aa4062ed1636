"""Sources and sinks as flows."""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, DataType, StringType, StructType

from contractflow.plans.cost import Cluster
from contractflow.program import Flow

#: Rows whose texts and arrays are looked at to tell how wide a table's rows are.
SAMPLED = 1000
#: Bytes that a baseline or a task may copy to every executor without a planner's word.
COPIED = 256 << 20
#: Times that rows may be larger than their columns in files.
PACKED = 50


def shared_folder(spark: SparkSession, name: str) -> str:
    """A folder that all executors share: under spark.checkpoint.dir; only a local master may do without that setting."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        base = "/tmp/contractflow-shared"
    return f"{base}/{name}-{spark.sparkContext.applicationId}"


def known_bytes(df: DataFrame) -> float:
    """Bytes of df as Catalyst estimates them from its files, without running anything."""
    return float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def driver_heap(spark: SparkSession) -> float:
    """Bytes of the driver's heap, through which every broadcast goes."""
    return float(spark._jvm.java.lang.Runtime.getRuntime().maxMemory())


def fits_driver(df: DataFrame) -> bool:
    """Whether df's rows, as a hash table beside what was collected for it, take at most half of the driver's heap. Rows are counted only where Catalyst's estimate, of packed files, is not far below that."""
    most = driver_heap(df.sparkSession) / 2 / Cluster().growth
    return known_bytes(df) * PACKED <= most or decoded_bytes(df) <= most


def copied(df: DataFrame, limit: float = COPIED) -> DataFrame:
    """df marked for broadcast, behind a check of its size."""
    if known_bytes(df) > limit:
        raise ValueError(f"a side of over {limit:.0f} bytes is not copied to every executor")
    return F.broadcast(df)


def dealt(df: DataFrame) -> DataFrame:
    """df's rows in turn over as many tasks as the session's shuffles have."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def _width(kind: DataType, average: float) -> float:
    """Bytes of a value in a row that is shipped: a word, and what does not fit in it."""
    if isinstance(kind, StringType | BinaryType):
        return 8 + -(-average // 8) * 8
    if isinstance(kind, ArrayType):
        return 16 + average * (4 if kind.elementType.typeName() in ("float", "integer") else 8)
    return 8 + (sum(_width(f.dataType, average) for f in kind.fields) if isinstance(kind, StructType) else 0)


def row_bytes(df: DataFrame) -> float:
    """Bytes of an average row when it is shipped, from its types and its first rows."""
    wide = {f.name: F.octet_length(f.name) if isinstance(f.dataType, StringType | BinaryType) else F.size(f.name) for f in df.schema.fields if isinstance(f.dataType, StringType | BinaryType | ArrayType)}
    found = df.select(*(F.col(c) for c in wide)).limit(SAMPLED).agg(*(F.coalesce(F.avg(w), F.lit(0.0)).alias(c) for c, w in wide.items())).first().asDict() if wide else {}
    return 8 * -(-len(df.columns) // 64) + sum(_width(f.dataType, found.get(f.name, 0.0)) for f in df.schema.fields)


def decoded_bytes(df: DataFrame) -> float:
    """Bytes of df's rows when they are shipped: their number, from the files' footers, times an average row's."""
    return df.count() * row_bytes(df)


def sized(df: DataFrame) -> Callable[[bool], float]:
    """A source's size, asked for only by a planner that has a choice: exact, or as Catalyst estimates it."""


    def size(exact: bool) -> float:
        known = known_bytes(df)
        return decoded_bytes(df) if exact or known >= 1 << 60 else known

    return size


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def source_bytes(df: DataFrame) -> float:
    """Bytes of the files that df scans, from the scan's own metadata."""
    files = df.select(F.col("_metadata.file_path").alias("p"), F.col("_metadata.file_size").alias("s")).distinct()
    return float(files.agg(F.coalesce(F.sum("s"), F.lit(0))).first()[0])


def source(spark: SparkSession, sf_dir: str, name: str, key=(), emits=None, columns: Sequence[str] = ()) -> Flow:
    """A table, or those of its columns that the program reads, as a flow whose size is known."""
    df = table(spark, sf_dir, name)
    df = df.select(*columns) if columns else df
    return Flow.source(df, key, sized(df), emits, name)


def csv_round_trip(df: DataFrame, path: str) -> DataFrame:
    df.write.mode("overwrite").option("header", True).csv(path)
    return df.sparkSession.read.schema(df.schema).option("header", True).csv(path)


def own_name(spark: SparkSession, name: str) -> str:
    """A table's name that no other session on the warehouse uses."""
    return f"{name}_{re.sub(r'[^a-z0-9]', '_', spark.sparkContext.applicationId.lower())}"


def bucketed(df: DataFrame, key: str, buckets: int, name: str) -> DataFrame:
    """A table stored partitioned and sorted by key: joins and groups on it need no exchange."""
    spark = df.sparkSession
    name = own_name(spark, name)
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").format("parquet").saveAsTable(name)
    return spark.table(name)


def sink(df: DataFrame, path: str, form: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    df.write.mode(mode).partitionBy(*partition_by).format(form).save(path)
