"""Contracts beyond the basic six, and the audit of guarantees."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from contractflow.functions import vectors


def overlap_range(df: DataFrame, key: str, order: Column, width: float, back: float, aggregates: dict) -> DataFrame:
    """For each record, aggregates over its key's records at most back before it, itself included.

    Ranges of the given width overlap by a halo: a record belongs to its own range and to those that look back on it.
    aggregates: functions of the columns of the record looked at, by a prefix.
    """
    at = df.withColumn("_at", order.cast("double"))
    own = at.withColumn("_range", F.floor(F.col("_at") / width))
    reach = F.floor((F.col("_at") + back) / width)
    halo = at.select(*(F.col(c).alias(f"seen_{c}") for c in at.columns), F.explode(F.sequence(F.floor(F.col("_at") / width), reach)).alias("_r"))
    on = (F.col(key) == F.col(f"seen_{key}")) & (F.col("_range") == F.col("_r")) & (F.col("seen__at") <= F.col("_at")) & (F.col("seen__at") >= F.col("_at") - back)
    return own.join(halo, on).groupBy(*df.columns).agg(*(c.alias(n) for n, c in aggregates.items()))


#: Vectors of a block whose distances to another block one task takes at once, and of one that is copied.
NEAR, COPIED = 8192, 1024


def _vectors(df: DataFrame, key: str, vector: str) -> DataFrame:
    """id, v, width of the vectors that may be in a pair."""
    v = df.select(F.col(key).alias("id"), F.col(vector).alias("v"), F.size(vector).alias("width"))
    return v.where(F.col("id").isNotNull() & F.col("v").isNotNull() & ~F.exists("v", lambda x: x.isNull()))


def _pair_schema(v: DataFrame) -> str:
    kind = dict(v.dtypes)["id"]
    return f"id1 {kind}, id2 {kind}"


def _ordered(one: np.ndarray, two: np.ndarray, kind: pa.DataType) -> pa.RecordBatch:
    return pa.record_batch([pa.array(one, kind), pa.array(two, kind)], names=["id1", "id2"])


def _near_cell(eps: float) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Pairs of a visitor (side 0) and a vector at home (side 1) within eps, the visitor's id being less."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell = pa.Table.from_batches(list(batches))
        home = cell.column("home").to_numpy()
        ids, v = cell.column("id"), vectors.matrix(cell.column("v").combine_chunks())
        name = ids.to_numpy()
        visitors, homes = name[~home], name[home]
        for i, j in vectors.close(v[~home], v[home], eps):
            one, two = visitors[i], homes[j]
            keep = np.asarray(one < two, bool)
            yield _ordered(one[keep], two[keep], ids.type)

    return run


def _placed(pivots: list[np.ndarray], eps: float) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of each vector, the place of its nearest pivot and of all that it visits; to a pivot of another width its distance is 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            width = batch.column("width").to_numpy()
            for w in np.unique(width):
                some = batch.filter(pa.array(width == w))
                x = vectors.matrix(some.column("v"))
                far = np.stack([np.sqrt(((x - p) ** 2).sum(1)) if len(p) == w else np.zeros(len(x)) for p in pivots], axis=1)
                home = far.argmin(1)
                least = far[np.arange(len(x)), home][:, None]
                near = ~(far > least + 2 * eps + 1e-9 * (1 + least))
                visits = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], near.sum(1).cumsum()]), pa.int32()), pa.array(np.nonzero(near)[1], pa.int32()))
                yield pa.record_batch([*(some.column(c) for c in ("id", "v", "width")), pa.array(home, pa.int32()), visits], names=["id", "v", "width", "p", "visits"])

    return run


def near_match(df: DataFrame, key: str, vector: str, eps: float, pivots: int = 8) -> DataFrame:
    """Pairs of vectors within Euclidean distance eps, each once: id1 < id2.

    A vector lies in the block of its nearest pivot and, by the triangle inequality, may have
    partners only in blocks whose pivot is at most 2 eps farther: it visits these too. A block's vectors and its
    visitors are dealt to cells of NEAR of both, which find their pairs by products of matrices. To a pivot of another width all are equally near.
    """
    v = _vectors(df, key, vector)
    chosen = [np.array(r["v"], np.float64) for r in v.orderBy("id").limit(pivots).select("v").collect()]
    kinds = dict(v.dtypes)
    placed = v.mapInArrow(_placed(chosen, eps), f"id {kinds['id']}, v {kinds['v']}, width int, p int, visits array<int>")
    found = placed.select("p", F.lit(True).alias("home")).unionByName(placed.select(F.explode("visits").alias("p"), F.lit(False).alias("home"))).groupBy("p", "home").count().collect()
    homes, visits = ({r["p"]: r["count"] for r in found if r["home"] == side} for side in (True, False))
    if not homes:
        return v.select(F.col("id").alias("id1"), F.col("id").alias("id2")).limit(0)

    def blocks(sizes: dict[int, int]) -> Column:
        return F.element_at(F.array(*(F.lit(-(-sizes.get(p, 1) // NEAR)).cast("long") for p in range(max(visits) + 1))), F.col("p") + 1)

    def cells(some: DataFrame, own: dict[int, int], others: dict[int, int], names: tuple[str, str]) -> DataFrame:
        return some.withColumn(names[0], F.pmod(F.xxhash64("id"), blocks(own))).withColumn(names[1], F.explode(F.sequence(F.lit(0).cast("long"), blocks(others) - 1)))

    at_home = cells(placed.select("id", "v", "width", "p", F.lit(True).alias("home")), homes, visits, ("j", "i"))
    visiting = cells(placed.select("id", "v", "width", F.explode("visits").alias("p"), F.lit(False).alias("home")).where(F.col("p").isin(*homes)), visits, homes, ("i", "j"))
    return at_home.unionByName(visiting).groupBy("width", "p", "i", "j").applyInArrow(_near_cell(eps), _pair_schema(v))


def _near_blocks(eps: float) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of each row, two blocks: their pairs within eps, or those of a block with itself."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                ids = [batch.column(c)[r].values for c in ("ids", "ids2")]
                names = [x.to_numpy(zero_copy_only=False) for x in ids]
                a, b = (batch.column(c)[r].values.to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(n), -1 if batch.column("width")[r].as_py() else 0) for c, n in zip(("flat", "flat2"), names, strict=True))
                own = batch.column("block")[r].as_py() == batch.column("block2")[r].as_py()
                for i, j in vectors.close(a, b, eps):
                    one, two = names[0][i], names[1][j]
                    less, more = np.asarray(one < two, bool), np.asarray((one > two) & (not own), bool)  # with itself, a block has each pair in both orders
                    yield _ordered(np.concatenate([one[less], two[more]]), np.concatenate([two[less], one[more]]), ids[0].type)

    return run


def near_by_copies(df: DataFrame, key: str, vector: str, eps: float) -> DataFrame:
    """The pairs of near_match: blocks of COPIED vectors, each copied to every task, meet each other block once."""
    v = _vectors(df, key, vector)
    blocks = max(1, -(-df.count() // COPIED))
    packed = v.groupBy("width", F.pmod(F.xxhash64("id"), F.lit(blocks)).alias("block")).agg(F.collect_list(F.struct("id", "v")).alias("all"))
    packed = packed.select("width", "block", F.col("all.id").alias("ids"), F.flatten("all.v").alias("flat"))
    left = packed.repartition(blocks, "width", "block")
    right = packed.toDF("width2", "block2", "ids2", "flat2")
    one, two = F.col("block"), F.col("block2")
    once = (one == two) | ((one < two) == ((one + two) % 2 == 0))  # each pair of blocks in one of its two orders, about as often in either
    return left.join(F.broadcast(right), (F.col("width") == F.col("width2")) & once).mapInArrow(_near_blocks(eps), _pair_schema(v))


def audit_unique(df: DataFrame, key: tuple[str, ...]) -> DataFrame:
    """surplus: records more than keys; 0 if the keys are unique."""
    return df.groupBy(*key).count().agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).cast("long").alias("surplus"))


def audit_same_key(before: DataFrame, after: DataFrame, record: str, key: str) -> DataFrame:
    """changed: records whose key is another after the function."""
    b = before.select(F.col(record).alias("r"), F.col(key).alias("kb"))
    a = after.select(F.col(record).alias("r"), F.col(key).alias("ka"))
    return b.join(a, "r").agg(F.count_if(~F.col("kb").eqNullSafe(F.col("ka"))).cast("long").alias("changed"))


def audit_partitioned(df: DataFrame, key: str) -> DataFrame:
    """spread: keys whose records lie in more than one partition."""
    return df.select(key, F.spark_partition_id().alias("p")).distinct().groupBy(key).count().agg(F.count_if(F.col("count") > 1).cast("long").alias("spread"))


def salted_match(big: DataFrame, small: DataFrame, key: str, small_key: str, salts: int) -> DataFrame:
    """A match whose hot keys are dealt to several tasks: legal, as pairs of a key need not meet."""
    a = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    b = small.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b.hint("merge"), (F.col(key) == F.col(small_key)) & (F.col("_salt") == F.col("_s"))).drop("_salt", "_s")
