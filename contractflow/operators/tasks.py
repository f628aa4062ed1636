"""Relational and mining tasks expressed with contracts, and the two workloads."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from contractflow.functions import vectors
from contractflow.plans.cost import Cluster
from contractflow.plans.lowering import run
from contractflow.program import Flow, SameKey, SizeHints, SuperKey, UniqueKey, keys
from contractflow.sources.io import decoded_bytes, sized, source


def money(column: str) -> Column:
    """An exact sum, the same in any order."""
    return F.sum(F.col(column).cast("decimal(18,2)")).cast("double")


def inner_join(left: DataFrame, right: DataFrame, left_key, right_key, via: str = "match", strategy: str | None = None) -> DataFrame:
    """via cogroup: the groups of both sides are paired by unnesting them."""
    a, b = Flow.source(left, left_key), Flow.source(right, right_key)
    if via == "match":
        return run(a.match(b, left_key, right_key, strategy=strategy))
    lkey, rkey = keys(left_key), keys(right_key)

    def records(df: DataFrame, drop: Sequence[str], name: str) -> dict:
        columns = [c for c in df.columns if c not in drop]
        return {name: lambda col, here: F.collect_list(F.when(here, F.struct(*(col(c).alias(c) for c in columns))))}

    grouped = run(a.cogroup(b, (lkey, rkey), (records(left, lkey, "_l"), records(right, rkey, "_r")), require="both"))
    paired = grouped.where(" AND ".join(f"{k} IS NOT NULL" for k in lkey)).select(*lkey, F.explode("_l").alias("_l"), "_r").select(*lkey, "_l.*", F.explode("_r").alias("_r"))
    return paired.select(*[c for c in paired.columns if c != "_r"], "_r.*")


def padded(left: DataFrame, right: DataFrame, left_key, right_key, pad: str, strategy: str | None = None, cluster: Cluster = Cluster()) -> DataFrame:
    """A cogroup that pads or tests the empty side; the planner lowers it to the join that never gathers a group."""
    a, b = Flow.source(left, left_key, sized(left)), Flow.source(right, right_key, sized(right))
    return run(a.padded(b, left_key, right_key, pad, strategy=strategy), cluster)


def outer_join(left: DataFrame, right: DataFrame, left_key, right_key, how: str, strategy: str | None = None) -> DataFrame:
    return padded(left, right, left_key, right_key, how, strategy)


def anti_join(left: DataFrame, right: DataFrame, left_key, right_key, strategy: str | None = None) -> DataFrame:
    return padded(left, right, left_key, right_key, "anti", strategy)


def semi_join(left: DataFrame, right: DataFrame, left_key, right_key, strategy: str | None = None) -> DataFrame:
    return padded(left, right, left_key, right_key, "semi", strategy)


def anti_by_cogroup(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    """Keys of the left that the right lacks, with their number of records."""
    counts = ({"left_records": lambda col, here: F.count_if(here)}, {"right_records": lambda col, here: F.count_if(here)})
    both = run(Flow.source(left, left_key).cogroup(Flow.source(right, right_key), (left_key, right_key), counts))
    return both.where("left_records > 0 AND right_records = 0").select(left_key, "left_records")


def theta_join(left: DataFrame, right: DataFrame, condition: Column, strategy: str | None = None, grid: tuple[int, int] | None = None, sizes: tuple = (None, None), cluster: Cluster = Cluster()) -> DataFrame:
    a, b = Flow.source(left, size=sizes[0]), Flow.source(right, size=sizes[1])
    return run(a.cross(b, condition=condition, strategy=strategy, grid=grid), cluster)


def centred(df: DataFrame, key: str, vector: str) -> DataFrame:
    """Each variable less its mean, and its length."""
    v = F.col(vector).cast("array<double>")
    c = df.select(key, v.alias("v")).withColumn("m", vectors.mean(F.col("v")))
    c = c.select(key, F.transform("v", lambda x: x - F.col("m")).alias("v"))
    return c.select(key, "v", vectors.norm(F.col("v")).alias("n"))


#: Variables of a block whose products with another block one task makes, and of the strip of it that is held at once.
CORRELATED, STRIP = 4096, 128
_RHO = "id1 long, id2 long, rho double"


def units(column: pa.ChunkedArray) -> np.ndarray:
    """Each variable less its mean, over its length; NaN without variance or values."""
    v = vectors.rows(column)
    v = v - v.mean(axis=1, keepdims=True) if v.size else v
    with np.errstate(invalid="ignore", divide="ignore"):
        return v / np.sqrt((v * v).sum(axis=1, keepdims=True))


def pair_batches(left: pa.ChunkedArray, right: pa.ChunkedArray, strips: Iterator[tuple[int, np.ndarray]], both: bool = False, ordered: bool = False) -> Iterator[pa.RecordBatch]:
    """id1, id2, rho of strips of products, each with the place of its first row; both: in both orders; ordered: the smaller id first, none of equal ids. A pair without rho has null."""
    (one, no_one), (two, no_two) = ((ids.fill_null(0).to_numpy(), ids.is_null().to_numpy() if ids.null_count else None) for ids in (left, right))

    def spread(low: int, rho: np.ndarray, a: np.ndarray | None, b: np.ndarray | None) -> tuple[np.ndarray | None, np.ndarray | None]:
        return a if a is None else np.repeat(a[low : low + len(rho)], rho.shape[1]), b if b is None else np.tile(b, len(rho))

    for low, rho in strips:
        (a, b), (no_a, no_b), flat = spread(low, rho, one, two), spread(low, rho, no_one, no_two), rho.ravel()
        if ordered:
            a, b = np.minimum(a, b), np.maximum(a, b)
            if (keep := a < b).sum() < len(a):
                a, b, flat = a[keep], b[keep], flat[keep]
        nothing = np.isnan(flat)
        made = [pa.array(a, mask=no_a), pa.array(b, mask=no_b), pa.array(flat, mask=nothing if nothing.any() else None)]
        yield pa.record_batch(made, names=["id1", "id2", "rho"])
        if both:
            yield pa.record_batch([made[1], made[0], made[2]], names=["id1", "id2", "rho"])


def own(cell: pa.Table) -> bool:
    """Whether a cell has one block only."""
    return cell.column("i")[0].as_py() == cell.column("j")[0].as_py()


def sides(cell: pa.Table) -> tuple[pa.Table, pa.Table]:
    """The two blocks of a cell, or its one block twice."""
    first = pc.equal(cell.column("block"), cell.column("i"))
    a = cell.filter(first)
    return a, a if own(cell) else cell.filter(pc.invert(first))


def unit_products(left: np.ndarray, right: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Products of all rows of both, a strip of the left at a time."""
    for low in range(0, len(left), STRIP):
        yield low, left[low : low + STRIP] @ right.T


def _block_products(triangular: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """All pairs of a cell's two blocks (of one block, if it has no second), in both orders or the smaller id first, by products of matrices; a variable without variance has no rho."""

    def run_cell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell = pa.Table.from_batches(list(batches))
        a, b = sides(cell)
        v, w = units(a.column("v")), units(b.column("v"))
        if not triangular:
            yield from pair_batches(a.column("id"), b.column("id"), unit_products(v, w), both=not own(cell))
        elif not own(cell):
            yield from pair_batches(a.column("id"), b.column("id"), unit_products(v, w), ordered=True)
        else:
            for low in range(0, len(v), STRIP):  # a strip meets itself, of which one order of each pair is kept, and what comes after it
                here, after = slice(low, low + STRIP), slice(low + STRIP, None)
                for right, sorts in ((here, False), (after, True)):
                    made = pair_batches(a.column("id")[here], b.column("id")[right], unit_products(v[here], w[right]), ordered=sorts)
                    yield from made if sorts else (x.filter(pc.less(x.column("id1"), x.column("id2"))) for x in made)

    return run_cell


def in_cells(df: DataFrame, blocks: int) -> DataFrame:
    """df, which has a long id, with the block of each id, once for each other block: in the cell of both, i <= j."""
    placed = df.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)))
    spread = placed.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    return spread.select(*df.columns, "block", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))


def blocks_of(df: DataFrame) -> int:
    return max(1, math.ceil(df.count() / CORRELATED))


def blocked_correlation(df: DataFrame, key: str, vector: str, triangular: bool = False) -> DataFrame:
    """The cross as a grid of blocks of about CORRELATED variables; a cell of two blocks makes both orders of its pairs, so each block goes once to each other."""
    named = df.select(F.col(key).cast("long").alias("id"), F.col(vector).alias("v"))
    named = named.where("id IS NOT NULL") if triangular else named
    return in_cells(named, blocks_of(df)).groupBy("i", "j").applyInArrow(_block_products(triangular), _RHO)


def pairwise_correlation(df: DataFrame, key: str, vector: str, triangular: bool = False, strategy: str | None = None, size: float | None = None, cluster: Cluster = Cluster()) -> DataFrame:
    """id1, id2, rho of all pairs; triangular: id1 < id2 only.

    Without a strategy the grid multiplies blocks of variables; with one, the cross hands each pair to a native function: one side
    broadcast, or both meeting in a grid.
    """
    if strategy is None:
        return blocked_correlation(df, key, vector, triangular)
    size = decoded_bytes(df) * 2 if size is None else size
    left = centred(df, key, vector).toDF("id1", "v1", "n1")
    right = centred(df, key, vector).toDF("id2", "v2", "n2")
    rho = (vectors.dot(F.col("v1"), F.col("v2")) / (F.col("n1") * F.col("n2"))).alias("rho")
    flow = Flow.source(left, "id1", size).cross(Flow.source(right, "id2", size), lambda d: d.select("id1", "id2", rho), F.col("id1") < F.col("id2") if triangular else None, strategy=strategy)
    return run(flow, cluster)


def first_points(points: DataFrame, key: str, vector: str, k: int) -> DataFrame:
    return points.orderBy(key).limit(k).select((F.row_number().over(_by(key)) - 1).cast("long").alias("cid"), F.col(vector).cast("array<double>").alias("cpos"))


def _by(key: str):
    from pyspark.sql import Window

    return Window.orderBy(key)


def kmeans_assign(points: DataFrame, centres: DataFrame, key: str, vector: str, use_guarantees: bool = True, centre_bytes: float | None = None) -> DataFrame:
    """Nearest centre of each point (ties: the least id): key, pos, cid, dist.

    With guarantees, points have unique keys and the cross keeps them, so the reduce over the centres of a
    point needs no shuffle and runs within the point's row.
    """
    pts = points.select(F.col(key), F.col(vector).cast("array<double>").alias("pos"))
    a = Flow.source(pts, key, sized(pts), UniqueKey((key,)) if use_guarantees else None, name="points")
    b = Flow.source(centres, "cid", sized(centres) if centre_bytes is None else centre_bytes, name="centres")
    dist = vectors.squared_distance(F.col("pos"), F.col("cpos"))
    near = F.min(F.struct(dist.alias("dist"), F.col("cid"), F.col("pos")))

    def fold(others: Column) -> dict[str, Column]:
        nothing = F.struct(F.lit(float("inf")).alias("dist"), F.lit(None).cast("long").alias("cid"))
        closest = F.aggregate(others, nothing, lambda best, o: F.least(best, F.struct(vectors.squared_distance(F.col("pos"), o["cpos"]).alias("dist"), o["cid"].alias("cid"))))
        return {"near": closest, "pos": F.col("pos")}

    crossed = a.cross(b, emits=SameKey("left"), strategy="broadcast_right", name="distances")
    if use_guarantees:
        out = run(crossed.reduce(key, {"near": near}, fold=fold, name="nearest"))
        return out.select(key, "pos", F.col("near.cid").alias("cid"), F.col("near.dist").alias("dist"))
    out = run(crossed.reduce(key, {"near": near}, name="nearest"))
    return out.select(key, "near.pos", "near.cid", "near.dist")


def new_centres(assigned: DataFrame, centres: DataFrame, width: int) -> DataFrame:
    """Mean of each centre's points; a centre without points stays."""
    means = [F.avg(F.get("pos", F.lit(i))) for i in range(width)]
    moved = assigned.groupBy("cid").agg(F.array(*means).alias("moved"))
    return centres.join(moved, "cid", "left").select("cid", F.coalesce("moved", "cpos").alias("cpos"))


def kmeans(points: DataFrame, key: str, vector: str, k: int, passes: int, width: int, use_guarantees: bool = True) -> DataFrame:
    """Centres after some passes: cid, cpos. The centres, k rows, pass through the driver between passes."""
    spark = points.sparkSession
    centres = first_points(points, key, vector, k)
    schema = "cid long, cpos array<double>"
    for _ in range(passes):
        centres = spark.createDataFrame(centres.collect(), schema).coalesce(1)
        centres = new_centres(kmeans_assign(points, centres, key, vector, use_guarantees, k * (32.0 + 8 * width)), centres, width)
    return centres


W1_PLANS = {"auto": None, "broadcast": "broadcast_right", "partition": "partition_merge", "partition_hash": "partition_hash"}


def w1_flow(spark: SparkSession, sf_dir: str, plan: str = "auto", after: str = "1998-01-01", residue: int = 3) -> Flow:
    """Orders of some customers after a date, with their lines; price summed by order and priority."""
    orders = source(spark, sf_dir, "orders", "o_orderkey", UniqueKey(("o_orderkey",)), ("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")).map(
        lambda d: d.where((F.col("o_custkey") % 10 == residue) & (F.col("o_orderdate") > F.lit(after).cast("timestamp_ntz"))).select("o_orderkey", "o_orderpriority"),
        SameKey(),
        SizeHints(0.04),
        name="orders_selected",
    )
    lines = source(spark, sf_dir, "lineitem", "l_orderkey", columns=("l_orderkey", "l_extendedprice")).map(lambda d: d.select("l_orderkey", "l_extendedprice"), SameKey(), name="lines_projected")
    group = ("l_orderkey", "o_orderpriority")
    pairs = lines.match(orders, "l_orderkey", "o_orderkey", emits=SuperKey(group), hints=SizeHints(0.09), strategy=W1_PLANS[plan], name="pairs")
    return pairs.reduce(group, {"revenue": money("l_extendedprice")}, hints=SizeHints(key_ratio=0.25, width_ratio=1.6), name="sums")


W2_PLANS = {"auto": (None, None), "broadcast": ("broadcast_right", "broadcast_right"), "partition": ("partition_merge", "partition_merge"), "mixed": ("partition_merge", "broadcast_right")}


W2_LINES = ("l_suppkey", "l_orderkey", "l_partkey", "l_quantity")


def w2_flow(spark: SparkSession, sf_dir: str, plan: str = "auto", nation: int = 9) -> Flow:
    """Lines of urgent orders of one year from suppliers of one nation: a fact between two filtered dimensions."""
    first, last = (F.lit(f"{y}-01-01").cast("timestamp_ntz") for y in (1995, 1996))
    orders = source(spark, sf_dir, "orders", "o_orderkey", UniqueKey(("o_orderkey",)), ("o_orderkey", "o_orderdate", "o_orderpriority")).map(
        lambda d: d.where((F.col("o_orderdate") >= first) & (F.col("o_orderdate") < last) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey", "o_orderpriority"), SameKey(), SizeHints(0.05), name="orders_selected"
    )
    suppliers = source(spark, sf_dir, "supplier", "s_suppkey", UniqueKey(("s_suppkey",))).map(lambda d: d.where(F.col("s_nationkey") == nation).select("s_suppkey", "s_name", "s_acctbal"), SameKey(), SizeHints(0.04), name="suppliers_selected")
    lines = source(spark, sf_dir, "lineitem", "l_orderkey", columns=W2_LINES).map(lambda d: d.select(*W2_LINES), SameKey(), name="lines_projected")
    one, two = W2_PLANS[plan]
    pairs = lines.match(suppliers, "l_suppkey", "s_suppkey", emits=None, hints=SizeHints(0.06), strategy=two, name="with_supplier").match(orders, "l_orderkey", "o_orderkey", hints=SizeHints(0.06), strategy=one, name="with_order")
    return pairs.map(lambda d: d.select(*W2_LINES, "o_orderpriority", "s_name", "s_acctbal"), name="projected")
