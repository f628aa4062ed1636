"""The two-function baselines: the same tasks with map-like and reduce-like steps only."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from contractflow.functions import vectors
from contractflow.operators.tasks import blocks_of, centred, in_cells, money, own, pair_batches, sides, unit_products, units
from contractflow.sources.io import copied, dealt


def _tagged(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    """Both inputs under one key with a side tag, grouped: k, lefts, rights. Null keys are left out."""
    a = left.where(F.col(left_key).isNotNull()).select(F.col(left_key).alias("k"), F.struct(*left.columns).alias("l"))
    b = right.where(F.col(right_key).isNotNull()).select(F.col(right_key).alias("k"), F.struct(*right.columns).alias("r"))
    union = a.unionByName(b, allowMissingColumns=True)
    return union.groupBy("k").agg(F.collect_list("l").alias("lefts"), F.collect_list("r").alias("rights"))


def mr_join_tagged(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    grouped = _tagged(left, right, left_key, right_key)
    return grouped.select(F.explode("lefts").alias("l"), "rights").select("l", F.explode("rights").alias("r")).select("l.*", "r.*")


def mr_join_mapside(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    """The right side is copied to every task; it must be small."""
    return left.join(copied(right), left[left_key] == right[right_key])


def mr_outer_join(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    grouped = _tagged(left, right, left_key, right_key)
    return grouped.select(F.explode_outer("lefts").alias("l"), "rights").select("l", F.explode_outer("rights").alias("r")).select("l.*", "r.*")


def mr_anti_join(left: DataFrame, right: DataFrame, left_key: str, right_key: str) -> DataFrame:
    grouped = _tagged(left, right.select(right_key), left_key, right_key)
    return grouped.where(F.size("rights") == 0).select(F.explode("lefts").alias("l")).select("l.*")


def mr_theta_mapside(left: DataFrame, right: DataFrame, condition: Column) -> DataFrame:
    return dealt(left).join(copied(right), condition)


#: Left and right records of a cell; the right ones are copied for each left one.
CELL = (8192, 2048)


def mr_theta_grid(left: DataFrame, right: DataFrame, condition: Column, rows: int, columns: int) -> DataFrame:
    """Cell ids by hand: every record is written to all its cells, and each cell pairs what it got. A cell of over CELL records is cut into finer ones."""
    rows, columns = (n * max(1, -(-df.count() // (n * most))) for n, df, most in zip((rows, columns), (left, right), CELL, strict=True))
    a = left.select(F.pmod(F.xxhash64(*left.columns), F.lit(rows)).alias("i"), F.explode(F.sequence(F.lit(0), F.lit(columns - 1))).alias("j"), F.struct(*left.columns).alias("l"))
    b = right.select(F.explode(F.sequence(F.lit(0), F.lit(rows - 1))).alias("i"), F.pmod(F.xxhash64(*right.columns), F.lit(columns)).cast("int").alias("j"), F.struct(*right.columns).alias("r"))
    cells = a.unionByName(b, allowMissingColumns=True).groupBy("i", "j").agg(F.collect_list("l").alias("ls"), F.collect_list("r").alias("rs"))
    return cells.select(F.explode("ls").alias("l"), "rs").select("l", F.explode("rs").alias("r")).select("l.*", "r.*").where(condition)


#: Row numbers that one call of the second map gets, and rows and columns of the matrix that it makes at once.
NUMBERS, ROWS, COLUMNS = 2048, 128, 4096


def rows_of_matrix(v: np.ndarray, n: np.ndarray, w: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Products of the centred variables over both lengths."""
    with np.errstate(invalid="ignore", divide="ignore"):
        return v @ w.T / np.outer(n, m)


def row_products(v: np.ndarray, n: np.ndarray, w: np.ndarray, m: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    for low in range(0, len(v), ROWS):
        yield low, rows_of_matrix(v[low : low + ROWS], n[low : low + ROWS], w, m)


def lengths(column: pa.ChunkedArray) -> np.ndarray:
    return column.to_numpy().astype(np.float64)


def _rows_of_numbers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The second map: a range of row numbers against the cache."""
    for numbers in batches:
        for at in range(len(numbers)):
            cache = pa.Table.from_struct_array(numbers.column("all")[at].values)
            begin = numbers.column("g")[at].as_py() * NUMBERS
            ids, v, n = cache.column("id"), vectors.rows(cache.column("v")), lengths(cache.column("n"))
            own, to = slice(begin, begin + NUMBERS), len(ids)
            for low in range(0, to, COLUMNS):
                others = slice(low, low + COLUMNS)
                yield from pair_batches(ids[own], ids[others], row_products(v[own], n[own], v[others], n[others]))


def mr_correlation(df: DataFrame, key: str, vector: str) -> DataFrame:
    """The first step's whole result is cached everywhere; the second maps a list of row numbers, some of them a task, to rows of the matrix."""
    copied(df)  # raises an error where the whole matrix is too large for every task
    rows = centred(df, key, vector)
    cache = rows.agg(F.sort_array(F.collect_list(F.struct(F.col(key).cast("long").alias("id"), "v", "n"))).alias("all"))
    calls = max(1, -(-df.count() // NUMBERS))
    numbers = df.sparkSession.range(0, calls, 1, calls).withColumnRenamed("id", "g")  # a task each, as a batch holds the cache for each of its rows
    return numbers.crossJoin(F.broadcast(cache)).mapInArrow(_rows_of_numbers, "id1 long, id2 long, rho double")


def _errors(key: tuple, blocked: pa.Table, rows: pa.Table) -> pa.Table:
    """The largest difference of a cell's pairs, each made both ways; 1 where a pair lacks its like or a rho."""
    if not len(blocked) or not len(rows):
        return pa.table({"err": [1.0]})
    (a, b), (c, d) = sides(blocked), sides(rows)
    worst = [0.0]

    def met(x: pa.Table, y: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        """Places of records with one id; an equal id meets each of its like, a null one none."""
        one, two = (pa.table({"id": t.column("id"), at: pa.array(np.arange(len(t)))}) for t, at in ((x, "p"), (y, "q")))
        both = one.join(two, "id", join_type="inner")
        p, q = both.column("p").to_numpy(), both.column("q").to_numpy()
        if len(np.unique(p)) < len(x) or len(np.unique(q)) < len(y):
            worst.append(1.0)
        return p, q

    def compare(p: np.ndarray, q: np.ndarray, others: np.ndarray, like: np.ndarray, turned: bool) -> None:
        made = unit_products(u[0][p], u[1][others]) if not turned else unit_products(u[1][p], u[0][others])
        v, n, w, m = (*r[0], *r[1]) if not turned else (*r[1], *r[0])
        v, n, w, m = v[q], n[q], w[like], m[like]
        for low, x in made:
            y = rows_of_matrix(v[low : low + len(x)], n[low : low + len(x)], w, m)
            if x.size:
                far = np.abs(x - y)
                worst.append(far.max() if not np.isnan(far.max()) else max(1.0, np.nanmax(far, initial=0.0)))

    (p, q), (others, like) = met(a, c), met(b, d)
    u = [units(t.column("v")) for t in (a, b)]
    r = [(vectors.rows(t.column("v")), lengths(t.column("n"))) for t in (c, d)]
    compare(p, q, others, like, False)
    if not own(blocked):
        compare(others, like, p, q, True)
    return pa.table({"err": [float(max(worst))]})


def correlation_error(df: DataFrame, key: str, vector: str) -> DataFrame:
    """err: of each cell of blocks, the largest difference between the blocks' products and the rows by numbers, which meet in the cell and are not sent."""
    named = df.select(F.col(key).cast("long").alias("id"), F.col(vector).alias("v"))
    blocks = blocks_of(df)
    one, two = (in_cells(x, blocks).groupBy("i", "j") for x in (named, centred(named, "id", "v")))
    return one.cogroup(two).applyInArrow(_errors, "err double")


def mr_kmeans_step(points: DataFrame, centres: DataFrame, vector: str, width: int) -> DataFrame:
    """Cached centres; map to the nearest; sums and counts combined, then divided."""
    cached = F.array(*(F.struct(F.lit(r["cid"]).alias("cid"), F.array(*map(F.lit, r["cpos"])).alias("cpos")) for r in centres.collect()))
    pos = F.col(vector).cast("array<double>")
    near = F.array_min(F.transform(cached, lambda c: F.struct(vectors.squared_distance(pos, c["cpos"]).alias("d"), c["cid"].alias("cid"))))["cid"]
    mapped = points.select(near.alias("cid"), pos.alias("pos"))
    sums = mapped.groupBy("cid").agg(F.count(F.lit(1)).alias("n"), *(F.sum(F.get("pos", F.lit(i))).alias(f"s{i}") for i in range(width)))
    moved = sums.select("cid", F.array(*(F.col(f"s{i}") / F.col("n") for i in range(width))).alias("moved"))
    return centres.join(moved, "cid", "left").select("cid", F.coalesce("moved", "cpos").alias("cpos"))  # a centre without points stays


def mr_w1(lines: DataFrame, orders: DataFrame, staging: str | None = None) -> DataFrame:
    """Two jobs: a tagged join, then an aggregation that repartitions everything; staging: write and re-read between them."""
    joined = mr_join_tagged(lines, orders, "l_orderkey", "o_orderkey").select("l_orderkey", "o_orderpriority", "l_extendedprice")
    if staging:
        joined.write.mode("overwrite").parquet(staging)
        joined = lines.sparkSession.read.parquet(staging)
    else:
        joined = joined.repartition("l_orderkey", "o_orderpriority")
    return joined.groupBy("l_orderkey", "o_orderpriority").agg(money("l_extendedprice").alias("revenue"))


def mr_w2(lines: DataFrame, orders: DataFrame, suppliers: DataFrame) -> DataFrame:
    one = mr_join_tagged(lines, orders, "l_orderkey", "o_orderkey")
    return mr_join_tagged(one, suppliers, "l_suppkey", "s_suppkey")
