"""More of what programs around the contracts need: sources and sinks, opaque groups, theta pairs within a key, a registered contract."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from contractflow.functions.times import micros
from contractflow.operators import tasks
from contractflow.operators.extensions import near_by_copies, near_match, overlap_range
from contractflow.plans import cost
from contractflow.plans.lowering import grid_pairs, run
from contractflow.plans.registry import Strategy, apply_contract, register_contract
from contractflow.program import Flow, Node
from contractflow.sources.io import bucketed, fits_driver, own_name, shared_folder, sink, sized, table

QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}

#: Values beyond which a membership test is a semi join, not a list in the plan.
LONG_LIST = 1000


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = (f, sql)
        return f

    return add


# Sources and sinks

_LINES = ("l_orderkey", "l_linenumber", "l_quantity", "l_returnflag")
_LINES_SQL = "SELECT l_orderkey, l_linenumber, l_quantity, l_returnflag FROM lineitem"


def round_trip(df: DataFrame, path: str, form: str, partition_by: tuple[str, ...] = ()) -> DataFrame:
    """df written and read back with its own schema; also the file channel of an edge."""
    sink(df, path, form, partition_by)
    return df.sparkSession.read.schema(df.schema).format(form).load(path)


for _form in ("json", "orc", "parquet"):
    query(f"scan_{_form}_roundtrip", _LINES_SQL)(lambda s, d, f=_form: round_trip(table(s, d, "lineitem").select(*_LINES), shared_folder(s, f), f))


@query("scan_text", "SELECT n_name AS value FROM nation")
def _text(s, d):
    return round_trip(table(s, d, "nation").select(F.col("n_name").alias("value")), shared_folder(s, "text"), "text")


@query("scan_range", "SELECT range AS id, range * range AS square FROM range(1000)")
def _range(s, d):
    return s.range(1000).select("id", (F.col("id") * F.col("id")).alias("square"))


@query("scan_table", "SELECT s_suppkey, s_name FROM supplier")
def _table(s, d):
    name = own_name(s, "cf_suppliers")
    table(s, d, "supplier").select("s_suppkey", "s_name").write.mode("overwrite").saveAsTable(name)
    return s.table(name)


@query("scan_bucketed_join", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _bucketed_join(s, d):
    """Both sides stored by key: the join and the group on it move nothing."""
    lines = bucketed(table(s, d, "lineitem").select("l_orderkey"), "l_orderkey", 8, "cf_scan_lines")
    orders = bucketed(table(s, d, "orders").select("o_orderkey"), "o_orderkey", 8, "cf_scan_orders")
    return orders.join(lines.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@query("sink_partitioned", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'")
def _partitioned(s, d):
    """Written into a folder for each status; the filter reads one of them."""
    return round_trip(table(s, d, "orders").select("o_orderkey", "o_orderstatus"), shared_folder(s, "by-status"), "parquet", ("o_orderstatus",)).where("o_orderstatus = 'F'")


@query("sink_table", "SELECT n_name, n_regionkey FROM nation")
def _sink_table(s, d):
    """A managed table, appended to twice by halves."""
    name = own_name(s, "cf_sink_nations")
    nations = table(s, d, "nation").select("n_name", "n_regionkey")
    s.sql(f"DROP TABLE IF EXISTS {name}")
    nations.where("n_regionkey < 2").write.saveAsTable(name)
    nations.where("n_regionkey >= 2").write.mode("append").saveAsTable(name)
    return s.table(name)


@query("sink_noop", "SELECT count(*) AS n FROM orders")
def _sink_noop(s, d):
    """A sink that takes all rows and keeps none, as for timing; the count is observed on the way."""
    from pyspark.sql import Observation

    seen = Observation()
    table(s, d, "orders").select("o_orderkey").observe(seen, F.count(F.lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
    return s.createDataFrame([(seen.get["n"],)], "n long")


# Maps


def within(df: DataFrame, column: str, values: Sequence) -> DataFrame:
    """Records whose column is one of the values: a list in the plan, or a semi join where it is long."""
    if len(values) <= LONG_LIST:
        return df.where(F.col(column).isin(*values))
    kind = dict(df.dtypes)[column]
    wanted = df.sparkSession.createDataFrame([(v,) for v in values], f"wanted {kind}")
    return df.join(wanted, F.col(column) == F.col("wanted"), "left_semi")


query("filter_long_list", "SELECT o_orderkey FROM orders WHERE o_orderkey % 3 = 1 AND o_orderkey < 6000")(lambda s, d: within(table(s, d, "orders").select("o_orderkey"), "o_orderkey", range(1, 6000, 3)))
query("filter_null", "SELECT doc_id FROM documents WHERE lang IS NULL")(lambda s, d: table(s, d, "documents").where("lang IS NULL").select("doc_id"))
query("filter_or", "SELECT o_orderkey FROM orders WHERE o_orderstatus = 'P' OR o_totalprice > 300000")(lambda s, d: table(s, d, "orders").where((F.col("o_orderstatus") == "P") | (F.col("o_totalprice") > 300000)).select("o_orderkey"))
query("proj_rename", "SELECT n_nationkey AS id, n_name AS label FROM nation")(lambda s, d: table(s, d, "nation").select("n_nationkey", "n_name").withColumnsRenamed({"n_nationkey": "id", "n_name": "label"}))
query("sample_bernoulli")(lambda s, d: table(s, d, "lineitem").select("l_orderkey", "l_linenumber").sample(0.1, 42))
query("fn_hash", "SELECT p_partkey, md5(p_name) AS digest, sha256(p_name) AS long_digest FROM part")(lambda s, d: table(s, d, "part").select("p_partkey", F.md5("p_name").alias("digest"), F.sha2("p_name", 256).alias("long_digest")))
query("sort_within_partitions", "SELECT l_orderkey, l_linenumber FROM lineitem")(lambda s, d: table(s, d, "lineitem").select("l_orderkey", "l_linenumber").repartition("l_orderkey").sortWithinPartitions("l_orderkey", "l_linenumber"))

# Crosses

query("join_cross", "SELECT r_name, n_name FROM region, nation")(lambda s, d: run(Flow.source(table(s, d, "region").select("r_name"), size=1e3).cross(Flow.source(table(s, d, "nation").select("n_name"), size=1e3), strategy="broadcast_right")))


@query("t_theta_within_key", """SELECT a.c_custkey AS k1, b.c_custkey AS k2 FROM customer a JOIN customer b
ON a.c_nationkey = b.c_nationkey AND a.c_custkey < b.c_custkey AND a.c_acctbal < b.c_acctbal""")
def _theta_within(s, d):
    """Few keys with many pairs each: a grid splits the records of a key over its cells."""
    c = table(s, d, "customer").select("c_custkey", "c_nationkey", "c_acctbal")
    left, right = c.toDF("k1", "n1", "b1"), c.toDF("k2", "n2", "b2")
    return grid_pairs(left, right, 4, 4, F.expr("n1 = n2 AND k1 < k2 AND b1 < b2")).select("k1", "k2")


# Opaque groups


def _longest_gap(p: pd.DataFrame) -> pd.DataFrame:
    gaps = p["at"].sort_values().diff()
    return pd.DataFrame({"user_id": p["user_id"].iloc[:1], "gap": [0 if len(p) == 1 else int(gaps.max())]})


@query("agg_sorted_group", """SELECT user_id, coalesce(max(gap), 0) AS gap FROM
(SELECT user_id, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events) GROUP BY 1""")
def _sorted_group(s, d):
    return table(s, d, "events").select("user_id", micros("ts").alias("at")).groupBy("user_id").applyInPandas(_longest_gap, "user_id long, gap long")


def _pair_up(p: pd.DataFrame) -> pd.DataFrame:
    left = p.loc[p["tag"] == 0, ["k", "c_mktsegment"]]
    return left.merge(p.loc[p["tag"] == 1, ["k", "o_orderkey"]], on="k").rename(columns={"k": "c_custkey"})[["c_custkey", "c_mktsegment", "o_orderkey"]]


@query("t_inner_mr_opaque", "SELECT c_custkey, c_mktsegment, o_orderkey FROM customer JOIN orders ON c_custkey = o_custkey")
def _mr_opaque(s, d):
    """The tagged baseline with a pandas function that splits its group by side."""
    a = table(s, d, "customer").select(F.col("c_custkey").alias("k"), F.lit(0).alias("tag"), "c_mktsegment", F.lit(-1).cast("long").alias("o_orderkey"))
    b = table(s, d, "orders").where("o_custkey IS NOT NULL").select(F.col("o_custkey").alias("k"), F.lit(1).alias("tag"), F.lit("").alias("c_mktsegment"), "o_orderkey")
    return a.union(b).groupBy("k").applyInPandas(_pair_up, "c_custkey long, c_mktsegment string, o_orderkey long")


def _both_counts(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"k": [key[0]], "a": [len(left)], "b": [len(right)]})


@query("udf_cogroup_pandas", "SELECT coalesce(c_custkey, o_custkey) AS k, count(DISTINCT c_custkey) AS a, count(o_orderkey) AS b FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def _cogroup_pandas(s, d):
    a, b = table(s, d, "customer").select("c_custkey"), table(s, d, "orders").select("o_custkey")
    return a.groupBy("c_custkey").cogroup(b.groupBy("o_custkey")).applyInPandas(_both_counts, "k long, a long, b long")


# A contract of our own: pairs whose numbers differ by at most a width


def _pairs_in_reach(node: Node, pairs: DataFrame) -> DataFrame:
    (a,), (b,) = node.key
    near = pairs.where(F.abs(F.col(a) - F.col(b)) <= node.options["width"])
    return node.function(near) if node.function else near


def _by_bands(node: Node, inputs: list[DataFrame]) -> DataFrame:
    """The right side visits its own band and both neighbours, so that each pair in reach meets once."""
    (a,), (b,) = node.key

    def band(c: str) -> Column:
        return F.floor(F.col(c) / node.options["width"])

    left = inputs[0].withColumn("_band", band(a))
    right = inputs[1].withColumn("_visits", F.explode(F.array(band(b) - 1, band(b), band(b) + 1)))
    return _pairs_in_reach(node, left.join(right, F.col("_band") == F.col("_visits")).drop("_band", "_visits"))


def _by_copies(node: Node, inputs: list[DataFrame]) -> DataFrame:
    return _pairs_in_reach(node, inputs[0].crossJoin(F.broadcast(inputs[1])))


register_contract(
    "within_reach",
    (
        Strategy("bands", _by_bands, lambda sizes, cluster: sizes[0] + 3 * sizes[1], exchanges=2),
        Strategy("copies", _by_copies, lambda sizes, cluster: cost.broadcast_cost(sizes[1], cluster.executors), needs_sizes=lambda sizes, cluster: cluster.may_broadcast(sizes[1])),
    ),
)

# Near keys and overlapping ranges as contracts that the planner weighs


def _near_pivots(node: Node, inputs: list[DataFrame]) -> DataFrame:
    (key,), (vector,) = node.key
    return near_match(inputs[0], key, vector, node.options["eps"], node.options["pivots"])


def _near_copies(node: Node, inputs: list[DataFrame]) -> DataFrame:
    (key,), (vector,) = node.key
    return near_by_copies(inputs[0], key, vector, node.options["eps"]) if fits_driver(inputs[0]) else _near_pivots(node, inputs)


register_contract(
    "near_keys",
    (
        # Each record visits some of the pivots' blocks; how many is not known beforehand, so half of them count.
        Strategy("pivots", _near_pivots, lambda sizes, cluster: sizes[0] * 5, exchanges=2),
        Strategy("copies", _near_copies, lambda sizes, cluster: cost.broadcast_cost(sizes[0], cluster.executors, cluster.sent), needs_sizes=lambda sizes, cluster: cluster.may_broadcast(sizes[0])),
    ),
)


def _range_frame(node: Node, inputs: list[DataFrame]) -> DataFrame:
    """One window per key: cheapest to ship, but a key's records lie in one task."""
    (key,), (order,) = node.key
    frame = Window.partitionBy(key).orderBy(F.col(order).cast("double")).rangeBetween(-int(node.options["back"]), 0)
    return inputs[0].select("*", *(c.over(frame).alias(n) for n, c in node.options["aggregates"].items()))


def _range_halo(node: Node, inputs: list[DataFrame]) -> DataFrame:
    (key,), (order,) = node.key
    o = node.options
    return overlap_range(inputs[0], key, F.col(order), o["back"], o["back"], o["aggregates"])


register_contract(
    "overlapping_ranges",
    (
        Strategy("halo", _range_halo, lambda sizes, cluster: sizes[0] * 3, exchanges=2),
        Strategy("frame", _range_frame, lambda sizes, cluster: sizes[0], needs_sizes=lambda sizes, cluster: sizes[0] < 64e6),
    ),
)

_NEAR_SQL = """SELECT a.vec_id AS id1, b.vec_id AS id2 FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id
WHERE list_distance(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) <= 1.1"""
_RANGE_SQL = "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events"


def _near(s, d, strategy):
    df = table(s, d, "embeddings").select("vec_id", "embedding")
    return run(apply_contract("near_keys", (Flow.source(df, "vec_id", sized(df)),), ("vec_id", "embedding"), strategy=strategy, eps=1.1, pivots=8))


def _ranges(s, d, strategy):
    df = table(s, d, "events").select("event_id", "user_id", (micros("ts") / 1_000_000).alias("at"))
    return run(apply_contract("overlapping_ranges", (Flow.source(df, "user_id", sized(df)),), ("user_id", "at"), strategy=strategy, back=86400.0, aggregates={"n": F.count(F.lit(1))})).select("event_id", "n")


for _strategy in ("pivots", "copies"):
    query(f"ic_near_keys_{_strategy}", _NEAR_SQL)(lambda s, d, x=_strategy: _near(s, d, x))
for _strategy in ("halo", "frame"):
    query(f"ic_overlapping_ranges_{_strategy}", _RANGE_SQL)(lambda s, d, x=_strategy: _ranges(s, d, x))

_REACH_SQL = "SELECT p_partkey, s_suppkey FROM part JOIN supplier ON abs(p_retailprice - s_acctbal) <= 50"


def _reach(s, d, strategy):
    parts, suppliers = table(s, d, "part"), table(s, d, "supplier")
    a = Flow.source(parts.select("p_partkey", "p_retailprice"), "p_retailprice", sized(parts))
    b = Flow.source(suppliers.select("s_suppkey", "s_acctbal"), "s_acctbal", sized(suppliers))
    return run(apply_contract("within_reach", (a, b), ("p_retailprice", "s_acctbal"), lambda df: df.select("p_partkey", "s_suppkey"), strategy=strategy, width=50))


for _name, _strategy in (("auto", None), ("bands", "bands"), ("copies", "copies")):
    query(f"ic_registered_{_name}", _REACH_SQL)(lambda s, d, x=_strategy: _reach(s, d, x))


# Measures of accuracy


def sse(points: DataFrame, centres: DataFrame, key: str, vector: str) -> DataFrame:
    """sse: squared distances of all points to their nearest centre."""
    return tasks.kmeans_assign(points, centres, key, vector).agg(F.round(F.sum("dist"), 4).alias("sse"))
