"""Operators around the contracts: scans, joins, aggregates, windows, sets, functions and user-defined functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from contractflow.functions import vectors
from contractflow.functions.times import micros
from contractflow.operators import extensions as ext
from contractflow.operators.tasks import money
from contractflow.sources.io import csv_round_trip, fits_driver, shared_folder, table

QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = (f, sql)
        return f

    return add


def _add(name: str, f: Callable, sql: str | None) -> None:
    QUERIES[name] = (f, sql)


t = table
_DAY = lambda x: F.lit(x).cast("timestamp_ntz")

# Scans, projections, filters
_add("scan_lineitem_pruned", lambda s, d: t(s, d, "lineitem").where("l_quantity > 45").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")


@query("scan_csv_roundtrip", "SELECT l_orderkey, l_linenumber, l_quantity, l_returnflag FROM lineitem")
def _csv(s, d):
    return csv_round_trip(t(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity", "l_returnflag"), shared_folder(s, "csv"))


_add("proj_expr", lambda s, d: t(s, d, "lineitem").select("l_orderkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net")), "SELECT l_orderkey, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem")
_add("proj_struct", lambda s, d: t(s, d, "nation").select(F.struct("n_nationkey", "n_name").alias("x")).select("x.n_nationkey", F.upper("x.n_name").alias("name")), "SELECT n_nationkey, upper(n_name) AS name FROM nation")
_add("filter_range_date", lambda s, d: t(s, d, "orders").where((F.col("o_orderdate") >= _DAY("1996-01-01")) & (F.col("o_orderdate") < _DAY("1997-01-01"))).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01'")
_add("filter_in_list", lambda s, d: t(s, d, "part").where(F.col("p_size").isin(1, 7, 9)).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_size IN (1, 7, 9)")
_add("filter_like", lambda s, d: t(s, d, "part").where(F.col("p_name").like("%a%")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_name LIKE '%a%'")
_add("filter_between", lambda s, d: t(s, d, "part").where(F.col("p_size").between(5, 9) | (F.col("p_size") == 40)).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 9 OR p_size = 40")
_add("case_when", lambda s, d: t(s, d, "customer").select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "low").otherwise("high").alias("band")), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS band FROM customer")
_add("sample_hash_key", lambda s, d: t(s, d, "orders").where(F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long") % 10 < 1).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 8))::BIGINT % 10 < 1")

# Joins
_ol = "SELECT l_orderkey, l_linenumber, o_custkey FROM lineitem {} orders ON l_orderkey = o_orderkey"


def _lo(s, d):
    return t(s, d, "lineitem").select("l_orderkey", "l_linenumber"), t(s, d, "orders").select("o_orderkey", "o_custkey")


@query("join_range", "SELECT p_partkey, s_suppkey FROM part JOIN supplier ON p_retailprice >= s_acctbal AND p_retailprice < s_acctbal + 100")
def _range(s, d):
    """Bands of 100: a price meets balances of its own band and the one below."""
    parts = t(s, d, "part").select("p_partkey", "p_retailprice", F.floor(F.col("p_retailprice") / 100).alias("band"))
    balances = t(s, d, "supplier").select("s_suppkey", "s_acctbal", F.explode(F.array(F.floor(F.col("s_acctbal") / 100), F.floor(F.col("s_acctbal") / 100) + 1)).alias("b"))
    return parts.join(balances, (F.col("band") == F.col("b")) & F.expr("p_retailprice >= s_acctbal AND p_retailprice < s_acctbal + 100")).select("p_partkey", "s_suppkey")


@query("join_interval", "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _interval(s, d):
    e = t(s, d, "events").select("event_id", "user_id", (micros("ts") / 1_000_000).alias("x"))
    a = e.select(F.col("event_id").alias("e1"), "user_id", F.col("x").alias("x1"), F.explode(F.array(F.floor(F.col("x") / 3600), F.floor(F.col("x") / 3600) + 1)).alias("h"))
    b = e.select(F.col("event_id").alias("e2"), F.col("user_id").alias("u2"), F.col("x").alias("x2"), F.floor(F.col("x") / 3600).alias("h2"))
    return a.join(b, F.expr("user_id = u2 AND h = h2 AND x2 > x1 AND x2 <= x1 + 3600")).select("e1", "e2")


@query("join_asof", """SELECT event_id, click FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS)
OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS click FROM events) WHERE event_type = 'purchase'""")
def _asof(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    e = t(s, d, "events").withColumn("click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w))
    return e.where("event_type = 'purchase'").select("event_id", "click")


_add("join_multiway_chain", lambda s, d: t(s, d, "lineitem").select("l_orderkey").join(t(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(t(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n")), "SELECT r_name, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
_add("join_skew_salted", lambda s, d: ext.salted_match(t(s, d, "orders").select("o_orderkey", F.when(F.col("o_orderkey") % 2 == 0, F.lit(1)).otherwise(F.col("o_custkey")).alias("k")), t(s, d, "customer").select("c_custkey", "c_name"), "k", "c_custkey", 8).select("o_orderkey", "c_name"), "SELECT o_orderkey, c_name FROM orders JOIN customer ON c_custkey = CASE WHEN o_orderkey % 2 = 0 THEN 1 ELSE o_custkey END")
_nulls = "CASE WHEN o_orderkey % 7 = 0 THEN NULL ELSE o_custkey END"
_add("join_null_keys", lambda s, d: t(s, d, "orders").select("o_orderkey", F.expr(_nulls).alias("k")).join(t(s, d, "customer").select("c_custkey"), F.col("k") == F.col("c_custkey"), "left").select("o_orderkey", "c_custkey"), f"SELECT o_orderkey, c_custkey FROM (SELECT o_orderkey, {_nulls} AS k FROM orders) LEFT JOIN customer ON k = c_custkey")
_add("join_null_safe", lambda s, d: t(s, d, "orders").groupBy(F.expr(_nulls).alias("k")).agg(F.count(F.lit(1)).alias("n")).join(t(s, d, "orders").select(F.expr(_nulls).alias("k2")).distinct(), F.col("k").eqNullSafe(F.col("k2"))).select("k", "n"), f"SELECT {_nulls} AS k, count(*) AS n FROM orders GROUP BY 1")


@query("join_lateral_topn", """SELECT c_custkey, o_orderkey FROM (SELECT o_custkey AS c_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2""")
def _lateral(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(s, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 2").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey")


# Aggregations
_add("agg_sum_count_avg_min_max", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(money("l_extendedprice").alias("total"), F.count(F.lit(1)).alias("n"), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high"), F.round(money("l_quantity") / F.count(F.lit(1)), 6).alias("mean")), "SELECT l_returnflag, l_linestatus, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS total, count(*) AS n, min(l_quantity) AS low, max(l_quantity) AS high, round(CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) / count(*), 6) AS mean FROM lineitem GROUP BY 1, 2")
_add("agg_global", lambda s, d: t(s, d, "lineitem").agg(money("l_quantity").alias("q"), F.count(F.lit(1)).alias("n")), "SELECT CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS q, count(*) AS n FROM lineitem")
_add("agg_multi_distinct", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_suppkey").alias("s"), F.count_distinct("l_partkey").alias("p")), "SELECT l_returnflag, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_partkey) AS p FROM lineitem GROUP BY 1")
_add(
    "agg_approx_distinct",  # the sketch beside the exact count: within three standard errors
    lambda s, d: t(s, d, "lineitem").agg(F.count_distinct("l_partkey").alias("n"), F.approx_count_distinct("l_partkey", 0.02).alias("p")).select("n", (F.abs(F.col("p") - F.col("n")) <= 0.06 * F.col("n")).alias("near")),
    "SELECT count(DISTINCT l_partkey) AS n, TRUE AS near FROM lineitem",
)
_add("agg_cube", lambda s, d: t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("g")), "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping_id(l_returnflag, l_linestatus) AS INT) AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
_add("agg_rollup", lambda s, d: t(s, d, "orders").rollup("o_orderpriority", "o_orderstatus").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderpriority, o_orderstatus)")
_add("agg_grouping_sets", lambda s, d: t(s, d, "orders").groupingSets([["o_orderpriority"], ["o_orderstatus"]], "o_orderpriority", "o_orderstatus").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus))")
_add("agg_pivot", lambda s, d: t(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\", count(*) FILTER (o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY 1")
_add("agg_filter_clause", lambda s, d: t(s, d, "lineitem").groupBy("l_suppkey").agg(F.count_if(F.col("l_quantity") > 25).alias("big")), "SELECT l_suppkey, count(*) FILTER (l_quantity > 25) AS big FROM lineitem GROUP BY 1")
_add("agg_stats", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("r")), "SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS sd, round(corr(l_quantity, l_extendedprice), 4) AS r FROM lineitem GROUP BY 1")
_add("agg_collect_sorted", lambda s, d: t(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names")), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
_add("agg_min_by_max_by", lambda s, d: t(s, d, "events").groupBy("user_id").agg(F.min_by("event_id", F.struct("ts", "event_id")).alias("first"), F.max_by("event_id", F.struct("ts", "event_id")).alias("last")), "SELECT user_id, arg_min(event_id, (ts, event_id)) AS first, arg_max(event_id, (ts, event_id)) AS last FROM events GROUP BY 1")
_add("agg_having", lambda s, d: t(s, d, "orders").groupBy("o_custkey").count().where("count > 12").withColumnRenamed("count", "n"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")

# Windows, sorts, sets
_u = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_uw = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
_add("win_row_number", lambda s, d: t(s, d, "events").select("event_id", F.row_number().over(_u()).cast("long").alias("r")), f"SELECT event_id, row_number() {_uw} AS r FROM events")
_add("win_rank_dense", lambda s, d: t(s, d, "orders").select("o_orderkey", F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).cast("long").alias("r")), "SELECT o_orderkey, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS r FROM orders")
_add("win_ntile", lambda s, d: t(s, d, "events").select("event_id", F.ntile(4).over(_u()).cast("long").alias("q")), f"SELECT event_id, ntile(4) {_uw} AS q FROM events")
_add("win_percent_rank", lambda s, d: t(s, d, "events").select("event_id", F.round(F.percent_rank().over(_u()), 6).alias("p")), f"SELECT event_id, round(percent_rank() {_uw}, 6) AS p FROM events")
_add("win_lag_lead", lambda s, d: t(s, d, "events").select("event_id", F.lag("event_id").over(_u()).alias("before"), F.lead("event_id").over(_u()).alias("after")), f"SELECT event_id, lag(event_id) {_uw} AS before, lead(event_id) {_uw} AS after FROM events")
_add("win_first_last", lambda s, d: t(s, d, "events").select("event_id", F.first("event_id").over(_u()).alias("f"), F.last("event_id").over(_u().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("l")), f"SELECT event_id, first_value(event_id) {_uw} AS f, last_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS l FROM events")
_add("win_rows_frame", lambda s, d: t(s, d, "events").select("event_id", F.count(F.lit(1)).over(_u().rowsBetween(-2, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n FROM events")
_add("win_running_sum", lambda s, d: t(s, d, "orders").select("o_orderkey", F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).cast("double").alias("total")), "SELECT o_orderkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS total FROM orders")
_add("topk_global", lambda s, d: t(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
_add("limit_offset", lambda s, d: t(s, d, "orders").orderBy("o_orderkey").offset(5).limit(10).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 5")
_sets = {"union_all": ("UNION ALL", lambda a, b: a.union(b)), "union": ("UNION", lambda a, b: a.union(b).distinct()), "intersect": ("INTERSECT", lambda a, b: a.intersect(b)), "intersect_all": ("INTERSECT ALL", lambda a, b: a.intersectAll(b)), "except": ("EXCEPT", lambda a, b: a.subtract(b)), "except_all": ("EXCEPT ALL", lambda a, b: a.exceptAll(b))}
for _name, (_op, _f) in _sets.items():
    _add(f"set_{_name}", lambda s, d, f=_f: f(t(s, d, "orders").select(F.col("o_custkey").alias("k")), t(s, d, "customer").where("c_nationkey < 12").select(F.col("c_custkey").alias("k"))), f"SELECT o_custkey AS k FROM orders {_op} SELECT c_custkey AS k FROM customer WHERE c_nationkey < 12")
_add("distinct_rows", lambda s, d: t(s, d, "lineitem").select("l_returnflag", "l_linestatus").distinct(), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
_add("drop_duplicates_key", lambda s, d: t(s, d, "part").groupBy("p_name").agg(F.min("p_partkey").alias("p_partkey")), "SELECT p_name, min(p_partkey) AS p_partkey FROM part GROUP BY 1")

# Scalar functions
_add("fn_string", lambda s, d: t(s, d, "part").select("p_partkey", F.substring("p_name", 1, 3).alias("a"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("b"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.length("p_name").cast("long").alias("n")), "SELECT p_partkey, substr(p_name, 1, 3) AS a, lpad(CAST(p_size AS VARCHAR), 4, '0') AS b, concat_ws('-', p_brand, p_type) AS c, length(p_name) AS n FROM part")
_add("fn_date", lambda s, d: t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff("o_orderdate", _DAY("1995-01-01")).cast("long").alias("days")), "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, datediff('day', TIMESTAMP '1995-01-01', o_orderdate) AS days FROM orders")
_add("fn_math", lambda s, d: t(s, d, "part").select("p_partkey", F.floor("p_retailprice").alias("f"), F.round(F.sqrt("p_size"), 6).alias("q"), (F.col("p_partkey") % 7).alias("m")), "SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, round(sqrt(p_size), 6) AS q, p_partkey % 7 AS m FROM part")
_add("fn_hof", lambda s, d: t(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos")), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
_add("fn_json", lambda s, d: t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
_add("fn_null", lambda s, d: t(s, d, "orders").select("o_orderkey", F.coalesce(F.expr(_nulls), F.lit(-1)).alias("k")), f"SELECT o_orderkey, coalesce({_nulls}, -1) AS k FROM orders")
_add("fn_vector", lambda s, d: t(s, d, "embeddings").select("vec_id", F.round(vectors.norm(F.col("embedding").cast("array<double>")), 6).alias("n")), "SELECT vec_id, round(sqrt(list_inner_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[]))), 6) AS n FROM embeddings")
_add("fn_url_parts", lambda s, d: t(s, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages")
_add("fn_tokens", lambda s, d: t(s, d, "documents").select(F.explode(F.array_remove(F.split("text", r"[\x20\x09-\x0D]+"), "")).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n")), r"SELECT w, count(*) AS n FROM (SELECT unnest(regexp_split_to_array(text, '[\x20\x09-\x0D]+')) AS w FROM documents) WHERE w <> '' GROUP BY w")
_add("conv_turn_stats", lambda s, d: t(s, d, "conversations").groupBy("role").agg(F.count(F.lit(1)).alias("n"), F.max(F.length("text")).cast("long").alias("longest")), "SELECT role, count(*) AS n, max(length(text)) AS longest FROM conversations GROUP BY 1")
_add("doc_label_outer", lambda s, d: t(s, d, "documents").select("doc_id").join(t(s, d, "labels"), "doc_id", "full").select("doc_id", "quality", "toxic"), "SELECT doc_id, quality, toxic FROM documents FULL JOIN labels USING (doc_id)")

# User-defined functions
_DOUBLED = "SELECT p_partkey, p_size * 2 AS twice FROM part"


@query("udf_pandas", _DOUBLED)
def _pandas(s, d):
    f = F.pandas_udf(lambda x: x * 2, "int")
    return t(s, d, "part").select("p_partkey", f("p_size").alias("twice"))


@query("udf_scalar", _DOUBLED)
def _scalar(s, d):
    return t(s, d, "part").select("p_partkey", F.udf(lambda x: x * 2, "int", useArrow=True)("p_size").alias("twice"))


def _twice(parts):
    for p in parts:
        yield p.assign(twice=p["p_size"] * 2)[["p_partkey", "twice"]]


_add("udf_map_in_pandas", lambda s, d: t(s, d, "part").select("p_partkey", "p_size").mapInPandas(_twice, "p_partkey long, twice int"), _DOUBLED)


def _twice_arrow(batches):
    import pyarrow as pa
    import pyarrow.compute as pc

    for b in batches:
        yield pa.record_batch([b.column("p_partkey"), pc.multiply(b.column("p_size"), pa.scalar(2, pa.int32()))], names=["p_partkey", "twice"])


_add("udf_map_in_arrow", lambda s, d: t(s, d, "part").select("p_partkey", "p_size").mapInArrow(_twice_arrow, "p_partkey long, twice int"), _DOUBLED)
_NUMBERS = "SELECT l_suppkey, CAST(sum(l_linenumber) AS BIGINT) AS n FROM lineitem GROUP BY 1"


@query("udaf_grouped_agg", _NUMBERS)
def _grouped(s, d):
    from pyspark.sql.functions import PandasUDFType

    total = F.pandas_udf(lambda x: int(x.sum()), "long", PandasUDFType.GROUPED_AGG)
    return t(s, d, "lineitem").groupBy("l_suppkey").agg(total("l_linenumber").alias("n"))


@query("udtf_split", "SELECT p_partkey, unnest(string_split(p_type, ' ')) AS word FROM part")
def _udtf(s, d):
    from pyspark.sql.functions import udtf

    class Words:
        def eval(self, text: str):
            for w in text.split(" "):
                yield (w,)

    s.udtf.register("cf_words", udtf(Words, returnType="word: string"))
    t(s, d, "part").createOrReplaceTempView("cf_part")
    return s.sql("SELECT p_partkey, word FROM cf_part, LATERAL cf_words(p_type)")


def _iterated(parts):
    for x in parts:
        yield x * 2


@query("udf_pandas_iter", _DOUBLED)
def _pandas_iter(s, d):
    from pyspark.sql.functions import PandasUDFType

    return t(s, d, "part").select("p_partkey", F.pandas_udf(_iterated, "int", PandasUDFType.SCALAR_ITER)("p_size").alias("twice"))


@query("udf_sql_registered", _DOUBLED)
def _registered(s, d):
    s.udf.register("cf_twice", lambda x: x * 2, "int")
    t(s, d, "part").createOrReplaceTempView("cf_part_sizes")
    return s.sql("SELECT p_partkey, cf_twice(p_size) AS twice FROM cf_part_sizes")


def _group_total(p):
    return p.groupby("l_suppkey", as_index=False).agg(n=("n", "sum"))


_add("udaf_apply_in_pandas", lambda s, d: t(s, d, "lineitem").select("l_suppkey", F.col("l_linenumber").cast("long").alias("n")).groupBy("l_suppkey").applyInPandas(_group_total, "l_suppkey long, n long"), _NUMBERS)


def _both_counts(key, left, right):
    import pyarrow as pa

    return pa.table({"k": [key[0].as_py()], "a": [left.num_rows], "b": [right.num_rows]})


_add("udf_cogroup_arrow", lambda s, d: t(s, d, "customer").select("c_custkey").groupBy("c_custkey").cogroup(t(s, d, "orders").select("o_custkey").groupBy("o_custkey")).applyInArrow(_both_counts, "k long, a long, b long"), "SELECT coalesce(c_custkey, o_custkey) AS k, count(DISTINCT c_custkey) AS a, count(o_orderkey) AS b FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY 1")


@query("udtf_table_arg_partitioned", "SELECT user_id, count(*) AS n, arg_max(event_id, (ts, event_id)) AS last FROM events GROUP BY user_id")
def _table_arg(s, d):
    from pyspark.sql.functions import udtf

    class Last:
        def __init__(self):
            self.n, self.user, self.last = 0, None, None

        def eval(self, row):
            self.n, self.user, self.last = self.n + 1, row["user_id"], row["event_id"]

        def terminate(self):
            yield (self.user, self.n, self.last)

    made = udtf(Last, returnType="user_id: bigint, n: bigint, last: bigint")
    return made(t(s, d, "events").select("user_id", "ts", "event_id").asTable().partitionBy("user_id").orderBy("ts", "event_id"))


_add("agg_distinct", lambda s, d: t(s, d, "orders").agg(F.count_distinct("o_custkey").alias("n")), "SELECT count(DISTINCT o_custkey) AS n FROM orders")
_add("agg_hash_running", lambda s, d: t(s, d, "lineitem").select("l_suppkey", "l_linenumber").repartition("l_suppkey").groupBy("l_suppkey").agg(F.sum("l_linenumber").alias("n")), _NUMBERS)
_add("win_range_frame", lambda s, d: t(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(micros("ts")).rangeBetween(-86_400_000_000, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events")
_add("topk_per_group", lambda s, d: t(s, d, "part").withColumn("r", F.row_number().over(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("r <= 3").select("p_brand", "p_partkey"), "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r <= 3")
_add("sort_multi", lambda s, d: t(s, d, "customer").orderBy("c_mktsegment", F.desc("c_acctbal"), "c_custkey").select("c_custkey", "c_mktsegment"), "SELECT c_custkey, c_mktsegment FROM customer ORDER BY c_mktsegment, c_acctbal DESC, c_custkey")
_add("fn_array", lambda s, d: t(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.element_at("embedding", 2).cast("double").alias("second"), F.array_max("embedding").cast("double").alias("top")), "SELECT vec_id, len(embedding) AS n, CAST(embedding[2] AS DOUBLE) AS second, CAST(list_max(embedding) AS DOUBLE) AS top FROM embeddings")
_add("fn_map", lambda s, d: t(s, d, "events").select("event_id", F.element_at(F.from_json("props", "map<string,long>"), "k").alias("k")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
_add("fn_struct", lambda s, d: t(s, d, "supplier").select(F.struct("s_suppkey", F.struct("s_name").alias("in")).alias("x")).select("x.s_suppkey", F.col("x.in.s_name").alias("name")), "SELECT s_suppkey, s_name AS name FROM supplier")
_add("fn_cast_decimal", lambda s, d: t(s, d, "part").select("p_partkey", F.col("p_retailprice").cast("decimal(12,2)").cast("double").alias("price")), "SELECT p_partkey, CAST(CAST(p_retailprice AS DECIMAL(12,2)) AS DOUBLE) AS price FROM part")
_add("fn_conditional", lambda s, d: t(s, d, "part").select("p_partkey", F.greatest("p_size", F.lit(10)).alias("g"), F.expr("IF(p_size > 25, 'big', 'small')").alias("s")), "SELECT p_partkey, greatest(p_size, 10) AS g, CASE WHEN p_size > 25 THEN 'big' ELSE 'small' END AS s FROM part")
_add("fn_html_strip", lambda s, d: t(s, d, "pages").select("page_id", F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("n")), "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n FROM pages")


def hinted(df: DataFrame, hint: str) -> DataFrame:
    """df with a join's hint; a broadcast that does not fit in the driver becomes a merge."""
    return df.hint("merge" if hint == "broadcast" and not fits_driver(df) else hint)


for _name, _hint in (("broadcast", "broadcast"), ("merge", "merge"), ("shufflehash", "shuffle_hash")):
    _add(f"join_inner_{_name}", lambda s, d, h=_hint: _lo(s, d)[0].join(hinted(_lo(s, d)[1], h), F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_linenumber", "o_custkey"), _ol.format("JOIN"))
