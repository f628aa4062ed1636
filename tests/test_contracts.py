"""Laws of the contracts, equality of strategies, plan shapes, and the planner against exhaustive choice."""

from collections import Counter

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from contractflow.measures import count_exchanges, shuffle_phases, traffic
from contractflow.operators import baselines as mr
from contractflow.operators import extensions as ext
from contractflow.operators import tasks
from contractflow.plans import cost
from contractflow.plans.cost import Cluster
from contractflow.plans.lowering import grid_pairs, lower, run
from contractflow.plans.planner import plan
from contractflow.program import ContractError, Flow, PartitionedBy, SameKey, SizeHints, SuperKey, UniqueKey
from contractflow.sources.io import table


def bag(df):
    return Counter(map(tuple, df.select(*sorted(df.columns)).collect()))


@pytest.fixture
def no_adaptive(spark):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.unset("spark.sql.adaptive.enabled")
    spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


@pytest.fixture(scope="module")
def sides(spark):
    rng = np.random.default_rng(0)
    left = [(int(k) if k else None, i) for i, k in enumerate(rng.integers(0, 12, 80))]
    right = [(int(k) if k > 1 else None, -i) for i, k in enumerate(rng.integers(0, 16, 40))]
    return spark.createDataFrame(left, "k long, a long"), spark.createDataFrame(right, "j long, b long")


def test_match_pairs_equal_keys_once(sides):
    left, right = sides
    want = Counter((r.a, s.b, r.k) for r in left.collect() for s in right.collect() if r.k is not None and r.k == s.j)
    for strategy in ("broadcast_left", "broadcast_right", "partition_merge", "partition_hash"):
        f = Flow.source(left, "k", 1e3).match(Flow.source(right, "j", 1e3), "k", "j", strategy=strategy)
        assert bag(run(f)) == want, strategy
    assert bag(tasks.inner_join(left, right, "k", "j", via="cogroup")) == want
    assert bag(mr.mr_join_tagged(left, right, "k", "j").drop("j")) == want
    assert bag(ext.salted_match(left, right, "k", "j", 3).drop("j")) == want


def test_cogroup_has_every_key_and_empty_sides(sides):
    left, right = sides
    count = lambda n: {n: lambda col, here: F.count_if(here)}
    got = run(Flow.source(left, "k").cogroup(Flow.source(right, "j"), ("k", "j"), (count("lefts"), count("rights")))).collect()
    lefts, rights = Counter(r.k for r in left.collect()), Counter(r.j for r in right.collect())
    want = Counter((k, lefts[k], rights[k]) for k in {*lefts, *rights} - {None})
    want += Counter([(None, lefts[None], 0), (None, 0, rights[None])])  # null keys do not meet
    assert Counter((r.k, r.lefts, r.rights) for r in got) == want
    both = run(Flow.source(left, "k").cogroup(Flow.source(right, "j"), ("k", "j"), (count("lefts"), count("rights")), require="both"))
    assert {r.k for r in both.collect()} == ({*lefts} & {*rights}) - {None}


@pytest.mark.parametrize("shape", [(1, 4), (2, 2), (4, 1), (3, 2)])
def test_grid_meets_each_pair_once(sides, shape):
    left, right = sides
    assert bag(grid_pairs(left, right, *shape, None)) == bag(left.crossJoin(right))
    assert bag(mr.mr_theta_grid(left, right, F.expr("a < -b"), *shape)) == bag(left.join(right, F.expr("a < -b")))


@pytest.mark.parametrize("parts", [1, 3, 8])
def test_a_combiner_changes_nothing(sides, parts):
    def add(p: pd.DataFrame) -> pd.DataFrame:
        return p.groupby("k", as_index=False, dropna=False).agg(a=("a", "sum"))

    flow = Flow.source(sides[0].where("k is not null").repartition(parts), "k")
    plain = run(flow.reduce("k", {"a": F.sum("a")}))
    assert bag(run(flow.reduce("k", add, opaque_schema="k long, a long", combine=add))) == bag(plain) == bag(run(flow.reduce("k", add, opaque_schema="k long, a long")))


def test_map_keeps_bags(sides):
    flow = Flow.source(sides[0].select("k"), "k").map(lambda d: d.withColumn("c", F.explode(F.array(F.lit(1), F.lit(1)))))
    assert run(flow).count() == 160


def test_rules_are_enforced(sides):
    left, right = (Flow.source(s) for s in sides)
    with pytest.raises(ContractError):
        left.cross(right, emits=SameKey())
    with pytest.raises(ContractError):
        left.reduce("k", {"a": F.sum("a")}, combine=lambda p: p)
    with pytest.raises(ContractError):
        left.match(right.map(lambda d: d.withColumn("j", F.col("j").cast("string"))), "k", "j").validate()
    with pytest.raises(ContractError):
        left.match(right, "gone", "j").validate()


def test_guarantees_save_exchanges(spark, small, no_adaptive):
    assert count_exchanges(run(tasks.w1_flow(spark, small, "partition"))) == (2, 0)
    assert count_exchanges(run(tasks.w1_flow(spark, small, "broadcast"))) == (1, 1)
    assert count_exchanges(run(tasks.w2_flow(spark, small, "broadcast"))) == (0, 2)
    from contractflow.queries import QUERIES

    assert shuffle_phases(QUERIES["w1_partition"](spark, small)) == 1 and shuffle_phases(QUERIES["w1_mr"](spark, small)) == 2
    points = table(spark, small, "embeddings").select("vec_id", "embedding")
    centres = spark.createDataFrame(tasks.first_points(points, "vec_id", "embedding", 4).collect(), "cid long, cpos array<double>")
    with_, without = (tasks.kmeans_assign(points, centres, "vec_id", "embedding", g) for g in (True, False))
    assert count_exchanges(with_)[0] + 1 <= count_exchanges(without)[0] + 1 and "Exchange hashpartitioning(vec_id" not in with_._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning(vec_id" in without._jdf.queryExecution().executedPlan().toString()


def test_traffic_keeps_the_published_order(spark):
    d = "/root/testdata/sf0.01"
    from contractflow.queries import QUERIES

    moved = {p: traffic(QUERIES[f"w1_{p}"](spark, d), 1)["traffic_bytes"] for p in ("broadcast", "partition", "mr")}
    assert moved["broadcast"] < moved["partition"] <= moved["mr"]


def test_audits_report_broken_promises(spark, small):
    lines = table(spark, small, "lineitem")
    assert ext.audit_unique(lines, ("l_orderkey", "l_linenumber")).first()[0] > 0
    assert ext.audit_unique(table(spark, small, "orders"), ("o_orderkey",)).first()[0] == 0
    assert ext.audit_partitioned(lines.repartition(4), "l_orderkey").first()[0] > 0
    changed = ext.audit_same_key(lines.select(F.col("l_partkey").alias("r"), "l_orderkey").limit(5), lines.select(F.col("l_partkey").alias("r"), (F.col("l_orderkey") * 2).alias("l_orderkey")).limit(5), "r", "l_orderkey")
    assert changed.first()[0] > 0


def test_costs():
    assert cost.partition_cost(10, 4, True) == 4 and cost.broadcast_cost(3, 12) == 36
    assert cost.break_even(46e9, 0.44e9, 0.44e9) == pytest.approx(105.5, abs=0.1)
    assert cost.best_grid(100, 100, 4) == (2, 2) and cost.best_grid(1000, 1, 4) == (4, 1)
    assert not Cluster(memory=1e9).may_broadcast(1e9) and not Cluster().may_broadcast(None)


def _w1(left=46e9, right=0.44e9):
    a = Flow.source(None, "k", left, name="lines")
    b = Flow.source(None, "j", right, name="orders")
    pairs = a.match(b, "k", "j", emits=SuperKey(("k", "p")), hints=SizeHints(0.06), name="pairs")
    return pairs.reduce(("k", "p"), {}, hints=SizeHints(key_ratio=0.0005), name="sums")


def test_more_executors_turn_the_choice():
    assert plan(_w1(), Cluster(executors=12)).strategy("pairs") == "broadcast_right"
    many = plan(_w1(), Cluster(executors=120))
    assert many.strategy("pairs") == "partition_merge" and many.strategy("sums") == "reuse_order"


def test_unknown_sizes_get_the_robust_way():
    a, b = Flow.source(None, "k"), Flow.source(None, "j")
    assert plan(a.match(b, "k", "j", name="m")).strategy("m") == "partition_merge"
    assert plan(a.cross(b, name="c")).strategy("c") == "grid"


@pytest.mark.parametrize("executors", [1, 4, 12, 60, 200])
@pytest.mark.parametrize("sizes", [(46e9, 0.44e9, 1e8), (1e9, 9e8, 8e8), (5e9, 1e6, 3e9)])
def test_the_planner_is_as_good_as_trying_all(executors, sizes):
    a, b, c = (Flow.source(None, k, s, PartitionedBy((k,)) if k == "a" else UniqueKey((k,)) if k == "b" else None, name=k) for k, s in zip("abc", sizes, strict=True))
    one = a.match(b, "a", "b", emits=SameKey(), hints=SizeHints(0.5), name="one")
    two = one.match(c, "a", "c", emits=SuperKey(("a", "x")), hints=SizeHints(0.3), name="two")
    flow = two.reduce(("a", "x"), {}, hints=SizeHints(key_ratio=0.01), name="sum")
    cluster = Cluster(executors=executors)
    assert plan(flow, cluster).choice.rank[:2] == plan(flow, cluster, prune=False).choice.rank[:2]


def test_shared_nodes_run_one_way():
    a, b = Flow.source(None, "k", 1e9, name="a"), Flow.source(None, "j", 1e6, name="b")
    shared = a.match(b, "k", "j", emits=SameKey(), name="shared")
    both = shared.map(lambda d: d, SameKey(), name="l").match(shared.map(lambda d: d, SameKey(), name="r"), "k", "k", name="self")
    assert plan(both).strategy("shared") in ("broadcast_right", "partition_merge")


def test_mining_agrees_with_numpy(spark, small):
    df = table(spark, small, "embeddings")
    rows = df.orderBy("vec_id").collect()
    x = np.array([r["embedding"] for r in rows], float)
    rho = np.corrcoef(x)
    got = tasks.pairwise_correlation(df.where("vec_id < 60"), "vec_id", "embedding").collect()
    assert len(got) == 3600 and max(abs(r["rho"] - rho[r["id1"], r["id2"]]) for r in got) < 1e-9
    centres = x[:10].copy()
    for _ in range(3):
        near = ((x[:, None] - centres[None]) ** 2).sum(-1).argmin(1)
        centres = np.array([x[near == k].mean(0) if (near == k).any() else centres[k] for k in range(10)])
    mine = {r["cid"]: r["cpos"] for r in tasks.kmeans(df.select("vec_id", "embedding"), "vec_id", "embedding", 10, 3, 64).collect()}
    assert max(np.abs(np.array(mine[k]) - centres[k]).max() for k in range(10)) < 1e-9


def test_near_match_finds_all(spark, small):
    df = table(spark, small, "embeddings")
    x = {r["vec_id"]: np.array(r["embedding"], float) for r in df.collect()}
    want = {(a, b) for a in x for b in x if a < b and np.linalg.norm(x[a] - x[b]) <= 1.1}
    assert {tuple(r) for r in ext.near_match(df, "vec_id", "embedding", 1.1).collect()} == want


def test_empty_inputs(sides):
    left, right = sides[0].where("false"), sides[1]
    assert run(Flow.source(left, "k").match(Flow.source(right, "j"), "k", "j")).count() == 0
    assert lower(Flow.source(left, "k", 1.0).cross(Flow.source(right, "j", 1.0)).node).count() == 0
    assert mr.mr_anti_join(right, left, "j", "k").count() == right.where("j is not null").count()
