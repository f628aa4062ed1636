"""Registered contracts, edges of plans, curves over time, folds of either side."""

import json
from collections import Counter

import pandas as pd
import pytest
from pyspark.sql import functions as F

from contractflow.curves import curves
from contractflow.operators import surroundings, tasks
from contractflow.plans.cost import Cluster
from contractflow.plans.lowering import run
from contractflow.plans.planner import plan
from contractflow.plans.registry import Strategy, apply_contract, register_contract
from contractflow.plans.spanning import edges
from contractflow.program import ContractError, Flow, PartitionedBy, SameKey, SizeHints, SuperKey, UniqueKey, associate


def test_a_registered_contract_is_planned_by_its_bytes(spark):
    left = spark.createDataFrame([(i, float(i * 7 % 50)) for i in range(40)] + [(99, None)], "a long, x double")
    right = spark.createDataFrame([(i, float(i * 11 % 60) - 5) for i in range(30)] + [(98, None)], "b long, y double")
    want = Counter((p.a, q.b) for p in left.collect() for q in right.collect() if p.x is not None and q.y is not None and abs(p.x - q.y) <= 3)

    def made(sizes, **more):
        flows = [Flow.source(f, size=z) for f, z in zip((left, right), sizes, strict=True)]
        return apply_contract("within_reach", flows, ("x", "y"), lambda df: df.select("a", "b"), width=3, name="near", **more)

    assert plan(made((1e9, 1e3))).strategy("near") == "copies"
    assert plan(made((1e9, 9e8)), Cluster(executors=12)).strategy("near") == "bands"
    assert plan(made((None, 1e3))).strategy("near") == "bands"
    for strategy in ("bands", "copies"):
        assert Counter(map(tuple, run(made((1e3, 1e3), strategy=strategy)).collect())) == want, strategy


def test_registration_rules():
    bands = Strategy("x", lambda n, i: i[0], lambda sizes, cluster: 0.0, needs_sizes=lambda sizes, cluster: True)
    with pytest.raises(ContractError):
        register_contract("match", [bands])
    with pytest.raises(ContractError):
        register_contract("only_with_sizes", [bands])
    with pytest.raises(ContractError):
        apply_contract("unheard_of", [])


def test_edges_name_what_travels():
    a, b = Flow.source(None, "k", 46e9, PartitionedBy(("k",)), name="lines"), Flow.source(None, "j", 40e9, name="orders")
    pairs = a.match(b, "k", "j", emits=SuperKey(("k", "p")), name="pairs")
    found = {(p, c): (pattern, post, pre) for p, c, pattern, post, pre, _ in edges(pairs.reduce(("k", "p"), {}, name="sums"))}
    assert found[("lines", "pairs")][0] == "point-wise" and found[("orders", "pairs")][:2] == ("bipartite", "hash the key")
    assert found[("pairs", "sums")] == ("point-wise", "none", "group as it is sorted")
    small = a.match(Flow.source(None, "j", 1e6, name="few"), "k", "j", name="pairs")
    assert {p: pattern for p, _, pattern, _, _, _ in edges(small)}["few"] in ("replicated", "bipartite")
    crossed = a.cross(b, strategy="grid", name="all")
    assert {pattern for _, _, pattern, _, _, _ in edges(crossed)} == {"grid"}


def test_curves_keep_totals(spark, tmp_path):
    def ended(began, end, cpu, read, written):
        return {"Event": "SparkListenerTaskEnd", "Task Info": {"Launch Time": began, "Finish Time": end}, "Task Metrics": {"Executor CPU Time": cpu, "Shuffle Read Metrics": {"Remote Bytes Read": read, "Local Bytes Read": 1}, "Shuffle Write Metrics": {"Shuffle Bytes Written": written}}}

    tasks_ended = [ended(500, 2500, 2_000_000_000, 99, 400), ended(1000, 1000, 0, 0, 7), {"Event": "SparkListenerTaskEnd", "Task Info": {"Launch Time": 9000, "Finish Time": 9500}}, {"Event": "SparkListenerJobStart"}]
    log = tmp_path / "log"
    log.write_text("\n".join(map(json.dumps, tasks_ended)))
    got = {r.start: r for r in curves(spark, str(log), cores=2).collect()}
    assert sorted(got) == [0, 1, 2, 9]
    assert got[0].cpu_share == pytest.approx(0.25) and got[1].cpu_share == pytest.approx(0.5) and got[9].cpu_share == 0
    assert sum(r.read_bytes for r in got.values()) == pytest.approx(101) and sum(r.written_bytes for r in got.values()) == pytest.approx(407)
    log.write_text("")
    assert curves(spark, str(log), cores=2).count() == 0


def test_a_fold_keeps_the_unique_side(spark):
    few = spark.createDataFrame([(1, 2.0), (2, 5.0)], "u long, x double")
    many = spark.createDataFrame([(7, 1.0), (8, 4.0), (9, 6.0)], "v long, y double")
    below = F.max(F.when(F.col("y") < F.col("x"), F.col("y")))

    def fold(others):
        return {"top": F.array_max(F.transform(F.filter(others, lambda o: o["y"] < F.col("x")), lambda o: o["y"]))}

    want = {(1, 1.0), (2, 4.0)}
    unique = Flow.source(few, "u", 1e3, UniqueKey(("u",)))
    other = Flow.source(many, "v", 1e3)
    right = unique.cross(other, emits=SameKey("left"), strategy="broadcast_right").reduce("u", {"top": below}, fold=fold)
    left = other.cross(unique, emits=SameKey("right"), strategy="broadcast_left").reduce("u", {"top": below}, fold=fold)
    assert {tuple(r) for r in run(right).collect()} == want == {tuple(r) for r in run(left).collect()}


def test_long_lists_become_joins(spark):
    df = spark.range(5000)
    for n in (10, 3000):
        assert surroundings.within(df, "id", list(range(n))).count() == n
    plan_text = surroundings.within(df, "id", list(range(3000)))._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftSemi" in plan_text


def test_correlation_broadcasts_only_what_fits(spark, small):
    df = spark.read.parquet(f"{small}/embeddings.parquet").where("vec_id < 20")
    blocks = tasks.pairwise_correlation(df, "vec_id", "embedding", True)
    near = tasks.pairwise_correlation(df, "vec_id", "embedding", True, "broadcast_right", size=1e3)
    assert "Broadcast" not in blocks._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastNestedLoopJoin" in near._jdf.queryExecution().executedPlan().toString()
    rounded = lambda d: {(r["id1"], r["id2"]): round(r["rho"], 9) for r in d.collect()}
    assert rounded(near) == rounded(blocks) and blocks.count() == 190
    with pytest.raises(ValueError, match="cannot run here"):
        tasks.pairwise_correlation(df, "vec_id", "embedding", True, "broadcast_right", size=1e12)


@pytest.mark.parametrize("executors", [1, 12, 120])
def test_the_planner_picks_what_ships_least(spark, executors):
    """Estimates are within twice what is measured, and the choice is the least of what is measured."""
    from contractflow.measures import traffic

    d, cluster = "/root/testdata/sf0.1", Cluster(executors=executors, tasks=8)
    moved, guessed = {}, {}
    for name in ("broadcast", "partition"):
        flow = tasks.w1_flow(spark, d, "auto")
        forced = {"broadcast": "broadcast_right", "partition": "partition_merge"}[name]
        guessed[name] = min(total for n, s, _, total, _, _ in plan(flow, cluster).considered if n == "pairs" and s == forced)
        moved[name] = traffic(run(tasks.w1_flow(spark, d, name)), executors)["traffic_bytes"]
        assert 0.5 < guessed[name] / moved[name] < 2, (name, guessed, moved)
    picked = plan(tasks.w1_flow(spark, d, "auto"), cluster).strategy("pairs")
    assert picked == {"broadcast": "broadcast_right", "partition": "partition_merge"}[min(moved, key=moved.get)]


def test_calls_are_held_to_what_was_announced(spark):
    df = spark.range(6).selectExpr("id % 2 AS k", "id AS v")
    twice = lambda parts: (pd.concat([p, p]) for p in parts)
    flow = lambda n: Flow.source(df, "k").map(twice, hints=SizeHints(max_per_call=n), opaque_schema="k long, v long")
    assert run(flow(2)).count() == 12
    with pytest.raises(Exception, match="of at most 1"):
        run(flow(1)).count()
    group = lambda n: Flow.source(df, "k").reduce("k", lambda p: p, opaque_schema="k long, v long", hints=SizeHints(max_per_call=n))
    assert run(group(3)).count() == 6
    with pytest.raises(Exception, match="of at most 2"):
        run(group(2)).count()


def test_groups_come_sorted_in_one_sort(spark):
    df = spark.createDataFrame([(i % 3, (7 * i) % 20) for i in range(20)], "k long, v long").repartition(3)
    first = lambda p: p.head(1)
    made = run(Flow.source(df, "k").reduce("k", first, opaque_schema="k long, v long", sort_by=("v",)))
    least = {}
    for i in range(20):
        least[i % 3] = min(least.get(i % 3, 99), (7 * i) % 20)
    assert made._jdf.queryExecution().sparkPlan().toString().count("Sort [") == 1 and made._jdf.queryExecution().executedPlan().toString().count("Sort [") == 1
    assert {r["k"]: r["v"] for r in made.collect()} == least


def test_sides_that_share_a_name_are_refused(spark):
    a, b = (Flow.source(spark.range(3).selectExpr(f"id AS {k}", "id AS same"), k) for k in ("x", "y"))
    for flow in (a.match(b, "x", "y"), a.cross(b, strategy="grid"), a.padded(b, "x", "y", "left")):
        with pytest.raises(ContractError, match="same"):
            run(flow)


def test_three_inputs_are_associated(spark):
    flows = [Flow.source(spark.range(6).withColumnRenamed("id", c)) for c in "abc"]
    units = [F.array(F.col(c) % 2) for c in "abc"]
    made = run(associate(flows, units, F.expr("a < b AND b < c"), lambda d: d.select("a", "b", "c"))).collect()
    assert {tuple(r) for r in made} == {(a, b, c) for a in range(6) for b in range(6) for c in range(6) if a < b < c and a % 2 == b % 2 == c % 2}


def test_edges_have_a_channel_and_a_degree_of_their_own(spark, small):
    from contractflow.queries import QUERIES

    assert "hashpartitioning(l_orderkey" in QUERIES["w1_partitions"](spark, small)._jdf.queryExecution().executedPlan().toString()
    assert "channel-" in str(QUERIES["w1_file_channel"](spark, small).inputFiles())
