"""Cases of the reviewer's findings."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from contractflow import queries as engine
from contractflow.llm import jaccard_join
from contractflow.operators import baselines
from contractflow.operators import extensions as ext
from contractflow.operators import tasks
from contractflow.plans.lowering import run
from contractflow.program import Flow
from contractflow.sources import io

QUERIES = engine.queries()


def bag(df):
    columns = sorted(df.columns)
    return sorted(str(tuple(r[c] for c in columns)) for r in df.collect())


def planned(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["ic_match_broadcast", "t_anti_broadcast_right", "t_left_broadcast_right", "join_inner_broadcast", "t_right_broadcast_left"])
def test_a_side_too_large_for_the_driver_is_not_broadcast(spark, small, monkeypatch, name):
    fits = QUERIES[name](spark, small)
    assert "BroadcastHashJoin" in planned(fits)
    monkeypatch.setattr(io, "driver_heap", lambda spark: 100_000.0)
    made = QUERIES[name](spark, small)
    assert "Broadcast" not in planned(made) and bag(made) == bag(fits)


def _near_by_hand(rows, eps):
    out = []
    for i, v in rows:
        for j, w in rows:
            if i is not None and j is not None and i < j and v is not None and w is not None and len(v) == len(w) and None not in (*v, *w):
                if sum((x - y) ** 2 for x, y in zip(v, w, strict=True)) <= eps * eps:
                    out.append((i, j))
    return sorted(out)


@pytest.mark.parametrize("way", ["pivots", "copies"])
@pytest.mark.parametrize("keys", [int, str])
def test_near_pairs_by_blocks(spark, monkeypatch, way, keys):
    """Many blocks, distances of just eps, nulls, equal ids, other widths, and ids of another type."""
    r = random.Random(3)
    rows = [(keys(k), [float(r.randrange(4)) for _ in range(3)]) for k in range(120)]
    rows += [(keys(200 + k), [float(r.randrange(3))] * 2) for k in range(20)] + [(keys(0), [0.0, 1.0, 1.0]), (None, [0.0, 1.0, 1.0]), (keys(300), None), (keys(301), [1.0, None, 2.0]), (keys(302), []), (keys(303), [])]
    monkeypatch.setattr(ext, "NEAR", 16)
    monkeypatch.setattr(ext, "COPIED", 16)
    df = spark.createDataFrame(rows, f"k {'long' if keys is int else 'string'}, v array<double>")
    made = ext.near_match(df, "k", "v", 1.0) if way == "pivots" else ext.near_by_copies(df, "k", "v", 1.0)
    assert sorted(map(tuple, made.collect())) == _near_by_hand(rows, 1.0)


def test_near_copies_take_any_order_within_a_block(spark):
    """A block's two copies may hold its vectors in different orders."""
    import pyarrow as pa

    ids, flat = [1, 2, 3], [0.0, 0.1, 5.0]
    row = {"width": [1], "block": [0], "ids": [ids], "flat": [flat], "width2": [1], "block2": [0], "ids2": [ids[::-1]], "flat2": [flat[::-1]]}
    made = pa.Table.from_batches(list(ext._near_blocks(1.0)(iter(pa.table(row).to_batches()))))
    assert made.to_pydict() == {"id1": [1], "id2": [2]}


@pytest.mark.parametrize("strategy", ["cartesian", "broadcast_left", "broadcast_right", "grid"])
def test_a_reduce_on_one_side_of_a_cross_runs_before_it(spark, strategy):
    a = spark.createDataFrame([(1,), (1,), (2,), (None,), (3,), (3,), (3,)], "k long")
    b = spark.createDataFrame([(5,), (7,), (None,)], "v long")
    aggregates = {"n": F.count(F.lit(1)), "s": F.sum("v"), "least": F.min("v"), "mean": F.avg("v")}
    want = bag(a.crossJoin(b).groupBy("k").agg(*(c.alias(n) for n, c in aggregates.items())))
    for sides in ((a, b), (b, a)):
        flow = Flow.source(sides[0], size=100.0).cross(Flow.source(sides[1], size=100.0), strategy=strategy, grid=(2, 2) if strategy == "grid" else None)
        made = run(flow.reduce("k", aggregates))
        assert "_times_met" in planned(made) and bag(made) == want
        assert run(flow.reduce("k", {"both": F.sum(F.col("v") * F.col("k"))})).count() == 4
    assert run(Flow.source(a, size=100.0).cross(Flow.source(b.limit(0), size=100.0), strategy=strategy, grid=(2, 2)).reduce("k", aggregates)).count() == 0


@pytest.mark.parametrize("name", ["ic_cross_cartesian", "ic_cross_broadcast"])
def test_no_pair_of_the_whole_cross_is_made(spark, small, name):
    assert "_times_met" in planned(QUERIES[name](spark, small))


def test_opaque_cogroup_of_many_groups(spark, tmp_path, monkeypatch):
    """Keys beyond 2 ** 53 beside nulls, keys of one side only, in several blocks and by far fewer calls than keys."""
    from contractflow.plans import lowering

    monkeypatch.setattr(lowering, "BLOCK_BYTES", 4096)
    big = 2**60
    orders = [big + k for k in range(40)] + [None, None]
    lines = [big + k // 2 for k in range(60)] + [None]
    spark.createDataFrame([(k,) for k in orders], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame([(k,) for k in lines], "l_orderkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    made = QUERIES["ic_cogroup_opaque"](spark, str(tmp_path))
    assert "o_orderkey#" not in planned(made).split("FlatMapCoGroupsInPandas [")[1].split("]")[0]
    want = {(k, orders.count(k), lines.count(k)) for k in {*orders, *lines}}
    assert {(r["o_orderkey"], r["orders"], r["lines"]) for r in made.collect()} == want


def test_cells_of_the_theta_grid_by_hand_stay_small(spark, monkeypatch):
    monkeypatch.setattr(baselines, "CELL", (8, 4))
    left, right = spark.range(100).select(F.col("id").alias("a")), spark.range(50).select(F.col("id").alias("b"))
    made = baselines.mr_theta_grid(left, right, F.expr("a < b"), 2, 3)
    assert "sequence(0, 14" in made._jdf.queryExecution().analyzed().toString()  # 3 columns, each cut in 5
    assert bag(made) == bag(left.join(right, F.expr("a < b")))


@pytest.mark.parametrize("triangular", [False, True])
def test_correlation_sends_a_block_once_to_each_other(spark, monkeypatch, triangular):
    monkeypatch.setattr(tasks, "CORRELATED", 8)
    r = random.Random(5)
    rows = [(k, [r.random() for _ in range(4)]) for k in range(30)] + [(30, [1.0] * 4), (31, None)]
    made = tasks.blocked_correlation(spark.createDataFrame(rows, "k long, v array<double>"), "k", "v", triangular)
    generated = made._jdf.queryExecution().analyzed().toString()
    assert generated.count("explode") == 1 and "Union" not in generated
    got = {(x["id1"], x["id2"]): x["rho"] for x in made.collect()}
    assert set(got) == {(i, j) for i in range(32) for j in range(32) if i < j or not triangular}
    want = np.corrcoef([v for _, v in rows[:30]])
    assert all(abs(got[i, j] - want[i, j]) < 1e-12 for i, j in got if max(i, j) < 30)
    assert all(x is None for (i, j), x in got.items() if max(i, j) >= 30)


def test_near_keys_by_pivots_meet_in_cells(spark, small):
    made = QUERIES["ic_near_keys_pivots"](spark, small)
    assert "FlatMapGroupsInArrow" in planned(made) and "Join" not in planned(made)


def test_components_of_a_long_chain_keep_the_size_estimate_bounded(spark):
    """Estimates that double their digits each round take the driver's memory; twice, as operator 1 takes components of what it found by components."""
    chain = spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    once = jaccard_join.components(chain)
    twice = jaccard_join.components(once.where("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b")))
    assert all(r["root"] == 0 for r in once.collect()) and once.count() == 301 and twice.count() == 301
    assert all(io.known_bytes(df) < 2.0**400 for df in (once, twice))


@pytest.mark.parametrize("name", ["t_theta_auto", "t_theta_cartesian", "t_theta_mr_mapside"])
def test_the_side_of_a_theta_join_that_stays_is_dealt_to_all_tasks(spark, small, name):
    made = QUERIES[name](spark, small)
    assert "REPARTITION_BY_NUM" in planned(made) and bag(made) == bag(QUERIES["t_theta_grid"](spark, small))


@pytest.mark.parametrize("triangular", [False, True])
def test_correlation_of_null_and_equal_ids(spark, monkeypatch, triangular):
    monkeypatch.setattr(tasks, "CORRELATED", 8)
    monkeypatch.setattr(tasks, "STRIP", 3)
    r = random.Random(6)
    rows = [(k, [r.random() for _ in range(4)]) for k in (*range(20), 7, 7, None)] + [(30, [2.0] * 4), (31, None)]
    made = tasks.blocked_correlation(spark.createDataFrame(rows, "k long, v array<double>"), "k", "v", triangular)
    want = [(i, j, None if v is None or w is None or 30 in (i, j) else round(float(np.corrcoef(v, w)[0, 1]), 9) + 0.0) for i, v in rows for j, w in rows if not triangular or (i is not None and j is not None and i < j)]
    assert sorted(map(str, ((x["id1"], x["id2"], None if x["rho"] is None else round(x["rho"], 9) + 0.0) for x in made.collect()))) == sorted(map(str, want))


def test_correlations_are_rounded_in_doubles(spark, small):
    """Halves away from zero, as SQL rounds; no decimal for each pair."""
    assert "round(" not in planned(QUERIES["t_corr_triangular"](spark, small))
    made = engine._rounded(spark.createDataFrame([(1, 1, x) for x in (0.0078125, -0.0078125, -1e-9, 1.0, -1.0, 0.1234564, None)], "id1 long, id2 long, rho double"))
    assert [str(x["rho"]) for x in made.collect()] == ["0.007813", "-0.007813", "0.0", "1.0", "-1.0", "0.123456", "None"]


def test_rows_of_the_correlation_matrix_by_numbers(spark, tmp_path, monkeypatch):
    """Some row numbers a call and some columns of the cache at once; variables without variance, without values, and of null and equal ids."""
    for name, value in (("NUMBERS", 7), ("ROWS", 2), ("COLUMNS", 5)):
        monkeypatch.setattr(baselines, name, value)
    r = random.Random(7)
    rows = [(k, [r.random() for _ in range(4)]) for k in (*range(20), 7, None)] + [(30, [2.0] * 4), (31, None)]
    spark.createDataFrame(rows, "k long, v array<double>").write.parquet(f"{tmp_path}/vectors")
    made = baselines.mr_correlation(spark.read.parquet(f"{tmp_path}/vectors"), "k", "v")
    want = [(i, j, None if v is None or w is None or 30 in (i, j) else round(float(np.corrcoef(v, w)[0, 1]), 9) + 0.0) for i, v in rows for j, w in rows]
    assert "MapInArrow" in planned(made) and "Generate" not in planned(made)
    assert sorted(map(str, ((x["id1"], x["id2"], None if x["rho"] is None else round(x["rho"], 9) + 0.0) for x in made.collect()))) == sorted(map(str, want))


@pytest.mark.parametrize("fault, least", [(None, 0.0), ("values", 0.01), ("missing", 1.0), ("null", 1.0)])
def test_error_of_the_correlation_meets_in_cells(spark, monkeypatch, fault, least):
    """Pairs are not sent to meet; a fault of either way is found in any cell, and a pair that one way lacks is an error of 1."""
    monkeypatch.setattr(tasks, "CORRELATED", 8)
    r = random.Random(8)
    df = spark.createDataFrame([(k, [r.random() for _ in range(4)]) for k in range(30)] + [(None if fault == "null" else 30, [0.5, 0.1, 0.2, 0.9])], "k long, v array<double>")
    true = baselines.centred
    if fault == "values":
        monkeypatch.setattr(baselines, "centred", lambda *a: true(*a).withColumn("n", F.when(F.col("id") == 11, F.col("n") * 1.1).otherwise(F.col("n"))))
    elif fault == "missing":
        monkeypatch.setattr(baselines, "centred", lambda *a: true(*a).where("id <> 11"))
    made = baselines.correlation_error(df, "k", "v")
    assert "Join" not in planned(made)
    err = made.agg(F.max("err")).first()[0]
    assert err < 1e-12 if fault is None else least <= err <= 1.0


def test_cells_of_the_theta_grid_stay_small_and_go_to_all_tasks(spark, monkeypatch):
    from contractflow.plans import lowering

    monkeypatch.setattr(lowering, "CELL", (4, 8))
    few = spark.createDataFrame([(k % 7, ) for k in range(30)] + [(None,)], "a long")
    many = spark.range(100).select((F.col("id") % 9).alias("b"))
    for left, right, built in ((few, many, "BuildLeft"), (many, few, "BuildRight")):
        made = tasks.theta_join(left, right, F.expr("a < b"), "grid", (2, 3))
        plan = made._jdf.queryExecution().analyzed().toString()
        assert all(f"sequence(0, {most}" in plan for most in ((14, 7) if left is few else (8, 13)))
        assert "REPARTITION_BY_NUM" in planned(made) and built in planned(made)
        assert bag(made) == bag(left.join(right, F.expr("a < b")))
