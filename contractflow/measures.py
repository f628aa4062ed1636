"""What a plan costs: exchanges, shuffle phases, traffic and time."""

from __future__ import annotations

import re
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame


def physical_plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_exchanges(df: DataFrame) -> tuple[int, int]:
    """Shuffles and broadcasts in the physical plan before it runs."""
    text = physical_plan(df)
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Single|Round)", text)), len(re.findall(r"BroadcastExchange ", text))


def shuffle_phases(df: DataFrame) -> int:
    """Most shuffles on a path from a source to the sink."""

    def deepest(node) -> int:
        own = 1 if node.nodeName() in ("Exchange", "ShuffleExchange") else 0
        inner = node.children()
        below = [deepest(inner.apply(i)) for i in range(inner.size())]
        if node.nodeName() == "AdaptiveSparkPlan":
            return deepest(node.inputPlan())
        return own + max(below, default=0)

    return deepest(df._jdf.queryExecution().executedPlan())


def _nodes(node):
    """All nodes of a plan that has run."""
    name = node.nodeName()
    if name == "AdaptiveSparkPlan":
        yield from _nodes(node.executedPlan())
    elif name.endswith("QueryStage"):
        yield from _nodes(node.plan())
    else:
        yield node
        inner = node.children()
        for i in range(inner.size()):
            yield from _nodes(inner.apply(i))


def _has_run(df: DataFrame):
    execution = df._jdf.queryExecution()
    execution.toRdd().count()
    return execution.executedPlan()


def _metric(node, name: str) -> int:
    metrics = node.metrics()
    return metrics.apply(name).value() if metrics.contains(name) else 0


def traffic(df: DataFrame, executors: int = 1) -> dict[str, int]:
    """Runs df; uncompressed bytes of its shuffles, and of its broadcast tables as they are sent (each counted once per executor)."""
    jvm = df.sparkSession._jvm
    serializer = jvm.org.apache.spark.SparkEnv.get().serializer().newInstance()
    anything = getattr(getattr(jvm.scala.reflect, "ClassTag$"), "MODULE$").Any()
    shuffled = broadcast = 0
    for node in _nodes(_has_run(df)):
        name = node.nodeName()
        if name.startswith("Broadcast") and "Exchange" in name:
            broadcast += serializer.serialize(node.relationFuture().get().value(), anything).limit()
        elif "Exchange" in name and not name.startswith("Reused"):
            shuffled += _metric(node, "dataSize")
    return {"shuffle_bytes": int(shuffled), "broadcast_bytes": int(broadcast), "traffic_bytes": int(shuffled + executors * broadcast)}


def work(df: DataFrame) -> dict[str, int]:
    """Runs df; sorted_bytes: memory and disk that its sorts took. function_rows: records that its joins, groups and generators gave."""
    sorted_bytes = rows = 0
    for node in _nodes(_has_run(df)):
        name = node.nodeName()
        if name == "Sort":
            sorted_bytes += _metric(node, "peakMemory") + _metric(node, "spillSize")
        if re.search("Join|Aggregate|Generate|Cartesian|Arrow|Pandas", name):
            rows += _metric(node, "numOutputRows")
    return {"sorted_bytes": int(sorted_bytes), "function_rows": int(rows)}


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds to plan and run into nothing."""
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def cold_and_hot(make: Callable[[], DataFrame], warm_ups: int = 2, runs: int = 5) -> tuple[float, float]:
    """Seconds of the first run, which reads the files and compiles the plan, and the median of those after the warm-ups."""
    took = [timed(make) for _ in range(warm_ups + runs)]
    return took[0], statistics.median(took[warm_ups:])
