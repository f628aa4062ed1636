"""Programs as DataFrames: a chosen strategy becomes hints and partitionings, the rest is Catalyst's."""

from __future__ import annotations

import math
from dataclasses import replace
from functools import reduce as fold_left

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from contractflow.plans.cost import Cluster, best_grid
from contractflow.plans.planner import Plan, plan
from contractflow.plans.registry import CONTRACTS, strategy_named
from contractflow.program import ContractError, Flow, Node, UniqueKey, _ids, walk
from contractflow.sources.io import PACKED, dealt, fits_driver, known_bytes

#: Bytes of whole groups that an opaque function of many groups gets at once, about.
BLOCK_BYTES = 32 << 20


def apart(node: Node, left: DataFrame, right: DataFrame, right_key: tuple[str, ...] = ()) -> None:
    """Raises an error where a column of both sides would have one name in the pairs."""
    both = (set(left.columns) & set(right.columns)) - set(right_key)
    inner = {c for c in (*left.columns, *right.columns) if c.startswith("_cf_")}
    if both or inner:
        raise ContractError(f"{node.name}: columns of one name on both sides: {sorted(both)}" if both else f"{node.name}: names that begin with _cf_ are taken: {sorted(inner)}")


class _TooLarge(Exception):
    """A side that a node was to copy does not fit in the driver."""

    def __init__(self, node: Node):
        self.node = node


def _copy(node: Node, side: DataFrame) -> DataFrame:
    if not fits_driver(side):
        raise _TooLarge(node)
    return F.broadcast(side)


_HINT = {"partition_merge": "merge", "partition_hash": "shuffle_hash"}


def _match(node: Node, left: DataFrame, right: DataFrame, strategy: str) -> DataFrame:
    lkey, rkey = node.key
    apart(node, left, right, rkey)
    on = fold_left(lambda a, b: a & b, [left[a] == right[b] for a, b in zip(lkey, rkey, strict=True)])
    if strategy == "broadcast_right":
        right = _copy(node, right)
    elif strategy == "broadcast_left":
        left = _copy(node, left)
    else:
        right = right.hint(_HINT[strategy])
    joined = left.join(right, on, "inner").drop(*(right[c] for c in rkey))
    return node.function(joined) if node.function else joined


#: Records of a cell of the grid that its task holds, of the smaller side, and of the larger, of which each passes them.
CELL = (8192, 65536)


def grid_pairs(left: DataFrame, right: DataFrame, rows: int, columns: int, condition: Column | None, cut: bool = False) -> DataFrame:
    """Fragment and replicate: left records to every column of a row, right records to every row of a column; each pair meets in one cell.

    cut: both sides are counted, cells of over CELL records are cut into finer ones and dealt to all tasks, whose number adaptive
    plans would take from the records' bytes, and the smaller side is the one held.
    """
    held = "right"
    if cut:
        counts = (left.count(), right.count())
        held = "left" if counts[0] < counts[1] else "right"
        rows, columns = (n * max(1, math.ceil(count / (n * most))) for n, count, most in zip((rows, columns), counts, CELL if held == "left" else CELL[::-1], strict=True))
    a = left.withColumn("_cf_row", F.pmod(F.xxhash64(*left.columns), F.lit(rows)).cast("int")).withColumn("_cf_col", F.explode(F.sequence(F.lit(0), F.lit(columns - 1))))
    b = right.withColumn("_cf_c", F.pmod(F.xxhash64(*right.columns), F.lit(columns)).cast("int")).withColumn("_cf_r", F.explode(F.sequence(F.lit(0), F.lit(rows - 1))))
    if cut:
        tasks = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        a, b = a.repartition(tasks, "_cf_row", "_cf_col"), b.repartition(tasks, "_cf_r", "_cf_c")
    a, b = (a.hint("shuffle_hash"), b) if held == "left" else (a, b.hint("shuffle_hash"))
    on = (F.col("_cf_row") == F.col("_cf_r")) & (F.col("_cf_col") == F.col("_cf_c"))
    pairs = a.join(b, on if condition is None else on & condition)
    return pairs.drop("_cf_row", "_cf_col", "_cf_r", "_cf_c")


def _scanned(below: Node) -> bool:
    """Whether a side's records are read as they are: they can be counted and dealt at little cost."""
    return below.contract == "source" and not below.emits


def _dealt(node: Node, side: int, df: DataFrame) -> DataFrame:
    """The side of a cross with a condition that stays where it is: a table of few splits is dealt to the session's tasks, as its pairs are many times its bytes."""
    return dealt(df) if node.options.get("condition") is not None and _scanned(node.inputs[side]) else df


def _cross(node: Node, left: DataFrame, right: DataFrame, strategy: str, cluster: Cluster, sizes: list[float | None]) -> DataFrame:
    condition = node.options.get("condition")
    apart(node, left, right)
    if strategy == "grid":
        rows, columns = node.options.get("grid") or best_grid(sizes[0] or 1, sizes[1] or 1, cluster.executors)
        out = grid_pairs(left, right, rows, columns, condition, condition is not None and all(map(_scanned, node.inputs)))
    else:
        if strategy == "broadcast_right":
            left, right = _dealt(node, 0, left), _copy(node, right)
        elif strategy == "broadcast_left":
            left, right = _copy(node, left), _dealt(node, 1, right)
        else:
            left, right = _dealt(node, 0, left), right.hint("shuffle_replicate_nl")
        out = left.join(right, condition) if condition is not None else left.crossJoin(right)
    return node.function(out) if node.function else out


_JOIN = {"left": "left", "right": "right", "full": "full", "anti": "left_anti", "semi": "left_semi"}


def _padded(node: Node, left: DataFrame, right: DataFrame, strategy: str) -> DataFrame:
    pad, (lkey, rkey) = node.options["pad"], node.key
    if pad in ("anti", "semi"):
        right = right.select(*rkey)
    else:
        apart(node, left, right)
    on = fold_left(lambda a, b: a & b, [left[a] == right[b] for a, b in zip(lkey, rkey, strict=True)])
    if strategy == "broadcast_right":
        right = _copy(node, right)
    elif strategy == "broadcast_left":
        left = _copy(node, left)
    else:
        right = right.hint(_HINT[strategy])
    return left.join(right, on, _JOIN[pad])


def held_to(most: int, function, *, per_record: bool = False):
    """An opaque function whose calls are counted: more records than announced are an error."""
    if most < 0 or function is None:
        return function
    if per_record:  # of a map, part by part

        def of_parts(parts):
            def read():
                nonlocal seen
                for p in parts:
                    seen += len(p)
                    yield p

            seen = made = 0
            for out in function(read()):
                made += len(out)
                if made > most * seen:
                    raise ContractError(f"{made} records from {seen} calls of at most {most}")
                yield out

        return of_parts

    def of_group(group):
        out = function(group)
        if len(out) > most:
            raise ContractError(f"{len(out)} records from a call of at most {most}")
        return out

    return of_group


def _cogroup(node: Node, inputs: list[DataFrame], strategy: str) -> DataFrame:
    key, options = node.key, node.options
    if options.get("pad"):
        return _padded(node, *inputs, strategy)
    if options["schema"]:
        a, b = inputs
        if options.get("many"):
            blocks = max(1, math.ceil((known_bytes(a) + known_bytes(b)) * PACKED / BLOCK_BYTES))

            def block(own: tuple[str, ...]) -> Column:
                """Null keys have a block of their own, as pandas gives whole numbers beside nulls as floats."""
                return F.when(fold_left(lambda x, y: x | y, [F.col(k).isNull() for k in own]), F.lit(-1).cast("long")).otherwise(F.pmod(F.xxhash64(*own), F.lit(blocks)))

            return a.groupBy(block(key[0])).cogroup(b.groupBy(block(key[1]))).applyInPandas(node.function, options["schema"])
        return a.groupBy(*key[0]).cogroup(b.groupBy(*key[1])).applyInPandas(node.function, options["schema"])
    # A tagged union on the first input's key names; a null key is grouped by its side as well.
    tagged = []
    for tag, (df, own, aggregates) in enumerate(zip(inputs, key, node.function, strict=True)):
        names = [F.col(o).alias(n) for o, n in zip(own, key[0], strict=True)]
        record = F.struct(*(c for c in df.columns)).alias(f"_cf_r{tag}")
        tagged.append(df.select(*names, F.lit(tag).alias("_cf_tag"), record))
    union = fold_left(lambda a, b: a.unionByName(b, allowMissingColumns=True), tagged)
    null_side = F.when(fold_left(lambda a, b: a | b, [F.col(k).isNull() for k in key[0]]), F.col("_cf_tag")).alias("_cf_null_side")
    flat = union.select(*key[0], "_cf_tag", null_side, *(F.col(f"_cf_r{t}.{c}").alias(f"_cf_{t}_{c}") for t, df in enumerate(inputs) for c in df.columns))
    made = [_on_side(expression, t).alias(name) for t, aggregates in enumerate(node.function) for name, expression in aggregates.items()]
    sides = [F.count_if(F.col("_cf_tag") == t).alias(f"_cf_n{t}") for t in range(len(inputs))]
    out = flat.groupBy(*key[0], "_cf_null_side").agg(*made, *sides).drop("_cf_null_side")
    if options["require"] == "both":
        out = out.where(fold_left(lambda a, b: a & b, [F.col(f"_cf_n{t}") > 0 for t in range(len(inputs))]))
    out = out.drop(*(f"_cf_n{t}" for t in range(len(inputs))))
    return options["function"](out) if options["function"] else out


def _on_side(aggregate, tag: int) -> Column:
    """An aggregate of one side: a function of a column getter and of the condition that a record is of this side."""
    return aggregate(lambda c: F.col(f"_cf_{tag}_{c}"), F.col("_cf_tag") == tag)


def _reduced_before(node: Node, below: Node, inputs: list[DataFrame], crossed: str, cluster: Cluster, sizes: list[float | None]) -> DataFrame | None:
    """A native reduce over a whole cross, with its key on one side and what it aggregates on the other, reduced before they meet; None for any other.

    All records of the other side meet a key as often as the key has records, so they are aggregated once for each such number, and keys meet
    the aggregates of their number by the cross's strategy.
    """
    key = node.key[0]
    if below.contract != "cross" or below.function or below.options.get("condition") is not None or node.options["schema"] or not node.function:
        return None
    apart(below, *inputs)
    side = next((k for k in (0, 1) if set(key) <= set(inputs[k].columns)), None)
    if side is None:
        return None
    made = [c.alias(n) for n, c in node.function.items()]
    times, met = "_times_of_key", "_times_met"
    try:
        inputs[1 - side].agg(*made)  # do they need the other side only?
    except AnalysisException:
        return None
    counted = inputs[side].groupBy(*key).agg(F.count(F.lit(1)).alias(times))
    numbers = counted.select(F.col(times).alias(met)).distinct()
    copies = inputs[1 - side].crossJoin(F.broadcast(numbers)).withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("long"), met)))
    others = copies.groupBy(met).agg(*(c.alias(f"_made_{n}") for n, c in node.function.items()))
    meeting = replace(below, options=below.options | {"condition": F.col(times) == F.col(met)}, uid=next(_ids))
    pairs = _cross(meeting, *((counted, others) if side == 0 else (others, counted)), crossed, cluster, sizes)
    return pairs.select(*key, *(F.col(f"_made_{n}").alias(n) for n in node.function))


def _reduce(node: Node, df: DataFrame, strategy: str, inputs: list[DataFrame], crossed: str = "broadcast_right") -> DataFrame:
    """inputs, crossed: of the cross below a fold, its inputs and strategy."""
    key, options = node.key[0], node.options
    if strategy == "local_fold":  # the pairs of a record of the side that stays are made and reduced in its own row
        stays, copied = inputs if crossed == "broadcast_right" else reversed(inputs)
        gathered = copied.agg(F.collect_list(F.struct(*copied.columns)).alias("_cf_others"))
        return stays.crossJoin(F.broadcast(gathered)).select(*key, *(c.alias(n) for n, c in options["fold"](F.col("_cf_others")).items()))
    if options["schema"]:
        if options["combine"]:
            df = df.mapInPandas(lambda parts: (options["combine"](p) for p in parts), df.schema)
        if options.get("sort_by"):
            df = df.repartition(*key) if strategy == "shuffle" else df
            df = df.sortWithinPartitions(*key, *options["sort_by"])
        return df.groupBy(*key).applyInPandas(held_to(node.hints.max_per_call, node.function), options["schema"])
    return df.groupBy(*key).agg(*(c.alias(n) for n, c in node.function.items()))


def lower(node: Node, chosen: Plan | None = None, cluster: Cluster = Cluster()) -> DataFrame:
    """The DataFrame of a node; without a plan, by each contract's most robust strategy."""
    made: dict[Node, DataFrame] = {}
    default = {"match": "partition_merge", "cross": "grid", "reduce": "shuffle", "cogroup": "tagged_union", "map": "forward", "source": "scan"}
    for n in walk(node):
        named = None if (n.strategy or "").startswith("broadcast") else n.strategy  # a copy needs a plan that may drop it
        strategy = chosen.choice.choices[n] if chosen else named or default.get(n.contract) or CONTRACTS[n.contract][0].name
        inputs = [made[i] for i in n.inputs]
        if n.options.get("partitions") and strategy in ("shuffle", "partition_merge", "partition_hash", "tagged_union"):
            inputs = [df.repartition(n.options["partitions"], *k) for df, k in zip(inputs, n.key, strict=True)]
        if n.contract == "source":
            made[n] = n.function
        elif n.contract == "map":
            made[n] = inputs[0].mapInPandas(held_to(n.hints.max_per_call, n.function, per_record=True), n.options["schema"]) if n.options.get("schema") else n.function(inputs[0])
        elif n.contract == "match":
            made[n] = _match(n, *inputs, strategy)
        elif n.contract == "cross":
            made[n] = _cross(n, *inputs, strategy, cluster, [chosen.sizes[i] if chosen else None for i in n.inputs])
        elif n.contract == "cogroup":
            made[n] = _cogroup(n, inputs, strategy if not n.options.get("pad") or strategy in ("broadcast_right", "broadcast_left") else "partition_merge")
        elif n.contract in CONTRACTS:
            made[n] = strategy_named(n, strategy).lower(n, inputs)
        else:
            below = n.inputs[0]
            crossed = chosen.choice.choices[below] if chosen else "broadcast_right"
            sides = [made[i] for i in below.inputs]
            before = _reduced_before(n, below, sides, crossed, cluster, [chosen.sizes[i] for i in below.inputs]) if chosen and strategy == "shuffle" else None
            made[n] = _reduce(n, inputs[0], strategy, sides, crossed) if before is None else before
        if n.options.get("channel") == "file":
            made[n] = written(made[n], f"channel-{n.uid}")
    return made[node]


def written(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read back: an edge that a failed consumer need not compute anew."""
    from contractflow.sources.io import shared_folder

    path = shared_folder(df.sparkSession, name)
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def run(flow: Flow, cluster: Cluster = Cluster()) -> DataFrame:
    """Plan a program and give its DataFrame. Nodes whose copied side does not fit in the driver, through which a broadcast goes, are planned anew without copies, forced or not."""
    return planned(flow, cluster)[0]


def planned(flow: Flow, cluster: Cluster) -> tuple[DataFrame, Plan]:
    uncopied: frozenset[Node] = frozenset()
    while True:
        chosen = plan(flow, cluster, uncopied=uncopied)
        try:
            return lower(flow.node, chosen, cluster), chosen
        except _TooLarge as found:
            uncopied |= {found.node}


def explain(flow: Flow, cluster: Cluster = Cluster()) -> list[tuple[str, str, float, float, str, bool]]:
    """Every strategy considered: node, strategy, bytes it ships, bytes with all below, properties, whether chosen."""
    return [(n, s, net, total, str(p), c) for n, s, net, total, p, c in plan(flow, cluster).considered]


def run_staged(flow: Flow, place: str, cluster: Cluster = Cluster()) -> DataFrame:
    """Plan behind materialised edges: the maps over each source, and every node of two inputs but the last, are written to a shared folder; each next step is planned with their exact sizes."""
    from contractflow.sources.io import sized

    done: dict[Node, Node] = {}

    def staged(n: Node) -> Node:
        if n in done:
            return done[n]
        below = replace(n, inputs=tuple(staged(i) for i in n.inputs), uid=next(_ids)) if n.inputs else n
        over_source = n.contract == "map" and all(m.contract in ("map", "source") for m in walk(n))
        if n is not flow.node and (over_source or len(n.inputs) > 1):
            made, chosen = planned(Flow(below), cluster)
            path = f"{place}/edge-{n.uid}"
            made.write.mode("overwrite").parquet(path)
            df = made.sparkSession.read.parquet(path)
            unique = chosen.choice.props.unique
            below = Node("source", (), n.inputs[0].key, df, (UniqueKey(tuple(unique)),) if unique else (), options={"size": sized(df)(True)}, name=n.name)
        done[n] = below
        return below

    return run(Flow(staged(flow.node)), cluster)
