"""Programs: user functions attached to input contracts, with guarantees and size hints.

A Flow is an immutable builder around one node of the program's graph. Native user functions map
DataFrames or Columns to such, so Catalyst sees through them; opaque ones are pandas
functions with a schema, after which no property of the data is known.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Keys = tuple[str, ...]
_ids = itertools.count()


@dataclass(frozen=True)
class SizeHints:
    """output_ratio: bytes out by bytes of the larger input. key_ratio: distinct keys out by records in. width_ratio: bytes of a record out by those of one in. max_per_call: records of one call, -1 unbounded; the planner uses it, and opaque functions are held to it."""

    output_ratio: float = 1.0
    key_ratio: float | None = None
    max_per_call: int = -1
    width_ratio: float = 1.0


@dataclass(frozen=True)
class SameKey:
    """Every record keeps the key of the record it is made of; side: of which input."""

    side: str | None = None


@dataclass(frozen=True)
class SuperKey:
    """The key of a record contains the key of the record it is made of."""

    key: Keys
    side: str | None = None


@dataclass(frozen=True)
class UniqueKey:
    """No two records of the whole output share a key."""

    key: Keys


@dataclass(frozen=True)
class PartitionedBy:
    """Records of one key lie in one partition, in no order."""

    key: Keys


Guarantee = SameKey | SuperKey | UniqueKey | PartitionedBy


def keys(key: str | Sequence[str]) -> Keys:
    return (key,) if isinstance(key, str) else tuple(key)


@dataclass(frozen=True)
class Node:
    contract: str
    inputs: tuple[Node, ...] = ()
    key: tuple[Keys, ...] = ()
    function: Any = None
    emits: tuple[Guarantee, ...] = ()
    hints: SizeHints = SizeHints()
    strategy: str | None = None
    options: dict = field(default_factory=dict, hash=False, compare=False)
    name: str = ""
    uid: int = field(default_factory=lambda: next(_ids))

    def __hash__(self) -> int:
        return self.uid

    def __eq__(self, other: object) -> bool:
        return isinstance(other, Node) and other.uid == self.uid


def _tuple(emits: Guarantee | Sequence[Guarantee] | None) -> tuple[Guarantee, ...]:
    return () if emits is None else tuple(emits) if isinstance(emits, list | tuple) else (emits,)


class ContractError(ValueError):
    """A program that breaks the rules of its contracts."""


@dataclass(frozen=True)
class Flow:
    node: Node

    @staticmethod
    def source(df: DataFrame, key: str | Sequence[str] = (), size: float | Callable[[bool], float] | None = None, emits=None, name: str = "source") -> Flow:
        """size: bytes, or None where unknown; or a function that gives them (exact or not) when a planner needs them."""
        return Flow(Node("source", (), (keys(key),), df, _tuple(emits), options={"size": size}, name=name))

    def map(self, function: Callable[[DataFrame], DataFrame], emits=None, hints: SizeHints = SizeHints(), opaque_schema: str | None = None, name: str = "map") -> Flow:
        """Each record alone; native functions use select, where and explode only. With opaque_schema: an iterator function for mapInPandas."""
        if opaque_schema and emits:
            emits = [e for e in _tuple(emits) if isinstance(e, UniqueKey)]  # the partitioning of an opaque function's output is lost to Catalyst
        return Flow(Node("map", (self.node,), (), function, _tuple(emits), hints, options={"schema": opaque_schema}, name=name))

    def reduce(self, key: str | Sequence[str], aggregates: dict[str, Column] | Callable, emits=None, hints: SizeHints = SizeHints(), strategy: str | None = None, opaque_schema: str | None = None, combine: Callable | None = None, fold: Callable[[Column], dict[str, Column]] | None = None, sort_by: Sequence[str] = (), name: str = "reduce") -> Flow:
        """All records of a key together.

        aggregates: named Column aggregates, which Spark combines before shipping; or, with opaque_schema, a
        pandas function of a group, before which combine (pandas, on part of a group) may run.
        fold: the same result as columns of an array of the other side's records, used where the input is a Cross that keeps a unique key.
        sort_by: an opaque function gets each group in this order; the sort that brings a group together does this too.
        """
        if combine is not None and not opaque_schema:
            raise ContractError("a combiner stands in front of an opaque reduce; native aggregates combine by themselves")
        return Flow(Node("reduce", (self.node,), (keys(key),), aggregates, _tuple(emits) or (SameKey(),), hints, strategy, {"schema": opaque_schema, "combine": combine, "fold": fold, "sort_by": tuple(sort_by)}, name))

    def match(self, other: Flow, left_key: str | Sequence[str], right_key: str | Sequence[str], function: Callable[[DataFrame], DataFrame] | None = None, emits=None, hints: SizeHints = SizeHints(), strategy: str | None = None, name: str = "match") -> Flow:
        """Every pair with equal keys; null keys meet nothing. The pair keeps the left key's columns and all others."""
        left, right = keys(left_key), keys(right_key)
        if len(left) != len(right):
            raise ContractError("the keys of a match differ in length")
        return Flow(Node("match", (self.node, other.node), (left, right), function, _tuple(emits), hints, strategy, name=name))

    def cross(self, other: Flow, function: Callable[[DataFrame], DataFrame] | None = None, condition: Column | None = None, emits=None, hints: SizeHints = SizeHints(), strategy: str | None = None, grid: tuple[int, int] | None = None, name: str = "cross") -> Flow:
        """Every pair; condition keeps some of them."""
        for e in _tuple(emits):
            if isinstance(e, SameKey | SuperKey) and e.side not in ("left", "right"):
                raise ContractError("a key guarantee of a cross names its side")
        return Flow(Node("cross", (self.node, other.node), (), function, _tuple(emits), hints, strategy, {"condition": condition, "grid": grid}, name))

    def cogroup(self, others: Flow | Sequence[Flow], key: Sequence[str | Sequence[str]], aggregates: Sequence[dict[str, Column]] | Callable, require: str = "any", function: Callable[[DataFrame], DataFrame] | None = None, emits=None, hints: SizeHints = SizeHints(), opaque_schema: str | None = None, strategy: str | None = None, many: bool = False, name: str = "cogroup") -> Flow:
        """All inputs' records of a key together; key and aggregates: one for each input.

        A side without the key gives an empty group (require='both': such keys are left out). Null
        keys form groups of one side each. With opaque_schema: a pandas function of two groups, or, with many, of the
        whole groups of many keys at once, which it tells apart itself.
        """
        others = [others] if isinstance(others, Flow) else list(others)
        if len(key) != len(others) + 1:
            raise ContractError("a cogroup needs one key for each input")
        return Flow(Node("cogroup", (self.node, *(o.node for o in others)), tuple(keys(k) for k in key), aggregates, _tuple(emits) or (SameKey(),), hints, strategy, {"require": require, "schema": opaque_schema, "function": function, "many": many}, name))

    def padded(self, other: Flow, left_key: str | Sequence[str], right_key: str | Sequence[str], pad: str, emits=None, hints: SizeHints = SizeHints(), strategy: str | None = None, name: str = "cogroup") -> Flow:
        """A cogroup with a known function: pairs of a key's records, where the side that is empty gives nulls (pad: left, right, full), or the left records whose right side is empty or not (anti, semi)."""
        if pad not in ("left", "right", "full", "anti", "semi"):
            raise ContractError(f"no way to pad is called {pad}")
        return Flow(Node("cogroup", (self.node, other.node), (keys(left_key), keys(right_key)), None, _tuple(emits), hints, strategy, {"pad": pad, "schema": None, "require": "any", "function": None}, name))

    def on(self, partitions: int | None = None, channel: str | None = None) -> Flow:
        """The same node with a degree of parallelism of its own (tasks that its keys are dealt to), or with its output written to a shared folder (channel: file) instead of kept in the pipeline."""
        if channel not in (None, "pipeline", "file"):
            raise ContractError(f"no channel is called {channel}")
        return Flow(replace(self.node, uid=next(_ids), options=self.node.options | {"partitions": partitions, "channel": channel}))

    def assign(self, units: Column, aggregates: dict[str, Column], unit: str = "unit", name: str = "assign") -> Flow:
        """The general contract of one input: units gives each record the ids of all units it belongs to."""
        spread = self.map(lambda df: df.withColumn(unit, F.explode(units)), name=f"{name}_units")
        return spread.reduce(unit, aggregates, name=name)

    def hinted(self, **changes) -> Flow:
        return Flow(replace(self.node, uid=next(_ids), **changes))

    def validate(self) -> None:
        """Keys exist and have equal types across inputs that meet on them; maps and floating numbers are no keys."""
        for node in walk(self.node):
            if node.contract in ("match", "cogroup"):
                from contractflow.plans.lowering import lower

                kinds = [[dict(lower(i).dtypes).get(c) for c in k] for i, k in zip(node.inputs, node.key, strict=True)]
                if any(None in k for k in kinds):
                    raise ContractError(f"{node.name}: a key column is missing")
                if any(k != kinds[0] for k in kinds[1:]):
                    raise ContractError(f"{node.name}: key types differ: {kinds}")
                if any(t.startswith(("map", "float", "double", "variant")) for k in kinds for t in k):
                    raise ContractError(f"{node.name}: no key of this type: {kinds}")


def walk(node: Node) -> list[Node]:
    """Inputs before the nodes that read them, each once."""
    seen: dict[Node, None] = {}

    def visit(n: Node) -> None:
        if n not in seen:
            for i in n.inputs:
                visit(i)
            seen[n] = None

    visit(node)
    return list(seen)


def associate(flows: Sequence[Flow], units: Sequence[Column], condition: Column, function: Callable[[DataFrame], DataFrame] | None = None, keyed: bool = True) -> Flow:
    """The general contract of several inputs: candidates share a unit id (keyed) or are all combinations; condition associates them."""
    if len(flows) < 2 or keyed and len(units) != len(flows):
        raise ContractError("an association needs two inputs at least, and the units of each")

    def in_units(k: int) -> Flow:
        return flows[k].map(lambda df: df.withColumn("unit" if k == 0 else f"unit_{k}", F.explode(units[k])), name=f"units_{k}")

    joined = in_units(0) if keyed else flows[0]
    for k in range(1, len(flows)):
        joined = joined.match(in_units(k), "unit", f"unit_{k}", name=f"with_{k}") if keyed else joined.cross(flows[k], name=f"with_{k}")
    joined = joined.map(lambda df: df.where(condition), name="associated")
    return joined if function is None else joined.map(function)
