"""Contracts of one's own: a name and the strategies that may run it.

The planner weighs a registered contract's strategies by the bytes they ship, as it does for the built-in ones.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame

from contractflow.plans.cost import Cluster
from contractflow.plans.properties import NOTHING, Props
from contractflow.program import ContractError, Flow, Keys, Node, SizeHints, _tuple, keys

BUILT_IN = frozenset({"source", "map", "reduce", "match", "cross", "cogroup"})


@dataclass(frozen=True)
class Strategy:
    """lower: the node and its inputs to a DataFrame. shipped: bytes, from the inputs' sizes. needs_sizes: runs only where each size is known and this holds of them."""

    name: str
    lower: Callable[[Node, list[DataFrame]], DataFrame]
    shipped: Callable[[list[float], Cluster], float]
    props: Callable[[Node, list[Props]], Props] = lambda node, before: NOTHING
    exchanges: int = 1
    needs_sizes: Callable[[list[float], Cluster], bool] | None = None


CONTRACTS: dict[str, tuple[Strategy, ...]] = {}


def register_contract(name: str, strategies: Sequence[Strategy]) -> None:
    """The first strategy is the robust one: it must run whatever is known of the inputs."""
    if name in BUILT_IN:
        raise ContractError(f"{name} is a built-in contract")
    if not strategies or strategies[0].needs_sizes is not None:
        raise ContractError(f"{name}: the first strategy must run without sizes")
    CONTRACTS[name] = tuple(strategies)


def apply_contract(contract: str, flows: Sequence[Flow], key: Sequence[str | Sequence[str]] = (), function: Callable[[DataFrame], DataFrame] | None = None, emits=None, hints: SizeHints = SizeHints(), strategy: str | None = None, name: str = "", **options) -> Flow:
    if contract not in CONTRACTS:
        raise ContractError(f"no contract {contract} is registered")
    own: tuple[Keys, ...] = tuple(keys(k) for k in key)
    return Flow(Node(contract, tuple(f.node for f in flows), own, function, _tuple(emits), hints, strategy, options, name or contract))


def usable(node: Node, sizes: list[float | None], cluster: Cluster) -> list[Strategy]:
    """The node's strategies that may run with inputs of these sizes; the robust one alone where one is unknown."""
    found = CONTRACTS[node.contract]
    if None in sizes:
        return [found[0]]
    return [s for s in found if s.needs_sizes is None or s.needs_sizes(sizes, cluster)]


def strategy_named(node: Node, name: str) -> Strategy:
    return next(s for s in CONTRACTS[node.contract] if s.name == name)
