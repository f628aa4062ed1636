"""Bytes shipped by each way to run a contract."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Cluster:
    """executors: copies of a broadcast. memory: bytes of one. growth: bytes of a hash table in memory by bytes of its rows. sent: bytes of it on the wire by the same."""

    executors: int = 12
    memory: float = 16e9
    tasks: int = 96
    growth: float = 5.0
    sent: float = 1.8

    def may_broadcast(self, size: float | None) -> bool:
        return size is not None and size * self.growth <= min(0.2 * self.memory, 8e9)


def partition_cost(left: float, right: float, reuse_left: bool = False, reuse_right: bool = False) -> float:
    return (0 if reuse_left else left) + (0 if reuse_right else right)


def broadcast_cost(small: float, executors: int, sent: float = 1.0) -> float:
    """sent: what a hash table of the rows adds to them on the wire, places of keys mostly."""
    return small * executors * sent


def break_even(left: float, right: float, small: float) -> float:
    """Executors at which a broadcast of the small side ships as much as partitioning both."""
    return (left + right) / small


def grid_cost(left: float, right: float, rows: int, columns: int) -> float:
    """Each left record goes to all columns of its row, each right record to all rows of its column."""
    return columns * left + rows * right


def best_grid(left: float, right: float, cells: int) -> tuple[int, int]:
    """Rows and columns of the cheapest grid of all cells, or of one less where these are prime."""
    options = [(r, n // r) for n in ((cells, cells - 1) if cells > 3 else (cells,)) for r in range(1, n + 1) if n % r == 0]
    return min(options, key=lambda g: (grid_cost(left, right, *g) / (g[0] * g[1]), g))


def combined(size: float, records_kept: float | None, tasks: int) -> float:
    """Bytes of an aggregation's partial results: at most one row per key and task."""
    return size if records_kept is None else min(size, size * records_kept * tasks)
