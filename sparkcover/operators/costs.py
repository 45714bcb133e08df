"""Costs: phase timers, counters, and the closed-form bounds on iterations."""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field
from math import ceil, log

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Ledger:
    """Rows (run, iter, phase, seconds, scored, pruned_bound, pruned_support, rows, exact)."""

    run: str = "run"
    rows: list = field(default_factory=list)

    @contextmanager
    def phase(self, name: str, iteration: int = 0) -> Iterator[dict]:
        facts: dict = {}
        began = time.perf_counter()
        yield facts
        self.rows.append((self.run, iteration, name, time.perf_counter() - began, facts.get("scored", 0), facts.get("pruned_bound", 0), facts.get("pruned_support", 0), facts.get("rows", 0), facts.get("exact", True)))

    def seconds(self, phase: str | None = None) -> float:
        return sum(r[3] for r in self.rows if phase is None or r[2] == phase)

    def total(self, fact: str) -> int:
        at = {"scored": 4, "pruned_bound": 5, "pruned_support": 6}[fact]
        return sum(r[at] for r in self.rows)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "run string, iter int, phase string, seconds double, scored long, pruned_bound long, pruned_support long, rows long, exact boolean")


def iteration_bound(rows: int, theta: float, delta: int = 1) -> float:
    """Iterations until one row is left: each takes a share theta of the rows, or theta/delta of the counters."""
    return log(rows) / -log(1 - theta / delta)


def emptying_bound(rows: int, theta: float, delta: int = 1) -> int:
    """Iterations until no row is left, from the potential sum of (delta - counter)."""
    return ceil(log(delta * rows) / -log(1 - theta / delta)) + 1


def cost_bound(rows: int, theta: float, nodes: int, mine: float, touch: float = 1.0) -> float:
    """Mining and updating over all iterations: the remaining rows shrink geometrically."""
    n, left, total = 0, float(rows), 0.0
    while left >= 1 and n < 10_000:
        total += mine * left / rows + touch * (nodes * left / rows + left * theta)
        left *= 1 - theta
        n += 1
    return total


def row_best_cost(mine: float, patterns: int, check: float) -> float:
    """Mining once, then checking the ids of every pattern."""
    return mine + patterns * check
