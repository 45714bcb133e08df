"""Row-best miner: keep, for every row, the best frequent pattern that it holds. Also instance rules' core."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sparkcover.operators.costs import Ledger
from sparkcover.runtime import materialize


def contained(rows: DataFrame, patterns: DataFrame, row: str = "items", keep: list[str] | None = None) -> DataFrame:
    """Rows joined with the patterns they hold, met through each pattern's first item; never a cross join.

    ``patterns`` has ``pattern`` arrays; sides are equi-joined on an item, so either may be large.
    """
    keyed = patterns.withColumn("__key", F.element_at("pattern", 1))
    spread = rows.withColumn("__item", F.explode(row))
    return spread.join(keyed, F.col("__item") == F.col("__key")).where(F.size(F.array_except("pattern", row)) == 0).drop("__item", "__key")


def best_per_row(compacted: DataFrame, patterns: DataFrame, order: list[Column]) -> DataFrame:
    """For each compact row the first pattern in ``order`` (expressions over the joined columns)."""
    met = contained(compacted, patterns)
    ranked = met.groupBy("items").agg(F.min_by(F.struct(*[F.col(c) for c in patterns.columns]), F.struct(*order)).alias("best"))
    return ranked.select("items", "best.*")


def row_best_patterns(compacted: DataFrame, scored: DataFrame) -> DataFrame:
    """(items, pattern, score): the best pattern in each compact row, canonical ties."""
    p = scored.select(F.col("items").alias("pattern"), "support", "score")
    order = [-F.round("score", 9), -F.col("support"), F.size("pattern"), F.col("pattern")]
    return best_per_row(compacted, p, order)


def features(best: DataFrame) -> DataFrame:
    return best.select("pattern").distinct()


def timed(compacted: DataFrame, mine, run: str = "row_best") -> tuple[DataFrame, Ledger]:
    """Row-best patterns with the ledger of its two phases; ``mine()`` returns the scored patterns."""
    ledger = Ledger(run)
    with ledger.phase("mine") as facts:
        scored = materialize(mine(), "row-best-patterns")
        facts["scored"] = scored.count()
    with ledger.phase("check"):
        best = materialize(row_best_patterns(compacted, scored), "row-best")
    return best, ledger
