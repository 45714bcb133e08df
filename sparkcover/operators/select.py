"""Batch selector: sequential coverage over a given set of scored patterns."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.functions import measures
from sparkcover.operators import search as searching
from sparkcover.operators.cover import Feature
from sparkcover.operators.coverage import covers
from sparkcover.operators.encode import class_columns
from sparkcover.plans.depth_first import Found
from sparkcover.runtime import drop_scratch, materialize

#: Patterns looked at in one job, where rows are not in memory.
BATCH = 128
#: Different memberships in a batch that the driver takes; above it the batch is halved.
MOST_GROUPS = 100_000


def sequential_select(patterns: DataFrame, compacted: DataFrame, classes: int, rescore: str = "initial", correct_cover: bool = True, measure: str = "info_gain", most: int = 200_000, local: bool | None = None) -> list:
    """Take patterns from the best down; each leaves the set, and is kept if it covers correctly.

    A pattern covers correctly if its majority class is the label of a remaining row that holds it; then
    the rows that hold it go. ``rescore`` ranks by the scores given (``initial``) or by those on the
    remaining rows. ``patterns`` are (items, n0.., score). By the scores given, any number of them is streamed in their order until no row is left.
    Rows are in memory where their counted cells fit a task (or as ``local`` says); else each batch of patterns is one aggregate over
    the rows that remain. Ranking anew needs all patterns and rows at once, its known cost, so more than ``most`` patterns are refused there.
    """
    ns = class_columns(classes)
    chosen = patterns.select("items", *ns, "score")
    local = searching.fits_one_task(compacted) if local is None else local
    if rescore == "remaining":
        if not local:
            raise ValueError("rows don't fit in memory: rank by the scores given")
        rows = chosen.limit(most + 1).collect()
        if len(rows) > most:
            raise ValueError(f"more than {most} patterns: raise the minimum support")
        return _rescored([_found(r, ns) for r in rows], searching.as_matrix(compacted, classes), measure, correct_cover)
    support = sum((F.col(n) for n in ns), F.lit(0))
    ranked = chosen.orderBy(-F.round("score", 9), -support, F.size("items"), "items")
    stream = (_found(r, ns) for r in ranked.toLocalIterator(prefetchPartitions=True))
    return _in_memory(stream, searching.as_matrix(compacted, classes), correct_cover) if local else _in_batches(stream, compacted, classes, correct_cover)


def _found(row, ns: list[str]) -> Found:
    return Found(tuple(row["items"]), tuple(int(row[n]) for n in ns), float(row["score"]))


def _in_memory(stream: Iterator[Found], m, correct_cover: bool) -> list:
    at = {x: i for i, x in enumerate(m.names)}
    columns = np.ascontiguousarray(m.has.T)
    alive, out = np.ones(len(m.has), bool), []
    left = m.weights.sum(0)
    for f in stream:
        if not left.sum():
            break
        inside = alive
        for x in f.items:
            inside = inside & columns[at[x]] if x in at else np.zeros_like(alive)
        here = m.weights[inside].sum(0)
        # the majority class of the pattern on the data it was scored on
        if not here.sum() or correct_cover and not here[int(np.argmax(f.counts))]:
            continue
        before, left = left, left - here
        alive = alive & ~inside
        out.append(_feature(out, f, here, before))
    return out


def _feature(out: list, f: Found, here, before) -> Feature:
    return Feature(len(out), f.items, tuple(int(x) for x in here), tuple(int(x) for x in before), f.score, int(sum(here)), int(sum(before) - sum(here)))


def _in_batches(stream: Iterator[Found], compacted: DataFrame, classes: int, correct_cover: bool) -> list:
    ns = class_columns(classes)
    rows, out, waiting = materialize(compacted.select("items", *ns), "select-rows"), [], []
    left = np.array(searching.class_totals(rows, classes))
    while left.sum():
        waiting += list(islice(stream, BATCH - len(waiting)))
        batch = list(waiting)
        if not batch:
            break
        while True:
            # rows that hold the same patterns of the batch are one row
            held = F.array_compact(F.array(*[F.when(covers(f.items), F.lit(i)) for i, f in enumerate(batch)]))
            groups = rows.groupBy(held.alias("held")).agg(*[F.sum(n).alias(n) for n in ns]).where(F.size("held") > 0).limit(MOST_GROUPS + 1).collect()
            if len(groups) <= MOST_GROUPS or len(batch) == 1:
                break
            batch = batch[: len(batch) // 2]
        waiting = waiting[len(batch) :]
        weights = np.array([[r[n] for n in ns] for r in groups], np.int64).reshape(len(groups), len(ns))
        alive, holders, taken = np.ones(len(groups), bool), [[] for _ in batch], []
        for g, r in enumerate(groups):
            for i in r["held"]:
                holders[i].append(g)
        for f, own in zip(batch, holders):
            inside = [g for g in own if alive[g]]
            here = weights[inside].sum(0)
            if not here.sum() or correct_cover and not here[int(np.argmax(f.counts))]:
                continue
            out.append(_feature(out, f, here, left))
            left = left - here
            alive[inside] = False
            taken.append(f.items)
        if taken:
            keep = F.lit(True)
            for items in taken:
                keep = keep & ~covers(items)
            old, rows = rows, materialize(rows.where(keep), "select-rows")
            drop_scratch(old)
    drop_scratch(rows)
    return out


def _rescored(left: list, m, measure: str, correct_cover: bool) -> list:
    left = sorted(left, key=Found.key)
    alive, out = np.ones(len(m.has), bool), []
    while left and m.weights[alive].sum():
        totals = m.weights[alive].sum(0)
        held = [m.weights[m.holds(f.items) & alive].sum(0) for f in left]
        again = measures.scores(measure, np.array(held), totals)
        f = left.pop(min(range(len(left)), key=lambda i: Found(left[i].items, tuple(held[i]), float(again[i])).key()))
        inside = m.holds(f.items) & alive
        here = m.weights[inside].sum(0)
        if not here.sum() or correct_cover and not here[int(np.argmax(here))]:
            continue
        alive &= ~inside
        out.append(_feature(out, f, here, totals))
    return out


def correct_cover(compacted: DataFrame, pattern, classes: int) -> DataFrame:
    """One row: covered rows, rows of the pattern's majority class, whether it covers any row correctly."""
    ns = class_columns(classes)
    sums = compacted.where(covers(pattern)).agg(*[F.coalesce(F.sum(n), F.lit(0)).alias(n) for n in ns])
    return sums.select(sum((F.col(n) for n in ns), F.lit(0)).alias("covered"), F.greatest(*ns).alias("majority_rows"), (F.greatest(*ns) > 0).alias("correct"))
