"""The cover miner: find the best pattern, drop the rows it covers often enough, and again.

Every iteration searches the compact rows that hold fewer than ``delta`` of the patterns found so far; which
those are is a predicate over the base table, so the plan has the same depth in every iteration. When half of the base is gone it is
written anew without the covered rows. Small compact tables, whose rows are counted first, run in memory.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from enum import Enum
from itertools import count

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.operators import search as searching
from sparkcover.operators.costs import Ledger
from sparkcover.operators.coverage import matches
from sparkcover.operators.encode import MinSup, class_columns, class_totals
from sparkcover.operators.prefix_tree import item_counts
from sparkcover.plans.depth_first import Found, Packed, Search
from sparkcover.runtime import drop_scratch, materialize


class StopReason(Enum):
    EMPTY = "no row remains"
    NO_PATTERN = "no pattern has a positive score"
    PURE = "the remaining rows have one class"
    MAX_ITER = "the iterations asked for are done"
    MIN_SCORE = "the best score is below the least asked for"


@dataclass
class Feature:
    """A chosen pattern, with the remaining rows per class before it and the rows it removed."""

    iter: int
    items: tuple[str, ...]
    counts: tuple[int, ...]
    before: tuple[int, ...]
    score: float
    removed: int
    remaining: int


@dataclass
class Cover:
    features: list = field(default_factory=list)
    stop: StopReason = StopReason.EMPTY
    uncovered: int = 0
    ledger: Ledger = field(default_factory=Ledger)

    def patterns(self) -> list:
        return [f.items for f in self.features]

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(f.iter, " & ".join(f.items), f.counts[1], f.counts[0], f.before[1], f.before[0], round(f.score, 6), f.removed, f.remaining) for f in self.features]
        return spark.createDataFrame(rows, "iter int, pattern string, n1 long, n0 long, p_rem long, n_rem long, score double, removed long, remaining long")


def cover_mine(compacted: DataFrame, classes: int, min_sup: MinSup, delta: int = 1, measure: str = "info_gain", bound: str = "class_vertex", on_pure: str = "stop", dedupe: str = "itemset",
               max_iter: int | None = None, max_len: int | None = None, strategy: str = "auto", min_score: float = 0.0, closed_only: bool = False, exact_ties: bool = True) -> Cover:
    """Features in order of discovery.

    ``on_pure='cover'`` goes on where one class is left, by support; ``dedupe='cover'`` skips patterns that cover the very rows of a
    chosen one; ``closed_only`` extends each winner to all items its rows share. Without ``max_iter`` it runs until no row or pattern is left.
    """
    if strategy == "auto":
        strategy = "packed"
    state = _Packed(compacted, classes, strategy == "local") if strategy in ("local", "packed") else _Frames(compacted, classes, strategy)
    out, initial = Cover(), None
    for i in count():
        totals = state.totals()
        rows = int(sum(totals))
        initial = rows if initial is None else initial
        out.uncovered = state.uncovered()
        if not rows:
            out.stop = StopReason.EMPTY
            break
        if i == max_iter:
            out.stop = StopReason.MAX_ITER
            break
        if sum(t > 0 for t in totals) < 2 and on_pure == "stop":
            out.stop = StopReason.PURE
            break
        support = min_sup.rows(rows, initial)
        exclude = set(out.patterns())
        with out.ledger.phase("mine", i) as facts:
            while True:
                options = dict(measure=measure, bound=bound, max_len=max_len, exclude=exclude, exact_ties=exact_ties)
                if sum(t > 0 for t in totals) < 2:
                    found, stats = state.most_frequent(support, exclude, max_len), None
                else:
                    found, stats = state.best(totals, support, options)
                if found is None or dedupe == "itemset" or not any(state.same_rows(found.items, p) for p in out.patterns()):
                    break
                exclude.add(found.items)
            if stats:
                facts.update(scored=stats.scored, pruned_bound=stats.pruned_bound, pruned_support=stats.pruned_support, exact=stats.exact)
            facts["rows"] = rows
        if found is None:
            out.stop = StopReason.NO_PATTERN
            break
        if found.score < min_score:
            out.stop = StopReason.MIN_SCORE
            break
        if closed_only:
            found = Found(state.closure(found.items), found.counts, found.score)
        with out.ledger.phase("update", i):
            left = state.remove(found.items, delta)
        out.features.append(Feature(i, found.items, found.counts, tuple(int(t) for t in totals), found.score, rows - left, left))
    state.close()
    return out


class _Local:
    """State in memory: the bits of compact rows and their counters."""

    def __init__(self, m: Packed, count: np.ndarray, delta: int, dealer: searching.Dealer | None = None):
        self.m, self.count, self.dealer = m, count.astype(int), dealer
        self.alive = self.count < delta

    def totals(self) -> list[int]:
        return [int(x) for x in self.m.weights[self.alive].sum(0)]

    def uncovered(self) -> int:
        return int(self.m.weights[self.count == 0].sum())

    def best(self, totals, support, options):
        s = Search(np.array(totals), support, options["measure"], options["bound"], options["max_len"], 1, options["exclude"], options["exact_ties"])
        got = s.run(self.m, rows=np.flatnonzero(self.alive), dealer=self.dealer)
        return (got[0] if got else None), s.stats

    def most_frequent(self, support, exclude, max_len):
        """The most frequent single item: where one class is left, no score tells patterns apart."""
        counts = self.m.item_counts(np.flatnonzero(self.alive))
        order = sorted(((-int(c.sum()), self.m.names[i], i) for i, c in enumerate(counts)), key=lambda x: x[:2])
        for size, name, i in order:
            if -size >= support and -size > 0 and (name,) not in exclude:
                return Found((name,), tuple(int(x) for x in counts[i]), 0.0)
        return None

    def same_rows(self, a, b) -> bool:
        return bool((self.m.holds(a)[self.alive] == self.m.holds(b)[self.alive]).all())

    def closure(self, items):
        rows = self.m.bits[:-1][self.m.holds(items) & self.alive]
        all_have = np.unpackbits(np.bitwise_and.reduce(rows, axis=0), bitorder="little")
        return tuple(x for x, held in zip(self.m.names, all_have) if held)

    def remove(self, items, delta) -> int:
        self.count += self.m.holds(items)
        self.alive = self.count < delta
        return int(self.m.weights[self.alive].sum())


class _Frames:
    """State as DataFrames: a base table and the patterns found since it was written."""

    def __init__(self, compacted: DataFrame, classes: int, strategy: str):
        self.classes, self.strategy = classes, strategy
        self.base = materialize(compacted.withColumn("cnt", F.lit(0)), "cover-base")
        self.since: list = []
        self.delta = 1
        self.size = None

    def close(self) -> None:
        """Let go of what tasks hold."""

    def now(self) -> DataFrame:
        return self.base.withColumn("cnt", F.col("cnt") + matches(self.since)) if self.since else self.base

    def live(self) -> DataFrame:
        return self.now().where(F.col("cnt") < self.delta)

    def totals(self) -> list[int]:
        return class_totals(self.live(), self.classes)

    def uncovered(self) -> int:
        total = sum((F.col(n) for n in class_columns(self.classes)), F.lit(0))
        return int(self.now().where("cnt = 0").agg(F.coalesce(F.sum(total), F.lit(0))).first()[0])

    def best(self, totals, support, options):
        rows = self.live().drop("cnt")
        strategy = "auto" if self.strategy == "frames" else self.strategy
        r = searching.top_patterns(rows, self.classes, support, 1, strategy=strategy, totals=totals, **options)
        return r.best, r.stats

    def most_frequent(self, support, exclude, max_len):
        ns = class_columns(self.classes)
        total = sum((F.col(n) for n in ns), F.lit(0))
        rows = item_counts(self.live(), self.classes).where(total >= support).orderBy(total.desc(), "item").limit(1 + len(exclude)).collect()
        for r in rows:
            if (r["item"],) not in exclude:
                return Found((r["item"],), tuple(int(r[n]) for n in ns), 0.0)
        return None

    def same_rows(self, a, b) -> bool:
        from sparkcover.operators.coverage import covers

        return self.live().where(covers(a) != covers(b)).isEmpty()

    def closure(self, items):
        from sparkcover.operators.coverage import covers

        held = self.live().where(covers(items))
        n = held.count()
        rows = held.select(F.explode("items").alias("x")).groupBy("x").count().where(F.col("count") == n).collect()
        return tuple(sorted(r["x"] for r in rows))

    def remove(self, items, delta) -> int:
        self.delta = delta
        self.since.append(items)
        left = int(sum(self.totals()))
        self.size = left if self.size is None else self.size
        if 2 * left < self.size or len(self.since) >= 64:
            # the shrinking tree: write what is left, with its counters
            old, self.base = self.base, materialize(self.live(), "cover-base")
            drop_scratch(old)
            self.since, self.size = [], left
        return left


class _Packed(_Frames):
    """The base table, and its live rows as bits over the items that ``least`` of them hold. They serve every round whose support is not below ``least``."""

    def __init__(self, compacted: DataFrame, classes: int, whole: bool):
        super().__init__(compacted, classes, "frames")
        self.whole, self.local, self.least = whole, None, 0

    def _load(self, support: int) -> None:
        """Keep as many items as fit: all, or those that reach the support when a quarter or half of the rows is left, or now."""
        if self.since:
            old, self.base = self.base, materialize(self.live(), "cover-base")
            drop_scratch(old)
            self.since = []
        live = self.live()
        total = sum((F.col(n) for n in class_columns(self.classes)), F.lit(0))
        counts = materialize(item_counts(live, self.classes).select("item", total.alias("w")), "cover-items")
        steps = sorted({1, max(1, support // 4), max(1, support // 2), support})
        row = counts.agg(*[F.count_if(F.col("w") >= s).alias(str(s)) for s in steps]).first()
        self.close()
        rows, self.local = live.count(), None
        fitting = [s for s in steps if self.whole or rows * row[str(s)] <= searching.PACKED_CELLS and row[str(s)] <= searching.MOST_ITEMS]
        for least in fitting or [support]:
            if row[str(least)] > searching.MOST_ITEMS:
                break
            names = sorted(r["item"] for r in counts.where(F.col("w") >= least).select("item").collect())
            packed = searching.pack(live, self.classes, names, ("cnt",))
            if self.whole or packed.count() * len(names) <= searching.PACKED_CELLS:
                m, (cnt,) = searching.as_packed(packed, self.classes, names, ("cnt",))
                self.local, self.least = _Local(m, cnt, self.delta, searching.Dealer(live.sparkSession, m)), least
            drop_scratch(packed)
            break
        drop_scratch(counts)

    def totals(self) -> list[int]:
        return self.local.totals() if self.local else super().totals()

    def uncovered(self) -> int:
        return self.local.uncovered() if self.local else super().uncovered()

    def close(self) -> None:
        if self.local:
            self.local.dealer.close()

    def _held(self, support: int) -> bool:
        if self.local is None or support < self.least:
            self._load(support)
        return self.local is not None

    def best(self, totals, support, options):
        return self.local.best(totals, support, options) if self._held(support) else super().best(totals, support, options)

    def most_frequent(self, support, exclude, max_len):
        return self.local.most_frequent(support, exclude, max_len) if self._held(support) else super().most_frequent(support, exclude, max_len)

    def same_rows(self, a, b) -> bool:
        return self.local.same_rows(a, b) if self.local else super().same_rows(a, b)

    def closure(self, items):
        return self.local.closure(items) if self.local else super().closure(items)

    def remove(self, items, delta) -> int:
        if not self.local:
            return super().remove(items, delta)
        self.delta = delta
        self.since.append(items)
        return self.local.remove(items, delta)
