"""Branch and bound over rows that fit in one task: the finish of every strategy.

Patterns are enumerated once each along one item order; a prefix hands its rows and later items down. Rows are bits: those
of one item are one bitmap, and class counts are numbers of set bits.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from hashlib import blake2b
from typing import Protocol

import numpy as np

from sparkcover.functions import bounds, measures


#: Cells of the matrix that are turned to numbers at a time.
BLOCK_CELLS = 1 << 22
#: Words of the bitmaps that are met with a prefix at a time.
BLOCK_WORDS = 1 << 17
#: Items of a prefix whose pairs are all counted at once: 64 MB of counts for two classes. Products of pairs and rows up to which that is quicker than one item at a time.
PAIR_ITEMS, PAIR_WORK = 2048, 1 << 36
#: Rows up to which a search keeps a table of n * log2(n): 32 MB.
TABLE_ROWS = 1 << 22
#: Items of the prefixes that are dealt to tasks, and the number of them up to which they are searched at once.
DEAL_LEN, FEW_BRANCHES = 2, 64


@dataclass
class Found:
    """One pattern: its items in order, rows per class and score."""

    items: tuple[str, ...]
    counts: tuple[int, ...]
    score: float

    @property
    def support(self) -> int:
        return sum(self.counts)

    def key(self) -> tuple:
        """Canonical order: score to 9 digits down, support down, shorter, then items upwards."""
        return (-round(self.score, 9), -self.support, len(self.items), self.items)


@dataclass
class Stats:
    scored: int = 0
    pruned_bound: int = 0
    pruned_support: int = 0
    expanded: int = 0
    exact: bool = True

    def add(self, other: "Stats") -> None:
        for k in ("scored", "pruned_bound", "pruned_support", "expanded"):
            setattr(self, k, getattr(self, k) + getattr(other, k))
        self.exact &= other.exact


@dataclass
class Matrix:
    """Compact rows in memory: which items each has, and its weight per class."""

    names: list[str]
    has: np.ndarray
    weights: np.ndarray

    @classmethod
    def of(cls, rows: list, weights: np.ndarray) -> "Matrix":
        names = sorted({x for r in rows for x in r})
        at = {x: i for i, x in enumerate(names)}
        has = np.zeros((len(rows), len(names)), bool)
        for i, r in enumerate(rows):
            has[i, [at[x] for x in r]] = True
        return cls(names, has, np.asarray(weights, np.int64).reshape(len(rows), weights.shape[-1]))

    def counts(self, rows: np.ndarray, items: np.ndarray) -> np.ndarray:
        """Rows per class that hold each item, in blocks of items, as products of floats: exact below 2**53."""
        weights = self.weights[rows].astype(np.float64)
        wide = max(1, BLOCK_CELLS // max(1, len(rows)))
        parts = [self.has[np.ix_(rows, items[i : i + wide])].astype(np.float64).T @ weights for i in range(0, len(items), wide)]
        return np.rint(np.concatenate(parts)).astype(np.int64) if parts else np.zeros((0, self.weights.shape[1]), np.int64)

    def holds(self, items: tuple[str, ...]) -> np.ndarray:
        at = {x: i for i, x in enumerate(self.names)}
        if any(x not in at for x in items):
            return np.zeros(len(self.has), bool)
        return self.has[:, [at[x] for x in items]].all(1)


@dataclass
class Layout:
    """Positions of bitmaps: blocks of whole words, each for one class and one binary digit of its weights, so that counts are sums of set bits."""

    pos: np.ndarray  # the row at each position; the zero row where a block is filled up
    starts: np.ndarray  # first word of each block
    worth: np.ndarray  # blocks x classes: what a set bit of the block counts

    @classmethod
    def of(cls, rows: np.ndarray, block: np.ndarray, worth: np.ndarray, zero: int) -> "Layout":
        """``rows`` sorted by ``block``; blocks without a row go."""
        sizes = np.bincount(block, minlength=len(worth))
        words = -(-sizes // 64)
        first = np.concatenate([[0], np.cumsum(words)])
        pos = np.full(int(first[-1]) * 64, zero, np.int32)
        before = np.cumsum(sizes) - sizes
        pos[first[block] * 64 + np.arange(len(rows)) - before[block]] = rows
        return cls(pos, first[:-1][sizes > 0], worth[sizes > 0])

    def within(self, inside: np.ndarray, zero: int) -> "Layout":
        """The positions that the bitmap ``inside`` has, moved together."""
        at = np.flatnonzero(_unpack(inside))
        return Layout.of(self.pos[at], np.searchsorted(self.starts, at >> 6, "right") - 1, self.worth, zero)

    def count(self, columns: np.ndarray, inside: np.ndarray | None = None) -> np.ndarray:
        """Rows per class of each bitmap, within the bitmap ``inside``."""
        out = np.zeros((len(columns), len(self.starts)), np.int64)
        wide = max(1, BLOCK_WORDS // max(1, columns.shape[1]))
        for i in range(0, len(columns), wide) if len(self.starts) else ():
            part = columns[i : i + wide]
            out[i : i + wide] = np.add.reduceat(np.bitwise_count(part if inside is None else part & inside), self.starts, axis=1, dtype=np.int64)
        return out @ self.worth

    def pairs(self, columns: np.ndarray) -> np.ndarray:
        """items x items x classes: rows per class that two bitmaps share, as products of floats: exact, as long as all weights sum to less than 2**53."""
        out = np.zeros((self.worth.shape[1], len(columns), len(columns)))
        ends, wide = [*self.starts[1:], columns.shape[1]], max(1, BLOCK_CELLS // (64 * max(1, len(columns))))
        for first, end, worth in zip(self.starts, ends, self.worth):
            for i in range(first, end, wide):
                part = _unpack(np.ascontiguousarray(columns[:, i : min(end, i + wide)])).reshape(len(columns), -1).astype(np.float32)
                # a part has fewer than 2**24 rows, so each product is exact
                both = part @ part.T
                for c in np.flatnonzero(worth):
                    out[c] += both if worth[c] == 1 else both * np.float64(worth[c])
        return np.moveaxis(out, 0, -1)


def _unpack(bitmap: np.ndarray) -> np.ndarray:
    return np.unpackbits(bitmap.view(np.uint8), bitorder="little")


@dataclass
class Packed:
    """Compact rows in memory, a bit for each item, and their weights per class."""

    names: list[str]
    bits: np.ndarray  # rows x bytes, and a zero row at the end
    weights: np.ndarray

    @classmethod
    def of(cls, names: list[str], bits: np.ndarray, weights: np.ndarray) -> "Packed":
        return cls(names, np.concatenate([bits, np.zeros((1, bits.shape[1]), np.uint8)]), weights)

    @classmethod
    def of_matrix(cls, m: Matrix) -> "Packed":
        weights = m.weights.reshape(len(m.has), m.weights.shape[-1])
        return cls.of(m.names, np.packbits(m.has, axis=1, bitorder="little"), weights)

    def layout(self, rows: np.ndarray) -> Layout:
        parts, worth = [], []
        for c in range(self.weights.shape[1]):
            w = self.weights[rows, c]
            for b in range(int(w.max(initial=0)).bit_length()):
                parts.append(rows[(w >> b) & 1 == 1])
                worth.append([(1 << b) * (x == c) for x in range(self.weights.shape[1])])
        block = np.repeat(np.arange(len(parts)), [len(x) for x in parts])
        worth = np.array(worth, np.int64).reshape(len(parts), self.weights.shape[1])
        return Layout.of(np.concatenate(parts) if parts else np.zeros(0, np.int32), block, worth, len(self.bits) - 1)

    def columns(self, layout: Layout, items: np.ndarray) -> np.ndarray:
        """items x words: the bitmap of each item, turned in parts from the rows."""
        pos, which = layout.pos, np.unique(items >> 3)
        at = np.searchsorted(which, items >> 3) * 8 + (items & 7)
        out = np.empty((len(items), len(pos) // 8), np.uint8)
        step = max(1, BLOCK_CELLS // (512 * max(1, len(which)))) * 64
        for i in range(0, len(pos), step):
            cells = np.unpackbits(self.bits[np.ix_(pos[i : i + step], which)], axis=1, bitorder="little")
            out[:, i // 8 : (i + step) // 8] = np.packbits(np.ascontiguousarray(cells.T)[at], axis=1, bitorder="little")
        return out.view(np.uint64)

    def holds(self, items: tuple[str, ...]) -> np.ndarray:
        at = {x: i for i, x in enumerate(self.names)}
        out = np.full(len(self.bits) - 1, all(x in at for x in items))
        for x in items:
            if x in at:
                out &= (self.bits[:-1, at[x] >> 3] >> (at[x] & 7)) & 1 == 1
        return out

    def item_counts(self, rows: np.ndarray) -> np.ndarray:
        """Rows per class of every item."""
        layout = self.layout(rows)
        return layout.count(self.columns(layout, np.arange(len(self.names))))


@dataclass
class Branch:
    """A prefix whose extensions by ``items`` are left to search."""

    side: int
    prefix: tuple[str, ...]
    items: np.ndarray
    counts: np.ndarray
    linked: np.ndarray | None


class Dealer(Protocol):
    def run(self, search: "Search", rows: np.ndarray, branches: list[Branch]) -> list[tuple[list[Found], Stats]]:
        """The best patterns of some tasks that search the branches, and what they met."""


@dataclass
class Search:
    totals: np.ndarray
    support: int
    measure: str = "info_gain"
    bound: str = "class_vertex"
    max_len: int | None = None
    k: int = 1
    exclude: set = field(default_factory=set)
    exact_ties: bool = True
    best: list = field(default_factory=list)  # the k best so far, in canonical order
    stats: Stats = field(default_factory=Stats)
    #: Digest of a prefix's rows to its length and items: of prefixes with the same rows, the shorter, then smaller one wins with all
    #: its extensions, so the other is left out. None where more than the best pattern is asked for.
    seen: dict | None = None
    #: n * log2(n) of every number of rows, where the limits can be looked up.
    table: np.ndarray | None = None
    #: The class of which patterns hold the larger share: each has a search of its own, where the limits can be looked up.
    side: int = 0
    #: Where branches are collected for a dealer.
    branches: list | None = None

    def incumbent(self) -> float:
        """Score that a pattern must reach: found patterns don't count, and 0 never wins."""
        return round(self.best[-1].score, 9) if len(self.best) == self.k else 0.0

    def offer(self, found: Found) -> None:
        if round(found.score, 9) <= 0 or found.items in self.exclude:
            return
        if (len(self.best) < self.k or found.key() < self.best[-1].key()) and all(f.items != found.items for f in self.best):
            self.best = sorted([*self.best, found], key=Found.key)[: self.k]

    def run(self, m: Matrix | Packed, prefix: tuple[str, ...] = (), rows: np.ndarray | None = None, dealer: Dealer | None = None) -> list:
        m = Packed.of_matrix(m) if isinstance(m, Matrix) else m
        rows = np.arange(len(m.weights)) if rows is None else rows
        # an excluded pattern that still has rows may hide a longer one with the same rows
        lean = self.k == 1 and not any(m.holds(tuple(i for i in x if i not in prefix))[rows].any() for x in self.exclude)
        self.seen = {} if lean else None
        if not len(rows) or not len(m.names) or self.max_len is not None and len(prefix) >= self.max_len:
            return self.best
        self.look_up()
        self.stats.expanded += 1
        layout, items = m.layout(rows), np.arange(len(m.names))
        columns = m.columns(layout, items)
        counts = layout.count(columns)
        enough = counts.sum(1) >= self.support
        self.stats.pruned_support += int((~enough).sum())
        if not enough.any():
            return self.best
        size, columns = int((layout.pos < len(m.weights)).sum()), columns if enough.all() else columns[enough]
        self.branches = None if dealer is None else []
        for self.side in (0, 1) if self.table is not None else (0,):
            self._grow(m, prefix, layout, size, columns, items[enough], counts[enough])
        branches, self.branches = self.branches or [], None
        if len(branches) > FEW_BRANCHES:
            for best, stats in dealer.run(self, rows, branches):
                self.stats.add(stats)
                for f in best:
                    self.offer(f)
        else:
            for x in branches:
                self.go_on(m, rows, x)
        return self.best

    def look_up(self) -> None:
        """Make the table of n * log2(n): for information gain of two classes, and not too many rows."""
        n = int(self.totals.sum())
        if self.measure == "info_gain" and self.bound == "class_vertex" and len(self.totals) == 2 and 0 < n < TABLE_ROWS:
            self.table = np.arange(n + 1) * np.log2(np.maximum(np.arange(n + 1), 1))

    def go_on(self, m: Packed, rows: np.ndarray, x: Branch) -> None:
        """Search a branch over ``rows``."""
        self.side = x.side
        layout = m.layout(rows[m.holds(x.prefix)[rows]])
        self._grow(m, x.prefix, layout, int((layout.pos < len(m.weights)).sum()), m.columns(layout, x.items), x.items, x.counts, x.linked)

    def _grow(self, m: Packed, prefix: tuple[str, ...], layout: Layout, size: int, columns: np.ndarray, items: np.ndarray, counts: np.ndarray, linked: np.ndarray | None = None) -> None:
        """Score ``prefix`` with each of its frequent ``items``, then go into those that can still win. ``size`` positions hold the prefix.

        No superset of a prefix and an item beats the bound of the two, so an item below the incumbent goes for the others as well. Rows that
        hold every item left stay in all extensions, which tightens the bound. The same holds for two items: ``linked`` says which pairs the prefix before left,
        and the items were scored with them.
        """
        if linked is None:
            self._score(m, prefix, items[:, None], counts)
        if self.max_len is not None and len(prefix) + 1 >= self.max_len or not len(columns):
            return
        kept, before = np.argsort(counts.sum(1), kind="stable"), -1  # the rare first: they have few rows, the others few items
        if self.seen is not None:
            kept = kept[np.bitwise_count(columns[kept]).sum(1, dtype=np.int64) < size]  # an item of all rows adds nothing
        while 1 < len(kept) != before:
            before = len(kept)
            kept = kept[self._hopeful(self._limits(counts[kept], layout.count(np.bitwise_and.reduce(columns[kept], axis=0)[None])))]
            if linked is not None:
                kept = kept[linked[np.ix_(kept, kept)].any(1)]
        self.stats.pruned_bound += len(items) - len(kept)
        if len(kept) < 2:
            return
        if self.branches is not None and len(prefix) >= DEAL_LEN:
            self.branches.append(Branch(self.side, prefix, items[kept], counts[kept], None if linked is None else linked[np.ix_(kept, kept)]))
            return
        columns, items, counts = columns[kept], items[kept], counts[kept]
        linked = None if linked is None else linked[np.ix_(kept, kept)]
        shared = layout.count(np.bitwise_and.accumulate(columns[::-1], axis=0)[::-1])
        limit, single = self._limits(counts, shared), self._limits(counts, shared[:1])
        if len(items) <= PAIR_ITEMS and len(items) ** 2 * len(layout.pos) <= PAIR_WORK:
            self._by_pairs(m, prefix, layout, columns, items, counts, shared, limit, linked)
            return
        # the most promising prefix first, so that the incumbent rises early
        for i in np.argsort(-limit, kind="stable"):
            if i + 1 == len(items):
                continue
            if not self._hopeful(limit[i]):
                self.stats.pruned_bound += 1
                continue
            later = i + 1 + np.flatnonzero(self._hopeful(single[i + 1 :]))
            inside, longer = columns[i], tuple(sorted((*prefix, m.names[items[i]])))
            if self._met(layout, inside, longer):
                continue
            self.stats.expanded += 1
            more = layout.count(columns[later], inside)
            enough = np.flatnonzero(more.sum(1) >= self.support)
            self.stats.pruned_support += len(more) - len(enough)
            if len(enough):
                self._into(m, longer, layout, inside, columns, items, later[enough], more[enough])

    def _by_pairs(self, m: Packed, prefix: tuple[str, ...], layout: Layout, columns: np.ndarray, items: np.ndarray, counts: np.ndarray, shared: np.ndarray, limit: np.ndarray, linked: np.ndarray | None) -> None:
        """All pairs of ``items`` at once. A longer pattern has nothing but hopeful pairs, so items without a triangle of them in a prefix go there."""
        one, two = np.triu_indices(len(items), 1)
        if linked is not None:
            one, two = one[linked[one, two]], two[linked[one, two]]
        both = np.rint(layout.pairs(columns)[one, two]).astype(np.int64)
        self.stats.expanded += len(items)
        enough = both.sum(1) >= self.support
        self.stats.pruned_support += int((~enough).sum())
        one, two, both = one[enough], two[enough], both[enough]
        self._score(m, prefix, np.stack([items[one], items[two]], 1), both)
        if self.max_len is not None and len(prefix) + 2 >= self.max_len:
            return
        # a pattern may hold a pair and an item before it: its rows need not be those that hold all items from the pair on
        able, own = self._limits(both, shared[:1]), self._limits(both, shared[one])
        good = self._hopeful(able)
        if self.seen is not None:
            # rows of an item that all hold the other: without that one the pattern is shorter and has the same rows
            size = counts.sum(1)
            good &= both.sum(1) < np.minimum(size[one], size[two])
        self.stats.pruned_bound += int((~good).sum())
        one, two, both, able, own = one[good], two[good], both[good], able[good], own[good]
        at = np.full((len(items), len(items)), -1, np.int32)
        at[one, two] = at[two, one] = np.arange(len(one))
        for i in np.argsort(-limit, kind="stable"):
            if not self._hopeful(limit[i]):
                self.stats.pruned_bound += 1
                continue
            later = i + 1 + np.flatnonzero(at[i, i + 1 :] >= 0)
            later = later[self._hopeful(own[at[i, later]])]
            near = at[np.ix_(later, later)] >= 0
            used = near.any(1)
            later, near = later[used], near[np.ix_(used, used)]
            if len(later) < 2:
                continue
            inside, longer = columns[i], tuple(sorted((*prefix, m.names[items[i]])))
            if not self._met(layout, inside, longer):
                self._into(m, longer, layout, inside, columns, items, later, both[at[i, later]], near)

    def _score(self, m: Packed, prefix: tuple[str, ...], items: np.ndarray, counts: np.ndarray) -> None:
        """Offer ``prefix`` with each row of ``items``."""
        self.stats.scored += len(items)
        if self.table is not None:
            near = np.flatnonzero(self._gain(counts[:, 0], counts[:, 1]) >= self.incumbent() - 1e-9)
            items, counts = items[near], counts[near]
        score = measures.scores(self.measure, counts, self.totals)
        good = np.flatnonzero(np.round(score, 9) >= self.incumbent())
        for i in good[np.argsort(-score[good], kind="stable")]:
            if round(float(score[i]), 9) < self.incumbent():
                break
            self.offer(Found(tuple(sorted((*prefix, *(m.names[x] for x in items[i])))), tuple(int(x) for x in counts[i]), float(score[i])))

    def _met(self, layout: Layout, inside: np.ndarray, longer: tuple[str, ...]) -> bool:
        """Whether a better prefix had the same rows."""
        if self.seen is None:
            return False
        at, key = blake2b(layout.pos[_unpack(inside).view(bool)].tobytes(), digest_size=16).digest(), (len(longer), longer)
        if self.seen.setdefault(at, key) < key:
            return True
        self.seen[at] = key
        return False

    def _into(self, m: Packed, longer: tuple[str, ...], layout: Layout, inside: np.ndarray, columns: np.ndarray, items: np.ndarray, later: np.ndarray, counts: np.ndarray, linked: np.ndarray | None = None) -> None:
        """Go on with the prefix ``longer``, whose rows are ``inside``, and its items ``later``."""
        held = int(np.bitwise_count(inside).sum(dtype=np.int64))
        if self.max_len is not None and len(longer) + 1 >= self.max_len:
            self._grow(m, longer, layout, held, columns[:0], items[later], counts, linked)
        elif 3 * held < len(layout.pos):
            inner = layout.within(inside, len(m.weights))
            self._grow(m, longer, inner, held, m.columns(inner, items[later]), items[later], counts, linked)
        else:
            self._grow(m, longer, layout, held, columns[later] & inside, items[later], counts, linked)

    def _gain(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Information gain of ``a`` and ``b`` rows of the two classes, up to 1e-12."""
        g, t0, t1, n = self.table, int(self.totals[0]), int(self.totals[1]), a + b
        t = t0 + t1
        return (g[t] - g[t0] - g[t1] + g[a] + g[b] - g[n] + g[t0 - a] + g[t1 - b] - g[t - n]) / t

    def _limits(self, counts: np.ndarray, low: np.ndarray) -> np.ndarray:
        if self.table is not None:
            # the class that stays, as far as there are rows of it, and the other, that goes as far as it can
            x, y = counts[:, self.side], low[:, 1 - self.side]
            y = np.minimum(counts[:, 1 - self.side], np.maximum(y, self.support - x))
            own, other = int(self.totals[self.side]), int(self.totals[1 - self.side])
            high = self._gain(x, y) if self.side == 0 else self._gain(y, x)
            return np.where(x * other >= y * own, np.round(high + 1e-12, 9), -1.0)
        limit = bounds.bounds(self.bound, counts, self.totals, self.support, self.measure, low)
        return np.where(np.isfinite(limit), np.round(limit, 9), limit)

    def _hopeful(self, limit: np.ndarray) -> np.ndarray:
        least = self.incumbent()
        return limit >= least if self.exact_ties or least <= 0 else limit > least
