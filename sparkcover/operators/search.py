"""Best-pattern search: branch and bound for the pattern of highest score.

Strategies, which find the same patterns under the canonical order (score to 9 digits, support, shorter, items):
``waves``    one DataFrame job per pattern length over merged conditional databases; the best of all prefixes so
             far is the incumbent, so bounds cut with global knowledge before the next shuffle;
``sharded``  conditional databases are dealt to tasks, which search depth first, as soon as none is larger than ``LOCAL_ROWS``;
``local``    compact rows are searched depth first at once, as bits of the frequent items;
``cube``     exhaustive CUBE over attribute columns, for few columns and for checks;
``auto``     local up to ``PACKED_CELLS`` bits, which are counted first, else waves that end sharded.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.functions import bounds, measures
from sparkcover.operators import prefix_tree
from sparkcover.operators.encode import MOST_ITEMS, class_columns, class_totals, frequent_only
from sparkcover.operators.enumerate import count_extensions
from sparkcover.plans.depth_first import Branch, Found, Matrix, Packed, Search, Stats
from sparkcover.runtime import drop_scratch, materialize, ship

#: Compact rows that one task searches; some 100 bytes each with their items.
LOCAL_ROWS = 50_000
#: Rows of a wave's frontier beyond which the search ends with an error; slices of survivors are not built.
MOST_FRONTIER = 200_000_000


#: Compact rows x items that the driver holds as a matrix.
LOCAL_CELLS = 40_000_000
#: Compact rows x items that a search holds as bits: 60 MB, and as much again as bitmaps of the items.
PACKED_CELLS = 500_000_000
#: Cells that are turned to bits at a time.
PACK_CELLS = 1 << 24


def fits_one_task(compacted: DataFrame) -> bool:
    """Whether rows, and rows x items, are few enough to be searched in memory."""
    rows = compacted.limit(LOCAL_ROWS + 1).count()
    return rows <= LOCAL_ROWS and rows * compacted.select(F.explode("items").alias("x")).distinct().count() <= LOCAL_CELLS


@dataclass
class Result:
    found: list
    stats: Stats = field(default_factory=Stats)

    @property
    def best(self) -> Found | None:
        return self.found[0] if self.found else None


def as_matrix(compacted: DataFrame, classes: int) -> Matrix:
    rows = compacted.toPandas()
    return Matrix.of([list(x) for x in rows["items"]], rows[class_columns(classes)].to_numpy(np.int64))


def frequent_names(compacted: DataFrame, classes: int, least: int) -> list[str]:
    """The items that ``least`` rows hold, sorted."""
    total = sum((F.col(n) for n in class_columns(classes)), F.lit(0))
    names = prefix_tree.item_counts(compacted, classes).where(total >= least).select("item").limit(MOST_ITEMS + 1).collect()
    if len(names) > MOST_ITEMS:
        raise ValueError(f"more than {MOST_ITEMS} frequent items: raise the minimum support")
    return sorted(r["item"] for r in names)


def pack(compacted: DataFrame, classes: int, names: list[str], extra: tuple[str, ...] = ()) -> DataFrame:
    """Rows (bits, extra.., n0..) over the items ``names``, equal ones merged; written, and far smaller than the items as text."""
    ship(compacted.sparkSession)
    ns, width = class_columns(classes), max(1, -(-len(names) // 8))

    def to_bits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, step = pa.array(names, pa.string()), max(1, PACK_CELLS // max(1, len(names)))
        for whole in batches:
            for i in range(0, len(whole), step):
                batch = whole.slice(i, step)
                items = batch.column(0)
                at = pc.index_in(pc.list_flatten(items).cast(pa.string()), value_set=known).fill_null(-1).to_numpy(zero_copy_only=False)
                row = pc.list_parent_indices(items).to_numpy(zero_copy_only=False)
                has = np.zeros((len(batch), 8 * width), bool)
                has[row[at >= 0], at[at >= 0]] = True
                data = np.packbits(has, axis=1, bitorder="little").tobytes()
                bits = pa.FixedSizeBinaryArray.from_buffers(pa.binary(width), len(batch), [None, pa.py_buffer(data)]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([bits, *batch.columns[1:]], names=["bits", *batch.schema.names[1:]])

    given = compacted.select(F.coalesce("items", F.array().cast("array<string>")).alias("items"), *[F.col(c).cast("int").alias(c) for c in extra], *[F.col(n).cast("long").alias(n) for n in ns])
    made = given.mapInArrow(to_bits, ", ".join(["bits binary", *[f"{c} int" for c in extra], *[f"{n} long" for n in ns]]))
    return materialize(made.groupBy("bits", *extra).agg(*[F.sum(n).alias(n) for n in ns]), "packed")


def as_packed(packed: DataFrame, classes: int, names: list[str], extra: tuple[str, ...] = ()) -> tuple[Packed, list[np.ndarray]]:
    """The written rows of ``pack`` in memory, with the extra columns."""
    width, got = max(1, -(-len(names) // 8)), packed.toArrow()
    bits = np.empty((got.num_rows + 1, width), np.uint8)
    bits[-1], at = 0, 0
    for part in got.column("bits").cast(pa.binary(width)).chunks:
        held = np.frombuffer(part.buffers()[1], np.uint8)[part.offset * width : (part.offset + len(part)) * width]
        bits[at : at + len(part)], at = held.reshape(len(part), width), at + len(part)
    weights = np.stack([got.column(n).to_numpy() for n in class_columns(classes)], 1)
    return Packed(names, bits, weights), [got.column(c).to_numpy() for c in extra]


class Dealer:
    """Deals the branches of a search over ``m`` to tasks, which have all its rows as bits; each begins with the best patterns of now."""

    def __init__(self, spark: SparkSession, m: Packed):
        ship(spark)
        self.sc = spark.sparkContext
        self.sent = self.sc.broadcast(m)

    def run(self, search: Search, rows: np.ndarray, branches: list[Branch]) -> list[tuple[list[Found], Stats]]:
        sent, lean, tasks = self.sent, search.seen is not None, min(len(branches), 4 * self.sc.defaultParallelism)
        plan = (search.totals, search.support, search.measure, search.bound, search.max_len, search.k, search.exclude, search.exact_ties, search.best)
        alive = np.zeros(len(sent.value.weights), bool)
        alive[rows] = True
        alive = np.packbits(alive)
        # the large ones first, in turn
        order = sorted(range(len(branches)), key=lambda i: -len(branches[i].items) * int(branches[i].counts.max()))

        def finish(parts: Iterator[list[Branch]]) -> Iterator[tuple[list[Found], Stats]]:
            totals, support, measure, bound, max_len, k, exclude, exact, best = plan
            m = sent.value
            own = Search(totals, support, measure, bound, max_len, k, exclude, exact, best=list(best), seen={} if lean else None)
            own.look_up()
            live = np.flatnonzero(np.unpackbits(alive, count=len(m.weights)))
            for part in parts:
                for x in part:
                    own.go_on(m, live, x)
            yield own.best, own.stats

        return self.sc.parallelize([[branches[i] for i in order[t::tasks]] for t in range(tasks)], tasks).mapPartitions(finish).collect()

    def close(self) -> None:
        self.sent.destroy()


def top_patterns(compacted: DataFrame, classes: int, support: int, k: int = 1, measure: str = "info_gain", bound: str = "class_vertex", strategy: str = "auto",
                 exclude: set | None = None, max_len: int | None = None, totals: list[int] | None = None, seed: list | None = None, exact_ties: bool = True, attributes: DataFrame | None = None) -> Result:
    """The ``k`` best patterns, found ones excluded. ``seed`` are exact patterns that start as incumbents."""
    totals = class_totals(compacted, classes) if totals is None else totals
    search = Search(np.array(totals), support, measure, bound, max_len, k, set(exclude or ()), exact_ties, best=[])
    for f in seed or ():
        search.offer(f)
    if strategy in ("auto", "local"):
        names = frequent_names(compacted, classes, support)
        packed = pack(compacted, classes, names)
        strategy = "local" if strategy == "local" or packed.count() * len(names) <= PACKED_CELLS else "waves"
        if strategy == "local":
            m = as_packed(packed, classes, names)[0]
            dealer = Dealer(compacted.sparkSession, m)
            search.run(m, dealer=dealer)
            dealer.close()
        else:
            compacted = frequent_only(compacted, classes, support)
        drop_scratch(packed)
    if strategy == "local":
        pass
    elif strategy == "sharded":
        _waves(compacted, classes, search, shard_from=0)
    elif strategy == "waves":
        _waves(compacted, classes, search)
    else:
        raise ValueError(f"no strategy {strategy!r}")
    return Result(search.best, search.stats)


def best_pattern(compacted: DataFrame, classes: int, support: int, **options) -> Result:
    return top_patterns(compacted, classes, support, 1, **options)


def score_candidates(found: DataFrame, classes: int, search: Search) -> DataFrame:
    ns, ts = class_columns(classes), [int(t) for t in search.totals]
    return found.withColumn("score", measures.score(search.measure, ns, ts)).withColumn("bound", bounds.bound(search.bound, ns, ts, search.support, search.measure))


def _waves(compacted: DataFrame, classes: int, search: Search, shard_from: int = 2) -> None:
    """One job per length; from ``shard_from`` items on, prefixes whose rows all fit a task are finished there."""
    ns = class_columns(classes)
    frontier, depth = prefix_tree.root_frontier(compacted, classes), 0
    written: DataFrame | None = None  # the frontier, once it is a table of its own
    while search.max_len is None or depth < search.max_len:
        # a frequent prefix is in nearly all rows: only when the largest fits are prefixes dealt out
        if depth >= shard_from and frontier.groupBy("prefix").count().agg(F.coalesce(F.max("count"), F.lit(0))).first()[0] <= LOCAL_ROWS:
            _shards(frontier, classes, search)
            break
        counted = materialize(count_extensions(frontier, classes), "wave")
        scored = score_candidates(counted.where(F.col("support") >= search.support), classes, search)
        items = F.concat("prefix", F.array("item"))
        keyed = scored.select(items.alias("items"), *ns, "score", (-F.round("score", 9)).alias("o1"), (-F.col("support")).alias("o2"))
        # excluded patterns are few: as many of the best rows more than asked
        rows = keyed.orderBy("o1", "o2", F.size("items"), "items").limit(search.k + len(search.exclude)).collect()
        for r in rows:
            search.offer(Found(tuple(r["items"]), tuple(int(r[n]) for n in ns), float(r["score"])))
        least = search.incumbent()
        cut = F.round("bound", 9) >= least if search.exact_ties or least == 0 else F.round("bound", 9) > least
        if search.bound == "none":
            cut = F.lit(True)
        survivors = scored.where(cut)
        seen = scored.agg(F.count(F.lit(1)).alias("scored"), F.count_if(cut).alias("kept")).first()
        search.stats.scored += seen["scored"]
        search.stats.pruned_bound += seen["scored"] - seen["kept"]
        search.stats.expanded += seen["kept"]
        depth += 1
        if not seen["kept"]:
            drop_scratch(counted)
            break
        old, written = written, materialize(prefix_tree.conditional(frontier, survivors, classes), "frontier")
        drop_scratch(counted, *([old] if old is not None else []))
        frontier = written
        rows = frontier.count()
        if rows > MOST_FRONTIER:
            search.stats.exact = False
            raise RuntimeError(f"a frontier of {rows} rows at length {depth}: raise the minimum support or set max_len")
        if not rows:
            break
    if written is not None:
        drop_scratch(written)


def _shards(frontier: DataFrame, classes: int, search: Search) -> None:
    """Finish depth first: rows are dealt by (prefix, first item), each shard with the incumbent of now."""
    ns = class_columns(classes)
    spread = frontier.select("prefix", F.posexplode("suffix").alias("pos", "item"), "suffix", *ns)
    dealt = spread.select(F.concat("prefix", F.array("item")).alias("prefix"), F.slice("suffix", F.col("pos") + 2, F.size("suffix")).alias("suffix"), *ns)
    dealt = dealt.groupBy("prefix", "suffix").agg(*[F.sum(n).alias(n) for n in ns])
    ship(frontier.sparkSession)
    plan = (search.totals, search.support, search.measure, search.bound, search.max_len, search.k, search.exclude, search.exact_ties, search.best)

    def finish(part: pd.DataFrame) -> pd.DataFrame:
        totals, support, measure, bound, max_len, k, exclude, exact, best = plan
        own = Search(totals, support, measure, bound, max_len, k, exclude, exact, best=list(best))
        prefix = tuple(part.prefix.iloc[0])
        m = Matrix.of([list(x) for x in part.suffix], part[ns].to_numpy(np.int64))
        counts = m.weights.sum(0)
        if counts.sum() >= support:
            own.stats.scored += 1
            own.offer(Found(prefix, tuple(int(x) for x in counts), float(measures.scores(measure, counts[None, :], totals)[0])))
            limit = float(bounds.bounds(bound, counts[None, :], totals, support, measure)[0])
            if np.isinf(limit) or round(limit, 9) >= own.incumbent():
                own.run(m, prefix)
            else:
                own.stats.pruned_bound += 1
        else:
            own.stats.pruned_support += 1
        s = own.stats
        return pd.DataFrame([(list(f.items), list(f.counts), f.score, 0, 0, 0, 0) for f in own.best] + [(None, None, None, s.scored, s.pruned_bound, s.pruned_support, s.expanded)],
                            columns=["items", "counts", "score", "scored", "pruned_bound", "pruned_support", "expanded"])

    made = dealt.groupBy("prefix").applyInPandas(finish, "items array<string>, counts array<long>, score double, scored long, pruned_bound long, pruned_support long, expanded long")
    made = materialize(made, "shards")
    sums = made.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("scored", "pruned_bound", "pruned_support", "expanded")]).first()
    search.stats.add(Stats(*sums))
    # every shard returns its k best at most; the k best of all suffice
    top = made.where(F.col("items").isNotNull()).dropDuplicates(["items"]).orderBy(-F.round("score", 9), -F.aggregate("counts", F.lit(0).cast("long"), lambda a, b: a + b), F.size("items"), "items").limit(search.k).collect()
    search.best = []
    for r in top:
        search.offer(Found(tuple(r["items"]), tuple(r["counts"]), r["score"]))


def seeded(compacted: DataFrame, classes: int, support: int, fraction: float = 0.01, k: int = 1, **options) -> list:
    """Incumbents for a search: patterns mined on a sample of compact rows, counted exactly on all."""
    from sparkcover.operators.coverage import covers

    sample = compacted.sample(fraction=fraction, seed=11)
    drawn = top_patterns(sample, classes, max(1, int(support * fraction)), k, **options).found
    if not drawn:
        return []
    totals, ns = class_totals(compacted, classes), class_columns(classes)
    sums = [F.sum(F.when(covers(f.items), F.col(n)).otherwise(0)).alias(f"x{i}_{n}") for i, f in enumerate(drawn) for n in ns]
    row = compacted.agg(*sums).first()
    out = []
    for i, f in enumerate(drawn):
        counts = tuple(int(row[f"x{i}_{n}"] or 0) for n in ns)
        if sum(counts) >= support:
            out.append(Found(f.items, counts, float(measures.scores(options.get("measure", "info_gain"), np.array([counts]), np.array(totals))[0])))
    return out


def audit(compacted: DataFrame, classes: int, support: int, max_len: int, measure: str = "info_gain", bound: str = "class_vertex") -> int:
    """How many frequent patterns score above the bound of some prefix of theirs: 0 for a sound bound."""
    m = as_matrix(compacted, classes)
    totals = m.weights.sum(0)
    everything = Search(totals, support, measure, "none", max_len, k=10**9)
    found = {f.items: f for f in everything.run(m)}
    bad = 0
    for items, f in found.items():
        for j in range(1, len(items)):
            p = found.get(items[:j])
            if p is not None and bounds.bounds(bound, np.array([p.counts]), totals, support, measure)[0] + 1e-9 < f.score:
                bad += 1
    return bad
