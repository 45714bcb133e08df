"""From labelled tables to transactions: rows (tid, items ARRAY<STRING>, label INT).

A null attribute gives no item; a row without items is kept, since it counts in the totals.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sparkcover.runtime import materialize

#: Frequent items the driver keeps. With support theta there are at most (mean items per row) / theta.
MOST_ITEMS = 200_000


@dataclass(frozen=True)
class MinSup:
    """Minimum support: a count, or a share of the rows that remain or of those at the start."""

    value: float
    kind: str = "relative_remaining"

    def rows(self, remaining: int, initial: int) -> int:
        if self.kind == "absolute":
            return max(1, int(self.value))
        base = {"relative_remaining": remaining, "relative_initial": initial}[self.kind]
        return max(1, ceil(self.value * base - 1e-9))


def items_of(*attributes: Column) -> Column:
    return F.array_sort(F.array_distinct(F.array_compact(F.array(*attributes))))


def itemize(df: DataFrame, attributes: list[str], label: str = "label", tid: str | None = None, named: bool = False) -> DataFrame:
    """Attribute columns to items: the value, or ``attr=value`` with ``named``."""
    cells = [F.when(F.col(a).isNotNull(), F.concat(F.lit(f"{a}="), F.col(a).cast("string"))) if named else F.col(a).cast("string") for a in attributes]
    out = [items_of(*cells).alias("items"), F.col(label).cast("int").alias("label")]
    return df.select(*([F.col(tid).alias("tid")] if tid else []), *out)


def itemize_words(df: DataFrame, text: str, label: str, tid: str, pattern: str = "[a-zà-ÿ]+") -> DataFrame:
    """Distinct lower-case words of a text as items."""
    words = F.regexp_extract_all(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(pattern), F.lit(0))
    return df.select(F.col(tid).alias("tid"), F.array_sort(F.array_distinct(words)).alias("items"), F.col(label).cast("int").alias("label"))


def itemize_ngrams(df: DataFrame, text: str, label: str, tid: str, n: int = 2, pattern: str = "[a-zà-ÿ]+") -> DataFrame:
    """Distinct word n-grams as items."""
    words = F.regexp_extract_all(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit(pattern), F.lit(0))
    grams = F.when(F.size("w") >= n, F.transform(F.sequence(F.lit(1), F.size("w") - n + 1), lambda i: F.array_join(F.slice("w", i, n), "_"))).otherwise(F.array().cast("array<string>"))
    return df.select(F.col(tid).alias("tid"), words.alias("w"), F.col(label).cast("int").alias("label")).select("tid", F.array_sort(F.array_distinct(grams)).alias("items"), "label")


def itemize_basket(lines: DataFrame, tid: str, item: str, label: str) -> DataFrame:
    """One row per ``tid`` with its set of items; the label is the same in all its lines."""
    return lines.groupBy(F.col(tid).alias("tid")).agg(F.array_sort(F.collect_set(F.col(item))).alias("items"), F.max(label).cast("int").alias("label"))


def itemize_vector(df: DataFrame, vector: str, label: str, tid: str) -> DataFrame:
    """Sign of each component: ``v07+`` or ``v07-``."""
    name = lambda x, i: F.concat(F.lit("v"), F.lpad(i.cast("string"), 2, "0"), F.when(x >= 0, F.lit("+")).otherwise(F.lit("-")))
    return df.select(F.col(tid).alias("tid"), F.array_sort(F.transform(F.col(vector), name)).alias("items"), F.col(label).cast("int").alias("label"))


def itemize_sessions(df: DataFrame, user: str, ts: str, item: str, gap: str = "30 minutes") -> DataFrame:
    """Set of items of each user session, a session ending after a gap without events."""
    session = F.session_window(F.col(ts).cast("timestamp"), gap)
    return df.groupBy(F.col(user).alias("user"), session.alias("s")).agg(F.array_sort(F.collect_set(item)).alias("items")).select("user", F.col("s.start").alias("start"), "items")


def itemize_url(df: DataFrame, url: str, label: str, tid: str) -> DataFrame:
    """Scheme, host parts and path parts of a URL as items."""
    parts = F.regexp_extract_all(F.lower(F.coalesce(F.col(url), F.lit(""))), F.lit("[a-z]+"), F.lit(0))
    return df.select(F.col(tid).alias("tid"), F.array_sort(F.array_distinct(parts)).alias("items"), F.col(label).cast("int").alias("label"))


def class_columns(classes: int) -> list[str]:
    return [f"n{c}" for c in range(classes)]


def dictionary(tx: DataFrame, classes: int, least: int = 1) -> DataFrame:
    """item, n0..n(k-1), support, rank by support downwards. One shuffle with map-side combine."""
    ns = class_columns(classes)
    weight = F.col("weight") if "weight" in tx.columns else F.lit(1)
    long = tx.select(F.explode("items").alias("item"), "label", weight.alias("w"))
    out = long.groupBy("item").agg(*[F.sum(F.when(F.col("label") == c, F.col("w")).otherwise(0)).alias(n) for c, n in enumerate(ns)], F.sum("w").alias("support"))
    return out.where(F.col("support") >= least)


def compact(tx: DataFrame, classes: int, keep: list[str] | None = None, limit_in_expression: int = 128) -> DataFrame:
    """Equal item sets merged: (items, n0..n(k-1)); the prefix tree's paths as rows.

    ``keep`` (sorted frequent items) drops the others. A short list is an expression, a longer one a
    broadcast join of exploded rows, whose size MOST_ITEMS bounds.
    """
    ns = class_columns(classes)
    if keep is not None:
        if len(keep) > MOST_ITEMS:
            raise ValueError(f"{len(keep)} frequent items: raise the minimum support")
        if len(keep) <= limit_in_expression:
            tx = tx.withColumn("items", F.array_intersect("items", F.array(*[F.lit(x) for x in keep]) if keep else F.array().cast("array<string>")))
        else:
            names = F.broadcast(tx.sparkSession.createDataFrame([(x,) for x in keep], "kept string"))
            ids = tx.withColumn("__row", F.monotonically_increasing_id())
            own = ["__row", "label", *(["weight"] if "weight" in tx.columns else [])]
            long = ids.select(*own, F.explode_outer("items").alias("item")).join(names, F.col("item") == F.col("kept"), "left")
            tx = long.groupBy(*own).agg(F.array_sort(F.collect_set("kept")).alias("items"))
    return tx.groupBy("items").agg(*[F.sum(F.when(F.col("label") == c, F.col("weight")).otherwise(0)).alias(n) if "weight" in tx.columns else F.count_if(F.col("label") == c).alias(n) for c, n in enumerate(ns)])


def frequent_only(compacted: DataFrame, classes: int, least: int) -> DataFrame:
    """Compact rows without the items that fewer than ``least`` rows hold, merged again."""
    ns = class_columns(classes)
    total = sum((F.col(n) for n in ns), F.lit(0))
    names = compacted.select(F.explode("items").alias("kept"), total.alias("w")).groupBy("kept").agg(F.sum("w").alias("w")).where(F.col("w") >= least).select("kept")
    long = compacted.withColumn("__row", F.monotonically_increasing_id()).select("__row", *ns, F.explode_outer("items").alias("item"))
    sets = long.join(names, F.col("item") == F.col("kept"), "left").groupBy("__row", *ns).agg(F.array_sort(F.collect_set("kept")).alias("items"))
    return sets.groupBy("items").agg(*[F.sum(n).alias(n) for n in ns])


def class_totals(compacted: DataFrame, classes: int) -> list[int]:
    row = compacted.agg(*[F.coalesce(F.sum(n), F.lit(0)).alias(n) for n in class_columns(classes)]).first()
    return [int(x) for x in row]


# -- discretisers -----------------------------------------------------------------------------------
def band_equal(value: Column, low: float, high: float, bands: int) -> Column:
    """Band of equal width, from 0; values outside go to the nearest."""
    return F.greatest(F.lit(0), F.least(F.lit(bands - 1), F.floor((value - low) / ((high - low) / bands)))).cast("int")


def band_cuts(value: Column, cuts: list[float]) -> Column:
    """How many of the sorted cut points lie at or below the value."""
    return sum((F.when(value >= c, 1).otherwise(0) for c in cuts), F.lit(0))


def cumulated(df: DataFrame, column: str, sums: dict[str, Column]) -> DataFrame:
    """(v, sums.., and before_<sum> over all smaller values) per distinct value: ranges of values are summed
    first, so no task sees more than one range or the list of ranges."""
    counts = df.where(F.col(column).isNotNull()).groupBy(F.col(column).alias("v")).agg(*[c.alias(n) for n, c in sums.items()])
    placed = materialize(counts.repartitionByRange("v").withColumn("__part", F.spark_partition_id()), "ranges")
    whole = placed.groupBy("__part").agg(*[F.sum(n).alias(f"__{n}") for n in sums])
    earlier = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row per partition
    offsets = whole.select(F.col("__part").alias("__p"), *[F.coalesce(F.sum(f"__{n}").over(earlier), F.lit(0)).alias(f"__{n}") for n in sums])
    inside = Window.partitionBy("__part").orderBy("v").rowsBetween(Window.unboundedPreceding, -1)
    ranked = placed.select("v", "__part", *sums, *[F.coalesce(F.sum(n).over(inside), F.lit(0)).alias(f"__in_{n}") for n in sums])
    joined = ranked.join(F.broadcast(offsets), F.col("__part") == F.col("__p"))
    return joined.select("v", *sums, *[(F.col(f"__in_{n}") + F.col(f"__{n}")).alias(f"before_{n}") for n in sums])


def quantile_cuts(df: DataFrame, column: str, bands: int) -> list[float]:
    """Exact quantiles, interpolated between neighbours; no task holds all values."""
    cum = materialize(cumulated(df, column, {"n": F.count(F.lit(1))}), "cumulated")
    total = cum.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    if not total:
        return []
    places = [(total - 1) * i / bands for i in range(1, bands)]
    asked = sorted({q for x in places for q in (int(x), min(int(x) + 1, total - 1))})
    hit = F.lit(False)
    for q in asked:
        hit = hit | ((F.col("before_n") <= q) & (F.col("before_n") + F.col("n") > q))
    rows = cum.where(hit).collect()  # at most two for each band
    at = {q: float(next(r["v"] for r in rows if r["before_n"] <= q < r["before_n"] + r["n"])) for q in asked}
    return [at[int(x)] + (x - int(x)) * (at[min(int(x) + 1, total - 1)] - at[int(x)]) for x in places]


def entropy_cut(df: DataFrame, column: str, label: str) -> DataFrame:
    """The cut ``value < cut`` of most information gain among the distinct values: one row (cut, gain)."""
    from sparkcover.functions.measures import info_gain_sql

    cum = cumulated(df, column, {"c1": F.count_if(F.col(label) == 1), "c0": F.count_if(F.col(label) != 1)})
    cum = materialize(cum.select("v", "c1", "c0", F.col("before_c1").alias("n1"), F.col("before_c0").alias("n0")), "cumulated")
    t1, t0 = (int(x) for x in cum.agg(F.coalesce(F.sum("c1"), F.lit(0)), F.coalesce(F.sum("c0"), F.lit(0))).first())
    scored = cum.select(F.col("v").alias("cut"), F.round(F.expr(info_gain_sql(["n1", "n0"], [str(t1), str(t0)])), 6).alias("gain"))
    return scored.orderBy(F.desc("gain"), "cut").limit(1)
