"""All frequent item sets: by CUBE, level by level, or with Spark ML's FP-growth; closed sets; scores."""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.functions import measures
from sparkcover.operators import prefix_tree
from sparkcover.operators.encode import class_columns
from sparkcover.runtime import drop_scratch, materialize


def _support(classes: int):
    return sum((F.col(n) for n in class_columns(classes)), F.lit(0))


def cube(df: DataFrame, attributes: list[str], label: str, classes: int, least: int) -> DataFrame:
    """(items, n0.., support) of attribute tables, all item sets in one aggregate.

    Equal rows are merged first, so the 2^attributes expansion runs over distinct rows only.
    """
    ns = class_columns(classes)
    merged = df.groupBy(*attributes).agg(*[F.count_if(F.col(label) == c).alias(n) for c, n in enumerate(ns)])
    cells = merged.cube(*attributes).agg(F.grouping_id().alias("absent"), *[F.sum(n).alias(n) for n in ns])
    # grouping_id tells an absent attribute from a null in the data, which is no item: such cells repeat a smaller set
    asked = [F.col("absent").bitwiseAND(F.lit(1 << (len(attributes) - 1 - i))) == 0 for i in range(len(attributes))]
    null_asked = F.lit(False)
    for a, present in zip(attributes, asked):
        null_asked = null_asked | (present & F.col(a).isNull())
    items = F.array_sort(F.array_compact(F.array(*[F.col(a).cast("string") for a in attributes])))
    out = cells.where(~null_asked).select(items.alias("items"), *ns, _support(classes).alias("support"))
    return out.where((F.size("items") > 0) & (F.col("support") >= least))


def levelwise(compacted: DataFrame, classes: int, least: int, max_len: int | None = None) -> DataFrame:
    """(items, n0.., support), one level after the other over re-merged conditional databases."""
    ns = class_columns(classes)
    frontier, out, depth = prefix_tree.root_frontier(compacted, classes), None, 0
    while max_len is None or depth < max_len:
        found = count_extensions(frontier, classes).where(F.col("support") >= least)
        found = materialize(found, "level")
        if found.isEmpty():
            break
        level = found.select(F.concat("prefix", F.array("item")).alias("items"), *ns, "support")
        out = level if out is None else out.unionByName(level)
        old, frontier = frontier, materialize(prefix_tree.conditional(frontier, found, classes), "frontier")
        if depth:
            drop_scratch(old)
        depth += 1
    return out if out is not None else compacted.select("items", *ns, _support(classes).alias("support")).limit(0)


def count_extensions(frontier: DataFrame, classes: int) -> DataFrame:
    """(prefix, item, n0.., support): counts of every one-item extension."""
    ns = class_columns(classes)
    long = frontier.select("prefix", F.explode("suffix").alias("item"), *ns)
    return long.groupBy("prefix", "item").agg(*[F.sum(n).alias(n) for n in ns]).withColumn("support", _support(classes))


def fp_growth(tx: DataFrame, least: int, rows: int) -> DataFrame:
    """(items, support) by Spark ML."""
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(1, rows)), minConfidence=1.0).fit(tx.select("items"))
    return model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("support")).where(F.col("support") >= least)


def closed(frequent: DataFrame) -> DataFrame:
    """Sets without a superset of equal support. By anti-monotony, one more item is enough to look at."""
    longer = frequent.select(F.col("items").alias("longer"), F.col("support").alias("s"), F.explode("items").alias("out"))
    shadowed = longer.select(F.array_sort(F.array_remove("longer", F.col("out"))).alias("items"), F.col("s").alias("support")).distinct()
    return frequent.join(shadowed, ["items", "support"], "left_anti")


def scored(frequent: DataFrame, compacted: DataFrame, classes: int, totals: list[int], measure: str = "info_gain") -> DataFrame:
    """``frequent`` with class counts (where it lacks them) and a score.

    Patterns meet rows through their rarest item, then by containment: no row meets every pattern.
    """
    ns = class_columns(classes)
    if not set(ns) <= set(frequent.columns):
        frequency = prefix_tree.item_counts(compacted, classes).select("item", _support(classes).alias("freq"))
        long = frequent.select("items", "support", F.explode("items").alias("item")).join(frequency, "item")
        rarest = long.groupBy("items", "support").agg(F.min_by("item", F.struct("freq", "item")).alias("rare"))
        rows = compacted.select(F.explode("items").alias("item"), F.col("items").alias("row"), *ns)
        hit = rarest.join(rows, F.col("rare") == F.col("item")).where(F.size(F.array_except("items", "row")) == 0)
        frequent = hit.groupBy("items", "support").agg(*[F.sum(n).alias(n) for n in ns])
    return frequent.withColumn("score", measures.score(measure, ns, totals))
