"""The counted prefix tree as tables: compact rows, explicit nodes, conditional databases, shrinking."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.operators.coverage import covers
from sparkcover.operators.encode import class_columns


def nodes(compacted: DataFrame, classes: int) -> DataFrame:
    """(path, item, depth, parent, n0..): every prefix of every path, with summed counts. ``items`` must be in tree order."""
    ns = class_columns(classes)
    long = compacted.where(F.size("items") > 0).select(F.explode(F.sequence(F.lit(1), F.size("items"))).alias("depth"), "items", *ns)
    grouped = long.select(F.slice("items", 1, F.col("depth")).alias("path"), "depth", *ns).groupBy("path", "depth").agg(*[F.sum(n).alias(n) for n in ns])
    return grouped.select("path", F.element_at("path", -1).alias("item"), "depth", F.slice("path", 1, F.col("depth") - 1).alias("parent"), *ns)


def with_ids(tx: DataFrame, tid: str = "tid") -> DataFrame:
    """(path, tids): row ids at the terminal node of each path; for small tables and inspection."""
    return tx.groupBy(F.col("items").alias("path")).agg(F.array_sort(F.collect_list(tid)).alias("tids"))


def ordered(compacted: DataFrame, order: list[str]) -> DataFrame:
    """Items of each path in tree order (the frequent first), for nodes with the most sharing."""
    ranks = F.array(*[F.lit(x) for x in order])
    ranked = F.array_sort(F.transform("items", lambda x: F.struct(F.array_position(ranks, x).alias("r"), x.alias("x"))))
    return compacted.withColumn("items", F.transform(ranked, lambda p: p["x"]))


def root_frontier(compacted: DataFrame, classes: int) -> DataFrame:
    """The conditional database of the empty prefix."""
    return compacted.select(F.array().cast("array<string>").alias("prefix"), F.col("items").alias("suffix"), *class_columns(classes))


def conditional(frontier: DataFrame, survivors: DataFrame, classes: int) -> DataFrame:
    """Conditional databases of the surviving (prefix, item) pairs, equal rows merged again."""
    ns = class_columns(classes)
    spread = frontier.select("prefix", F.posexplode("suffix").alias("pos", "item"), "suffix", *ns)
    kept = spread.join(survivors.select("prefix", "item"), ["prefix", "item"], "left_semi")
    moved = kept.select(F.concat("prefix", F.array("item")).alias("prefix"), F.slice("suffix", F.col("pos") + 2, F.size("suffix")).alias("suffix"), *ns)
    return moved.where(F.size("suffix") > 0).groupBy("prefix", "suffix").agg(*[F.sum(n).alias(n) for n in ns])


def shrink(compacted: DataFrame, pattern) -> DataFrame:
    """Paths that remain when the rows that hold the pattern are taken out."""
    return compacted.where(~covers(pattern))


def shrink_nodes(tree: DataFrame, compacted: DataFrame, pattern, classes: int) -> DataFrame:
    """The explicit tree after the removal: counts of removed paths are subtracted, empty nodes go."""
    ns = class_columns(classes)
    gone = nodes(compacted.where(covers(pattern)), classes).select("path", *[(-F.col(n)).alias(n) for n in ns])
    left = tree.select("path", *ns).unionByName(gone).groupBy("path").agg(*[F.sum(n).alias(n) for n in ns])
    size = sum((F.col(n) for n in ns), F.lit(0))
    return left.where(size > 0).select("path", F.element_at("path", -1).alias("item"), F.size("path").alias("depth"), *ns)


def item_counts(compacted: DataFrame, classes: int) -> DataFrame:
    ns = class_columns(classes)
    return compacted.select(F.explode("items").alias("item"), *ns).groupBy("item").agg(*[F.sum(n).alias(n) for n in ns])


def shrink_counts(counts: DataFrame, compacted: DataFrame, pattern, classes: int) -> DataFrame:
    """Item counts after a removal, by subtracting the counts of the removed rows alone."""
    ns = class_columns(classes)
    gone = item_counts(compacted.where(covers(pattern)), classes).select("item", *[(-F.col(n)).alias(n) for n in ns])
    left = counts.select("item", *ns).unionByName(gone).groupBy("item").agg(*[F.sum(n).alias(n) for n in ns])
    return left.where(sum((F.col(n) for n in ns), F.lit(0)) > 0)


def size(compacted: DataFrame, classes: int) -> DataFrame:
    """One row: nodes of the tree, distinct paths, rows."""
    ns = class_columns(classes)
    rows = compacted.agg(F.count(F.lit(1)).alias("paths"), F.sum(sum((F.col(n) for n in ns), F.lit(0))).alias("rows"))
    return nodes(compacted, classes).agg(F.count(F.lit(1)).alias("nodes")).crossJoin(rows)  # two single rows
