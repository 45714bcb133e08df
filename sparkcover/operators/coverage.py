"""Which rows patterns cover: predicates and derived tables, never stored id lists."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Found patterns up to which coverage is a literal predicate; beyond it, a join on each pattern's first item.
LITERAL_PATTERNS = 200


def covers(pattern: tuple[str, ...] | list[str], items: str = "items") -> Column:
    cond = F.lit(True)
    for x in pattern:
        cond = cond & F.array_contains(items, x)
    return cond


def matches(patterns: list, items: str = "items") -> Column:
    """How many of the patterns a row holds."""
    return sum((covers(p, items).cast("int") for p in patterns), F.lit(0))


def covered(tx: DataFrame, pattern) -> DataFrame:
    return tx.where(covers(pattern))


def remaining(base: DataFrame, patterns: list, delta: int = 1) -> DataFrame:
    """Rows that hold fewer than ``delta`` of the patterns; the plan is as deep for many patterns as for one."""
    if len(patterns) <= LITERAL_PATTERNS:
        return base.where(matches(patterns) < delta)
    counted = counters_by_join(base, patterns)
    return counted.where(F.col("cnt") < delta).drop("cnt")


def counters_by_join(base: DataFrame, patterns: list) -> DataFrame:
    """``base`` with column cnt. Each pattern is met through its first item, so no row meets all patterns."""
    spark = base.sparkSession
    table = F.broadcast(spark.createDataFrame([(p[0], list(p)) for p in patterns], "first string, pattern array<string>"))
    rows = base.withColumn("__row", F.monotonically_increasing_id())
    hit = rows.select("__row", "items", F.explode("items").alias("item")).join(table, F.col("item") == F.col("first")).where(F.size(F.array_except("pattern", "items")) == 0)
    counts = hit.groupBy("__row").agg(F.count(F.lit(1)).alias("cnt"))
    return rows.join(counts, "__row", "left").withColumn("cnt", F.coalesce("cnt", F.lit(0))).drop("__row")


def counters(tx: DataFrame, patterns: list, tid: str = "tid") -> DataFrame:
    """(tid, cnt): the coverage counter table."""
    return tx.select(F.col(tid).alias("tid"), matches(patterns).alias("cnt"))


def found_table(spark, features: list) -> DataFrame:
    """(fid, pattern, score): the found-feature table."""
    return spark.createDataFrame([(i, " & ".join(f.items), float(round(f.score, 6))) for i, f in enumerate(features)], "fid int, pattern string, score double")


def summary(tx: DataFrame, patterns: list, delta: int) -> DataFrame:
    """One row: rows, rows with at least ``delta`` features, rows with some, rows with none."""
    counted = tx.select(matches(patterns).alias("cnt"))
    return counted.agg(F.count(F.lit(1)).alias("rows"), F.count_if(F.col("cnt") >= delta).alias("satisfied"), F.count_if(F.col("cnt") >= 1).alias("covered"), F.count_if(F.col("cnt") == 0).alias("uncovered"))
