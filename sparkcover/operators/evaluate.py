"""Folds, accuracy, confusion, and cross validation."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def folds_by_rank(tx: DataFrame, k: int = 5, label: str = "label", order: list[str] | None = None) -> DataFrame:
    """Stratified folds by rank within the class; for small tables, since a class is ranked in one task."""
    w = Window.partitionBy(label).orderBy(*(order or ["tid"]))
    return tx.withColumn("fold", ((F.row_number().over(w) - 1) % k).cast("int"))


def folds_by_hash(tx: DataFrame, k: int = 5, key: str = "tid") -> DataFrame:
    """Folds by arithmetic on the key: no shuffle, the same at every size."""
    return tx.withColumn("fold", F.pmod(F.col(key).cast("long") * 2654435761 % 4294967296, F.lit(k)).cast("int"))


def weight_of(tx: DataFrame):
    """How many rows a row stands for."""
    return F.col("weight") if "weight" in tx.columns else F.lit(1)


def majority(tx: DataFrame, label: str = "label") -> int:
    counts = tx.groupBy(label).agg(F.sum(weight_of(tx)).alias("count"))
    return counts.agg(F.min_by(label, F.struct(-F.col("count"), F.col(label)))).first()[0]


def accuracy(predictions: DataFrame) -> float:
    return float(predictions.agg(F.avg((F.col("label") == F.col("prediction")).cast("double"))).first()[0] or 0.0)


def confusion(predictions: DataFrame) -> DataFrame:
    return predictions.groupBy("label", F.col("prediction").cast("int").alias("prediction")).agg(F.sum(weight_of(predictions)).alias("rows"))


def per_class(predictions: DataFrame) -> DataFrame:
    """label, precision, recall, f1."""
    c = confusion(predictions)
    true = c.groupBy(F.col("label").alias("k")).agg(F.sum("rows").alias("actual"), F.sum(F.when(F.col("label") == F.col("prediction"), F.col("rows")).otherwise(0)).alias("hit"))
    said = c.groupBy(F.col("prediction").alias("q")).agg(F.sum("rows").alias("said"))
    both = true.join(said, F.col("k") == F.col("q"), "left")
    p, r = F.coalesce(F.try_divide("hit", "said"), F.lit(0.0)), F.try_divide("hit", "actual")
    return both.select(F.col("k").alias("label"), p.alias("precision"), r.alias("recall"), F.coalesce(F.try_divide(2 * p * r, p + r), F.lit(0.0)).alias("f1"))


def cross_validate(tx: DataFrame, fit_predict: Callable[[DataFrame, DataFrame], DataFrame], k: int = 5) -> tuple[list[float], float]:
    """Accuracy of each fold and their mean; ``tx`` has a column fold, ``fit_predict(train, test)`` returns predictions."""
    each = [accuracy(fit_predict(tx.where(F.col("fold") != i), tx.where(F.col("fold") == i))) for i in range(k)]
    return each, sum(each) / k
