"""Readers and writers beside the given Parquet tables: CSV, JSON, ORC, text, LIBSVM lines, partitions, models."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.runtime import scratch_path


def load(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Any built-in source; a schema, where given, is not inferred."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def roundtrip(df: DataFrame, kind: str) -> DataFrame:
    """Write and read back with the same schema, in the shared folder."""
    path = scratch_path(df.sparkSession, f"roundtrip-{kind}")
    df.write.format(kind).options(**({"header": "true"} if kind == "csv" else {})).save(path)
    return load(df.sparkSession, path, kind, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema), **({"header": "true"} if kind == "csv" else {}))


def _numbered(spark: SparkSession, items: list[str]) -> DataFrame:
    """(item, number) from 1; the dictionary is bounded by the encoder's MOST_ITEMS."""
    return F.broadcast(spark.createDataFrame(list(zip(items, range(1, len(items) + 1))), "__item string, __number int"))


def to_libsvm(tx: DataFrame, items: list[str], label: str = "label") -> DataFrame:
    """One text line per row: label, then ``index:1`` (from 1) of the items it holds, in order."""
    long = tx.withColumn("__row", F.monotonically_increasing_id()).select("__row", F.col(label).cast("string").alias("__label"), F.explode_outer("items").alias("__x"))
    met = long.join(_numbered(tx.sparkSession, items), F.col("__x") == F.col("__item"), "left").groupBy("__row", "__label").agg(F.array_sort(F.collect_set("__number")).alias("n"))
    return met.select(F.concat_ws(" ", "__label", F.transform("n", lambda i: F.concat(i.cast("string"), F.lit(":1")))).alias("value"))


def from_libsvm(lines: DataFrame, items: list[str]) -> DataFrame:
    parts = F.split("value", " ")
    numbers = F.transform(F.slice(parts, 2, F.size(parts)), lambda p: F.split(p, ":")[0].cast("int"))
    long = lines.withColumn("__row", F.monotonically_increasing_id()).select("__row", parts[0].cast("int").alias("label"), F.explode_outer(numbers).alias("__n"))
    met = long.join(_numbered(lines.sparkSession, items), F.col("__n") == F.col("__number"), "left").groupBy("__row", "label")
    named = met.agg(F.array_sort(F.collect_list(F.struct("__number", "__item"))).alias("n"))
    return named.select(F.filter(F.transform("n", lambda x: x["__item"]), lambda x: x.isNotNull()).alias("items"), "label")


def write_partitioned(df: DataFrame, column: str) -> str:
    path = scratch_path(df.sparkSession, "partitioned")
    df.write.partitionBy(column).parquet(path)
    return path


def write_bucketed(df: DataFrame, table: str, column: str, buckets: int = 8) -> None:
    """A bucketed table: later joins on the column need no shuffle of this side."""
    df.write.mode("overwrite").bucketBy(buckets, column).sortBy(column).saveAsTable(table)


def save_features(spark: SparkSession, path: str, features: list, params: dict) -> None:
    """Chosen patterns and the parameters that found them, as Parquet and one JSON line."""
    rows = [(i, list(f.items), list(f.counts), float(f.score)) for i, f in enumerate(features)]
    spark.createDataFrame(rows, "pos int, items array<string>, counts array<long>, score double").coalesce(1).write.mode("overwrite").parquet(f"{path}/features")
    spark.createDataFrame([(json.dumps(params, sort_keys=True),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/params")


def load_features(spark: SparkSession, path: str) -> tuple[list, dict]:
    from sparkcover.plans.depth_first import Found

    rows = spark.read.parquet(f"{path}/features").orderBy("pos").collect()
    return [Found(tuple(r["items"]), tuple(r["counts"]), r["score"]) for r in rows], json.loads(spark.read.text(f"{path}/params").first()[0])
