"""Exact dedup by a tree-merge of sorted digest runs, in DataFrame functions only.

Every row is a member of one of R initial runs. A run holds at most one entry per digest: the
entry that would stay, and how many rows it stands for. In round k, FANOUT neighbouring runs meet
and are merged in digest order (the maximum of a struct makes Spark sort and merge); after
ceil(log_FANOUT R) rounds one run is left. The winners are then sent back down the same tree, so
no join or aggregate ever sees more than FANOUT entries of one digest, however many copies it has.

Edge cases: a null text counts as empty; empty texts are equal to each other and to texts of white
space; repeated rows are counted each, and share the flag of their document; a null ``doc_id`` is
larger than any other and keeps its row; an empty table gives an empty result; extra columns are
ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sparkcover.runtime import materialize

FANOUT = 8
#: U+0009 to U+000D and U+0020, deleted before texts are compared.
BLANKS = " \t\n\x0b\x0c\r"


def normalized(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), BLANKS, "")


def _runs(rows: int) -> tuple[int, int]:
    """Number of initial runs, a power of FANOUT that follows the input, and of rounds."""
    rounds, runs = 1, FANOUT
    while runs * 4096 < rows:
        rounds, runs = rounds + 1, runs * FANOUT
    return runs, rounds


def digests(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One narrow row per document: digest entry, without the text."""
    norm = normalized(F.col(text))
    base = docs.select(F.col(key).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("t"), norm.alias("norm"))
    return base.select(
        "doc_id",
        F.unhex(F.sha2("norm", 256)).alias("digest"),
        F.struct(F.length("norm").alias("l"), F.xxhash64("norm").alias("h")).alias("proof"),
        F.length("t").cast("long").alias("n_points"),
    )


def _better() -> Column:
    """Order of the entries of one digest: more code points, then the smallest doc_id."""
    return F.struct((-F.col("n_points")).alias("p"), F.col("doc_id").isNull().alias("z"), F.col("doc_id").alias("d"))


def exact_dedup(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One row per document with the row of its group that stays.

    Returns doc_id, keep_id, group_size, kept, text_sha256. ``digest`` and ``proof`` (length and a
    second hash of the normalised text) must both agree for texts to count as equal.
    """
    flat = materialize(digests(docs, text, key), "digests")
    runs, rounds = _runs(flat.count())
    rows = flat.select(
        "doc_id", "digest", "proof", _better().alias("best"),
        F.pmod(F.xxhash64("doc_id", "n_points", F.monotonically_increasing_id()), F.lit(runs)).cast("long").alias("run"),
    )
    rows = materialize(rows.repartition("run", "digest"), "runs")
    entry = ["digest", "proof", "run"]
    levels = [rows.groupBy(*entry).agg(F.min("best").alias("best"), F.count(F.lit(1)).alias("size"))]
    levels[0] = materialize(levels[0], "merged0")
    for k in range(rounds):
        up = levels[-1].withColumn("run", F.floor(F.col("run") / FANOUT))
        levels.append(up.groupBy(*entry).agg(F.min("best").alias("best"), F.sum("size").alias("size")))
        if k + 1 < rounds:
            levels[-1] = materialize(levels[-1], f"merged{k + 1}")
    winners = levels[-1].select("digest", "proof", "run", F.col("best").alias("keep"), F.col("size").alias("group_size"))
    for below in reversed(levels[:-1]):
        kids = below.select("digest", "proof", F.col("run").alias("own"), F.floor(F.col("run") / FANOUT).alias("run"))
        winners = kids.join(winners, entry).select("digest", "proof", F.col("own").alias("run"), "keep", "group_size")
    found = rows.join(winners, entry)
    # rows that tie in every part of the order are one document repeated: they share the flag
    return found.select(
        "doc_id", F.col("keep.d").alias("keep_id"), "group_size",
        (F.col("best") == F.col("keep")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def drop_copies(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """One document of each group of equal texts, all columns as given; of a repeated row, one row."""
    flags = exact_dedup(docs, text, key).where("kept").select(F.col("doc_id").alias("__id"), F.col("text_sha256").alias("__sha")).distinct()
    flags = materialize(flags, "kept-ids")
    named = docs.withColumn("__own", F.sha2(normalized(F.col(text)), 256))
    met = named.join(flags, named[key].eqNullSafe(flags["__id"]) & (F.col("__own") == F.col("__sha")), "left_semi")
    one = Window.partitionBy("__own").orderBy(F.length(F.coalesce(F.col(text), F.lit(""))).desc())
    # what is left of a group is its document, more than once only where rows are repeated
    return met.withColumn("__nth", F.row_number().over(one)).where("__nth = 1").select(*docs.columns)
