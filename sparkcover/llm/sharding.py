"""Sharding by best-fit-decreasing bin packing of indivisible groups.

Equal texts form a group that stays whole. Groups below the fine size are first pooled by hash into
a bounded number of cells; the rest, of which there are at most ``shards * fine`` by their size, stay
items of their own. These items, largest first, go to the bin with the tightest remaining
capacity that holds them, found by bisection in an ordered list of remaining capacities (a
balanced search over at most ``shards`` entries). The smallest capacity for which ``shards`` bins are enough is found by
bisection, so that shard sizes come out near equal. The packing handles a bounded number of items on the driver;
all per-row work is DataFrame code.

Edge cases: a null text has no bytes and equals the empty text; a null doc_id keeps its row; repeated rows are
one group and all take a slot; a group larger than a fair share makes its shard larger, since groups are
indivisible; an empty table gives an empty result.
"""

from __future__ import annotations

import bisect

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.runtime import materialize, positions

SHARDS = 24
#: An item is a group of its own from 1/FINE of a fair share on, so there are at most SHARDS * FINE of them.
FINE = 256


def best_fit_decreasing(items: list[tuple[int, int]], capacity: int, limit: int) -> dict[int, int] | None:
    """Bins of (item, size) pairs sorted by size downwards; None if more than ``limit`` bins are needed."""
    free: list[tuple[int, int]] = []  # (remaining, bin), ordered
    bins, used = {}, 0
    for item, size in items:
        at = bisect.bisect_left(free, (size, -1))
        if at < len(free):
            room, b = free.pop(at)
        elif used < limit and size <= capacity:
            room, b, used = capacity, used, used + 1
        else:
            return None
        bins[item] = b
        bisect.insort(free, (room - size, b))
    return bins


def pack(items: list[tuple[int, int]], shards: int) -> tuple[dict[int, int], int]:
    """The packing of least capacity that best-fit-decreasing reaches with ``shards`` bins."""
    items = sorted(items, key=lambda x: (-x[1], x[0]))
    if not items:
        return {}, 0
    total = sum(s for _, s in items)
    low = max(items[0][1], -(-total // shards))
    high = low + items[0][1]  # enough: a bin is left with less than the largest item free
    best, best_capacity = best_fit_decreasing(items, high, shards), high
    while best is None:
        high *= 2
        best, best_capacity = best_fit_decreasing(items, high, shards), high
    while low < high:
        mid = (low + high) // 2
        got = best_fit_decreasing(items, mid, shards)
        if got is None:
            low = mid + 1
        else:
            best, best_capacity, high = got, mid, mid
    return best, best_capacity


def shard(docs: DataFrame, text: str = "text", key: str = "doc_id", shards: int = SHARDS, fine: int = FINE) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard under the law ``bytes``."""
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(
        F.col(key).alias("doc_id"), (F.octet_length(body) + F.lit(8)).cast("long").alias("size"),
        F.crc32(body.cast("binary")).cast("long").alias("text_crc32"), F.unhex(F.md5(body.cast("binary"))).alias("group"))
    rows = materialize(rows, "shard-rows")
    seen = rows.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("size"), F.lit(0)).alias("bytes")).first()
    cells = shards * fine
    least = max(1, seen["bytes"] // cells)
    groups = rows.groupBy("group").agg(F.sum("size").alias("bytes"))
    cell = F.pmod(F.xxhash64("group"), F.lit(cells)).cast("int")
    large = materialize(groups.where(F.col("bytes") >= least), "shard-large")  # at most `cells` rows by its definition
    items = large.select(F.col("group").alias("g"), F.lit(-1).alias("c"), "bytes")
    # the rows of large groups leave their cell's sum
    pooled = groups.where(F.col("bytes") < least).groupBy(cell.alias("c")).agg(F.sum("bytes").alias("bytes"))
    items = items.unionByName(pooled.select(F.lit(None).cast("binary").alias("g"), "c", "bytes"))
    listed = sorted(((bytes(r["g"]) if r["g"] is not None else b"", r["c"], r["bytes"]) for r in items.collect()))
    bins, _ = pack([(i, x[2]) for i, x in enumerate(listed)], shards)
    spark = docs.sparkSession
    large_bins = [(bytearray(x[0]), bins[i]) for i, x in enumerate(listed) if x[1] < 0]
    cell_bins = [0] * cells
    for i, x in enumerate(listed):
        if x[1] >= 0:
            cell_bins[x[1]] = bins[i]
    placed = rows.withColumn("c", cell)
    lookup = F.broadcast(spark.createDataFrame([(i, b) for i, b in enumerate(cell_bins)], "c int, cell_shard int"))
    placed = placed.join(lookup, "c")
    big = F.broadcast(spark.createDataFrame(large_bins, "group binary, large_shard int"))
    placed = placed.join(big, "group", "left").withColumn("shard", F.coalesce("large_shard", "cell_shard"))
    ranked = positions(placed.select("doc_id", "size", "text_crc32", "shard"), ["shard"], ["doc_id", "text_crc32"], seen["n"], out="slot")
    return ranked.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
