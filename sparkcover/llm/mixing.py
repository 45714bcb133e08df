"""Mixing sources to target weights by proportionate-fair scheduling, in DataFrame functions only.

Each source is cut into blocks of ``block_rows`` rows. A source of weight w = k/Q gets k of the Q slots of a frame; its
j-th block (from 0) is released at slot floor(j/w) and due at ceil((j+1)/w). Slots are filled
earliest deadline first among the released blocks; because the weights sum to one, every slot is filled, no deadline is
missed, and the blocks a source has got by any slot differ from w times the slots by less than one. Q is the common denominator of the
weights, so nothing is rounded: after a frame every source has exactly its share, and the frame repeats. It is computed once, as a fold over Q slots;
block j of a source takes slot (j div k)*Q + frame slot of its (j mod k)-th block. Sources that run out leave their slots
empty; no row is dropped or repeated.

Weights given are taken as the decimals or fractions they are and divided by their sum; a common denominator above ``MOST_SLOTS`` is an error, as
rounded weights would drift from the ones asked for. Sources without a weight, or of weight 0, come after all others, in turn. Without
weights the target of a source follows the square root of its rows (temperature 2), in whole quanta of about 1/``FRAME``, one at least.

Edge cases: a null source is a source of its own, without a weight if weights are given; rows of a null or equal doc_id and repeated rows have
a place each; ``mix`` reads neither text nor other columns, ``places`` reads the text to tell such rows apart; an empty table gives an empty result.
"""

from __future__ import annotations

from fractions import Fraction
from math import lcm

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sparkcover.runtime import materialize, positions

FRAME = 1024
MOST_SLOTS = 16384
BLOCK_ROWS = 32


def exact_quanta(weights: dict[str, float | Fraction]) -> dict[str, int]:
    """The smallest whole numbers in the ratio of the weights; 0 weights are left out."""
    exact = {s: Fraction(str(w)) for s, w in weights.items()}
    if any(w < 0 for w in exact.values()):
        raise ValueError("weights can't be negative")
    exact = {s: w for s, w in exact.items() if w}
    total = sum(exact.values())
    shares = {s: w / total for s, w in exact.items()}
    frame = lcm(*(w.denominator for w in shares.values())) if shares else 0
    if frame > MOST_SLOTS:
        raise ValueError(f"the weights' common denominator is {frame}, above {MOST_SLOTS}: give rounder weights")
    return {s: int(w * frame) for s, w in shares.items()}


def quanta(counts: DataFrame, source: str, frame: int = FRAME, weights: dict | None = None) -> DataFrame:
    """(source, n, tier, k): the weight of a source is k over the sum of k in its tier; tier 1 comes after tier 0."""
    if weights is None:
        share = F.sqrt(F.col("n").cast("double"))
        share = F.round(share / F.sum(share).over(Window.partitionBy()) * frame, 9)  # a row per source
        return counts.select(source, "n", F.lit(0).alias("tier"), F.greatest(F.lit(1), F.floor(share + 0.5)).cast("int").alias("k"))
    known = exact_quanta(weights)
    table = F.create_map(*[x for s, k in known.items() for x in (F.lit(s), F.lit(k))]) if known else F.create_map().cast("map<string,int>")
    k = F.when(F.col(source).isNotNull(), F.try_element_at(table, F.coalesce(F.col(source), F.lit(""))))
    return counts.select(source, "n", F.when(k.isNull(), 1).otherwise(0).alias("tier"), F.coalesce(k, F.lit(1)).cast("int").alias("k"))


def edf_frame(ks: Column) -> Column:
    """Array of source indexes (from 0), one per slot: the earliest-deadline-first schedule of one frame of sum(ks) slots."""
    frame = F.aggregate(ks, F.lit(0), lambda a, k: a + k)

    def step(state: Column, slot: Column) -> Column:
        def bid(k: Column, i: Column) -> Column:
            done = F.element_at(state["done"], i + 1).cast("long")
            released = done * state["frame"] < (slot + 1).cast("long") * k
            deadline = F.floor(((done + 1) * state["frame"] + k - 1) / k)
            return F.when(released, F.struct(deadline.cast("long").alias("due"), i.cast("int").alias("i")))

        pick = F.array_min(F.filter(F.transform(ks, bid), lambda b: b.isNotNull()))["i"]
        return F.struct(
            F.transform(state["done"], lambda d, i: d + F.when(i == pick, 1).otherwise(0)).alias("done"),
            F.concat(state["out"], F.array(pick)).alias("out"),
            state["frame"].alias("frame"),
        )

    start = F.struct(F.transform(ks, lambda k: F.lit(0)).alias("done"), F.array().cast("array<int>").alias("out"), frame.alias("frame"))
    slots = F.when(F.size(ks) > 0, F.sequence(F.lit(0), frame - 1)).otherwise(F.array().cast("array<int>"))
    return F.aggregate(slots, start, step, lambda s: s["out"])


def schedule(counts: DataFrame, source: str = "source", frame: int = FRAME, weights: dict | None = None, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """Rows (source, k, q, base, turn, slot): the slots of one frame of q slots per tier. At most ``MOST_SLOTS`` rows a tier, whatever the input."""
    q = quanta(counts, source, frame, weights)
    # every known weight takes part in the frame, also of sources without rows
    if weights is not None:
        have = exact_quanta(weights)
        given = counts.sparkSession.createDataFrame([(s, 0, 0, k) for s, k in have.items()], f"{source} string, n long, tier int, k int")
        q = q.unionByName(given.join(q.select(F.col(source).alias("__s")), F.col(source) == F.col("__s"), "left_anti"))
    frames = F.ceil(F.ceil(F.col("n") / block_rows) / F.col("k"))
    packed = q.groupBy("tier").agg(F.array_sort(F.collect_list(F.struct(F.col(source).isNull().alias("z"), F.col(source).alias("s"), F.col("k")))).alias("all"), F.max(frames).alias("frames"), F.sum("k").alias("q"))
    # the second tier begins after the last frame of the first
    packed = packed.withColumn("base", F.coalesce(F.sum(F.col("frames") * F.col("q")).over(Window.partitionBy().orderBy("tier").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    laid = packed.select("tier", "all", "q", "base", edf_frame(F.transform("all", lambda x: x["k"])).alias("plan"))
    slots = laid.select("tier", "all", "q", "base", F.posexplode("plan").alias("slot", "i"))
    turn = F.row_number().over(Window.partitionBy("tier", "i").orderBy("slot")) - 1
    return slots.select(F.get("all", F.col("i")).alias("x"), "q", "base", "slot", turn.alias("turn")).select(
        F.col("x.s").alias(source), F.col("x.k").alias("k"), "q", "base", "turn", "slot")


def mix(docs: DataFrame, source: str = "source", key: str = "doc_id", weights: dict | None = None,
        frame: int = FRAME, block_rows: int = BLOCK_ROWS, ties: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, source, block, slot, place and ``ties``: sort by (slot, place) for the mixed order.

    Within a source, rows follow a hash of doc_id, so blocks are a shuffle of the source; rows of one doc_id follow the columns ``ties``. More than
    ``MOST_SLOTS`` slots a frame, as so many sources need, are an error.
    """
    rows = materialize(docs.select(F.col(key).alias("doc_id"), F.col(source).alias("source"), *ties), "mix-rows")
    counts = materialize(rows.groupBy("source").agg(F.count(F.lit(1)).alias("n")), "mix-counts")
    seen = counts.agg(F.count(F.lit(1)).alias("k"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()
    if frame + seen["k"] > MOST_SLOTS:
        raise ValueError(f"{seen['k']} sources and a frame of {frame} slots are more than {MOST_SLOTS} slots")
    ranked = positions(rows, ["source"], ["doc_id"], seen["n"], then=ties)
    blocks = ranked.select("doc_id", "source", *ties, F.floor(F.col("position") / block_rows).alias("block"), (F.col("position") % block_rows).cast("int").alias("place"))
    plan = materialize(schedule(counts, "source", frame, weights, block_rows).coalesce(1), "mix-plan")  # at most MOST_SLOTS rows a tier
    size = plan.groupBy("source").agg(F.first("k").alias("k"), F.first("q").alias("q"), F.first("base").alias("base"))
    known = F.broadcast(size.select(F.col("source").alias("s1"), "k", "q", "base"))
    blocks = blocks.join(known, F.col("source").eqNullSafe(F.col("s1"))).drop("s1")
    blocks = blocks.withColumn("turn", (F.col("block") % F.col("k")).cast("int"))
    turns = F.broadcast(plan.select(F.col("source").alias("s2"), F.col("turn").alias("t2"), F.col("slot").alias("own")))
    return blocks.join(turns, F.col("source").eqNullSafe(F.col("s2")) & (F.col("turn") == F.col("t2"))).select(
        "doc_id", "source", F.col("block").cast("long").alias("block"),
        (F.col("base") + F.floor(F.col("block") / F.col("k")) * F.col("q") + F.col("own")).cast("long").alias("slot"), "place", *ties)


def named(docs: DataFrame, source: str = "source", key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` and __name, a digest of id, source and text: an id alone doesn't tell rows apart, where it is null or repeated."""
    parts = [F.coalesce(F.md5(F.col(c).cast("string").cast("binary")), F.lit("-")) for c in (key, source, text)]
    return docs.withColumn("__name", F.md5(F.concat(*parts).cast("binary")))


def places(docs: DataFrame, source: str = "source", key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """(__name, __places): the places in the mix of the rows of each name, in order."""
    planned = mix(named(docs, source, key, text), source, key, ties=("__name",), **options)
    held = planned.groupBy("__name").agg(F.array_sort(F.collect_list(F.struct("slot", "place"))).alias("__places"))
    return materialize(held, "mix-places")


def with_places(rows: DataFrame, at: DataFrame) -> DataFrame:
    """``rows``, which have a __name, each with a __slot and __place of its own. Rows of the same name are alike and take theirs in any order."""
    nth = F.row_number().over(Window.partitionBy("__name").orderBy("__name"))
    placed = rows.withColumn("__nth", nth).join(at, "__name").withColumn("__at", F.element_at("__places", F.col("__nth")))
    return placed.select(*rows.columns, F.col("__at.slot").alias("__slot"), F.col("__at.place").alias("__place"))


def in_mixed_order(docs: DataFrame, source: str = "source", key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """``docs`` with all columns, range-partitioned and sorted by their place in the mix, which is each row's own."""
    placed = with_places(named(docs, source, key, text), places(docs, source, key, text, **options))
    return placed.repartitionByRange("__slot", "__place").sortWithinPartitions("__slot", "__place").select(*docs.columns)
