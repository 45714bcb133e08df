"""Instance-rule classifier: for each training row, the most confident rule that predicts its own class.

``fit`` chooses from a mined set; ``search`` mines and chooses at once and leaves out prefixes that can't improve any row.
The union of these rules is the rule set; a new row gets the class with the largest sum of confidences of
the rules it holds, or the majority class if it holds none.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.operators import enumerate as enumerate_sets
from sparkcover.operators import prefix_tree
from sparkcover.operators.costs import Ledger
from sparkcover.operators.encode import class_columns
from sparkcover.operators.row_best import contained
from sparkcover.runtime import drop_scratch, materialize


def rules(frequent: DataFrame, classes: int) -> DataFrame:
    """(pattern, class, hits, support, confidence) for every frequent pattern and class that it holds."""
    parts = F.array(*[F.struct(F.lit(c).alias("class"), F.col(n).alias("hits")) for c, n in enumerate(class_columns(classes))])
    long = frequent.select(F.col("items").alias("pattern"), "support", F.explode(parts).alias("x")).select("pattern", "support", "x.*")
    return long.where("hits > 0").withColumn("confidence", F.col("hits") / F.col("support"))


def fit(compacted: DataFrame, frequent: DataFrame, classes: int) -> DataFrame:
    """(pattern, class, support, confidence): the rules chosen by at least one training row."""
    ns = class_columns(classes)
    own = F.explode(F.filter(F.array(*[F.struct(F.lit(c).alias("own"), F.col(n).alias("w")) for c, n in enumerate(ns)]), lambda x: x["w"] > 0))
    rows = compacted.select("items", own.alias("x")).select("items", "x.own")
    met = contained(rows, rules(frequent, classes)).where(F.col("class") == F.col("own"))
    order = F.struct(-F.round("confidence", 9), -F.col("hits"), F.size("pattern"), F.col("pattern"))
    best = met.groupBy("items", "own").agg(F.min_by(F.struct("pattern", "class", "hits", "confidence"), order).alias("r")).select("r.*")
    return best.distinct().select("pattern", "class", F.col("hits").alias("support"), "confidence")


def prune_hopeless(met: DataFrame, best: DataFrame, classes: int, support: int) -> DataFrame:
    """(prefix, item) of ``met`` whose extensions can still improve a row.

    ``met`` are rows (items, own) with the patterns they hold (prefix, item, n0..), ``best`` the rows' rules so far. Below a prefix with
    n_c rows of the row's class the confidence is at most n_c / max(n_c, support); at equal confidence only more hits win,
    since extensions are longer.
    """
    own = F.element_at(F.array(*class_columns(classes)), F.col("own") + 1)
    reach = F.round(own / F.greatest(own, F.lit(support)), 9)
    now = best.select(F.col("items").alias("__i"), F.col("own").alias("__o"), F.round("r.confidence", 9).alias("__c"), F.col("r.hits").alias("__h"))
    joined = met.join(now, (F.col("items") == F.col("__i")) & (F.col("own") == F.col("__o")), "left").where(own > 0)
    hope = F.col("__c").isNull() | (reach > F.col("__c")) | ((reach == F.col("__c")) & (own > F.col("__h")))
    return joined.where(hope).select("prefix", "item").distinct()


def search(compacted: DataFrame, classes: int, support: int, max_len: int | None = None, pruned: bool = True) -> tuple[DataFrame, Ledger]:
    """The rules of ``fit`` found while mining, level by level; with ``pruned`` only prefixes that can still improve some row are extended.

    Returns the rules and a ledger with a row per level: prefixes scored, prefixes cut off, and the time of mining and of meeting rows.
    """
    ns, ledger = class_columns(classes), Ledger("instance_rules")
    own = F.explode(F.filter(F.array(*[F.struct(F.lit(c).alias("own"), F.col(n).alias("w")) for c, n in enumerate(ns)]), lambda x: x["w"] > 0))
    rows = materialize(compacted.select("items", own.alias("x")).select("items", "x.own"), "rule-rows")
    order = F.struct(-F.round("c.confidence", 9), -F.col("c.hits"), F.size("c.pattern"), F.col("c.pattern"))
    frontier, best, depth = prefix_tree.root_frontier(compacted, classes), None, 0
    written: DataFrame | None = None
    while max_len is None or depth < max_len:
        with ledger.phase("mine", depth) as facts:
            found = materialize(enumerate_sets.count_extensions(frontier, classes).where(F.col("support") >= support), "rule-level")
            facts["scored"] = seen = found.count()
        if not seen:
            break
        with ledger.phase("check", depth) as facts:
            level = found.withColumn("pattern", F.concat("prefix", F.array("item")))
            met = materialize(contained(rows, level), "rule-met")
            hits = F.element_at(F.array(*ns), F.col("own") + 1)
            made = met.where(hits > 0).select("items", "own", F.struct("pattern", F.col("own").alias("class"), hits.alias("hits"), (hits / F.col("support")).alias("confidence")).alias("c"))
            if best is not None:
                made = made.unionByName(best.select("items", "own", F.col("r").alias("c")))
            old, best = best, materialize(made.groupBy("items", "own").agg(F.min_by("c", order).alias("r")), "rule-best")
            survivors = materialize(prune_hopeless(met, best, classes, support) if pruned else found.select("prefix", "item"), "rule-survivors")
            kept = survivors.count()
            facts["pruned_bound"] = seen - kept
        gone, written = written, materialize(prefix_tree.conditional(frontier, survivors, classes), "rule-frontier")
        drop_scratch(found, met, survivors, *[x for x in (old, gone) if x is not None])
        frontier, depth = written, depth + 1
    if written is not None:
        drop_scratch(written)
    if best is None:
        return fit(compacted, compacted.select("items", *ns, F.lit(0).alias("support")).limit(0), classes), ledger
    return best.select("r.*").distinct().select("pattern", "class", F.col("hits").alias("support"), "confidence"), ledger


def predict(tx: DataFrame, chosen: DataFrame, majority: int, tid: str = "tid") -> DataFrame:
    """(tid, label, prediction): class of the largest summed confidence, ties to the smaller class."""
    met = contained(tx.select(tid, "items", "label"), chosen)
    sums = met.groupBy(tid, "class").agg(F.round(F.sum("confidence"), 9).alias("vote"))
    best = sums.groupBy(tid).agg(F.min_by("class", F.struct(-F.col("vote"), F.col("class"))).alias("p"))
    out = tx.select(tid, "label").join(best.withColumnRenamed(tid, "__t"), F.col(tid) == F.col("__t"), "left")
    return out.select(tid, "label", F.coalesce("p", F.lit(majority)).alias("prediction"))
