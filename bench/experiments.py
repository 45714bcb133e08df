"""The experiments: python bench/experiments.py NAME [SF_DIR [DATA_SET..]]. Prints a JSON line per measurement.

minsup    time against minimum support, cover miner, two-step and instance rules (E1)
bound     time and prefixes scored with each bound (E2)
reduction remaining rows per iteration at 20 % (E3)
row_best  mining against id checking (E4)
datasets  time per data set and method, mean over folds (E5)
accuracy  mean accuracy over five folds, per data set and method (E6)
delta     effect of the coverage parameter (E10)
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from sparkcover.operators import cover, encode, enumerate as frequent, evaluate, instance_rules, row_best, two_step  # noqa: E402
from sparkcover.operators.encode import MinSup  # noqa: E402
from sparkcover.operators.model import PatternClassifier  # noqa: E402
from sparkcover.plans import workload_sql as W  # noqa: E402

ATTRIBUTE_SETS = ("w1", "w2", "w3", "w11")


def say(**facts) -> None:
    print(json.dumps(facts), flush=True)


def compacted(spark, d: str, spec: W.Spec, theta: float):
    tx = W.transactions(spark, d, spec)
    rows = tx.count()
    out = encode.compact(tx, spec.classes).cache()
    out.count()
    return out, rows


def timed(run) -> tuple[float, object]:
    began = time.perf_counter()
    got = run()
    return time.perf_counter() - began, got


def mine_rules(c, spec, theta, rows):
    return instance_rules.search(c, spec.classes, MinSup(theta).rows(rows, rows))[0].count()


def minsup(spark, d: str) -> None:
    for name in ("w1", "w3", "w5", "w7"):
        spec = W.SPECS[name]
        for theta in (0.3, 0.2, 0.1, 0.05, 0.02):
            c, rows = compacted(spark, d, spec, theta)
            s, got = timed(lambda: cover.cover_mine(c, spec.classes, MinSup(theta), max_iter=40))
            say(e="minsup", data=name, theta=theta, method="cover", seconds=round(s, 3), features=len(got.features))
            s, got = timed(lambda: two_step.run(c, spec.classes, MinSup(theta)))
            say(e="minsup", data=name, theta=theta, method="two_step", seconds=round(s, 3), mined=got[1])
            s, got = timed(lambda: mine_rules(c, spec, theta, rows))
            say(e="minsup", data=name, theta=theta, method="instance_rules", seconds=round(s, 3), rules=got)


def bound(spark, d: str, names=("w1", "w3", "w5"), most: int = 10) -> None:
    """With and without the bound over a sweep of supports, the first features of each."""
    for name in names:
        spec = W.SPECS[name]
        for theta in (0.3, 0.2, 0.1, 0.05):
            c, rows = compacted(spark, d, spec, theta)
            c = encode.frequent_only(c, spec.classes, max(1, int(theta * rows * 0.02))) if not spec.sql else c
            c = c.cache()
            times = {}
            for kind in ("none", "class_vertex"):
                s, got = timed(lambda: cover.cover_mine(c, spec.classes, MinSup(theta), bound=kind, max_iter=most, strategy="local"))
                times[kind] = s
                say(e="bound", data=name, theta=theta, bound=kind, seconds=round(s, 3), features=len(got.features), scored=got.ledger.total("scored"), pruned=got.ledger.total("pruned_bound"))
            say(e="bound", data=name, theta=theta, saved=round(1 - times["class_vertex"] / times["none"], 3))


def reduction(spark, d: str) -> None:
    for name in ("w1", "w3", "w5", "w7"):
        spec = W.SPECS[name]
        c, rows = compacted(spark, d, spec, 0.2)
        got = cover.cover_mine(c, spec.classes, MinSup(0.2))
        say(e="reduction", data=name, rows=rows, remaining=[f.remaining for f in got.features], stop=got.stop.value)


def row_best_cost(spark, d: str, names=("w1", "w7")) -> None:
    for name in names:
        spec = W.SPECS[name]
        c, rows = compacted(spark, d, spec, 0.1)
        totals = encode.class_totals(c, spec.classes)
        _, ledger = row_best.timed(c, lambda: frequent.scored(frequent.levelwise(c, spec.classes, MinSup(0.1).rows(rows, rows)), c, spec.classes, totals))
        say(e="row_best", data=name, mine=round(ledger.seconds("mine"), 3), check=round(ledger.seconds("check"), 3), patterns=ledger.total("scored"))


def folded(spark, d: str, spec: W.Spec):
    tx = W.transactions(spark, d, spec)
    if "tid" not in tx.columns:
        tx = tx.withColumn("tid", F.xxhash64(F.monotonically_increasing_id()))
    tx = tx.withColumn("fold", F.pmod(F.xxhash64("tid"), F.lit(5)).cast("int")).cache()
    tx.count()
    return tx


def accuracy(spark, d: str, names=("w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8", "w9", "w10", "w11"), methods=(("cover", "svm"), ("two_step", "svm"), ("instance_rules", None), ("items", "tree"), ("items", "svm"), ("majority", None))) -> None:
    for name in names:
        spec = W.SPECS[name]
        tx = folded(spark, d, spec)
        for method, learner in methods:
            make = lambda: PatternClassifier(method, learner or "svm", MinSup(max(spec.theta, 0.05)), spec.classes, max_iter=40, max_len=3 if not spec.sql else None)
            s, (each, mean) = timed(lambda: evaluate.cross_validate(tx, lambda a, b: make().fit(a).transform(b)))
            say(e="accuracy", data=name, method=method, learner=learner, accuracy=round(mean, 4), folds=[round(x, 4) for x in each], seconds=round(s, 1))


def datasets(spark, d: str, names=tuple(W.SPECS), folds: int = 5) -> None:
    """Mean time over the training parts of the folds, and the baselines' multiples of the cover miner's."""
    for name in names:
        spec = W.SPECS[name]
        theta, tx = max(spec.theta, 0.05), folded(spark, d, spec)
        times: dict[str, list] = {"cover": [], "two_step": [], "instance_rules": []}
        for i in range(folds):
            c = encode.compact(tx.where(F.col("fold") != i), spec.classes).cache()
            rows = sum(encode.class_totals(c, spec.classes))
            times["cover"].append(timed(lambda: cover.cover_mine(c, spec.classes, MinSup(theta), max_len=spec.max_len))[0])
            times["two_step"].append(timed(lambda: two_step.run(c, spec.classes, MinSup(theta), max_len=spec.max_len))[0])
            times["instance_rules"].append(timed(lambda: mine_rules(c, spec, theta, rows))[0])
            c.unpersist()
        mean = {k: sum(v) / len(v) for k, v in times.items()}
        say(e="datasets", data=name, folds=folds, **{k: round(v, 2) for k, v in mean.items()}, two_step_ratio=round(mean["two_step"] / mean["cover"], 1), instance_rules_ratio=round(mean["instance_rules"] / mean["cover"], 1))


def delta(spark, d: str, names=("w1", "w5")) -> None:
    for name in names:
        spec = W.SPECS[name]
        c, rows = compacted(spark, d, spec, 0.1)
        for k in (1, 2, 3):
            s, got = timed(lambda: cover.cover_mine(c, spec.classes, MinSup(0.1), delta=k, max_iter=100))
            say(e="delta", data=name, delta=k, iterations=len(got.features), uncovered=got.uncovered, seconds=round(s, 3))


if __name__ == "__main__":
    session = (SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', 8)}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
               .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    session.sparkContext.setLogLevel("ERROR")
    run = {"minsup": minsup, "bound": bound, "reduction": reduction, "row_best": row_best_cost, "datasets": datasets, "accuracy": accuracy, "delta": delta}
    # further arguments are names of data sets
    run[sys.argv[1]](session, sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01", *([tuple(sys.argv[3:])] if len(sys.argv) > 3 else []))
