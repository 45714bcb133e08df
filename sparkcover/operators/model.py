"""Classifiers on pattern features: mine, represent rows as 0/1 vectors, learn, predict."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.ml.classification import DecisionTreeClassifier, LinearSVC, LogisticRegression, NaiveBayes, OneVsRest
from pyspark.ml.feature import CountVectorizerModel, VectorAssembler
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.operators import encode, enumerate, instance_rules, row_best, select
from sparkcover.operators.cover import cover_mine
from sparkcover.operators.coverage import covers
from sparkcover.operators.evaluate import majority, weight_of
from sparkcover.runtime import materialize


def to_features(tx: DataFrame, patterns: list, space: str = "items+patterns", items: list[str] | None = None) -> DataFrame:
    """``tx`` with a 0/1 vector ``features``: the patterns, after the single items if the space has them.

    Items go through one dictionary into a sparse vector, so the plan is as small for 200,000 items as for ten.
    """
    held = array_to_vector(F.array(*([covers(p).cast("double") for p in patterns] or [F.lit(0.0)])))
    if space != "items+patterns" or not items:
        return tx.withColumn("features", held)
    counted = CountVectorizerModel.from_vocabulary(list(items), inputCol="items", outputCol="__items", binary=True, minTF=1.0)
    both = counted.transform(tx).withColumn("__patterns", held)
    return VectorAssembler(inputCols=["__items", "__patterns"], outputCol="features").transform(both).drop("__items", "__patterns")


def learner(name: str, classes: int, spread: float = 1.0):
    """Spark ML has no kernel SVM, so the SVM is linear. ``spread`` undoes what weights do to the variances that it scales its penalty by."""
    if name == "svm":
        base = LinearSVC(maxIter=30, regParam=0.01 / spread, weightCol="weight")
        return base if classes == 2 else OneVsRest(classifier=base)
    return {"logistic": LogisticRegression(maxIter=50, weightCol="weight"), "tree": DecisionTreeClassifier(maxDepth=6, weightCol="weight"), "bayes": NaiveBayes(modelType="bernoulli", weightCol="weight")}[name]


@dataclass
class PatternClassifier:
    """``miner``: cover, two_step, row_best, instance_rules (no learner), items (no patterns) or majority."""

    miner: str = "cover"
    learner: str = "svm"
    min_sup: encode.MinSup = field(default_factory=lambda: encode.MinSup(0.05))
    classes: int = 2
    delta: int = 1
    space: str = "items+patterns"
    max_len: int | None = None
    closed: bool = True
    max_iter: int | None = None
    patterns: list = field(default_factory=list)
    rule_set: DataFrame | None = None

    def fit(self, train: DataFrame) -> "PatternClassifier":
        # equal rows are one with a weight: every step after this reads few rows
        train = materialize(train.groupBy("items", "label").agg(F.sum(weight_of(train)).cast("long").alias("weight")), "model-train")
        rows, squares = train.agg(F.coalesce(F.sum("weight"), F.lit(0)), F.coalesce(F.sum(F.col("weight").cast("double") ** 2), F.lit(0.0))).first()
        self.default = majority(train) if rows else 0
        least = self.min_sup.rows(rows, rows)
        names = sorted(r["item"] for r in encode.dictionary(train, self.classes, least).select("item").limit(encode.MOST_ITEMS + 1).collect())
        self.items = names
        compacted = materialize(encode.compact(train, self.classes, names), "model-rows")
        if self.miner in ("two_step", "row_best", "instance_rules"):
            if self.miner == "instance_rules":
                self.rule_set = instance_rules.search(compacted, self.classes, least, self.max_len)[0]
                return self
            frequent = enumerate.levelwise(compacted, self.classes, least, self.max_len)
            if self.closed and self.miner == "two_step":
                frequent = enumerate.closed(frequent)
            scored = enumerate.scored(frequent, compacted, self.classes, encode.class_totals(compacted, self.classes))
            if self.miner == "two_step":
                self.patterns = [f.items for f in select.sequential_select(scored, compacted, self.classes)]
            else:
                self.patterns = sorted(tuple(r[0]) for r in row_best.features(row_best.row_best_patterns(compacted, scored)).collect())
        elif self.miner == "cover":
            # support may be relative to the rows that remain: an item that is rare at first can enter a later pattern
            every = compacted if self.min_sup.kind == "absolute" else encode.compact(train, self.classes)
            self.patterns = cover_mine(every, self.classes, self.min_sup, self.delta, max_len=self.max_len, max_iter=self.max_iter).patterns()
        if self.miner != "majority":
            ready = to_features(train, self.patterns, self.space, self.items)
            # the variance of weighted rows divides by rows - squares / rows, that of the rows themselves by rows - 1
            spread = (rows - 1) / (rows - squares / rows) if rows and squares < rows * rows else 1.0
            self.model = learner(self.learner, self.classes, spread).fit(ready.select("features", F.col("label").cast("double").alias("label"), F.col("weight").cast("double").alias("weight")))
        return self

    def transform(self, test: DataFrame, tid: str = "tid") -> DataFrame:
        """(tid, label, prediction), and the weight where ``test`` has it and the miner is a learner's."""
        if self.miner == "majority":
            return test.select(tid, "label", F.lit(self.default).alias("prediction"))
        if self.miner == "instance_rules":
            return instance_rules.predict(test, self.rule_set, self.default, tid)
        ready = to_features(test, self.patterns, self.space, self.items)
        return self.model.transform(ready).select(tid, "label", *(["weight"] if "weight" in test.columns else []), F.col("prediction").cast("int").alias("prediction"))
