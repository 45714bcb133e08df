"""Search strategies, cover miner, baselines, encoders and plans on small tables."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sparkcover.operators import cover, coverage, encode, enumerate as sets, evaluate, instance_rules, prefix_tree, search, select, two_step
from sparkcover.operators.cover import StopReason
from sparkcover.operators.encode import MinSup
from sparkcover.operators.model import PatternClassifier
from sparkcover.plans import workload_sql as W
from sparkcover.workloads import example


@pytest.fixture(scope="module")
def tiny(spark):
    return encode.compact(example(spark), 2).cache()


@pytest.fixture(scope="module")
def w1(spark, sf):
    tx = W.transactions(spark, sf, W.W1).cache()
    return tx, encode.compact(tx, 2).cache()


def test_cover_of_the_example(spark, tiny):
    got = cover.cover_mine(tiny, 2, MinSup(2, "absolute"))
    assert [f.items for f in got.features] == [("a",)]
    assert (got.features[0].removed, got.features[0].remaining, got.stop, got.uncovered) == (6, 2, StopReason.PURE, 2)
    on = cover.cover_mine(tiny, 2, MinSup(2, "absolute"), on_pure="cover")
    assert on.stop is StopReason.EMPTY and on.uncovered == 0 and on.patterns() == [("a",), ("c",)]


def test_delta_two_of_the_example(spark, tiny):
    got = cover.cover_mine(tiny, 2, MinSup(2, "absolute"), delta=2, max_iter=2)
    assert got.patterns() == [("a",), ("a", "b")]
    cnt = {r.tid: r.cnt for r in coverage.counters(example(spark), got.patterns()).collect()}
    assert cnt == {100: 2, 200: 2, 300: 2, 400: 2, 500: 0, 600: 0, 700: 2, 800: 2}
    other = cover.cover_mine(tiny, 2, MinSup(2, "absolute"), delta=2, max_iter=2, dedupe="cover")
    assert other.patterns()[1] != ("a", "b")


@pytest.mark.parametrize("strategy", ["waves", "sharded"])
@pytest.mark.parametrize("k", [1, 5])
def test_strategies_agree(w1, strategy, k):
    compacted = w1[1]
    want = search.top_patterns(compacted, 2, 200, k, strategy="local").found
    got = search.top_patterns(compacted, 2, 200, k, strategy=strategy).found
    assert [f.key() for f in got] == [f.key() for f in want]


@pytest.mark.parametrize("delta", [1, 2])
def test_cover_states_agree(w1, delta):
    options = dict(delta=delta, max_iter=3)
    want = cover.cover_mine(w1[1], 2, MinSup(0.1), strategy="local", **options)
    got = cover.cover_mine(w1[1], 2, MinSup(0.1), strategy="sharded", **options)
    assert [(f.items, f.counts, f.remaining) for f in got.features] == [(f.items, f.counts, f.remaining) for f in want.features]
    assert got.uncovered == want.uncovered


def test_enumerators_agree(spark, sf, w1):
    tx, compacted = w1
    rows = tx.count()
    key = lambda df: {(tuple(r["items"]), r["support"]) for r in df.collect()}
    level = key(sets.levelwise(compacted, 2, 300))
    assert level == key(sets.fp_growth(tx, 300, rows)) == key(sets.cube(W.source(spark, sf, W.W1), list(W.W1.attributes), "label", 2, 300))


def test_closed_sets_keep_all_supports(tiny):
    every = sets.levelwise(tiny, 2, 1)
    kept = {tuple(r["items"]): r.support for r in sets.closed(every).collect()}
    for r in every.collect():
        assert r.support == max(s for i, s in kept.items() if set(r["items"]) <= set(i))


def test_tree_invariants(tiny):
    nodes = prefix_tree.nodes(tiny, 2).collect()
    by = {tuple(n.path): n.n0 + n.n1 for n in nodes}
    for path, n in by.items():
        assert n >= sum(v for p, v in by.items() if p[:-1] == path and len(p) == len(path) + 1)
    left = {tuple(r.path): (r.n0, r.n1) for r in prefix_tree.shrink_nodes(prefix_tree.nodes(tiny, 2), tiny, ("a",), 2).collect()}
    assert left == {tuple(r.path): (r.n0, r.n1) for r in prefix_tree.nodes(prefix_tree.shrink(tiny, ("a",)), 2).collect()}


def test_audit_of_bounds(spark, tiny):
    assert search.audit(tiny, 2, 1, 4) == 0
    odd = encode.compact(spark.createDataFrame([(["a", "b", "c"], 0), (["a", "d"], 0), (["a", "c", "d"], 1), (["c", "d"], 0)], "items array<string>, label int"), 2)
    assert search.audit(odd, 2, 1, 4) == 0
    assert search.audit(odd, 2, 1, 4, bound="literal") > 0


def test_selector_modes(tiny):
    scored = sets.scored(sets.levelwise(tiny, 2, 2), tiny, 2, [2, 6])
    assert [f.items for f in select.sequential_select(scored, tiny, 2)][0] == ("a",)
    assert sum(f.removed for f in select.sequential_select(scored, tiny, 2, rescore="remaining")) <= 8
    features, mined, ledger = two_step.run(tiny, 2, MinSup(2, "absolute"))
    assert features[0].items == ("a", "b") and mined and ledger.seconds("mine") > 0  # the closure of a


def test_empty_and_odd_rows(spark):
    empty = spark.createDataFrame([], "items array<string>, label int")
    compacted = encode.compact(empty, 2)
    got = cover.cover_mine(compacted, 2, MinSup(0.1))
    assert not got.features and got.stop is StopReason.EMPTY
    odd = spark.createDataFrame([([], 1), ([], 0), (["x"], 1), (["x"], 1)], "items array<string>, label int")
    got = cover.cover_mine(encode.compact(odd, 2), 2, MinSup(1, "absolute"))
    assert got.patterns() == [("x",)] and got.uncovered == 2
    nulls = encode.itemize(spark.createDataFrame([(None, "b", 1)], "a string, c string, label int"), ["a", "c"])
    assert nulls.first()["items"] == ["b"]


def test_planted_rule_is_recovered(spark):
    tx = W.transactions(spark, "/root/testdata/sf0.01", W.W1)
    got = cover.cover_mine(encode.compact(tx, 2), 2, MinSup(0.05), max_iter=6)
    want = [("O", "d2", 8126, 872, 0.164560), ("O", "d3", 3965, 472, 0.122680), ("R", "q4", 2830, 282, 0.122113), ("R", "q3", 2723, 318, 0.153412)]
    for f, (a, b, n1, n0, score) in zip(got.features, want):
        assert (set(f.items), f.counts, round(f.score, 6)) == ({a, b}, (n0, n1), pytest.approx(score, abs=1e-6))
    assert len(got.features) <= iteration_limit(60000)


def iteration_limit(rows):
    from sparkcover.operators.costs import emptying_bound

    return emptying_bound(rows, 0.05)


def test_classifiers(spark, sf):
    tx = W.transactions(spark, sf, W.W1).withColumn("tid", F.monotonically_increasing_id())
    tx = evaluate.folds_by_hash(tx).cache()
    train, test = tx.where("fold <> 0"), tx.where("fold = 0")
    base = evaluate.accuracy(PatternClassifier("majority").fit(train).transform(test))
    for miner in ("cover", "instance_rules"):
        model = PatternClassifier(miner, max_iter=6, max_len=2, min_sup=MinSup(0.05)).fit(train)
        assert evaluate.accuracy(model.transform(test)) > base
    assert evaluate.per_class(model.transform(test)).count() == 2


def test_hopeless_prefixes(spark):
    met = spark.createDataFrame([(["x"], 0, [], "a", 5, 1), (["y"], 0, [], "b", 1, 9), (["z"], 0, [], "c", 4, 4)], "items array<string>, own int, prefix array<string>, item string, n0 long, n1 long")
    best = spark.createDataFrame([(["x"], 0, (0.9, 3)), (["y"], 0, (0.9, 3)), (["z"], 0, (1.0, 4))], "items array<string>, own int, r struct<confidence: double, hits: long>")
    left = instance_rules.prune_hopeless(met, best, 2, 2)
    assert [r.item for r in left.collect()] == ["a"]  # n0 / max(n0, 2) is 1 for a, 0.5 for b; c can only tie


def _mixed_rows(spark, seed, n=400, items="abcdefgh", noise=0.15):
    import random

    rnd = random.Random(seed)
    rows = []
    for _ in range(n):
        own = [x for x in items if rnd.random() < 0.5]
        rows.append((own, int(("a" in own and "c" in own) != (rnd.random() < noise))))
    return encode.compact(spark.createDataFrame(rows, "items array<string>, label int"), 2)


@pytest.mark.parametrize("noise", [0.0, 0.15])
def test_instance_rules_pruned_in_the_search(spark, noise):
    rows = _mixed_rows(spark, 1, noise=noise)
    want = {tuple(map(str, r)) for r in instance_rules.fit(rows, sets.levelwise(rows, 2, 20), 2).collect()}
    found, lean = instance_rules.search(rows, 2, 20)
    every, full = instance_rules.search(rows, 2, 20, pruned=False)
    assert {tuple(map(str, r)) for r in found.collect()} == {tuple(map(str, r)) for r in every.collect()} == want
    assert full.total("scored") == sets.levelwise(rows, 2, 20).count()
    assert lean.total("scored") < full.total("scored") if noise == 0 else lean.total("scored") <= full.total("scored")


def test_selector_in_batches(spark, monkeypatch):
    rows = _mixed_rows(spark, 3)
    scored = sets.scored(sets.levelwise(rows, 2, 8), rows, 2, encode.class_totals(rows, 2))
    want = select.sequential_select(scored, rows, 2, local=True)
    assert len(want) > 3
    for batch, groups in ((128, 100_000), (5, 100_000), (64, 40)):
        monkeypatch.setattr(select, "BATCH", batch)
        monkeypatch.setattr(select, "MOST_GROUPS", groups)
        assert select.sequential_select(scored, rows, 2, local=False) == want
    loose = select.sequential_select(scored, rows, 2, correct_cover=False, local=True)
    assert select.sequential_select(scored, rows, 2, correct_cover=False, local=False) == loose


def test_counts_in_blocks(monkeypatch):
    import numpy as np

    from sparkcover.plans import depth_first

    rnd = np.random.default_rng(0)
    m = depth_first.Matrix([str(i) for i in range(30)], rnd.random((50, 30)) < 0.4, rnd.integers(0, 9, (50, 3)))
    want = m.has[:, 3:20].T.astype(int)[:, 5:40] @ m.weights[5:40]
    monkeypatch.setattr(depth_first, "BLOCK_CELLS", 100)
    assert (m.counts(np.arange(5, 40), np.arange(3, 20)) == want).all() and m.counts(np.arange(5), np.arange(0)).shape == (0, 3)


def test_sharded_splits_hot_prefixes(spark, monkeypatch):
    rows = _mixed_rows(spark, 5)
    want = search.best_pattern(rows, 2, 20, strategy="local").best
    monkeypatch.setattr(search, "LOCAL_ROWS", 40)
    assert search.best_pattern(rows, 2, 20, strategy="sharded").best.items == want.items
    assert search.best_pattern(rows, 2, 20, strategy="waves").best.items == want.items
    assert rows.count()  # the table itself is not scratch of the search


def test_quantiles_and_cut_without_one_large_task(spark):
    import numpy as np

    values = [float(x) for x in np.random.default_rng(1).integers(0, 500, 3000)]
    df = spark.createDataFrame([(v, int(v > 310)) for v in values] + [(None, 1)], "v double, label int")
    assert encode.quantile_cuts(df, "v", 4) == pytest.approx(list(np.quantile(values, [0.25, 0.5, 0.75])))
    assert encode.quantile_cuts(df.limit(0), "v", 4) == []
    cut = encode.entropy_cut(df.where("v is not null"), "v", "label").first()
    assert cut["cut"] == min(v for v in values if v > 310)


def test_libsvm_of_many_items(spark):
    from sparkcover.sources import formats

    items = [f"i{k:05d}" for k in range(3000)]
    tx = spark.createDataFrame([([items[5], items[2], "unknown"], 1), ([], 0), (items[::700], 1)], "items array<string>, label int")
    lines = formats.to_libsvm(tx, items)
    assert sorted(r.value for r in lines.collect()) == sorted(["1 3:1 6:1", "0", "1 " + " ".join(f"{k + 1}:1" for k in range(0, 3000, 700))])
    assert sorted((r.items, r.label) for r in formats.from_libsvm(lines, items).collect()) == sorted([(items[2:6:3], 1), ([], 0), (items[::700], 1)])


def test_sparse_features(spark):
    from sparkcover.operators.model import to_features

    items = [f"i{k}" for k in range(2000)]
    tx = spark.createDataFrame([(["i3", "i1999", "i1999"], 1), ([], 0)], "items array<string>, label int")
    got = [r.features for r in to_features(tx, [("i3",), ("i3", "i4")], items=items).collect()]
    assert got[0].size == 2002 and sorted(zip(got[0].toArray().nonzero()[0].tolist(), got[0].toArray()[got[0].toArray() > 0])) == [(3, 1.0), (1999, 1.0), (2000, 1.0)]
    assert not got[1].toArray().any()


def test_more_patterns_than_a_literal_takes(spark, tiny):
    many = [("a",)] * 3 + [("zz", str(i)) for i in range(coverage.LITERAL_PATTERNS)]
    assert coverage.remaining(tiny, many, 2).count() == tiny.where(~F.array_contains("items", "a")).count()


def test_features_are_saved(spark, tmp_path, tiny):
    from sparkcover.sources import formats

    got = cover.cover_mine(tiny, 2, MinSup(2, "absolute")).features
    formats.save_features(spark, str(tmp_path / "m"), got, {"theta": 0.2})
    back, params = formats.load_features(spark, str(tmp_path / "m"))
    assert [f.items for f in back] == [f.items for f in got] and params == {"theta": 0.2}


def test_plans(spark, sf):
    """Pruned scans, no cartesian product, and a plan whose depth does not grow with the patterns."""
    lines = lambda df: df._jdf.queryExecution().executedPlan().toString()
    src = lines(W.source(spark, sf, W.W1))
    assert "l_comment" not in src and "l_suppkey" not in src
    tx = W.transactions(spark, sf, W.W1)
    depth = lambda n: lines(coverage.remaining(tx, [("O", f"d{i}") for i in range(n)])).count("\n")
    assert depth(2) == depth(40)
    one = prefix_tree.conditional(prefix_tree.root_frontier(encode.compact(tx, 2), 2), spark.createDataFrame([([], "O")], "prefix array<string>, item string"), 2)
    assert "CartesianProduct" not in lines(one)


def test_encoders(spark):
    docs = spark.createDataFrame([(1, "Ab c ab", 1), (2, None, 0)], "id int, text string, label int")
    assert [r["items"] for r in encode.itemize_words(docs, "text", "label", "id").orderBy("tid").collect()] == [["ab", "c"], []]
    assert [r["items"] for r in encode.itemize_ngrams(docs, "text", "label", "id").orderBy("tid").collect()] == [["ab_c", "c_ab"], []]
    v = spark.createDataFrame([(1, [0.5, -1.0], 1)], "id int, x array<double>, label int")
    assert encode.itemize_vector(v, "x", "label", "id").first()["items"] == ["v00+", "v01-"]
    u = spark.createDataFrame([(1, "http://a.org/b", 0)], "id int, url string, label int")
    assert encode.itemize_url(u, "url", "label", "id").first()["items"] == ["a", "b", "http", "org"]


def test_positions_are_gapless(spark):
    from sparkcover.runtime import positions

    df = spark.range(1000).select(F.when(F.col("id") % 3 == 0, None).otherwise(F.lit("k")).alias("k"), "id")
    rows = positions(df, ["k"], ["id"], 1000, bucket_rows=16).collect()
    for k in ("k", None):
        got = sorted(r.position for r in rows if r.k == k)
        assert got == list(range(len(got)))
    assert len(rows) == 1000
