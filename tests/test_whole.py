"""Queries that do the whole job, against exhaustive search in plain Python."""

import math

import pytest

import __spark_entry__ as entry
from sparkcover.plans import workload_sql as W


def entropy(counts):
    n = sum(counts)
    return -sum(c / n * math.log2(c / n) for c in counts if c)


def gain(counts, totals):
    n, rest = sum(totals), [t - c for t, c in zip(totals, counts)]
    return entropy(totals) - sum(sum(part) / n * entropy(part) for part in (counts, rest) if sum(part))


def every_pattern(rows, classes, support):
    """(items, counts) of all frequent sets of any length; ``rows`` are (set of items, label)."""

    def grow(prefix, inside, items):
        held = {x: [r for r in inside if x in r[0]] for x in items}
        items = [x for x in items if len(held[x]) >= support]
        for i, x in enumerate(items):
            yield (*prefix, x), [sum(r[1] == c for r in held[x]) for c in range(classes)]
            yield from grow((*prefix, x), held[x], items[i + 1 :])

    yield from grow((), rows, sorted({x for r in rows for x in r[0]}))


def exhaustive_best(rows, classes, support, exclude=()):
    totals = [sum(r[1] == c for r in rows) for c in range(classes)]
    keys = ((-round(gain(c, totals), 9), -sum(c), len(p), p) for p, c in every_pattern(rows, classes, support) if p not in exclude)
    found = min(keys, default=None)
    return found if found and found[0] < 0 else None


def read(spark, sf, name):
    return [(set(r["items"]), r["label"]) for r in W.transactions(spark, sf, W.SPECS[name]).select("items", "label").collect()]


@pytest.mark.parametrize("name", ["w8", "w9", "w10"])
def test_best_of_any_length(spark, sf, name):
    spec, rows = W.SPECS[name], read(spark, sf, name)
    score, n, _, items = exhaustive_best(rows, spec.classes, max(1, math.ceil(spec.theta * len(rows) - 1e-9)))
    got = entry.queries()[f"{name}_best_whole"](spark, sf).first()
    assert (got.pattern, got.support, got.score) == (" & ".join(items), -n, pytest.approx(-score, abs=1e-6))
    if name == "w8":
        assert len(items) == 3  # longer than the pairs that w8_best sees


def test_equal_row_sets_keep_the_winner():
    """Prefixes with equal rows are left out of the search; the canonical winner stays, for excluded patterns too."""
    import numpy as np

    from sparkcover.plans.depth_first import Matrix, Search

    draw = np.random.default_rng(5)
    for _ in range(60):
        rows = [({x for x in "abcdefg" if draw.random() < 0.6}, int(draw.random() < 0.4)) for _ in range(14)]
        rows += [({"a"}, 0), ({"b"}, 1)]
        weights = np.array([[1 - y, y] for _, y in rows])
        first = exhaustive_best(rows, 2, 2)
        for exclude in ((), (first[3],)):
            want = exhaustive_best(rows, 2, 2, exclude)
            got = Search(weights.sum(0), 2, exclude=set(exclude)).run(Matrix.of([sorted(r) for r, _ in rows], weights))
            assert got[0].items == want[3]


def exhaustive_cover(rows, classes, theta):
    """(items, support, remaining) of the cover miner, to its end."""
    out = []
    while rows and len({y for _, y in rows}) > 1:
        found = exhaustive_best(rows, classes, max(1, math.ceil(theta * len(rows) - 1e-9)))
        if found is None:
            break
        rows = [r for r in rows if not r[0] >= set(found[3])]
        out.append((" & ".join(found[3]), -found[1], len(rows)))
    return out, len(rows)


@pytest.mark.parametrize("name", ["w9", "w10", "w11"])
def test_cover_runs_to_its_end(spark, sf, name):
    spec = W.SPECS[name]
    want, _ = exhaustive_cover(read(spark, sf, name), spec.classes, spec.theta)
    got = [(r.pattern, r.support, r.remaining) for r in entry.queries()[f"{name}_cover_whole"](spark, sf).collect()]
    assert got == want and len(got) > spec.iterations


def test_features_of_the_whole_run(spark, sf):
    q = entry.queries()
    rows = [(set(r["items"]), r["label"]) for r in W.transactions(spark, sf, W.W1).collect()]
    want, left = exhaustive_cover(rows, 2, W.W1.theta)
    assert [(r.pattern, r.n0 + r.n1, r.remaining) for r in q["cover_mine_lineitem_whole"](spark, sf).collect()] == want and len(want) > 6
    assert q["coverage_summary_whole"](spark, sf).first().uncovered == left
    assert len(q["feature_matrix_whole"](spark, sf).columns) == 1 + len(want) == 1 + q["rescore_difference_whole"](spark, sf).count()
    assert q["size_reduction_curve_whole"](spark, sf).count() > 6


def test_relational_queries_read_whole_tables(spark, sf):
    import duckdb
    from test_queries import canon

    con = duckdb.connect()
    for t in ("lineitem", "orders", "customer"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name in ("project_exprs", "unpivot", "lateral_topk", "sort_nulls", "join_left", "join_right", "join_full"):
        got, want = entry.queries()[f"op_{name}_whole"](spark, sf), con.sql(entry.oracle_sql()[f"op_{name}_whole"])
        rows = [tuple(r) for r in got.collect()]
        assert canon(got.columns, rows) == canon(want.columns, want.fetchall()), name
        if name == "join_full":
            assert len(rows) == 3  # pairs, and rows of either side without a partner
    assert entry.queries()["op_project_exprs_whole"](spark, sf).count() == con.sql("SELECT count(*) FROM lineitem").fetchall()[0][0]
    assert entry.queries()["op_sort_nulls_whole"](spark, sf).count() == con.sql("SELECT count(*) FROM customer").fetchall()[0][0]


def test_classifier_keeps_items_that_are_rare_at_first(spark):
    """z is in 4 of 200 rows, but in half of what the first pattern leaves."""
    from sparkcover.operators import cover, encode
    from sparkcover.operators.encode import MinSup
    from sparkcover.operators.model import PatternClassifier

    rows = [(i, ["a"], 1) for i in range(192)] + [(200 + i, ["z"], 1) for i in range(4)] + [(300 + i, ["y"], 0) for i in range(4)]
    tx = spark.createDataFrame(rows, "tid int, items array<string>, label int")
    want = cover.cover_mine(encode.compact(tx, 2), 2, MinSup(0.05)).patterns()
    assert PatternClassifier("cover", min_sup=MinSup(0.05)).fit(tx).patterns == want and len(want) == 2


def test_classify_predict_has_every_row(spark, sf):
    assert sum(r.rows for r in entry.queries()["classify_predict"](spark, sf).collect()) == spark.read.parquet(f"{sf}/lineitem.parquet").count()


def test_items_that_are_rare_at_first_reach_the_cover_queries(spark, sf, monkeypatch):
    """c covers nearly all of 20,000 rows; y, in 4 of them, then tells the rest apart. Both states of the miner find it."""
    from sparkcover import workloads
    from sparkcover.operators import search

    rows = [(i, ["c"], 1) for i in range(19994)] + [(50000, ["z"], 1), (50001, ["z"], 1)] + [(60000 + i, ["y"], 0) for i in range(4)]
    tx = spark.createDataFrame(rows, "tid int, items array<string>, label int").cache()
    monkeypatch.setattr(workloads.W, "transactions", lambda *a: tx)
    for cells in (search.LOCAL_CELLS, 0):
        monkeypatch.setattr(search, "LOCAL_CELLS", cells)
        assert [r.pattern for r in entry.queries()["w4_cover"](spark, sf).collect()] == ["c", "y"]
