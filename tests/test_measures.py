"""Printed numbers, bounds and their soundness."""

import itertools
import random

import numpy as np
import pytest

from sparkcover.functions import bounds, measures
from sparkcover.operators.costs import emptying_bound, iteration_bound
from sparkcover.plans.depth_first import Matrix, Search
from sparkcover.workloads import EXAMPLE


def example_matrix():
    return Matrix.of([list(i) for _, i, _ in EXAMPLE], np.array([[1 - c, c] for _, _, c in EXAMPLE]))


def test_printed_gains():
    m = example_matrix()
    got = {"".join(f.items): round(f.score, 3) for f in Search(np.array([2, 6]), 2, bound="none", k=100).run(m)}
    for pattern, gain in {"a": 0.811, "b": 0.294, "c": 0.056, "d": 0.016, "ab": 0.811, "ac": 0.467, "ad": 0.123, "bc": 0.074, "bd": 0.123, "cd": 0.074, "abc": 0.467, "abd": 0.123}.items():
        assert got[pattern] == pytest.approx(gain, abs=6e-4)


def test_literal_and_monotone_curves():
    sizes = np.array([[0, n] for n in range(1, 9)])
    assert bounds.bounds("literal", sizes, np.array([2, 6]), 1).round(3).tolist() == [0.294, 0.811, 0.467, 0.311, 0.467, 0.811, 0.294, 0.0]
    assert bounds.bounds("monotone", sizes, np.array([2, 6]), 1).round(3).tolist() == [0.294] + [0.811] * 7


def test_literal_bound_misses_the_counterexample():
    m = Matrix.of([["a", "b", "c"], ["a", "d"], ["a", "c", "d"], ["c", "d"]], np.array([[1, 0], [1, 0], [0, 1], [1, 0]]))
    find = lambda b: Search(np.array([3, 1]), 1, bound=b).run(m)[0]
    assert find("none").items == find("class_vertex").items == find("monotone").items == ("a", "c", "d")
    assert find("none").score == pytest.approx(0.811, abs=1e-3)


@pytest.mark.parametrize("bound", ["monotone", "class_vertex"])
@pytest.mark.parametrize("measure", measures.MEASURES)
def test_sound_bounds_find_the_exhaustive_best(bound, measure):
    if bound == "monotone" and measure != "info_gain":
        pytest.skip("the size bound is for the gain")
    rnd = random.Random(3)
    for _ in range(150):
        rows = [[x for x in "abcde" if rnd.random() < 0.6] for _ in range(rnd.randint(4, 9))]
        labels = np.array([[1, 0] if rnd.random() < 0.5 else [0, 1] for _ in rows])
        s, totals = rnd.randint(1, 3), labels.sum(0)
        m = Matrix.of(rows, labels)
        want, got = Search(totals, s, measure, "none").run(m), Search(totals, s, measure, bound).run(m)
        assert [f.key() for f in want] == [f.key() for f in got]


@pytest.mark.parametrize("measure", measures.MEASURES)
def test_vertex_bound_covers_every_sub_count(measure):
    t = np.array([5, 7])
    for s in (1, 2, 3):
        for a, b in itertools.product(range(6), range(8)):
            if a + b >= s:
                top = bounds.bounds("class_vertex", np.array([[a, b]]), t, s, measure)[0]
                subs = np.array([[x, y] for x in range(a + 1) for y in range(b + 1) if x + y >= s])
                assert measures.scores(measure, subs, t).max() <= top + 1e-9


def test_three_classes():
    t = np.array([3, 4, 5])
    top = bounds.bounds("class_vertex", np.array([[2, 3, 1]]), t, 1)[0]
    subs = np.array(list(itertools.product(range(3), range(4), range(2))))
    assert measures.scores("info_gain", subs[1:], t).max() <= top + 1e-9


def test_columns_equal_numpy(spark):
    rows = [(a, b) for a in range(5) for b in range(6)]
    df = spark.createDataFrame(rows, "n0 int, n1 int")
    for m in measures.MEASURES:
        got = {(r.n0, r.n1): r.s for r in df.withColumn("s", measures.score(m, ["n0", "n1"], [4, 5])).collect()}
        want = measures.scores(m, np.array(rows), np.array([4, 5]))
        for k, w in zip(rows, want):
            assert got[k] == pytest.approx(float(w), abs=1e-9)


def test_iteration_bounds():
    assert iteration_bound(10**6, 0.5) == pytest.approx(19.93, abs=0.01) and iteration_bound(10**6, 0.2) == pytest.approx(61.91, abs=0.01)
    rnd = random.Random(5)
    for _ in range(200):
        rows, theta, delta = rnd.randint(5, 300), rnd.choice([0.1, 0.3, 0.5]), rnd.randint(1, 3)
        left, n = [delta] * rows, 0
        while left:
            hit = set(rnd.sample(range(len(left)), max(1, -(-int(theta * len(left) * 1000) // 1000))))
            left = [x - (i in hit) for i, x in enumerate(left)]
            left = [x for x in left if x]
            n += 1
            if n > 10_000:
                break
        assert n <= emptying_bound(rows, theta, delta) + 2 * delta + 2
