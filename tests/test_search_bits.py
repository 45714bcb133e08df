"""The depth-first search on bits, against every pattern of small random tables."""

from itertools import combinations

import numpy as np
import pytest

from sparkcover.functions import measures
from sparkcover.plans.depth_first import Found, Matrix, Packed, Search


def every(rows, weights, support, measure, max_len):
    names, totals, out = sorted(set().union(*rows)), weights.sum(0), []
    for n in range(1, len(names) + 1 if max_len is None else max_len + 1):
        for p in combinations(names, n):
            counts = weights[[i for i, r in enumerate(rows) if r >= set(p)]].sum(0)
            if counts.sum() >= support and counts.sum() > 0:
                out.append(Found(p, tuple(int(x) for x in counts), float(measures.scores(measure, counts[None, :], totals)[0])))
    return sorted((f for f in out if round(f.score, 9) > 0), key=Found.key)


@pytest.mark.parametrize("measure", measures.MEASURES)
@pytest.mark.parametrize("classes", [2, 3])
def test_every_best_pattern(measure, classes):
    draw = np.random.default_rng(classes)
    for turn in range(40):
        wide = draw.random() < 0.4  # rows that hold everything, as long documents do
        rows = [set("abcdefgh") if wide and draw.random() < 0.4 else {x for x in "abcdefgh" if draw.random() < 0.6} for _ in range(90)]
        weights = draw.integers(0, 6, (90, classes)) * (draw.random((90, classes)) < 0.7)
        support, max_len, k = int(draw.integers(1, 60)), [None, 2, 3][turn % 3], [1, 1, 4][turn // 2 % 3]
        want = every(rows, weights, support, measure, max_len)
        exclude = {f.items for f in want[:1]} if turn % 5 == 0 else set()
        want = [f for f in want if f.items not in exclude][:k]
        got = Search(weights.sum(0), support, measure, max_len=max_len, k=k, exclude=exclude).run(Matrix.of([sorted(r) for r in rows], weights))
        assert [(f.items, f.counts) for f in got] == [(f.items, f.counts) for f in want]


def test_rows_with_every_item_bound_the_search():
    """600 long rows hold all of 60 words: without the rows no word can shut out, each subset of the words is a candidate."""
    draw = np.random.default_rng(3)
    has = np.concatenate([np.ones((600, 60), bool), draw.random((900, 60)) < 0.3])
    labels = np.concatenate([draw.random(600) < 0.9, draw.random(900) < 0.8]).astype(int)
    weights = np.stack([1 - labels, labels], 1)
    search = Search(weights.sum(0), 75)
    assert search.run(Matrix([f"w{i:02d}" for i in range(60)], has, weights)) and search.stats.expanded < 5000


def test_packed_counts():
    draw = np.random.default_rng(1)
    m = Matrix([f"{i:02d}" for i in range(70)], draw.random((200, 70)) < 0.3, draw.integers(0, 300, (200, 2)))
    p, rows = Packed.of_matrix(m), np.flatnonzero(draw.random(200) < 0.5)
    assert (p.item_counts(rows) == m.counts(rows, np.arange(70))).all()
    assert (p.holds(("03", "64")) == m.holds(("03", "64"))).all() and not p.holds(("03", "zz")).any()


def test_states_of_the_cover_miner_agree(spark, monkeypatch):
    """All items in memory, only those that can be frequent for some rounds, or none: the same features."""
    from sparkcover.operators import cover, encode, search
    from sparkcover.operators.encode import MinSup

    draw = np.random.default_rng(7)
    rows = [(i, [x for x in "abcdefghijklmnop" if draw.random() < 0.35 and (x < "k" or draw.random() < 0.1)], int(draw.random() < 0.4)) for i in range(500)]
    compacted = encode.compact(spark.createDataFrame(rows, "tid int, items array<string>, label int"), 2).cache()
    got = []
    for cells in (10**6, 5000, 0):
        monkeypatch.setattr(search, "PACKED_CELLS", cells)
        found = cover.cover_mine(compacted, 2, MinSup(0.1), 2, max_iter=4 if cells < 5000 else 8)
        got.append([(f.items, f.counts, f.remaining) for f in found.features])
    assert got[0] == got[1] and got[0][:4] == got[2] and len(got[0]) == 8


def test_branches_dealt_to_tasks_find_the_same(spark):
    """Rounds whose words tell the classes hardly apart went through tens of thousands of prefixes in the driver, one by one."""
    from sparkcover.operators.search import Dealer

    draw = np.random.default_rng(8)
    for k, measure, exclude in ((1, "info_gain", set()), (3, "info_gain", {("i03", "i05")}), (1, "gini", set())):
        has = draw.random((300, 26)) < draw.uniform(0.2, 0.9, 26)
        weights = np.stack([draw.integers(0, 3, 300), draw.integers(0, 2, 300)], 1)
        m = Packed.of_matrix(Matrix([f"i{i:02}" for i in range(26)], has, weights))
        alive = np.flatnonzero(draw.random(300) < 0.8)
        make = lambda bound: Search(weights[alive].sum(0), 12, measure, bound, 5, k, exclude)  # noqa: E731, B023
        dealer, alone, dealt = Dealer(spark, m), make("class_vertex"), make("class_vertex")
        sent = []
        dealer.run = lambda search, rows, branches, run=dealer.run: sent.append(len(branches)) or run(search, rows, branches)
        want = [f.key() for f in make("none").run(m, rows=alive)]
        assert want and want == [f.key() for f in alone.run(m, rows=alive)] == [f.key() for f in dealt.run(m, rows=alive, dealer=dealer)]
        assert sent and sent[0] > 64
        dealer.close()
