"""The training-data operators on odd rows and against brute force."""

import hashlib
import random
import re
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from sparkcover.llm import bpe, embedding_dedup, exact_dedup, jaccard_join, language, mixing, quality, sharding, substring_dedup, warc
from sparkcover.llm.components import components
from sparkcover.runtime import ship

DOCS = "doc_id long, text string, lang string, source string, digest string, node long, block int, slot long, n long, size long, kept boolean"


@pytest.fixture(scope="module", autouse=True)
def shipped(spark):
    ship(spark)


def frame(spark, rows):
    """Rows (doc_id, text, lang, source) with extra columns whose names the operators use themselves."""
    return spark.createDataFrame([(*r, "x", 1, 2, 3, 4, 5, True) for r in rows], DOCS)


def odd(spark):
    long = " ".join(f"w{i % 977}" for i in range(30_000))
    rows = [(1, None, "en", "a"), (2, "", None, None), (3, " \t\n", "en", "a"), (4, "same text here", "en", "a"), (5, "same  text\there ", "en", None), (6, "same text here", None, "b"),
            (6, "same text here", None, "b"), (None, "no id", "en", "a"), (7, long, "en", "a"), (8, long + " tail", "en", "b"), (9, "12345 !!", "en", "b"), (10, "Ünïcode 👍 ßtraße", "de", "b")]
    return frame(spark, rows), rows


def nothing(spark):
    return frame(spark, [])


# -- exact dedup ------------------------------------------------------------------------------------
def brute_exact(rows):
    groups = {}
    for i, t, *_ in rows:
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t or ""), []).append((-len(t or ""), i is None, i))
    return {k: (min(v, key=lambda x: (x[0], x[1], x[2] or 0))[2], len(v)) for k, v in groups.items()}


def test_exact_dedup(spark):
    df, rows = odd(spark)
    want = brute_exact(rows)
    got = exact_dedup.exact_dedup(df).collect()
    assert len(got) == len(rows)
    texts = {}
    for i, t, *_ in rows:
        texts.setdefault(i, re.sub(r"[\x20\x09-\x0D]", "", t or ""))
    for r in got:
        norm = texts[r.doc_id]
        assert (r.keep_id, r.group_size) == want[norm] and r.text_sha256 == hashlib.sha256(norm.encode()).hexdigest() and r.kept == (r.doc_id == r.keep_id)
    left = exact_dedup.drop_copies(df)
    assert left.columns == df.columns and left.count() == len(want)
    assert exact_dedup.exact_dedup(nothing(spark)).count() == 0


def test_exact_dedup_over_many_runs(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup, "_runs", lambda rows: (64, 2))
    df = frame(spark, [(i, f"t{i % 7}" + " " * (i % 3), "en", "a") for i in range(600)])
    got = exact_dedup.exact_dedup(df).collect()
    want = brute_exact([(i, f"t{i % 7}" + " " * (i % 3)) for i in range(600)])
    assert all((r.keep_id, r.group_size) == want[f"t{r.doc_id % 7}"] for r in got)


# -- mixing -----------------------------------------------------------------------------------------
def assert_deviates_by_less_than_a_block(got, shares):
    """At every slot until the first source runs out, against the exact weights."""
    slots = {}
    for r in got:
        slots.setdefault(r.slot, set()).add((r.source, r.block))
    assert all(len(x) == 1 for x in slots.values())
    last = {s: max(x for x, v in slots.items() if next(iter(v))[0] == s) for s in shares}
    done = Counter()
    for t in range(min(last.values()) + 1):  # every slot is filled
        source, block = next(iter(slots[t]))
        assert block == done[source]
        done[source] += 1
        for s, w in shares.items():
            assert abs(done[s] - (t + 1) * w) < 1, (t, s)


def test_mixing_deviates_by_less_than_a_block(spark):
    rows = [(i, "t", "en", "hot" if i % 3 else ("b" if i % 2 else None)) for i in range(6000)]
    got = mixing.mix(frame(spark, rows), block_rows=4).collect()
    assert sorted(r.doc_id for r in got) == list(range(6000))
    ks = {r.source: r.k for r in mixing.quanta(frame(spark, rows).groupBy("source").agg(F.count(F.lit(1)).alias("n")), "source").collect()}
    total = sum(n ** 0.5 for n in (4000, 1000, 1000))
    assert all(abs(k / sum(ks.values()) - n ** 0.5 / total) < 2 / mixing.FRAME for k, n in ((ks["hot"], 4000), (ks["b"], 1000), (ks[None], 1000)))
    assert_deviates_by_less_than_a_block(got, {s: Fraction(k, sum(ks.values())) for s, k in ks.items()})


@pytest.mark.parametrize("weights", [{"x": 0.7, "y": 0.299, "z": 0.001}, {"x": 1, "y": 1, "z": 1}, {"x": Fraction(1, 7), "y": 0.5, "z": 2}])
def test_mixing_keeps_the_weights_given(spark, weights):
    total = sum(Fraction(str(w)) for w in weights.values())
    shares = {s: Fraction(str(w)) / total for s, w in weights.items()}
    rows = [(i, "t", "en", "xyz"[i % 3]) for i in range(9000)]
    got = mixing.mix(frame(spark, rows), weights=weights, block_rows=2).collect()
    assert len({r.doc_id for r in got}) == len(got) == 9000
    assert_deviates_by_less_than_a_block(got, shares)


def test_mixing_weights_and_odd_rows(spark):
    df, rows = odd(spark)
    got = mixing.mix(df, weights={"a": 3.0, "b": 1.0, "absent": 0.5, "zero": 0}, block_rows=1).collect()
    assert len(got) == len(rows)
    # sources without a weight come last
    assert max(r.slot for r in got if r.source is not None) < min(r.slot for r in got if r.source is None)
    assert mixing.mix(df, weights={}).count() == len(rows)
    assert mixing.mix(nothing(spark)).count() == 0 and mixing.mix(nothing(spark), weights={"a": 1}).count() == 0
    ordered = mixing.in_mixed_order(df)
    assert ordered.columns == df.columns and ordered.count() == len(rows)
    for bad in ({"weights": {"a": 1 / 3, "b": 0.123456789}}, {"weights": {"a": -1}}, {"frame": mixing.MOST_SLOTS}):
        with pytest.raises(ValueError):
            mixing.mix(df, **bad)


# -- near duplicates ----------------------------------------------------------------------------------
def brute_groups(rows):
    sets = {}
    for i, t in rows:
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))) if x]
        sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
    group = {i: i for i in sets}

    def find(x):
        while group[x] != x:
            x = group[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                group[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def variants(seed=0, n=90):
    rnd = random.Random(seed)
    base = [[rnd.choice("abcdefghij") + str(rnd.randint(0, 30)) for _ in range(rnd.choice([3, 5, 8, 40, 41, 90, 200]))] for _ in range(12)]
    common = [f"line{i}" for i in range(14)]
    rows = []
    for i in range(n):
        w = list(rnd.choice(base))
        for _ in range(rnd.choice([0, 0, 1, 2, 4, 9])):
            w[rnd.randrange(len(w))] = f"x{rnd.randint(0, 99)}"
        rows.append((i, " ".join(w[: rnd.choice([len(w), len(w), max(1, len(w) - 6)])] + (common if rnd.random() < 0.4 else []))))
    return rows


@pytest.mark.parametrize("seed", [0, 1])
def test_jaccard_against_brute_force(spark, seed):
    rows = variants(seed) + [(900, None), (901, ""), (902, " "), (903, "A b C d E"), (904, "a B c D e"), (905, "one two")]
    got = jaccard_join.jaccard_groups(frame(spark, [(i, t, "en", "a") for i, t in rows])).collect()
    want = brute_groups(rows)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want


def linked(a, b):
    same = len(np.intersect1d(a, b))
    return 100 * same >= 75 * (len(a) + len(b) - same)


def pairs_of_sets(seed=4):
    rnd = np.random.default_rng(seed)
    for n in (1, 2, 3, 4, 7, 9, 10, 15, 16, 17, 31, 32, 60, 63, 64, 65, 250, 300, 1100):
        for _ in range(12):
            a = np.unique(rnd.integers(0, 2**63, n).astype(np.uint64))
            lost, gain = rnd.integers(0, n // 4 + 1), rnd.integers(0, n // 3 + 1)
            b = np.unique(np.concatenate([rnd.permutation(a)[lost:], rnd.integers(0, 2**63, gain).astype(np.uint64)]))
            if linked(a, b):
                yield a, b


def test_a_served_set_meets_its_partners():
    """A set that has enough segments meets each partner, in subsets and in the finer signatures."""
    few = 0
    for a, b in pairs_of_sets():
        for one, two in ((a, b), (b, a)):
            sig, spare = jaccard_join.subsets(one)
            if all(x is None or x >= 0 for x in spare):
                assert len(np.intersect1d(sig, jaccard_join.subsets(two)[0]))
            else:
                few += 1
        assert len(np.intersect1d(jaccard_join.fine_signatures(a), jaccard_join.fine_signatures(b)))
    assert few


def test_served_holds_for_any_frequent_signatures():
    """Whatever is frequent: where a set counts as served, a partner shares a signature that is not."""
    rnd = np.random.default_rng(8)
    deletions = larger = 0
    for a, b in pairs_of_sets(5):
        both = np.intersect1d(jaccard_join.fine_signatures(a), jaccard_join.fine_signatures(b))
        singles = np.intersect1d(jaccard_join.single(a), jaccard_join.fine_signatures(a))
        for share in (0.2, 0.6, 0.8, 0.95):
            frequent = np.unique(np.concatenate([rnd.permutation(singles)[: int(share * len(singles)) + 1], rnd.permutation(both)[: int(rnd.random() * 0.3 * len(both))]]))
            strong, up = jaccard_join.served(a, frequent)
            met = len(np.setdiff1d(both, frequent)) > 0
            assert met or not strong
            assert met or not (up and len(a) <= len(b))
            left = (~np.isin(jaccard_join.single(a), frequent)).sum()
            deletions += strong and left <= len(a) // 4
            larger += up and not strong
    assert deletions and larger


def test_a_single_shingle_in_a_segment_counts_once():
    """r: one shingle in a segment and nine in another; s: those nine and two more there. They link, and must not be lost."""
    rnd = np.random.default_rng(0)
    k = jaccard_join.band(10)
    assert k == jaccard_join.band(11)
    m = max(1, round(jaccard_join.DELETIONS * (2 * jaccard_join.largest(k) / 7 + 1)))
    pool = rnd.integers(0, 2**63, 4000).astype(np.uint64)
    seg = jaccard_join.finish(pool ^ jaccard_join.MIX[1]) % np.uint64(m)
    one, two = pool[seg == 0], pool[seg == 1]
    r, s = np.sort(np.concatenate([one[:1], two[:9]])), np.sort(two[:11])
    assert linked(r, s)
    frequent = jaccard_join.single(np.concatenate([r, s]))  # the finest partition is of no use here
    for a, b in ((r, s), (s, r)):
        strong, _ = jaccard_join.served(a, frequent)
        assert not strong or len(np.setdiff1d(np.intersect1d(jaccard_join.fine_signatures(a), jaccard_join.fine_signatures(b)), frequent))


def templates(seed=3, n=260):
    """Sets made nearly all of lines that very many share: nothing is rare enough, and not all of them link."""
    rnd = random.Random(seed)
    lines = [" ".join(f"l{i}w{j}" for j in range(14)) for i in range(9)]
    rows = []
    for i in range(n):
        picked = [x for x in lines if rnd.random() < 0.75] or lines[:1]
        rows.append((i, " ".join(picked) + (f" own{i}" if rnd.random() < 0.5 else "")))
    return rows


@pytest.mark.parametrize("shared", [2, 16])
def test_jaccard_where_everything_is_frequent(spark, monkeypatch, shared):
    """All steps are gone through: subsets, deletions, and the blocks of the rest."""
    monkeypatch.setattr(jaccard_join, "SHARED", shared)
    monkeypatch.setattr(jaccard_join, "BLOCK", 2000)
    met = Counter()
    served, blocks = jaccard_join.served, jaccard_join._blocks

    def counted(rest):
        met["rest"] += rest.count()
        met["queries"] += rest.where("query").count()
        return blocks(rest)

    monkeypatch.setattr(jaccard_join, "_blocks", counted)
    rows = templates() + variants(7, 60)
    rows = [(i, t) for i, (_, t) in enumerate(rows)]
    got = jaccard_join.jaccard_groups(frame(spark, [(i, t, "en", "a") for i, t in rows])).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_groups(rows)
    assert met["queries"] > 0


def test_sets_of_one_name_are_told_apart(spark, monkeypatch):
    names = jaccard_join.name_of
    monkeypatch.setattr(jaccard_join, "name_of", lambda s: (names(s)[0] % 8, names(s)[1]))
    rows = variants(3, 50)
    got = jaccard_join.jaccard_groups(frame(spark, [(i, t, "en", "a") for i, t in rows])).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_groups(rows)


def test_near_copies_of_odd_rows(spark):
    df, rows = odd(spark)
    assert jaccard_join.jaccard_groups(df).count() == len(rows)
    left = jaccard_join.drop_near_copies(df)
    assert left.columns == df.columns and left.where("doc_id = 8").isEmpty() and not left.where("doc_id is null").isEmpty()
    assert jaccard_join.jaccard_groups(nothing(spark)).count() == 0


def test_components(spark):
    rnd = random.Random(2)
    edges = [(rnd.randint(0, 400), rnd.randint(0, 400)) for _ in range(260)] + [(i, i + 1) for i in range(1000, 1040)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    group = {}

    def find(x):
        while group.setdefault(x, x) != x:
            x = group[x]
        return x

    for u, v in edges:
        a, b = find(u), find(v)
        group[max(a, b)] = min(a, b)
    assert got == {x: find(x) for e in edges if e[0] != e[1] for x in e}


# -- embeddings -----------------------------------------------------------------------------------------
def brute_vectors(rows, threshold=0.98):
    links, group = Counter(), {i: i for i, _, _ in rows}

    def unit(v):
        if not v or any(x is None or not np.isfinite(x) for x in v) or not any(v):
            return None
        return np.array(v) / np.linalg.norm(v)

    def find(x):
        while group[x] != x:
            x = group[x]
        return x

    known = [(i, l, unit(v)) for i, l, v in rows]
    for a, (i, l, x) in enumerate(known):
        for j, m, y in known[a + 1 :]:
            if l is not None and l == m and x is not None and y is not None and len(x) == len(y) and x @ y >= threshold:
                links[i] += 1
                links[j] += 1
                p, q = find(i), find(j)
                group[max(p, q)] = min(p, q)
    return {i: (links[i], find(i)) for i, _, _ in rows}


def test_embeddings_against_brute_force(spark):
    rnd = np.random.default_rng(1)
    centres = rnd.normal(size=(12, 8))
    rows = [(i, int(i % 3) if i % 11 else None, [float(x) for x in centres[i % 12] + rnd.normal(size=8) * rnd.choice([0.05, 0.3])]) for i in range(400)]
    rows += [(500, 1, None), (501, 1, [0.0] * 8), (502, 1, [float("nan")] * 8), (503, 1, [None] * 8), (504, 1, []), (505, 1, [1.0]), (506, 1, [2.0]), (507, 1, rows[1][2]), (508, 1, [x * 1e3 for x in rows[1][2]])]
    df = spark.createDataFrame([(*r, "x", 1) for r in rows], "vec_id long, label int, embedding array<double>, node string, n int")
    for cell in (32, 4096):
        got = {r.vec_id: (r.n_links, r.component_id) for r in embedding_dedup.near_duplicates(df, cell=cell).collect()}
        assert got == brute_vectors(rows)
    assert embedding_dedup.near_duplicates(df.limit(0)).count() == 0


def test_equal_vectors_are_one_row_of_the_tree(spark):
    df = spark.createDataFrame([(i, 1, [1.0, 2.0] if i % 2 else [2.0, 4.0]) for i in range(3000)], "vec_id long, label int, embedding array<double>")
    got = embedding_dedup.near_duplicates(df, cell=20).collect()
    assert all(r.n_links == 2999 and r.component_id == 0 for r in got)


def test_repeated_ids_of_vectors(spark):
    same = [1.0, 0.0]
    rows = [(1, 1, same), (1, 1, same), (2, 1, same), (3, 1, [0.0, 1.0]), (3, 1, [0.05, 1.0]), (3, 1, None), (None, 1, same), (4, 2, same)]
    got = embedding_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, label int, embedding array<double>")).collect()
    assert sorted((r.vec_id is None, r.vec_id or 0, r.n_links, r.component_id) for r in got) == sorted(
        [(False, 1, 2, 1), (False, 1, 2, 1), (False, 2, 2, 1), (False, 3, 1, 3), (False, 3, 1, 3), (False, 3, 0, 3), (True, 0, 0, None), (False, 4, 0, 4)])


def test_dense_balls_link_as_a_whole():
    rnd = np.random.default_rng(0)
    unit = rnd.normal(size=(900, 6)) * 0.01 + np.eye(6)[rnd.integers(0, 3, 900)]
    unit /= np.linalg.norm(unit, axis=1)[:, None]
    weight = rnd.integers(1, 4, 900)
    hit = unit @ unit.T >= 0.98
    np.fill_diagonal(hit, False)
    met = []
    verify = embedding_dedup._distance
    embedding_dedup._distance = lambda a, b: (met.append(len(a) * len(b)), verify(a, b))[1]
    try:
        counts, forest = embedding_dedup.links(unit, weight, 0, 0.98)
        across, _ = embedding_dedup.links(unit, weight, 400, 0.98)
    finally:
        embedding_dedup._distance = verify
    assert (counts == hit @ weight).all() and len(np.unique(forest.root)) == 3
    assert (across[:400] == hit[:400, 400:] @ weight[400:]).all() and (across[400:] == hit[400:, :400] @ weight[:400]).all()
    assert sum(met) < 900 * 60


# -- substrings -----------------------------------------------------------------------------------------
def test_substrings_against_brute_force(spark):
    rnd = random.Random(7)
    word = lambda: f"w{rnd.randint(0, 400)}"
    passage = [word() for _ in range(50)]
    rows = [(i, " ".join([word() for _ in range(rnd.randint(0, 60))] + (passage[rnd.randint(0, 10) :] if i % 3 == 0 else []) + [word() for _ in range(10)])) for i in range(40)]
    rows += [(100, None), (101, ""), (102, "a " * 80), (103, "p q r s " * 40), (104, " ".join(passage[:34])), (105, " ".join(passage[:35]))]
    split = {i: [w for w in re.split(r"[\x20\x09-\x0D]+", t or "") if w] for i, t in rows}
    count = Counter(tuple(w[j : j + 35]) for w in split.values() for j in range(len(w) - 34))
    got = {r.doc_id: r for r in substring_dedup.remove_repeats(frame(spark, [(i, t, "en", "a") for i, t in rows])).collect()}
    for i, w in split.items():
        gone = [any(count[tuple(w[j : j + 35])] > 1 for j in range(max(0, k - 34), min(k, len(w) - 35) + 1)) for k in range(len(w))]
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        assert (got[i].n_words, got[i].n_removed, got[i].kept_text) == (len(w), sum(gone), kept), i
        assert got[i].kept_sha256 == hashlib.sha256(kept.encode()).hexdigest()
    assert substring_dedup.remove_repeats(nothing(spark)).count() == 0


def test_automata_find_every_occurrence(spark, monkeypatch):
    """Without automata nothing is found, and a passage of another block is found by its words alone."""
    rnd = random.Random(2)
    passage = [f"p{i}".encode() for i in range(60)]
    filler = lambda n: [f"f{rnd.random()}".encode() for _ in range(n)]
    docs = [filler(20) + passage + filler(5), filler(40), passage[10:50], filler(3) + passage[:34] + filler(9)]
    masks = substring_dedup.covered(docs, [passage])
    assert masks[0].tolist() == [False] * 20 + [True] * 60 + [False] * 5 and masks[1] is None and masks[2].all() and masks[3] is None
    assert substring_dedup.covered(docs, []) == [None] * 4
    # letters that all collide: words decide
    monkeypatch.setattr(substring_dedup, "letters", lambda h: "x" * len(h))
    again = substring_dedup.covered(docs, [passage])
    assert [None if m is None else m.tolist() for m in again] == [None if m is None else m.tolist() for m in masks]


def test_passages_are_cut_in_pieces(spark, monkeypatch):
    monkeypatch.setattr(substring_dedup, "PIECE", 4)
    words = [f"w{i}".encode() for i in range(60)]
    known = np.sort(substring_dedup.runs(substring_dedup.word_hashes(words)[1], 35))
    made = substring_dedup.passages([words, words], known)
    assert sum(len(h) for _, h in made) == 26 and all(len(w) == len(h) + 34 for w, h in made)
    assert substring_dedup.covered([words], [w for w, _ in made])[0].all()


def test_no_automata_no_removal(spark, monkeypatch):
    text = " ".join(f"w{i}" for i in range(50))
    df = frame(spark, [(1, text, "en", "a"), (2, text + " x", "en", "a")])
    assert [r.n_removed for r in substring_dedup.remove_repeats(df).orderBy("doc_id").collect()] == [50, 50]
    monkeypatch.setattr(substring_dedup, "covered", lambda docs, known, window: [None] * len(docs))
    assert {r.n_removed for r in substring_dedup.remove_repeats(df).collect()} == {0}


def test_substrings_of_odd_rows(spark):
    df, rows = odd(spark)
    assert substring_dedup.remove_repeats(df, with_text=False).count() == len(rows)


# -- language, quality ------------------------------------------------------------------------------------
def test_language(spark):
    rnd = random.Random(1)
    words = {"en": "the and of thing with from".split(), "de": "der und die nicht über für".split(), "fr": "le et de été français où".split()}
    rows = [(i, " ".join(rnd.choice(words[l]) for _ in range(rnd.randint(3, 40))), l, "a") for i, l in enumerate(rnd.choice(list(words)) for _ in range(300))]
    rows += [(1000, None, "en", "a"), (1001, "", None, "a"), (1002, "123 --", "en", "a"), (None, "the and of", None, "a"), (1003, "le et de " * 9000, "fr", "a")]
    df = frame(spark, rows)
    got = {r.doc_id: r for r in language.identify(df).collect()}
    assert len(got) == len(rows)
    assert got[1000].lang_pred == got[1001].lang_pred == got[1002].lang_pred == "und" and got[1003].lang_pred == "fr" and got[None].lang_pred == "en"
    assert sum(got[i].lang_pred == l for i, _, l, _ in rows[:300]) >= 295 and all(0 <= r.score <= 1 for r in got.values())
    # neither language, source nor id matter for a prediction
    model = language.fit(df)
    other = df.withColumn("lang", F.lit("zz")).withColumn("source", F.lit(None).cast("string"))
    a = language.predict(df, model, keep=["doc_id"]).orderBy("doc_id").collect()
    assert a == language.predict(other, model, keep=["doc_id"]).orderBy("doc_id").collect()
    assert language.identify(nothing(spark)).count() == 0
    assert {r.lang_pred for r in language.identify(df.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_presence_against_sets():
    """The vectorised spectrum against sets of n-grams, text by text."""
    texts = ["", "a", "ab", "naïve café", "ab" * 50, "日本語 text"]
    got = language.presence(texts)
    for t, row in zip(texts, got):
        alone = language.presence([t])[0]
        grams = {t[i : i + n] for n in language.ORDERS for i in range(len(t) - n + 1)}
        assert (row == alone).all() and row.sum() <= len(grams)
        each = np.zeros(len(row), bool)
        for g in grams:
            shorter = {g[i : i + n] for n in language.ORDERS for i in range(len(g) - n + 1)}
            one = language.presence([g])[0] > 0
            assert one.sum() <= len(shorter)
            each |= one
        assert (each == (row > 0)).all()  # the bins of a text are those of its n-grams


def test_nystroem_solution_is_ridge_in_landmark_space():
    """With all samples as landmarks the closed solution is plain kernel ridge regression."""
    rnd = np.random.default_rng(0)
    sets = (rnd.random((40, 300)) < 0.2).astype(np.float32)
    k = language.kernel(sets, sets).astype(np.float64)
    y = rnd.integers(0, 2, 40).astype(float)
    plain = np.linalg.solve(k + 0.1 * np.eye(40), y)
    nystroem = np.linalg.solve(k.T @ k + 0.1 * k + 1e-12 * np.eye(40), k.T @ y)
    assert k @ plain == pytest.approx(k @ nystroem, abs=1e-6)


def test_held_out_rule(spark):
    import zlib

    got = language.identify(frame(spark, [(i, "abc", "en", "a") for i in range(50)])).collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in got)


def test_quality(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    more = docs.unionByName(spark.createDataFrame([(5000, None, None, None, 0), (5001, "", None, None, 0), (None, "a b", None, None, 3)], docs.schema)).withColumn("y", F.lit(1)).withColumn("score", F.lit(2))
    got = quality.score(more, labels.withColumn("text", F.lit("x"))).collect()
    assert len(got) == docs.count() + 3 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got)
    known = {r.doc_id: r.quality for r in labels.collect()}
    scored = [(r.score, known[r.doc_id]) for r in got if r.doc_id in known]
    good, bad = [s for s, y in scored if y], [s for s, y in scored if not y]
    assert np.mean([[(g > b) + 0.5 * (g == b) for b in bad] for g in good]) > 0.95
    assert {r.score for r in quality.score(docs, labels.limit(0)).collect()} == {0.5}
    assert quality.score(docs.limit(0), labels).count() == 0


def test_quality_against_one_pass(spark, sf):
    """The summed and distributed model against plain numpy over all rows at once."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = quality.measure(docs).collect()
    marks = {r.doc_id: r.quality for r in labels.collect()}
    taught = [r for r in rows if not r.held_out and marks.get(r.doc_id) is not None]
    x, y = np.array([r.x for r in taught]), np.array([marks[r.doc_id] for r in taught], float)
    mean, deviation = x.mean(0), np.sqrt(np.maximum(x.var(0), 1e-12))
    z = quality.fourier(x, mean, deviation)
    solved = np.linalg.solve(z.T @ z / len(y) + quality.RIDGE * np.eye(z.shape[1]), z.T @ y / len(y))
    at = quality.bins(z @ solved)
    full = np.unique(at)
    means, sizes = np.array([y[at == b].mean() for b in full]), np.array([(at == b).sum() for b in full])
    part = lambda i, j: np.average(means[i : j + 1], weights=sizes[i : j + 1])
    fitted = [max(min(part(i, j) for j in range(k, len(full))) for i in range(k + 1)) for k in range(len(full))]  # the max-min formula
    level = np.interp(np.arange(quality.BINS), full, fitted)
    raw = quality.fourier(np.array([r.x for r in rows]), mean, deviation) @ solved
    want = {r.doc_id: level[b] for r, b in zip(rows, quality.bins(raw))}
    got = {r.doc_id: r for r in quality.score(docs, labels).collect()}
    off = [abs(got[i].score - want[i]) for i in want]
    assert np.mean(np.array(off) < 1e-3) > 0.98  # a score on the edge of a bin may fall into the next
    assert all((r.score >= 0.5) == bool(r.predicted) for r in got.values())


def test_isotonic():
    fit = quality.isotonic(np.ones(5), np.array([0.1, 0.4, 0.2, 0.9, 0.8]))
    assert fit.tolist() == pytest.approx([0.1, 0.3, 0.3, 0.85, 0.85])


# -- WARC ---------------------------------------------------------------------------------------------------
PAGES = "page_id long, url string, html string, digest string, a int"


def test_warc_round_trip(spark):
    big = "<p>" + "é" * 200
    rows = [(1, "http://x", big), (2, "http://y", big), (3, None, None), (4, "u", ""), (5, "http://z", "short"), (6, "http://z", "short"), (7, "q", "x" * 300_000), (0, "http://w", big), (None, None, "n" * 150)]
    df = spark.createDataFrame([(*r, "d", 1) for r in rows], PAGES)
    folder = warc.scratch_path(spark, "test-warc")
    written = warc.write(df, "file://" + folder.removeprefix("file:"))
    assert written.agg(F.sum("records")).first()[0] == len(rows)
    got = {r.page_id: r for r in warc.read(spark, folder).collect()}
    for i, url, html in rows:
        raw = (html or "").encode()
        r = got[i]
        assert (r.payload_bytes, r.payload_digest, r.url) == (len(raw), hashlib.sha256(raw).hexdigest(), url)
        if html == big and i != 0:
            assert (r.record_type, r.refers_to, r.payload) == ("revisit", 0, None)
        else:
            assert r.record_type == "response" and r.refers_to is None and bytes(r.payload) == raw
    assert warc.archive_pages(df.limit(0)).count() == 0


def test_warc_sample_is_bounded(spark, monkeypatch):
    """Pages without an id, or that repeat, don't all fall into the sample."""
    rows = [(None, "u", f"page {i} " * 30) for i in range(400)] + [(7, "v", "same " * 40)] * 300
    monkeypatch.setattr(warc, "DICTIONARY_SAMPLE", 20)
    seen = []
    trained = warc.train_dictionary
    monkeypatch.setattr(warc, "train_dictionary", lambda x: (seen.append(len(x)), trained(x))[1])
    got = warc.archive_pages(spark.createDataFrame(rows, "page_id long, url string, html string"))
    assert got.count() == 700 and seen[0] <= 40
    assert got.where("page_id = 7 and record_type = 'response'").count() == 1


def test_warc_faults():
    body = warc.record(1, "u", b"hello", hashlib.sha256(b"hello").hexdigest(), None, True)
    good = b"".join(warc.archive([body, body], b""))
    assert [warc.parse(r)["payload"] for _, r in warc.frames(good)] == [b"hello", b"hello"]
    for bad in (good[8:], good[:-3], b"", good[:8] + b"junk" + good[8:]):
        with pytest.raises(ValueError):
            [warc.parse(r) for _, r in warc.frames(bad)]
    for a, b in ((b"WARC/1.1", b"WARC/9.9"), (b"Content-Length: ", b"Content-Length: 1"), (b"hello", b"hellO"), (b"WARC-Type", b"WARC-Tipe")):
        with pytest.raises(ValueError):
            warc.parse(body.replace(a, b, 1))


def test_warc_dictionary():
    samples = [f"<html><body>page {i} of the same site, with the same words</body></html>".encode() * 3 for i in range(200)]
    d = warc.train_dictionary(samples)
    assert d and warc.train_dictionary(samples[:3]) == b""
    whole = b"".join(warc.archive(samples[:20], d))
    assert [r for _, r in warc.frames(whole)] == samples[:20]
    import zstandard

    packed = zstandard.ZstdCompressor().compress(d)  # a dictionary may be compressed itself
    assert [r for _, r in warc.frames(whole[:4] + len(packed).to_bytes(4, "little") + packed + whole[8 + len(d) :])] == samples[:20]


# -- BPE ------------------------------------------------------------------------------------------------------
@pytest.fixture(scope="module")
def vocabulary():
    from sparkcover import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def test_bpe_equals_the_library(spark, vocabulary):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary)
    rnd = random.Random(3)
    texts = ["", None, "Hello World's don't 123 ½", "<|endoftext|>x<|startoftext|>", "ΑΣ Σ İ ǅ", "a\x1cb\x00c", "é é ﬁ 👍🏽 中文", "  x  ", "ab" * 5000]
    texts += ["".join(chr(rnd.choice([rnd.randrange(32, 127), rnd.randrange(0xA0, 0x250), rnd.randrange(0x400, 0x500)])) for _ in range(60)) for _ in range(200)]
    df = frame(spark, [(i, x, "en", "a") for i, x in enumerate(texts)])
    got = bpe.encode(df, vocabulary).orderBy("doc_id").collect()
    for r, x in zip(got, texts):
        ids = t.encode(x or "", add_special_tokens=False).ids
        said = t.decode(ids, skip_special_tokens=False)
        assert (r.n_tokens, r.ids, r.decoded) == (len(ids), " ".join(map(str, ids)), said)
        assert r.ids_sha256 == hashlib.sha256(r.ids.encode()).hexdigest() and r.decoded_sha256 == hashlib.sha256(said.encode()).hexdigest()
    again = bpe.decode(bpe.encode(df, vocabulary), vocabulary)
    assert again.where("text <> decoded").isEmpty()
    assert bpe.encode(nothing(spark), vocabulary).count() == 0


def test_bpe_caches_change_nothing(vocabulary, monkeypatch):
    monkeypatch.setattr(bpe, "CACHE", 20)
    coder, plain = bpe.TrieBpe(open(vocabulary).read()), bpe.TrieBpe(open(vocabulary).read())
    texts = [f"word{i} other{i % 7} thing{i % 11}ly" for i in range(200)]
    a = [x for i in range(0, 200, 10) for x in coder.encode_batch(texts[i : i + 10])]
    assert a == list(plain.encode_batch(texts))


# -- sharding ---------------------------------------------------------------------------------------------------
def test_sharding(spark):
    import zlib

    rnd = random.Random(5)
    rows = [(i, "copy" * 50 if i % 9 == 0 else "x" * rnd.randint(0, 900) + str(i), "en", "a") for i in range(1500)] + [(2000, None, "en", "a"), (2001, "", "en", "a"), (None, "z", "en", "a"), (7, "again", "en", "a")]
    got = sharding.shard(frame(spark, rows)).collect()
    assert len(got) == len(rows) and {r.law for r in got} == {"bytes"} and all(r.grown_shard is None for r in got)
    by_text = {}
    for r in got:
        by_text.setdefault(r.text_crc32, set()).add(r.shard)
    assert all(len(s) == 1 for s in by_text.values())
    assert sorted((r.size, r.text_crc32) for r in got) == sorted((len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for _, t, *_ in rows)
    slots, sizes = {}, Counter()
    for r in got:
        slots.setdefault(r.shard, []).append(r.slot)
        sizes[r.shard] += r.size
    assert all(sorted(v) == list(range(len(v))) for v in slots.values()) and set(slots) <= set(range(24))
    largest = max(Counter(r.text_crc32 for r in got for _ in range(r.size)).values())
    assert max(sizes.values()) <= max(largest, sum(sizes.values()) / 24 * 1.05)
    assert sharding.shard(nothing(spark)).count() == 0


def test_best_fit_decreasing():
    assert sharding.best_fit_decreasing([(0, 6), (1, 5), (2, 4), (3, 3), (4, 2)], 10, 2) == {0: 0, 1: 1, 2: 0, 3: 1, 4: 1}
    assert sharding.best_fit_decreasing([(0, 11)], 10, 2) is None
    bins, capacity = sharding.pack([(i, s) for i, s in enumerate([7, 6, 5, 4, 3, 3, 2])], 3)
    assert capacity == 10 and len(set(bins.values())) == 3


def test_best_fit_decreasing_against_a_plain_search():
    rnd = random.Random(4)
    for _ in range(200):
        items = sorted(((i, rnd.randint(1, 60)) for i in range(rnd.randint(1, 40))), key=lambda x: (-x[1], x[0]))
        capacity, limit = rnd.randint(60, 150), rnd.randint(1, 12)
        room, plain = [], {}
        for i, size in items:
            fits = [(r, b) for b, r in enumerate(room) if r >= size]
            if fits:
                b = min(fits)[1]
            elif len(room) < limit:
                room.append(capacity)
                b = len(room) - 1
            else:
                plain = None
                break
            room[b] -= size
            plain[i] = b
        assert sharding.best_fit_decreasing(items, capacity, limit) == plain
        bins, least = sharding.pack(items, limit)
        assert set(bins) == {i for i, _ in items} and max(Counter({b: sum(s for i, s in items if bins[i] == b) for b in bins.values()}).values()) <= least


def test_vocabularies_in_another_order_are_refused(vocabulary):
    import json

    spec = json.load(open(vocabulary))
    merges = spec["model"]["merges"]
    spec["model"]["merges"] = [merges[1], merges[0], *merges[2:]]
    with pytest.raises(ValueError):
        bpe.TrieBpe(json.dumps(spec))
