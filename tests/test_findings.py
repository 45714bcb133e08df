"""Weights of the classifier, floats at a cut, and queries that once made their rows up."""

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import functions as F

import __spark_entry__ as entry
from sparkcover.operators import evaluate
from sparkcover.operators.model import PatternClassifier


def test_weighted_rows_learn_as_the_rows_themselves(spark):
    draw = np.random.default_rng(4)
    kinds = [(sorted(x for x in "abcde" if draw.random() < 0.5), int(draw.integers(0, 2)), int(draw.integers(1, 9))) for _ in range(40)]
    few = spark.createDataFrame([(i, *k) for i, k in enumerate(kinds)], "tid int, items array<string>, label int, weight int")
    rows = few.withColumn("n", F.explode(F.sequence(F.lit(1), "weight"))).select("tid", "items", "label")
    a, b = PatternClassifier("cover").fit(few), PatternClassifier("cover").fit(rows)
    assert a.patterns == b.patterns and a.default == b.default
    assert np.allclose(a.model.coefficients.toArray(), b.model.coefficients.toArray(), atol=1e-9)
    table = lambda p: sorted(tuple(r) for r in evaluate.confusion(p).collect())
    assert table(a.transform(few)) == table(b.transform(rows)) and sum(r[2] for r in table(a.transform(few))) == sum(k[2] for k in kinds)


def test_thirds_at_the_cut(spark, tmp_path):
    """0.054 as FLOAT is no more than 0.054 for DuckDB, but as DOUBLE it is."""
    import duckdb

    at, draw = np.float32(0.054), np.random.default_rng(2)
    rows = [[float(np.float32(x)) for x in draw.choice([at, -at, np.float32(0.2)], 4)] for _ in range(40)]
    pq.write_table(pa.table({"vec_id": pa.array(range(40), pa.int64()), "embedding": pa.array(rows, pa.list_(pa.float32())), "label": pa.array([i % 10 for i in range(40)], pa.int32())}), tmp_path / "embeddings.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW embeddings AS SELECT * FROM read_parquet('{tmp_path}/embeddings.parquet')")
    got = {(r.pattern, r.support) for r in entry.queries()["w7t_items"](spark, str(tmp_path)).collect()}
    assert got == {r[:2] for r in con.sql(entry.oracle_sql()["w7t_items"]).fetchall()}


def test_examples_read_a_table(spark, sf):
    orders = spark.read.parquet(f"{sf}/orders.parquet").count()
    q = entry.queries()
    assert q["example_counters"](spark, sf).count() == orders
    assert q["example_tree_ids"](spark, sf).agg(F.sum(F.size(F.split("ids", ",")))).first()[0] == orders
    assert 0 < q["example_tree_ids_left"](spark, sf).agg(F.sum(F.size(F.split("ids", ",")))).first()[0] < orders
    assert q["example_search"](spark, sf).agg(F.max("support")).first()[0] > 100
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    assert q["iteration_bound"](spark, sf).where("theta = 0.5").agg(F.sum("rows")).first()[0] == lines
    assert q["bound_curve"](spark, sf).agg(F.max("m")).first()[0] > 100


def test_letters_are_few_and_words_decide():
    """A node of the automaton lists its next letters one by one, so there are few; words that share one are told apart."""
    from sparkcover.llm import substring_dedup as op8

    words = [f"w{i}".encode() for i in range(4000)]
    assert len(set(op8.letters(op8.word_hashes(words)[0]))) <= 256
    twins: dict = {}
    for w in words:
        twins.setdefault(op8.letters(op8.word_hashes([w])[0]), []).append(w)
    one, other = next(v for v in twins.values() if len(v) > 1)[:2]
    passage, odd = words[:70], [*words[:30], one, *words[31:70]]
    known = [[*words[:30], other, *words[31:70]], passage]
    marked = op8.covered([passage, odd, [one] * 60, words[100:170]], [*known, [other] * 60])
    assert marked[0].all() and marked[1].tolist() == [False] * 31 + [True] * 39 and marked[2] is None and marked[3] is None


def test_rows_of_shared_signatures():
    """Groups that stand in several batches are counted as one, and only those of a single row go."""
    from sparkcover.llm import jaccard_join as op4

    draw = np.random.default_rng(6)
    for _ in range(60):
        sizes = draw.choice([1, 1, 2, 3, 4, 5, 9, 30], draw.integers(1, 30))
        rows = np.repeat(np.arange(len(sizes)) * 7 - 50, sizes)
        nodes, cuts = np.arange(len(rows)), np.sort(draw.integers(0, len(rows) + 1, 8))
        batches = [pa.RecordBatch.from_arrays([pa.array(r), pa.array(n)], names=["sig", "node"]) for r, n in zip(np.split(rows, cuts), np.split(nodes, cuts))]
        got = sorted(r for b in op4._held(4)(iter(batches)) for r in zip(*(c.to_pylist() for c in b.columns)))
        size = np.repeat(sizes, sizes)
        assert got == [(int(r), int(n), bool(k > 4)) for r, n, k in zip(rows, nodes, size) if k > 1]


def test_parities_bound_the_difference_of_large_sets():
    """Pairs of large sets whose Jaccard is some 0.6 pass histograms of 256 cells, and their whole sets were moved; parities tell them apart and lose no link."""
    from sparkcover.llm import jaccard_join as op4

    draw = np.random.default_rng(7)
    some = lambda n: draw.integers(0, 1 << 63, n).astype(np.uint64)
    for n, own, link in ((2900, 900, False), (2900, 330, True), (40, 4, True), (1500, 420, False), (1000, 140, True)):
        base = some(n - own)
        a, b = np.unique(np.concatenate([base, some(own)])), np.unique(np.concatenate([base, some(own // 2)]))
        p, q = (np.frombuffer(op4.histogram(x), np.uint8).astype(int) for x in (a, b))
        exact = len(np.setxor1d(a, b))
        assert op4.least_difference(op4.parities(a), op4.parities(b)) <= exact
        assert (7 * exact <= len(a) + len(b)) == link
        assert (7 * op4.least_difference(op4.parities(a), op4.parities(b)) <= len(a) + len(b)) == link
        assert 7 * np.abs(p - q).sum() <= len(a) + len(b)


def test_workers_keep_no_caches_beside_other_stages():
    """A worker that encoded serves the next stage too, where hundreds of MB of cached words took its executor beyond its memory."""
    from sparkcover.llm import bpe, queries
    from sparkcover.runtime import trim

    with open(queries.vocabulary_path(), encoding="utf-8") as f:
        coder = bpe.loaded(f.read())
    before = list(coder.encode_batch(["the one and the other"]))
    trim("bpe")
    assert bpe._LOADED and list(coder.encode_batch(["the one and the other"])) == before
    trim()
    assert not bpe._LOADED


def test_language_id_sends_a_kept_text_once(spark):
    from sparkcover.llm import language

    docs = spark.createDataFrame([(i, f"der {i} und die" if i % 2 else f"the {i} and", "de" if i % 2 else "en") for i in range(40)], "doc_id long, text string, lang string")
    model = language.fit(docs)
    said = language.predict(docs, model)
    assert "__text" not in said._jdf.queryExecution().analyzed().toString()
    apart = language.predict(docs.withColumn("other", F.col("text")), model, text="other", keep=["doc_id", "text", "lang"])
    assert "__text" in apart._jdf.queryExecution().analyzed().toString()
    assert sorted(map(tuple, said.collect())) == sorted(map(tuple, apart.collect()))


def test_the_bound_curve_has_every_size(spark, sf):
    """It had the sizes of single items only, 17 points of the curve."""
    import duckdb

    lines = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    got = sorted(tuple(r) for r in entry.queries()["bound_curve"](spark, sf).collect())
    assert [r[0] for r in got] == list(range(1, lines + 1))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM read_parquet('{sf}/lineitem.parquet')")
    assert got == sorted(con.sql(entry.oracle_sql()["bound_curve"]).fetchall())
