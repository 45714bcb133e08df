"""The pipeline, stage by stage, against brute force."""

import hashlib
import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from sparkcover.runtime import ship
from test_operators import brute_exact, brute_groups  # noqa: F401  (same folder)


def test_stages_in_order():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "exact_dedup", "near_dedup", "mixing", "bpe"]


def test_pipeline(spark, sf):
    ship(spark)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    junk = spark.createDataFrame([(9000, None, None, None, 0), (9001, "12 34", "en", "src0", 5), (9002, "", "en", None, 0)], docs.schema)
    docs = docs.unionByName(junk).unionByName(docs.limit(5))
    named = docs.columns
    rows = {r.doc_id: r.text for r in docs.collect()}
    kept = corpus_pipeline.identify_language(spark, docs, sf)
    assert kept.columns == named and not {9000, 9001, 9002} & {r.doc_id for r in kept.collect()}
    one = corpus_pipeline.drop_exact_copies(spark, kept, sf)
    ids = sorted(r.doc_id for r in one.collect())
    assert one.columns == named
    want = sorted(k for k, _ in brute_exact([(r.doc_id, r.text) for r in kept.dropDuplicates(["doc_id"]).collect()]).values())
    assert ids == want
    two = corpus_pipeline.drop_near_copies(spark, one, sf)
    assert two.columns == named
    assert sorted(r.doc_id for r in two.collect()) == sorted({g for _, g in brute_groups([(i, rows[i]) for i in ids]).values()})
    three = corpus_pipeline.mix_sources(spark, two, sf)
    assert three.columns == named and sorted(r.doc_id for r in three.collect()) == sorted(r.doc_id for r in two.collect())
    last = corpus_pipeline.encode_tokens(spark, three, sf)
    assert last.count() == two.count() and {"doc_id", "n_tokens"} <= set(last.columns)


def test_pipeline_with_clashing_names_and_without_rows(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(40)
    for name in ("lang_pred", "score", "node", "n", "slot", "place", "block", "digest", "component_id", "kept", "position", "tier", "k", "q"):
        docs = docs.withColumn(name, F.lit("x"))
    docs = docs.unionByName(docs)  # repeated rows
    named, left = docs.columns, docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        left = stage(spark, left, sf)
        assert left.columns == named, name
    last = corpus_pipeline.STAGES[-1][1](spark, left, sf)
    assert last.count() == left.count() > 0
    empty = docs.limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0, name


def test_digests_of_the_last_stage(spark, sf):
    """Against the library, on what the stages before keep."""
    from tokenizers import Tokenizer

    from sparkcover.llm.queries import vocabulary_path

    coder = Tokenizer.from_file(vocabulary_path())
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = corpus_pipeline.run(spark, sf).collect()
    assert got
    for r in got:
        ids = coder.encode(texts[r.doc_id] or "", add_special_tokens=False).ids
        said = coder.decode(ids, skip_special_tokens=False)
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(said.encode()).hexdigest()
