"""The mixed order reaches the pipeline's result."""

import corpus_pipeline
from sparkcover.llm import mixing
from sparkcover.runtime import materialize


def test_last_stage_returns_the_order(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(120)
    docs = docs.unionByName(spark.createDataFrame([(None, "no id", None, None, 5)], docs.schema))
    docs = materialize(docs, "test-docs")
    want = {r.doc_id: (r.slot, r.place) for r in mixing.mix(docs).collect()}
    mixed = corpus_pipeline.mix_sources(spark, docs, sf)
    last = corpus_pipeline.encode_tokens(spark, mixed.repartition(7), sf).collect()
    assert len(last) == 121 and {r.doc_id: (r.slot, r.place) for r in last} == want
    order = [r.doc_id for r in sorted(last, key=lambda r: (r.slot, r.place))]
    assert order == [r.doc_id for r in mixed.coalesce(1).collect()]


def test_every_row_has_its_own_place(spark, sf):
    """Rows without an id, or with one that others have, took one place together, and the slots dealt to them stayed empty."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(None if i % 2 else i % 10, f"text number {i}" if i % 7 else None, "en", f"src{i % 3}" if i % 5 else None, i) for i in range(400)]
    docs = materialize(docs.limit(30).unionByName(spark.createDataFrame([*rows, *rows[:9]], docs.schema)), "test-docs")
    want = sorted((r.slot, r.place) for r in mixing.mix(docs).collect())
    assert len(set(want)) == len(want) == 439
    mixed = corpus_pipeline.mix_sources(spark, docs, sf)
    first = corpus_pipeline.encode_tokens(spark, mixed.repartition(5), sf).collect()
    assert sorted((r.slot, r.place) for r in first) == want
    again = corpus_pipeline.encode_tokens(spark, docs.repartition(3), sf).collect()
    said = lambda rows: sorted((r.slot, r.place, str(r.doc_id), r.ids_sha256) for r in rows)
    assert said(first) == said(again)
    # the files follow the same places, and each row stands at one of its own source
    order = [(r.doc_id, r.source) for r in mixed.coalesce(1).collect()]
    assert order == [(r.doc_id, r.source) for r in sorted(mixing.mix(docs).collect(), key=lambda r: (r.slot, r.place))]
    assert [r.doc_id for r in sorted(first, key=lambda r: (r.slot, r.place))] == [i for i, _ in order]
