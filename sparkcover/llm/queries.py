"""Registered queries of the training-data operators and their DuckDB SQL.

The digest columns that a contract asks for are derived here from the operators' own results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.llm import bpe, embedding_dedup, exact_dedup, jaccard_join, language, mixing, quality, sharding, substring_dedup, warc
from sparkcover.runtime import table


def vocabulary_path() -> str:
    from sparkcover import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(table(spark, sf_dir, "embeddings"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents"))


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op4_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_groups(table(spark, sf_dir, "documents"))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(table(spark, sf_dir, "documents"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = warc.archive_pages(table(spark, sf_dir, "pages"))
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op7_bpe(spark: SparkSession, sf_dir: str, vocabulary: str | None = None) -> DataFrame:
    return bpe.encode(table(spark, sf_dir, "documents"), vocabulary or vocabulary_path(), with_ids=False)


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.remove_repeats(table(spark, sf_dir, "documents"), with_text=False)


def op9_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


#: U+0009 to U+000D and U+0020 as a DuckDB class.
BLANK = r"[\x20\x09-\x0D]"

ORACLES = {
    "op2_exact_dedup": rf"""
        WITH n AS (SELECT doc_id, coalesce(text, '') AS t, regexp_replace(coalesce(text, ''), '{BLANK}', '', 'g') AS norm FROM documents),
        r AS (SELECT doc_id, sha256(norm) AS text_sha256, count(*) OVER (PARTITION BY norm) AS group_size,
                     first_value(doc_id) OVER (PARTITION BY norm ORDER BY length(t) DESC, doc_id) AS keep_id FROM n)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM r""",
    "op3_mixing": f"""
        WITH RECURSIVE c AS (SELECT source, count(*) AS n FROM documents GROUP BY source),
        q AS (SELECT source, greatest(1, floor(round(sqrt(n::DOUBLE) / sum(sqrt(n::DOUBLE)) OVER () * {mixing.FRAME}, 9) + 0.5))::BIGINT AS k,
                     row_number() OVER (ORDER BY source NULLS LAST) AS i FROM c),
        l AS (SELECT list(k ORDER BY i) AS ks, sum(k)::BIGINT AS z FROM q),
        edf(slot, done, pick) AS (
            SELECT -1::BIGINT, list_transform(ks, lambda x: 0::BIGINT), 0::BIGINT FROM l
            UNION ALL
            SELECT slot + 1, list_transform(done, lambda d, j: d + CASE WHEN j = p THEN 1 ELSE 0 END), p FROM (
                SELECT slot, done, list_min(list_filter(list_transform(ks, lambda k, j:
                    CASE WHEN done[j] * z < (slot + 2) * k THEN (((done[j] + 1) * z + k - 1) // k) * 100000 + j END), lambda x: x IS NOT NULL)) % 100000 AS p
                FROM edf, l WHERE slot < z - 1)),
        f AS (SELECT pick AS i, slot, row_number() OVER (PARTITION BY pick ORDER BY slot) - 1 AS turn FROM edf WHERE slot >= 0),
        r AS (SELECT doc_id, source, row_number() OVER (PARTITION BY source ORDER BY md5(coalesce(doc_id::VARCHAR, '')), doc_id) - 1 AS pos FROM documents),
        b AS (SELECT r.doc_id, r.source, r.pos // {mixing.BLOCK_ROWS} AS block, r.pos % {mixing.BLOCK_ROWS} AS place, q.k, q.i
              FROM r JOIN q ON r.source IS NOT DISTINCT FROM q.source)
        SELECT b.doc_id, b.source, b.block::BIGINT AS block, ((b.block // b.k) * z + f.slot)::BIGINT AS slot, b.place::INT AS place
        FROM l, b JOIN f ON f.i = b.i AND f.turn = b.block % b.k""",
}

ORACLES["op1_embedding_dedup"] = """
    WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] AS x FROM embeddings),
    l AS (SELECT a.vec_id AS u, b.vec_id AS v FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND list_cosine_similarity(a.x, b.x) >= 0.98),
    r AS (SELECT vec_id AS id, vec_id AS seen FROM v UNION SELECT r.id, l.v FROM r JOIN l ON r.seen = l.u),
    c AS (SELECT id, min(seen) AS component_id FROM r GROUP BY id),
    n AS (SELECT u, count(*) AS n_links FROM l GROUP BY u)
    SELECT c.id AS vec_id, coalesce(n.n_links, 0)::BIGINT AS n_links, c.component_id, c.id = c.component_id AS kept FROM c LEFT JOIN n ON n.u = c.id"""
ORACLES["op4_jaccard_join"] = r"""
    WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
    s AS (SELECT DISTINCT doc_id, array_to_string(ws[i : i + least(5, len(ws)) - 1], ' ') AS g
          FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 2))) AS i FROM w WHERE len(ws) > 0)),
    n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
    o AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS same FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
    l AS (SELECT u, v FROM o JOIN n p ON p.doc_id = u JOIN n q ON q.doc_id = v WHERE 100 * same >= 75 * (p.n + q.n - same)),
    r AS (SELECT doc_id AS id, doc_id AS seen FROM documents UNION SELECT r.id, l.v FROM r JOIN l ON r.seen = l.u),
    c AS (SELECT id, min(seen) AS component_id FROM r GROUP BY id)
    SELECT c.id AS doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id FROM c LEFT JOIN n ON n.doc_id = c.id"""
ORACLES["op6_warc"] = """
    WITH p AS (SELECT page_id, sha256(coalesce(html, '')) AS d, strlen(coalesce(html, '')) AS n FROM pages),
    m AS (SELECT *, min(page_id) OVER (PARTITION BY d) AS first FROM p)
    SELECT page_id, n::BIGINT AS payload_bytes, d AS payload_digest, CASE WHEN n >= 100 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
           CASE WHEN n >= 100 AND page_id <> first THEN first END AS refers_to FROM m"""
ORACLES["op8_substring_dedup"] = r"""
    WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
    g AS (SELECT doc_id, i, md5(array_to_string(ws[i : i + 34], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 33)) AS i FROM w WHERE len(ws) >= 35)),
    x AS (SELECT doc_id, i FROM g WHERE h IN (SELECT h FROM g GROUP BY h HAVING count(*) > 1)),
    gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS i FROM x),
    each AS (SELECT w.doc_id, len(ws) AS n, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM w),
    kept AS (SELECT e.doc_id, string_agg(word, ' ' ORDER BY e.i) AS t, count(*) AS k FROM each e LEFT JOIN gone ON gone.doc_id = e.doc_id AND gone.i = e.i WHERE gone.i IS NULL GROUP BY e.doc_id)
    SELECT w.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(k, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM w LEFT JOIN kept ON kept.doc_id = w.doc_id"""

QUERIES = {
    "op1_embedding_dedup": op1_embedding_dedup,
    "op2_exact_dedup": op2_exact_dedup,
    "op3_mixing": op3_mixing,
    "op4_jaccard_join": op4_jaccard_join,
    "op5_language_id": op5_language_id,
    "op6_warc": op6_warc,
    "op7_bpe": op7_bpe,
    "op8_substring_dedup": op8_substring_dedup,
    "op9_sharding": op9_sharding,
    "op10_quality": op10_quality,
    "pipeline": pipeline,
}


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
