"""The experiment data sets on the given tables, as SQL that Spark and DuckDB both run.

``attributes`` specs give columns whose values are item names, and a label. ``sets`` specs give rows (tid,
label) and (tid, item). Where the engines' functions differ, ``{words}``-like tokens stand for them.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.runtime import table

TOKENS = {
    "spark": {"unnest": "explode", "words": "regexp_extract_all(lower(text), '[a-zà-ÿ]+', 0)", "url_words": "regexp_extract_all(lower(url), '[a-z]+', 0)", "tags": "regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)",
              "components": "(SELECT vec_id, label, posexplode(embedding) AS (pos, x) FROM embeddings)"},
    "duck": {"unnest": "unnest", "words": "regexp_extract_all(lower(text), '[a-zà-ÿ]+')", "url_words": "regexp_extract_all(lower(url), '[a-z]+')", "tags": "regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)",
             "components": "(SELECT vec_id, label, unnest(embedding) AS x, generate_subscripts(embedding, 1) - 1 AS pos FROM embeddings)"},
}


@dataclass(frozen=True)
class Spec:
    name: str
    tables: tuple[str, ...]
    classes: int = 2
    theta: float = 0.05
    iterations: int = 4
    # attributes
    sql: str = ""
    attributes: tuple[str, ...] = ()
    # sets
    rows: str = ""
    items: str = ""
    #: For Spark, (tid, items) with the items of one input row as an array: the same sets without a row for each item.
    sets: str = ""
    max_len: int | None = None
    #: Whether the search is run over patterns of any length as well. Ten classes over dense signs leave the bound little to cut.
    whole: bool = True

    def text(self, part: str, engine: str) -> str:
        out = getattr(self, part)
        for k, v in TOKENS[engine].items():
            out = out.replace("{" + k + "}", v)
        return out


_PLANTED = "CASE WHEN ((l_returnflag = 'R' AND l_quantity > 30) OR (l_linestatus = 'O' AND l_discount >= 0.06 - 1e-9)) <> ((l_orderkey * 7 + l_linenumber * 3) % 10 = 0) THEN 1 ELSE 0 END"
_BANDS = "concat('q', CAST(CAST(floor((l_quantity - 1) / 10) AS INT) AS STRING)) AS a3, concat('d', CAST(CAST(floor(round(100 * l_discount) / 3) AS INT) AS STRING)) AS a4, concat('t', CAST(CAST(floor(round(100 * l_tax) / 3) AS INT) AS STRING)) AS a5"
_DATES = "concat('Q', CAST(quarter(l_shipdate) AS STRING)) AS a6, concat('y', CAST(year(l_shipdate) AS STRING)) AS a7"

W1 = Spec("w1", ("lineitem",), theta=0.05, iterations=6, attributes=("a1", "a2", "a3", "a4", "a5"), sql=f"SELECT l_returnflag AS a1, l_linestatus AS a2, {_BANDS}, {_PLANTED} AS label FROM lineitem")
SPECS = {
    "w1": Spec("w1", ("lineitem",), theta=0.05, iterations=4, attributes=("a1", "a2", "a3", "a4", "a5", "a6", "a7"), sql=f"SELECT l_returnflag AS a1, l_linestatus AS a2, {_BANDS}, {_DATES}, {_PLANTED} AS label FROM lineitem"),
    "w2": Spec("w2", ("lineitem",), theta=0.1, iterations=3, attributes=("a1", "a3", "a4", "a5", "a6", "a7"), sql=f"SELECT l_returnflag AS a1, {_BANDS}, {_DATES}, CASE WHEN l_linestatus = 'O' THEN 1 ELSE 0 END AS label FROM lineitem"),
    "w3": Spec("w3", ("orders", "customer", "nation", "region"), theta=0.02, iterations=4, attributes=("a1", "a2", "a3", "a4", "a5", "a6", "a7"), sql="""
        SELECT concat('st', o_orderstatus) AS a1, c_mktsegment AS a2, r_name AS a3, n_name AS a4, concat('pr', CAST(CAST(floor(o_totalprice / 100000) AS INT) AS STRING)) AS a5,
               concat('y', CAST(year(o_orderdate) AS STRING)) AS a6, concat('Q', CAST(quarter(o_orderdate) AS STRING)) AS a7,
               CASE WHEN (c_mktsegment = 'BUILDING' AND o_orderstatus = 'F') <> (o_orderkey % 10 = 0) THEN 1 ELSE 0 END AS label
        FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""),
    "w4": Spec("w4", ("orders", "lineitem", "part"), theta=0.05, iterations=3, max_len=2, rows="""
        SELECT o_orderkey AS tid, CASE WHEN (coalesce(promo, 0) = 1 AND coalesce(ret, 0) = 1) <> (o_orderkey % 10 = 0) THEN 1 ELSE 0 END AS label
        FROM orders LEFT JOIN (SELECT l_orderkey, max(CASE WHEN p_type = 'PROMO' THEN 1 ELSE 0 END) AS promo, max(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS ret
                               FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey) x ON o_orderkey = l_orderkey""", items="""
        SELECT DISTINCT tid, item FROM (
            SELECT l_orderkey AS tid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey
            UNION ALL SELECT l_orderkey, concat('b', substr(p_brand, 7, 1)) FROM lineitem JOIN part ON l_partkey = p_partkey
            UNION ALL SELECT l_orderkey, concat('s', CAST(CAST(floor((p_size - 1) / 10) AS INT) AS STRING)) FROM lineitem JOIN part ON l_partkey = p_partkey
            UNION ALL SELECT l_orderkey, concat('f', l_returnflag) FROM lineitem) u"""),
    "w5": Spec("w5", ("documents", "labels"), theta=0.02, iterations=3, max_len=2, rows="SELECT d.doc_id AS tid, l.toxic AS label FROM documents d JOIN labels l ON d.doc_id = l.doc_id",
               items="SELECT DISTINCT d.doc_id AS tid, w AS item FROM (SELECT doc_id, {unnest}({words}) AS w FROM documents) d JOIN labels l ON d.doc_id = l.doc_id",
               sets="SELECT doc_id AS tid, array_distinct({words}) AS items FROM documents LEFT SEMI JOIN labels USING (doc_id)"),
    "w6": Spec("w6", ("documents", "labels"), theta=0.05, iterations=3, max_len=2, rows="SELECT d.doc_id AS tid, l.quality AS label FROM documents d JOIN labels l ON d.doc_id = l.doc_id", items="""
        SELECT DISTINCT u.tid, u.item FROM (
            SELECT doc_id AS tid, {unnest}({words}) AS item FROM documents
            UNION ALL SELECT doc_id, concat('lang=', lang) FROM documents
            UNION ALL SELECT doc_id, concat('source=', source) FROM documents
            UNION ALL SELECT doc_id, concat('length=', CAST(CAST(floor(log2(n_chars + 1)) AS INT) AS STRING)) FROM documents) u JOIN labels l ON u.tid = l.doc_id""", sets="""
        SELECT doc_id AS tid, concat(array_distinct(coalesce({words}, array())), array(concat('lang=', lang), concat('source=', source), concat('length=', CAST(CAST(floor(log2(n_chars + 1)) AS INT) AS STRING)))) AS items
        FROM documents LEFT SEMI JOIN labels USING (doc_id)"""),
    "w7": Spec("w7", ("embeddings",), theta=0.2, iterations=3, max_len=2, rows="SELECT vec_id AS tid, CASE WHEN label < 5 THEN 1 ELSE 0 END AS label FROM embeddings",
               items="SELECT DISTINCT vec_id AS tid, concat('v', lpad(CAST(pos AS STRING), 2, '0'), CASE WHEN x >= 0 THEN '+' ELSE '-' END) AS item FROM {components} c",
               sets="SELECT vec_id AS tid, transform(embedding, (x, pos) -> concat('v', lpad(CAST(pos AS STRING), 2, '0'), CASE WHEN x >= 0 THEN '+' ELSE '-' END)) AS items FROM embeddings"),
    "w8": Spec("w8", ("conversations",), classes=3, theta=0.05, iterations=3, max_len=2, rows="SELECT DISTINCT conv_id * 1000 + turn AS tid, CASE role WHEN 'assistant' THEN 0 WHEN 'user' THEN 1 ELSE 2 END AS label FROM conversations",
               items="SELECT DISTINCT tid, w AS item FROM (SELECT conv_id * 1000 + turn AS tid, {unnest}({words}) AS w FROM conversations) c"),
    "w9": Spec("w9", ("events",), theta=0.05, iterations=3, max_len=2, rows="""
        SELECT user_id * 10000000 + year(ts) * 1000 + dayofyear(ts) AS tid, max(CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END) AS label FROM events GROUP BY user_id * 10000000 + year(ts) * 1000 + dayofyear(ts)""", items="""
        SELECT DISTINCT tid, item FROM (
            SELECT user_id * 10000000 + year(ts) * 1000 + dayofyear(ts) AS tid, event_type AS item FROM events WHERE event_type <> 'purchase'
            UNION ALL SELECT user_id * 10000000 + year(ts) * 1000 + dayofyear(ts), concat('value', CAST(CAST(floor(value / 20) AS INT) AS STRING)) FROM events
            UNION ALL SELECT user_id * 10000000 + year(ts) * 1000 + dayofyear(ts), concat('k', CAST(CAST(floor(CAST(regexp_extract(props, '[0-9]+', 0) AS INT) / 20) AS INT) AS STRING)) FROM events) u"""),
    "w10": Spec("w10", ("pages",), classes=4, theta=0.05, iterations=3, max_len=2, rows="""
        SELECT page_id AS tid, CASE regexp_extract(html, 'lang="([a-z]+)"', 1) WHEN 'en' THEN 0 WHEN 'fr' THEN 1 WHEN 'de' THEN 2 ELSE 3 END AS label FROM pages""",
                items="SELECT DISTINCT tid, item FROM (SELECT page_id AS tid, {unnest}({url_words}) AS item FROM pages) u WHERE item NOT IN ('en', 'fr', 'de', 'es')"),
    "w11": Spec("w11", ("part",), theta=0.05, iterations=4, attributes=("a1", "a2", "a3", "a4", "a5"), sql="""
        SELECT p_type AS a1, p_brand AS a2, concat('s', CAST(CAST(floor((p_size - 1) / 10) AS INT) AS STRING)) AS a3, concat('n1', split_part(p_name, ' ', 1)) AS a4, concat('n2', split_part(p_name, ' ', 2)) AS a5,
               CASE WHEN (p_type = 'PROMO' AND p_size > 20) <> (p_partkey % 10 = 0) THEN 1 ELSE 0 END AS label FROM part"""),
}

#: The natural labels, more classes, and finer items beside the planted ones above.
SPECS |= {
    "w3p": replace(SPECS["w3"], name="w3p", sql=SPECS["w3"].sql.replace("(c_mktsegment = 'BUILDING' AND o_orderstatus = 'F') <> (o_orderkey % 10 = 0)", "o_orderpriority IN ('1-URGENT', '2-HIGH')")),
    "w4s": replace(SPECS["w4"], name="w4s", rows="SELECT o_orderkey AS tid, CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END AS label FROM orders"),
    "w7c": replace(SPECS["w7"], name="w7c", classes=10, whole=False, rows="SELECT vec_id AS tid, CAST(label AS INT) AS label FROM embeddings"),
    # thirds of a component of a unit vector in 64 dimensions
    "w7t": replace(SPECS["w7"], name="w7t", items="SELECT DISTINCT vec_id AS tid, concat('v', lpad(CAST(pos AS STRING), 2, '0'), CASE WHEN x < -0.054 THEN '-' WHEN x > 0.054 THEN '+' ELSE '0' END) AS item FROM {components} c",
                   # DuckDB compares a FLOAT with the number as FLOAT, Spark as DOUBLE unless told
                   sets="SELECT vec_id AS tid, transform(embedding, (x, pos) -> concat('v', lpad(CAST(pos AS STRING), 2, '0'), CASE WHEN x < CAST(-0.054 AS FLOAT) THEN '-' WHEN x > CAST(0.054 AS FLOAT) THEN '+' ELSE '0' END)) AS items FROM embeddings"),
    "w9p": replace(SPECS["w9"], name="w9p", rows="""
        SELECT tid, CASE WHEN (click = 1 AND high = 1) <> (tid % 10 = 0) THEN 1 ELSE 0 END AS label FROM (
            SELECT user_id * 10000000 + year(ts) * 1000 + dayofyear(ts) AS tid, max(CASE WHEN event_type = 'click' THEN 1 ELSE 0 END) AS click, max(CASE WHEN value >= 60 AND value < 80 THEN 1 ELSE 0 END) AS high
            FROM events GROUP BY user_id * 10000000 + year(ts) * 1000 + dayofyear(ts)) u"""),
    "w10t": replace(SPECS["w10"], name="w10t", items="""SELECT DISTINCT tid, item FROM (SELECT page_id AS tid, {unnest}({url_words}) AS item FROM pages
        UNION ALL SELECT page_id, concat('tag=', t) FROM (SELECT page_id, {unnest}({tags}) AS t FROM pages) h) u WHERE item NOT IN ('en', 'fr', 'de', 'es')"""),
}


def run_sql(spark: SparkSession, sf_dir: str, text: str, tables: tuple[str, ...]) -> DataFrame:
    """``text`` over the named tables, without leaving temporary views behind."""
    import re

    frames = {f"t_{t}": table(spark, sf_dir, t) for t in tables}
    for t in tables:
        text = re.sub(rf"(\b(?:FROM|JOIN)\s+){t}\b", rf"\1{{t_{t}}}", text)
    return spark.sql(text, **frames)


def source(spark: SparkSession, sf_dir: str, spec: Spec) -> DataFrame:
    """The attribute columns and label of an ``attributes`` spec."""
    return run_sql(spark, sf_dir, spec.text("sql", "spark"), spec.tables)


def transactions(spark: SparkSession, sf_dir: str, spec: Spec) -> DataFrame:
    """(tid, items, label) of a ``sets`` spec, (items, label) of an ``attributes`` spec."""
    from sparkcover.operators.encode import itemize

    if spec.sql:
        return itemize(source(spark, sf_dir, spec), list(spec.attributes))
    rows = run_sql(spark, sf_dir, spec.text("rows", "spark"), spec.tables)
    # the sets are distinct below, within a task first: the pairs need no shuffle of their own for that
    pairs = spec.text("items", "spark").strip().removeprefix("SELECT DISTINCT")
    items = run_sql(spark, sf_dir, spec.text("sets", "spark") or f"SELECT {pairs}", spec.tables)
    held = F.array_distinct(F.array_compact(F.flatten(F.collect_list("items")))) if spec.sets else F.collect_set("item")
    sets = items.groupBy(F.col("tid").alias("t")).agg(F.sort_array(held).alias("items"))
    none = F.array().cast("array<string>")
    return rows.join(sets, F.col("tid") == F.col("t"), "left").select("tid", F.coalesce("items", none).alias("items"), F.col("label").cast("int").alias("label"))


# -- DuckDB oracles -----------------------------------------------------------------------------------
def counts_sql(classes: int, label: str = "label", weight: str = "1") -> str:
    return ", ".join(f"CAST(sum(CASE WHEN {label} = {c} THEN {weight} ELSE 0 END) AS BIGINT) AS n{c}" for c in range(classes))


def totals_sql(src: str, classes: int, support: str) -> str:
    """One row t0.., t, s over ``src``; ``support`` may use t."""
    sums = ", ".join(f"CAST(coalesce(sum(CASE WHEN label = {c} THEN 1 ELSE 0 END), 0) AS BIGINT) AS t{c}" for c in range(classes))
    return f"SELECT *, {support} AS s FROM (SELECT {sums}, count(*) AS t FROM {src})"


def relative(theta: float) -> str:
    return f"greatest(1, CAST(ceil({theta} * t - 1e-9) AS BIGINT))"


def _ns(classes: int) -> list[str]:
    return [f"n{c}" for c in range(classes)]


def _ts(classes: int) -> list[str]:
    return [f"t{c}" for c in range(classes)]


def cube_sql(spec: Spec, src: str, tot: str, measure: str = "info_gain") -> str:
    """All frequent patterns of an attribute table: attributes, items, pattern, n0.., n, len, score."""
    from sparkcover.functions.measures import score_sql

    at, k = ", ".join(spec.attributes), spec.classes
    n = " + ".join(_ns(k))
    items = f"list_sort(list_filter([{at}], lambda x: x IS NOT NULL))"
    return f"""SELECT *, array_to_string(items, ' & ') AS pattern, len(items) AS len, {score_sql(measure, _ns(k), _ts(k))} AS score
        FROM (SELECT {at}, {", ".join(_ns(k))}, {n} AS n, {items} AS items FROM (SELECT {at}, {counts_sql(k)} FROM {src} GROUP BY CUBE({at}))), {tot} WHERE n >= s AND len(items) > 0"""


def pairs_sql(spec: Spec, rows: str, items: str, tot: str, measure: str = "info_gain") -> str:
    """All frequent patterns of one or two items of a set table."""
    from sparkcover.functions.measures import score_sql

    k = spec.classes
    n = " + ".join(_ns(k))
    return f"""SELECT *, array_to_string(items, ' & ') AS pattern, len(items) AS len, {score_sql(measure, _ns(k), _ts(k))} AS score FROM (
        WITH one AS (SELECT item, {counts_sql(k)} FROM {items} JOIN {rows} USING (tid) GROUP BY item),
        ok AS (SELECT i.tid, i.item FROM {items} i JOIN one USING (item), {tot} WHERE {n} >= s)
        SELECT {", ".join(_ns(k))}, {n} AS n, [item] AS items FROM one
        UNION ALL
        SELECT {", ".join(_ns(k))}, {n} AS n, [a, b] AS items FROM (
            SELECT x.item AS a, y.item AS b, {counts_sql(k)} FROM ok x JOIN ok y ON x.tid = y.tid AND x.item < y.item JOIN {rows} r ON r.tid = x.tid GROUP BY x.item, y.item)), {tot} WHERE n >= s"""


ORDER = "round(score, 9) DESC, n DESC, len, items"


def best_sql(spec: Spec, measure: str = "info_gain", k: int = 1, support: str | None = None, out: str | None = None) -> str:
    support = support or relative(spec.theta)
    out = out or "pattern, n AS support, round(score, 6) AS score"
    if spec.sql:
        head = f"s0 AS MATERIALIZED ({spec.text('sql', 'duck')}), t0x AS ({totals_sql('s0', spec.classes, support)}), c AS ({cube_sql(spec, 's0', 't0x', measure)})"
    else:
        head = f"s0 AS MATERIALIZED ({spec.text('rows', 'duck')}), i0 AS MATERIALIZED ({spec.text('items', 'duck')}), t0x AS ({totals_sql('s0', spec.classes, support)}), c AS ({pairs_sql(spec, 's0', 'i0', 't0x', measure)})"
    limit = f"ORDER BY {ORDER} LIMIT {k}" if k else ""
    return f"WITH {head} SELECT {out} FROM c WHERE round(score, 9) > 0 {limit}"


def cover_sql(spec: Spec, iterations: int | None = None, delta: int = 1, support: str | None = None, out: str | None = None, measure: str = "info_gain") -> str:
    """The cover miner unrolled: per iteration the best pattern, then the rows it leaves."""
    iterations, support = iterations or spec.iterations, support or relative(spec.theta)
    at, k, parts = ", ".join(spec.attributes), spec.classes, []
    if spec.sql:
        parts.append(f"s0 AS MATERIALIZED (SELECT *, 0 AS cnt FROM ({spec.text('sql', 'duck')}))")
        parts.append("start AS (SELECT count(*) AS t_initial FROM s0)")
    else:
        parts.append(f"s0 AS MATERIALIZED (SELECT tid, label, 0 AS cnt FROM ({spec.text('rows', 'duck')}))")
        parts.append("start AS (SELECT count(*) AS t_initial FROM s0)")
        parts.append(f"items AS MATERIALIZED ({spec.text('items', 'duck')})")
    for i in range(iterations):
        parts.append(f"t{i}x AS MATERIALIZED ({totals_sql(f's{i}', k, support)})")
        found = " UNION ALL ".join(f"SELECT pattern FROM b{j}" for j in range(i))
        fresh = f"AND pattern NOT IN ({found})" if i else ""
        if spec.sql:
            parts.append(f"c{i} AS MATERIALIZED ({cube_sql(spec, f's{i}', f't{i}x', measure)})")
        else:
            parts.append(f"i{i} AS MATERIALIZED (SELECT items.tid, items.item FROM items JOIN s{i} USING (tid))")
            parts.append(f"c{i} AS MATERIALIZED ({pairs_sql(spec, f's{i}', f'i{i}', f't{i}x', measure)})")
        parts.append(f"b{i} AS MATERIALIZED (SELECT * FROM c{i} WHERE round(score, 9) > 0 {fresh} ORDER BY {ORDER} LIMIT 1)")
        if spec.sql:
            held = " AND ".join(f"(p.{a} IS NULL OR s.{a} = p.{a})" for a in spec.attributes)
            parts.append(f"s{i + 1} AS MATERIALIZED (SELECT {', '.join('s.' + a for a in spec.attributes)}, s.label, s.cnt + CASE WHEN {held} THEN 1 ELSE 0 END AS cnt FROM s{i} s, b{i} p WHERE s.cnt + CASE WHEN {held} THEN 1 ELSE 0 END < {delta})")
        else:
            parts.append(f"h{i} AS MATERIALIZED (SELECT i.tid FROM i{i} i, b{i} p WHERE list_contains(p.items, i.item) GROUP BY i.tid, p.len HAVING count(*) = p.len)")
            parts.append(f"s{i + 1} AS MATERIALIZED (SELECT s.tid, s.label, s.cnt + CASE WHEN h.tid IS NULL THEN 0 ELSE 1 END AS cnt FROM b{i} p, s{i} s LEFT JOIN h{i} h ON h.tid = s.tid WHERE s.cnt + CASE WHEN h.tid IS NULL THEN 0 ELSE 1 END < {delta})")
    out = out or "pattern, n AS support, round(score, 6) AS score"
    union = " UNION ALL ".join(f"SELECT CAST({i} AS INT) AS iter, {out}, (SELECT count(*) FROM s{i + 1}) AS remaining FROM b{i}" for i in range(iterations))
    return f"WITH {', '.join(parts)} {union}"
