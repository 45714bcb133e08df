"""Registry of the engine's queries and their DuckDB oracles.

Keys: methods and measures on the planted lineitem data, ``wN_items|best|cover`` for each data set,
``example_*`` for the worked example, ``op_*`` for relational operators, ``st_*`` for streams.
"""

from __future__ import annotations

import builtins
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sparkcover.functions import bounds, measures
from sparkcover.operators import cover, coverage, encode, enumerate, evaluate, instance_rules, prefix_tree, row_best, search, select, two_step
from sparkcover.operators.costs import emptying_bound, iteration_bound
from sparkcover.operators.encode import MinSup
from sparkcover.plans import workload_sql as W
from sparkcover.runtime import materialize

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
NS = ["n0", "n1"]
SRC = W.W1.text("sql", "duck")
AT = ", ".join(W.W1.attributes)
ITEMS = f"list_sort(list_filter([{AT}], lambda x: x IS NOT NULL))"
#: The pattern that single-pattern queries look at.
PATTERN = ("O", "d2")


def query(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[name] = f
        if oracle is not None:
            ORACLES[name] = oracle
        return f

    return put


def joined(items: str = "items"):
    return F.array_join(items, " & ")


class Data:
    """Transactions of a spec, their compact rows and totals."""

    def __init__(self, spark: SparkSession, sf_dir: str, spec: W.Spec = W.W1):
        self.spark, self.spec, self.k = spark, spec, spec.classes
        self.tx = W.transactions(spark, sf_dir, spec)
        if spec.sql:
            # every method reads it many times: the table is scanned and merged once
            self.compact = materialize(encode.compact(self.tx, self.k), "compact")
            self.totals = encode.class_totals(self.compact, self.k)
            self.rows = sum(self.totals)
        else:
            self.tx = materialize(self.tx, "transactions")
            counts = self.tx.agg(*[F.count_if(F.col("label") == c).alias(f"t{c}") for c in range(self.k)]).first()
            self.totals = [int(x) for x in counts]
            self.rows = sum(self.totals)

    def support(self, theta: float | None = None) -> int:
        return MinSup(self.spec.theta if theta is None else theta).rows(self.rows, self.rows)

    def every_row(self) -> DataFrame:
        """Rows over all items; sets are merged later, as bits."""
        return self.compact if self.spec.sql else self.tx.select("items", *[F.when(F.col("label") == c, 1).otherwise(0).cast("long").alias(n) for c, n in enumerate_(encode.class_columns(self.k))])

    def frame(self, found: list, **extra) -> DataFrame:
        rows = [(" & ".join(f.items), sum(f.counts), round(f.score, 6)) for f in found]
        return self.spark.createDataFrame(rows, "pattern string, support long, score double")


# -- encoding and counting ------------------------------------------------------------------------------
@query("itemize_lineitem", f"SELECT array_to_string(list_sort([{AT}]), ' & ') AS items, label, count(*) AS rows FROM ({SRC}) GROUP BY ALL")
def itemize_lineitem(spark, d):
    tx = W.transactions(spark, d, W.W1)
    return tx.groupBy(joined().alias("items"), "label").agg(F.count(F.lit(1)).alias("rows"))


LONG = f"SELECT label, unnest([{AT}]) AS item FROM ({SRC})"
COUNTS = W.counts_sql(2)


@query("item_support", f"SELECT item, {COUNTS}, count(*) AS support FROM ({LONG}) GROUP BY item")
def item_support(spark, d):
    return encode.dictionary(W.transactions(spark, d, W.W1), 2)


HOLDS = "a2 = 'O' AND a4 = 'd2'"


@query("pattern_support", f"SELECT {COUNTS}, round(count(*) / (SELECT count(*) FROM ({SRC}) z), 6) AS theta FROM ({SRC}) WHERE {HOLDS}")
def pattern_support(spark, d):
    tx = W.transactions(spark, d, W.W1)
    hit = coverage.covers(PATTERN)
    return tx.agg(*[F.count_if(hit & (F.col("label") == c)).alias(f"n{c}") for c in (0, 1)], F.round(F.count_if(hit) / F.count(F.lit(1)), 6).alias("theta"))


@query("frequent_items", f"SELECT item, count(*) AS support FROM ({LONG}) GROUP BY item HAVING count(*) >= ceil(0.2 * (SELECT count(*) FROM ({SRC}) z))")
def frequent_items(spark, d):
    x = Data(spark, d)
    return encode.dictionary(x.tx, 2, x.support(0.2)).select("item", "support")


@query("compact_paths", f"SELECT array_to_string({ITEMS}, ' & ') AS path, {COUNTS} FROM ({SRC}) GROUP BY {AT}")
def compact_paths(spark, d):
    return Data(spark, d).compact.select(joined().alias("path"), *NS)


@query("tree_nodes", f"""WITH p AS (SELECT label, {ITEMS} AS items FROM ({SRC})), e AS (SELECT label, items, unnest(range(1, len(items) + 1)) AS depth FROM p)
    SELECT array_to_string(items[1:depth], ' & ') AS path, CAST(depth AS INT) AS depth, {COUNTS} FROM e GROUP BY ALL""")
def tree_nodes(spark, d):
    return prefix_tree.nodes(Data(spark, d).compact, 2).select(joined("path").alias("path"), "depth", *NS)


@query("tree_size", f"""WITH p AS (SELECT {ITEMS} AS items FROM ({SRC})), e AS (SELECT DISTINCT items[1:unnest(range(1, len(items) + 1))] AS path FROM p)
    SELECT (SELECT count(*) FROM e) AS nodes, count(DISTINCT items) AS paths, count(*) AS rows FROM p""")
def tree_size(spark, d):
    return prefix_tree.size(Data(spark, d).compact, 2)


@query("conditional_db", f"""WITH p AS (SELECT label, {ITEMS} AS items FROM ({SRC}))
    SELECT array_to_string(items[list_position(items, 'O') + 1 :], ' & ') AS suffix, {COUNTS} FROM p WHERE list_contains(items, 'O') GROUP BY ALL""")
def conditional_db(spark, d):
    x = Data(spark, d)
    one = spark.createDataFrame([([], "O")], "prefix array<string>, item string")
    return prefix_tree.conditional(prefix_tree.root_frontier(x.compact, 2), one, 2).select(joined("suffix").alias("suffix"), *NS)


@query("covered_rows", f"SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice FROM lineitem WHERE l_linestatus = 'O' AND floor(round(100 * l_discount) / 3) = 2")
def covered_rows(spark, d):
    key = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
    wide = W.run_sql(spark, d, W.W1.text("sql", "spark").replace("SELECT", f"SELECT {key},", 1), W.W1.tables)
    tx = wide.select(*key.split(", "), encode.items_of(*[F.col(a) for a in W.W1.attributes]).alias("items"))
    return coverage.covered(tx, PATTERN).drop("items")


@query("majority_class", f"SELECT label AS majority FROM ({SRC}) GROUP BY label ORDER BY count(*) DESC, label LIMIT 1")
def majority_class(spark, d):
    return spark.createDataFrame([(evaluate.majority(W.transactions(spark, d, W.W1)),)], "majority int")


# -- measures and bounds ------------------------------------------------------------------------------
TOT = W.totals_sql(f"({SRC})", 2, W.relative(0.05))
ITEM_COUNTS = f"SELECT item, {COUNTS} FROM ({LONG}) GROUP BY item"


def with_measure(expression: str, name: str, source: str = ITEM_COUNTS, keep: str = "item") -> str:
    return f"SELECT {keep}, round({expression}, 6) AS {name} FROM ({source}), ({TOT})"


@query("class_entropy", f"SELECT round({measures.entropy_sql(['t0', 't1'])}, 6) AS entropy FROM ({TOT})")
def class_entropy(spark, d):
    x = Data(spark, d)
    one = spark.createDataFrame([tuple(x.totals)], "t0 long, t1 long")
    return one.select(F.round(F.expr(measures.entropy_sql(["t0", "t1"])), 6).alias("entropy"))


def _item_query(name: str, text: Callable[[list[str], list[str]], str], column: str) -> None:
    @query(name, with_measure(text(NS, ["t0", "t1"]), column))
    def run(spark, d):
        x = Data(spark, d)
        return prefix_tree.item_counts(x.compact, 2).select("item", F.round(F.expr(text(NS, [str(t) for t in x.totals])), 6).alias(column))


_item_query("cond_entropy", measures.conditional_entropy_sql, "cond_entropy")
_item_query("info_gain_items", measures.info_gain_sql, "gain")
_item_query("fisher_items", measures.fisher_sql, "fisher")
_item_query("chi2_items", measures.chi2_sql, "chi2")
_item_query("gini_items", measures.gini_sql, "gini")
_item_query("bound_class_vertex", lambda n, t: bounds.class_vertex_sql(n, t, "100"), "bound")
_item_query("bound_monotone", lambda n, t: bounds.monotone_sql("(n0 + n1)", t[1], t[0]), "bound")
_item_query("bound_literal", lambda n, t: bounds.literal_sql("(n0 + n1)", t[1], t[0]), "bound")

PAIRS = W.Spec("pairs", ("lineitem",), theta=0.05, max_len=2, rows=f"SELECT row_number() OVER () AS tid, label FROM ({SRC})")


@query("info_gain_pairs", f"""WITH c AS (SELECT {AT}, {COUNTS} FROM ({SRC}) GROUP BY CUBE({AT})), f AS (SELECT {ITEMS} AS items, n0, n1 FROM c)
    SELECT array_to_string(items, ' & ') AS pattern, n0 + n1 AS support, round({measures.info_gain_sql(NS, ['t0', 't1'])}, 6) AS gain FROM f, ({TOT}) WHERE len(items) = 2 AND n0 + n1 >= s""")
def info_gain_pairs(spark, d):
    x = Data(spark, d)
    found = enumerate.levelwise(x.compact, 2, x.support(), 2).where(F.size("items") == 2)
    return found.select(joined().alias("pattern"), "support", F.round(measures.score("info_gain", NS, x.totals), 6).alias("gain"))


@query("bound_branches", f"SELECT item, round({bounds.extreme_high_sql('(n0 + n1)', 't1', 't0')}, 6) AS high, round({bounds.extreme_low_sql('(n0 + n1)', 't1', 't0')}, 6) AS low, n0 + n1 > t1 AS beyond_class FROM ({ITEM_COUNTS}), ({TOT})")
def bound_branches(spark, d):
    x = Data(spark, d)
    p, n = str(x.totals[1]), str(x.totals[0])
    return prefix_tree.item_counts(x.compact, 2).select("item", F.round(F.expr(bounds.extreme_high_sql("(n0 + n1)", p, n)), 6).alias("high"), F.round(F.expr(bounds.extreme_low_sql("(n0 + n1)", p, n)), 6).alias("low"), (F.col("n0") + F.col("n1") > x.totals[1]).alias("beyond_class"))


@query("bound_curve", f"""SELECT m, round({bounds.literal_sql('m', 't1', 't0')}, 6) AS literal, round({bounds.monotone_sql('m', 't1', 't0')}, 6) AS monotone
    FROM (SELECT t1, t0, unnest(range(1, t + 1)) AS m FROM ({TOT}))""")
def bound_curve(spark, d):
    """Both bounds over every size that a pattern of the table can have: from one row to all."""
    x = Data(spark, d)
    p, n = str(x.totals[1]), str(x.totals[0])
    sizes = spark.range(1, x.rows + 1).select(F.col("id").alias("m"))
    return sizes.select("m", F.round(F.expr(bounds.literal_sql("m", p, n)), 6).alias("literal"), F.round(F.expr(bounds.monotone_sql("m", p, n)), 6).alias("monotone"))


@query("iteration_bound", """SELECT l_returnflag AS flag, r AS rows, theta, delta, round(ln(r) / -ln(1 - theta / delta), 6) AS until_one, CAST(ceil(ln(delta * r) / -ln(1 - theta / delta)) + 1 AS BIGINT) AS until_none
    FROM (SELECT l_returnflag, count(*) AS r FROM lineitem GROUP BY 1), (VALUES (0.5e0, 1), (0.2e0, 1), (0.2e0, 2), (0.05e0, 3)) v(theta, delta)""")
def iteration_bounds(spark, d):
    """Iterations over the lines of each return flag, for some supports and coverages."""
    flags = W.run_sql(spark, d, "SELECT l_returnflag AS flag, count(*) AS n FROM lineitem GROUP BY l_returnflag", ("lineitem",)).collect()
    cases = [(f.flag, f.n, t, k) for f in flags for t, k in ((0.5, 1), (0.2, 1), (0.2, 2), (0.05, 3))]
    return spark.createDataFrame([(f, r, t, k, round(iteration_bound(r, t, k), 6), emptying_bound(r, t, k)) for f, r, t, k in cases], "flag string, rows long, theta double, delta int, until_one double, until_none long")


# -- search ---------------------------------------------------------------------------------------------
def _search_query(name: str, oracle: str, **options) -> None:
    @query(name, oracle)
    def run(spark, d):
        x = Data(spark, d)
        k = options.get("k", 1)
        rest = {o: v for o, v in options.items() if o != "k"}
        return x.frame(search.top_patterns(x.compact, 2, x.support(), k, totals=x.totals, **rest).found)


_search_query("best_pattern_lineitem", W.best_sql(W.W1))
_search_query("best_pattern_nobound", W.best_sql(W.W1), bound="none")
_search_query("best_pattern_monotone", W.best_sql(W.W1), bound="monotone")
_search_query("best_pattern_waves", W.best_sql(W.W1), strategy="waves")
_search_query("best_pattern_sharded", W.best_sql(W.W1), strategy="sharded")
_search_query("best_pattern_fisher", W.best_sql(W.W1, "fisher"), measure="fisher")
_search_query("best_pattern_chi2", W.best_sql(W.W1, "chi2"), measure="chi2")
_search_query("best_pattern_gini", W.best_sql(W.W1, "gini"), measure="gini")
_search_query("top_patterns", W.best_sql(W.W1, k=10), k=10)


@query("best_pattern_cube", W.best_sql(W.W1))
def best_pattern_cube(spark, d):
    x = Data(spark, d)
    cells = enumerate.cube(W.source(spark, d, W.W1), list(W.W1.attributes), "label", 2, x.support())
    scored = cells.withColumn("score", measures.score("info_gain", NS, x.totals)).where(F.round("score", 9) > 0)
    return scored.orderBy(-F.round("score", 9), -F.col("support"), F.size("items"), "items").limit(1).select(joined().alias("pattern"), "support", F.round("score", 6).alias("score"))


@query("best_pattern_seeded", W.best_sql(W.W1))
def best_pattern_seeded(spark, d):
    x = Data(spark, d)
    seed = search.seeded(x.compact, 2, x.support(), 0.2, strategy="local")
    return x.frame(search.top_patterns(x.compact, 2, x.support(), seed=seed, strategy="local", totals=x.totals).found)


# -- frequent sets and baselines ----------------------------------------------------------------------------
FREQUENT = W.best_sql(W.W1, k=0, out="pattern, n AS support").replace("WHERE round(score, 9) > 0", "")


@query("frequent_cube", FREQUENT)
def frequent_cube(spark, d):
    x = Data(spark, d)
    return enumerate.cube(W.source(spark, d, W.W1), list(W.W1.attributes), "label", 2, x.support()).select(joined().alias("pattern"), "support")


@query("frequent_levelwise", FREQUENT)
def frequent_levelwise(spark, d):
    x = Data(spark, d)
    return enumerate.levelwise(x.compact, 2, x.support()).select(joined().alias("pattern"), "support")


@query("frequent_fpgrowth", FREQUENT)
def frequent_fpgrowth(spark, d):
    x = Data(spark, d)
    return enumerate.fp_growth(x.tx, x.support(), x.rows).select(joined().alias("pattern"), "support")


@query("closed_patterns", f"""WITH f AS ({W.best_sql(W.W1, k=0, out="items, pattern, n").replace("WHERE round(score, 9) > 0", "")})
    SELECT pattern, n AS support FROM f WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.n = f.n AND len(g.items) > len(f.items) AND list_has_all(g.items, f.items))""")
def closed_patterns(spark, d):
    x = Data(spark, d)
    return enumerate.closed(enumerate.levelwise(x.compact, 2, x.support())).select(joined().alias("pattern"), "support")


@query("pattern_scores", W.best_sql(W.W1, k=0).replace("WHERE round(score, 9) > 0", ""))
def pattern_scores(spark, d):
    x = Data(spark, d)
    bare = enumerate.fp_growth(x.tx, x.support(), x.rows)  # without class counts, so that rows x patterns are met
    return enumerate.scored(bare, x.compact, 2, x.totals).select(joined().alias("pattern"), "support", F.round("score", 6).alias("score"))


@query("pattern_count_by_minsup", " UNION ALL ".join(f"SELECT {t}e0 AS theta, count(*) AS patterns FROM ({W.best_sql(W.W1, k=0, support=W.relative(t)).replace('WHERE round(score, 9) > 0', '')})" for t in (0.3, 0.2, 0.1, 0.05, 0.02)))
def pattern_count_by_minsup(spark, d):
    x = Data(spark, d)
    cells = enumerate.cube(W.source(spark, d, W.W1), list(W.W1.attributes), "label", 2, x.support(0.02))
    counts = cells.agg(*[F.count_if(F.col("support") >= x.support(t)).alias(str(i)) for i, t in enumerate_(THETAS)])
    return counts.select(F.explode(F.array(*[F.struct(F.lit(t).alias("theta"), F.col(str(i)).alias("patterns")) for i, t in enumerate_(THETAS)])).alias("x")).select("x.*")


THETAS = (0.3, 0.2, 0.1, 0.05, 0.02)
enumerate_ = builtins.enumerate

CELLS = W.best_sql(W.W1, k=0, out=f"{AT}, items, pattern, n, n0, n1, len, score").replace("WHERE round(score, 9) > 0", "")
HELD = " AND ".join(f"(f.{a} IS NULL OR r.{a} = f.{a})" for a in W.W1.attributes)


@query("row_best", f"""WITH f AS MATERIALIZED ({CELLS}), r AS (SELECT DISTINCT {AT} FROM ({SRC})),
    b AS (SELECT array_to_string(list_sort([{', '.join('r.' + a for a in W.W1.attributes)}]), ' & ') AS row, pattern, f.score, row_number() OVER (PARTITION BY {', '.join('r.' + a for a in W.W1.attributes)} ORDER BY round(f.score, 9) DESC, n DESC, len, f.items) AS k FROM r JOIN f ON {HELD})
    SELECT row, pattern, round(score, 6) AS score FROM b WHERE k = 1""")
def row_best_query(spark, d):
    x = Data(spark, d)
    scored = enumerate.scored(enumerate.levelwise(x.compact, 2, x.support()), x.compact, 2, x.totals)
    return row_best.row_best_patterns(x.compact, scored).select(joined().alias("row"), joined("pattern").alias("pattern"), F.round("score", 6).alias("score"))


@query("row_best_cost")
def row_best_cost(spark, d):
    x = Data(spark, d)
    _, ledger = row_best.timed(x.compact, lambda: enumerate.scored(enumerate.levelwise(x.compact, 2, x.support()), x.compact, 2, x.totals))
    return ledger.frame(spark)


RULES = f"""f AS MATERIALIZED ({CELLS}), r AS (SELECT DISTINCT {AT}, label AS own FROM ({SRC})),
    b AS (SELECT r.*, pattern, own AS class, CASE own WHEN 1 THEN n1 ELSE n0 END AS support, CASE own WHEN 1 THEN n1 ELSE n0 END / n AS confidence, len, f.items FROM r JOIN f ON {HELD} WHERE CASE own WHEN 1 THEN n1 ELSE n0 END > 0),
    k AS (SELECT *, row_number() OVER (PARTITION BY {AT}, own ORDER BY round(confidence, 9) DESC, support DESC, len, items) AS k FROM b),
    chosen AS (SELECT DISTINCT pattern, class, support, confidence FROM k WHERE k = 1)"""


def _instance_rules(x: Data) -> DataFrame:
    frequent = enumerate.levelwise(x.compact, 2, x.support())
    return instance_rules.fit(x.compact, frequent, 2)


@query("instance_rules", f"WITH {RULES} SELECT pattern, CAST(class AS INT) AS class, CAST(support AS BIGINT) AS support, round(confidence, 6) AS confidence FROM chosen")
def instance_rules_query(spark, d):
    return _instance_rules(Data(spark, d)).select(joined("pattern").alias("pattern"), "class", "support", F.round("confidence", 6).alias("confidence"))


@query("instance_rules_pruned", f"WITH {RULES} SELECT pattern, CAST(class AS INT) AS class, CAST(support AS BIGINT) AS support, round(confidence, 6) AS confidence FROM chosen")
def instance_rules_pruned(spark, d):
    """Mined and chosen at once, without the prefixes that can't improve a row."""
    x = Data(spark, d)
    return instance_rules.search(x.compact, 2, x.support())[0].select(joined("pattern").alias("pattern"), "class", "support", F.round("confidence", 6).alias("confidence"))


@query("instance_rule_predict", f"""WITH {RULES}, c AS (SELECT chosen.*, f.{", f.".join(W.W1.attributes)} FROM chosen JOIN f USING (pattern)),
    v AS (SELECT {', '.join('r.' + a for a in W.W1.attributes)}, f.class, round(sum(f.confidence), 9) AS vote FROM (SELECT DISTINCT {AT} FROM r) r JOIN c f ON {HELD} GROUP BY ALL),
    p AS (SELECT *, row_number() OVER (PARTITION BY {AT} ORDER BY vote DESC, class) AS k FROM v)
    SELECT array_to_string(list_sort([{AT}]), ' & ') AS row, CAST(class AS INT) AS prediction FROM p WHERE k = 1""")
def instance_rule_predict(spark, d):
    x = Data(spark, d)
    rows = x.compact.select(joined().alias("row"), "items", F.lit(0).alias("label"))
    return instance_rules.predict(rows, _instance_rules(x), 0, "row").select("row", "prediction")


@query("rule_confidence", f"SELECT pattern, n AS support, round(n1 / n, 6) AS confidence FROM ({CELLS})")
def rule_confidence(spark, d):
    x = Data(spark, d)
    return enumerate.levelwise(x.compact, 2, x.support()).select(joined().alias("pattern"), "support", F.round(F.col("n1") / F.col("support"), 6).alias("confidence"))


def _selected(spark: SparkSession, features: list) -> DataFrame:
    return spark.createDataFrame([(i, " & ".join(f.items), sum(f.counts), f.remaining) for i, f in enumerate_(features)], "pos int, pattern string, removed long, remaining long")


def _select_sql(most: int, closed: bool, correct: bool = True) -> str:
    """The batch selector as a recursion over the ranked patterns, with the rows that remain as a list of row numbers."""
    shadow = "WHERE NOT EXISTS (SELECT 1 FROM f0 g WHERE g.n = f.n AND g.len > f.len AND list_has_all(g.items, f.items))" if closed else ""
    return f"""WITH RECURSIVE f0 AS MATERIALIZED ({CELLS}), f AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY round(score, 9) DESC, n DESC, len, items) AS pos FROM f0 f {shadow}),
    r AS MATERIALIZED (SELECT row_number() OVER (ORDER BY {AT}) AS id, * FROM (SELECT {AT}, {COUNTS} FROM ({SRC}) GROUP BY {AT})),
    h AS MATERIALIZED (SELECT f.pos, list(r.id) AS ids FROM f JOIN r ON {HELD} GROUP BY f.pos),
    w AS MATERIALIZED (SELECT list(n0 ORDER BY id) AS w0, list(n1 ORDER BY id) AS w1 FROM r),
    run(pos, alive, took, removed) AS (
        SELECT 0::BIGINT, (SELECT list(id) FROM r), false, 0::BIGINT
        UNION ALL
        SELECT pos + 1, CASE WHEN ok THEN list_filter(alive, lambda x: NOT list_contains(ids, x)) ELSE alive END, ok, CASE WHEN ok THEN here0 + here1 ELSE 0 END FROM (
            SELECT *, CASE WHEN major = 1 THEN here1 ELSE here0 END > 0 AS ok FROM (
                SELECT run.pos, alive, ids, f.n1 > f.n0 AS m1, CASE WHEN f.n1 > f.n0 THEN 1 ELSE 0 END AS major,
                       coalesce(list_sum(list_transform(list_intersect(alive, ids), lambda x: w0[x])), 0)::BIGINT AS here0, coalesce(list_sum(list_transform(list_intersect(alive, ids), lambda x: w1[x])), 0)::BIGINT AS here1
                FROM run JOIN f ON f.pos = run.pos + 1 JOIN h ON h.pos = f.pos, w WHERE len(alive) > 0)))
    SELECT CAST(row_number() OVER (ORDER BY run.pos) - 1 AS INT) AS pos, pattern, removed, (SELECT coalesce(list_sum(list_transform(alive, lambda x: w0[x] + w1[x])), 0)::BIGINT FROM w) AS remaining
    FROM run JOIN f ON f.pos = run.pos WHERE took"""


@query("sequential_select", _select_sql(0, False))
def sequential_select(spark, d):
    x = Data(spark, d)
    scored = enumerate.scored(enumerate.levelwise(x.compact, 2, x.support()), x.compact, 2, x.totals)
    return _selected(spark, select.sequential_select(scored, x.compact, 2))


@query("two_step_features", _select_sql(0, True))
def two_step_features(spark, d):
    x = Data(spark, d)
    return _selected(spark, two_step.run(x.compact, 2, MinSup(W.W1.theta))[0])


@query("correct_cover", f"SELECT count(*) AS covered, greatest(sum(label), count(*) - sum(label))::BIGINT AS majority_rows, count(*) > 0 AS correct FROM ({SRC}) WHERE {HOLDS}")
def correct_cover(spark, d):
    return select.correct_cover(Data(spark, d).compact, PATTERN, 2)


# -- cover miner ------------------------------------------------------------------------------------------
WIDE = "pattern, n1, n0, t1 AS p_rem, t0 AS n_rem, round(score, 6) AS score"


def _cover_query(name: str, oracle_options: dict, min_sup: MinSup, iterations: int, **options) -> None:
    @query(name, W.cover_sql(W.W1, iterations, out=WIDE, **oracle_options))
    def run(spark, d):
        x = Data(spark, d)
        return cover.cover_mine(x.compact, 2, min_sup, max_iter=iterations, **options).frame(spark).drop("removed")

    @query(f"{name}_whole")
    def whole(spark, d):
        return cover.cover_mine(Data(spark, d).compact, 2, min_sup, **options).frame(spark).drop("removed")


_cover_query("cover_mine_lineitem", {}, MinSup(0.05), 6)
_cover_query("cover_mine_nobound", {}, MinSup(0.05), 4, bound="none")
_cover_query("cover_mine_waves", {}, MinSup(0.05), 2, strategy="waves")
_cover_query("cover_mine_delta2", {"delta": 2}, MinSup(0.05), 5, delta=2)
_cover_query("cover_mine_delta3", {"delta": 3}, MinSup(0.05), 5, delta=3)
_cover_query("cover_mine_relative", {"support": "greatest(1, CAST(ceil(0.1 * (SELECT t_initial FROM start) - 1e-9) AS BIGINT))"}, MinSup(0.1, "relative_initial"), 4)
_cover_query("cover_mine_absolute", {"support": "500"}, MinSup(500, "absolute"), 4)
_cover_query("cover_mine_fisher", {"measure": "fisher"}, MinSup(0.05), 3, measure="fisher")

CHAIN = W.cover_sql(W.W1, 3)


def _first_features(x: Data, n: int | None = 3, delta: int = 1) -> list:
    return cover.cover_mine(x.compact, 2, MinSup(W.W1.theta), delta, max_iter=n).features


CHAIN_ITEMS = W.cover_sql(W.W1, 3, out="items, pattern, n AS support, round(score, 6) AS score, len")
ROW_COUNTERS = f"""c AS MATERIALIZED ({CHAIN_ITEMS}), r AS (SELECT {AT}, list_sort([{AT}]) AS items, count(*) AS w FROM ({SRC}) GROUP BY {AT}),
    k AS (SELECT array_to_string(r.items, ' & ') AS row, any_value(r.w) AS w, count(c.pattern) AS cnt FROM r LEFT JOIN c ON list_has_all(r.items, c.items) GROUP BY r.items)"""


def _both(name: str, oracle: str, n: int):
    """``name`` over the first ``n`` features, as its SQL has them, and ``name_whole`` over all."""

    def put(f):
        query(name, oracle)(lambda spark, d: f(spark, d, n))
        query(f"{name}_whole")(lambda spark, d: f(spark, d, None))
        return f

    return put


@_both("coverage_counters", f"WITH {ROW_COUNTERS} SELECT row, CAST(cnt AS INT) AS cnt FROM k", 3)
def coverage_counters(spark, d, n):
    x = Data(spark, d)
    return coverage.counters(x.compact.withColumn("row", joined()), [f.items for f in _first_features(x, n)], "row").withColumnRenamed("tid", "row")


@_both("coverage_found", f"SELECT iter AS fid, pattern, score FROM ({CHAIN})", 3)
def coverage_found(spark, d, n):
    return coverage.found_table(spark, _first_features(Data(spark, d), n))


@_both("coverage_summary", f"WITH {ROW_COUNTERS} SELECT sum(w)::BIGINT AS rows, sum(CASE WHEN cnt >= 2 THEN w ELSE 0 END)::BIGINT AS satisfied, sum(CASE WHEN cnt >= 1 THEN w ELSE 0 END)::BIGINT AS covered, sum(CASE WHEN cnt = 0 THEN w ELSE 0 END)::BIGINT AS uncovered FROM k", 3)
def coverage_summary(spark, d, n):
    x = Data(spark, d)
    return coverage.summary(x.tx, [f.items for f in _first_features(x, n)], 2)


@_both("feature_lengths", f"SELECT CAST(len AS INT) AS len, count(*) AS features FROM ({CHAIN_ITEMS}) GROUP BY len", 3)
def feature_lengths(spark, d, n):
    rows = [(len(f.items),) for f in _first_features(Data(spark, d), n)]
    return spark.createDataFrame(rows, "len int").groupBy("len").agg(F.count(F.lit(1)).alias("features"))


@_both("size_reduction_curve", W.cover_sql(W.SPECS["w1"], 6, support=W.relative(0.2)), 6)
def size_reduction_curve(spark, d, n):
    x = Data(spark, d, W.SPECS["w1"])
    found = cover.cover_mine(x.compact, 2, MinSup(0.2), max_iter=n)
    return _cover_frame(spark, found)


def _cover_frame(spark: SparkSession, found: cover.Cover) -> DataFrame:
    return spark.createDataFrame([(f.iter, " & ".join(f.items), sum(f.counts), round(f.score, 6), f.remaining) for f in found.features], "iter int, pattern string, support long, score double, remaining long")


LEFT = f"SELECT * FROM ({SRC}) WHERE NOT ({HOLDS})"


@query("tree_shrink", f"""WITH p AS (SELECT label, {ITEMS} AS items FROM ({LEFT})), e AS (SELECT label, items, unnest(range(1, len(items) + 1)) AS depth FROM p)
    SELECT array_to_string(items[1:depth], ' & ') AS path, CAST(depth AS INT) AS depth, {COUNTS} FROM e GROUP BY ALL""")
def tree_shrink(spark, d):
    x = Data(spark, d)
    return prefix_tree.shrink_nodes(prefix_tree.nodes(x.compact, 2), x.compact, PATTERN, 2).select(joined("path").alias("path"), "depth", *NS)


@query("shrink_delta_counts", f"SELECT item, {COUNTS} FROM (SELECT label, unnest([{AT}]) AS item FROM ({LEFT})) GROUP BY item")
def shrink_delta_counts(spark, d):
    x = Data(spark, d)
    return prefix_tree.shrink_counts(prefix_tree.item_counts(x.compact, 2), x.compact, PATTERN, 2)


@_both("rescore_difference", f"""WITH c AS MATERIALIZED ({W.cover_sql(W.W1, 4, out="items, pattern, n AS support, round(score, 6) AS score")}),
    k AS (SELECT c.iter, {COUNTS} FROM c JOIN (SELECT list_sort([{AT}]) AS row, label FROM ({SRC})) r ON list_has_all(r.row, c.items) GROUP BY c.iter)
    SELECT c.iter, c.pattern, c.score AS on_remaining, round({measures.info_gain_sql(NS, ['t0', 't1'])}, 6) AS on_all FROM c JOIN k USING (iter), ({TOT})""", 4)
def rescore_difference(spark, d, n):
    x = Data(spark, d)
    features = _first_features(x, n)
    sums = [F.sum(F.when(coverage.covers(f.items), F.col(n)).otherwise(0)).alias(f"f{i}{n}") for i, f in enumerate_(features) for n in NS]
    row = x.compact.agg(*sums)
    parts = [F.struct(F.lit(i).alias("iter"), F.lit(" & ".join(f.items)).alias("pattern"), F.lit(round(f.score, 6)).alias("on_remaining"), F.round(measures.score("info_gain", [f"f{i}n0", f"f{i}n1"], x.totals), 6).alias("on_all")) for i, f in enumerate_(features)]
    return row.select(F.explode(F.array(*parts)).alias("x")).select("x.*")


@_both("feature_matrix", f"""WITH c AS MATERIALIZED ({CHAIN_ITEMS}), r AS (SELECT DISTINCT list_sort([{AT}]) AS items FROM ({SRC}))
    SELECT array_to_string(r.items, ' & ') AS row, """ + ", ".join(f"(SELECT CASE WHEN list_has_all(r.items, c.items) THEN 1 ELSE 0 END FROM c WHERE iter = {i})::INT AS f{i}" for i in range(3)) + " FROM r", 3)
def feature_matrix(spark, d, n):
    x = Data(spark, d)
    return x.compact.select(joined().alias("row"), *[coverage.covers(f.items).cast("int").alias(f"f{i}") for i, f in enumerate_(_first_features(x, n))])


KEY = "l_orderkey * 8 + l_linenumber"


@query("fold_assignment", f"SELECT CAST(({KEY}) * 2654435761 % 4294967296 % 5 AS INT) AS fold, count(*) AS rows FROM lineitem GROUP BY 1")
def fold_assignment(spark, d):
    rows = W.run_sql(spark, d, f"SELECT {KEY} AS tid FROM lineitem", ("lineitem",))
    return evaluate.folds_by_hash(rows).groupBy("fold").agg(F.count(F.lit(1)).alias("rows"))


@query("fold_by_rank", "SELECT toxic AS label, CAST(k % 5 AS INT) AS fold, count(*) AS rows FROM (SELECT toxic, row_number() OVER (PARTITION BY toxic ORDER BY doc_id) - 1 AS k FROM labels) GROUP BY ALL")
def fold_by_rank(spark, d):
    rows = W.run_sql(spark, d, "SELECT doc_id AS tid, toxic AS label FROM labels", ("labels",))
    return evaluate.folds_by_rank(rows).groupBy("label", "fold").agg(F.count(F.lit(1)).alias("rows"))


def _keyed(spark: SparkSession, d: str) -> DataFrame:
    wide = W.run_sql(spark, d, W.W1.text("sql", "spark").replace("SELECT", f"SELECT {KEY} AS tid,", 1), W.W1.tables)
    return evaluate.folds_by_hash(encode.itemize(wide, list(W.W1.attributes), tid="tid"))


@query("classify_predict")
def classify_predict(spark, d):
    from sparkcover.operators.model import PatternClassifier

    # every row has its fold, items and label; equal ones are learnt from and predicted as one with a weight
    tx, said = _keyed(spark, d).groupBy("fold", "items", "label").agg(F.count(F.lit(1)).alias("weight")), None
    tx = materialize(tx.withColumn("tid", joined()), "keyed")
    for i in range(5):
        model = PatternClassifier("cover").fit(tx.where(F.col("fold") != i))
        one = model.transform(tx.where(F.col("fold") == i))
        said = one if said is None else said.unionByName(one)
    return evaluate.confusion(said)


@query("confusion_matrix", f"""WITH {RULES}, c AS (SELECT chosen.*, f.{", f.".join(W.W1.attributes)} FROM chosen JOIN f USING (pattern)),
    v AS (SELECT {', '.join('r.' + a for a in W.W1.attributes)}, f.class, round(sum(f.confidence), 9) AS vote FROM (SELECT DISTINCT {AT} FROM r) r JOIN c f ON {HELD} GROUP BY ALL),
    p AS (SELECT *, row_number() OVER (PARTITION BY {AT} ORDER BY vote DESC, class) AS k FROM v)
    SELECT label, CAST(class AS INT) AS prediction, count(*) AS rows FROM ({SRC}) s JOIN p USING ({AT}) WHERE k = 1 GROUP BY ALL""")
def confusion_matrix(spark, d):
    x = Data(spark, d)
    by_row = x.compact.select(joined().alias("row"), "items", F.lit(0).alias("label"))
    said = instance_rules.predict(by_row, _instance_rules(x), evaluate.majority(x.tx), "row").select(F.col("row").alias("r"), "prediction")
    rows = x.compact.select(joined().alias("row"), F.explode(F.array(*[F.struct(F.lit(c).alias("label"), F.col(n).alias("w")) for c, n in enumerate_(NS)])).alias("x")).select("row", "x.*")
    return rows.join(said, F.col("row") == F.col("r")).groupBy("label", "prediction").agg(F.sum("w").alias("rows")).where("rows > 0")


# -- worked example ---------------------------------------------------------------------------------------
#: The eight rows of the worked example, with class 1 except for 500 and 600.
EXAMPLE = [(100, "abc", 1), (200, "abcd", 1), (300, "abc", 1), (400, "abd", 1), (500, "cd", 0), (600, "bc", 0), (700, "abc", 1), (800, "abc", 1)]
def example(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(t, list(i), c) for t, i, c in EXAMPLE], "tid int, items array<string>, label int")


#: The same jobs on given rows: orders, and with the customer as an item, so that few ids meet at a node.
ORDERS = W.Spec("example", ("orders",), theta=0.02, attributes=("a1", "a2", "a3"), sql="""SELECT o_orderkey AS tid, concat('st', o_orderstatus) AS a1, o_orderpriority AS a2, concat('y', CAST(year(o_orderdate) AS STRING)) AS a3,
    CASE WHEN o_totalprice > 250000 THEN 1 ELSE 0 END AS label FROM orders""")
BUYERS = W.Spec("example_ids", ("orders",), theta=0.02, attributes=("a1", "a2"), sql="""SELECT o_orderkey AS tid, concat('c', CAST(o_custkey AS STRING)) AS a1, concat('st', o_orderstatus) AS a2,
    CASE WHEN o_totalprice > 250000 THEN 1 ELSE 0 END AS label FROM orders""")


def _with_tid(spark: SparkSession, d: str, spec: W.Spec) -> DataFrame:
    return encode.itemize(W.source(spark, d, spec), list(spec.attributes), tid="tid")


def _set_sql(spec: W.Spec) -> str:
    return f"SELECT tid, list_sort(list_filter([{', '.join(spec.attributes)}], lambda x: x IS NOT NULL)) AS items FROM ({spec.text('sql', 'duck')})"


@query("example_search", W.best_sql(ORDERS, k=0, out="pattern, n AS support, round(score, 6) AS gain").replace("WHERE round(score, 9) > 0", ""))
def example_search(spark, d):
    x = Data(spark, d, ORDERS)
    found = enumerate.levelwise(x.compact, 2, x.support())
    return found.select(joined().alias("pattern"), "support", F.round(measures.score("info_gain", NS, x.totals), 6).alias("gain"))


@query("example_counters", f"""WITH c AS MATERIALIZED ({W.cover_sql(ORDERS, 2, delta=2, out="items, pattern")}), r AS ({_set_sql(ORDERS)})
    SELECT tid, CAST(count(c.pattern) AS INT) AS cnt FROM r LEFT JOIN c ON list_has_all(r.items, c.items) GROUP BY tid""")
def example_counters(spark, d):
    found = cover.cover_mine(Data(spark, d, ORDERS).compact, 2, MinSup(ORDERS.theta), delta=2, max_iter=2)
    return coverage.counters(_with_tid(spark, d, ORDERS), found.patterns())


IDS = "SELECT array_to_string(items, ' & ') AS path, array_to_string(list_sort(list(tid)), ',') AS ids FROM"


def _ids(tx: DataFrame) -> DataFrame:
    return prefix_tree.with_ids(tx).select(joined("path").alias("path"), F.array_join(F.transform("tids", lambda t: t.cast("string")), ",").alias("ids"))


@query("example_tree_ids", f"{IDS} ({_set_sql(BUYERS)}) GROUP BY items")
def example_tree_ids(spark, d):
    """Row ids at the terminal node of each path."""
    return _ids(_with_tid(spark, d, BUYERS))


@query("example_tree_ids_left", f"WITH b AS MATERIALIZED ({W.best_sql(BUYERS, out='items AS first')}) {IDS} ({_set_sql(BUYERS)}), b WHERE NOT list_has_all(items, first) GROUP BY items")
def example_tree_ids_left(spark, d):
    """The same after the first feature took its rows away."""
    first = cover.cover_mine(Data(spark, d, BUYERS).compact, 2, MinSup(BUYERS.theta), max_iter=1).patterns()
    return _ids(coverage.remaining(_with_tid(spark, d, BUYERS), first))


# -- the data sets ----------------------------------------------------------------------------------------
def _data_set_queries(spec: W.Spec) -> None:
    k = spec.classes
    ns = encode.class_columns(k)

    @query(f"{spec.name}_items", W.best_sql(spec, k=0).replace("WHERE round(score, 9) > 0", "WHERE len = 1"))
    def items(spark, d):
        x = Data(spark, d, spec)
        found = encode.dictionary(x.tx, k, x.support())
        return found.select(F.col("item").alias("pattern"), "support", F.round(measures.score("info_gain", ns, x.totals), 6).alias("score"))

    @query(f"{spec.name}_best", W.best_sql(spec))
    def best(spark, d):
        x = Data(spark, d, spec)
        s = x.support()
        return x.frame(search.top_patterns(x.every_row(), k, s, totals=x.totals, max_len=spec.max_len).found)

    if spec.max_len is not None and spec.whole:  # the SQL above lists pairs at most; no SQL lists sets of every length
        @query(f"{spec.name}_best_whole")
        def best_whole(spark, d):
            x = Data(spark, d, spec)
            s = x.support()
            return x.frame(search.top_patterns(x.every_row(), k, s, totals=x.totals).found)

    @query(f"{spec.name}_cover", W.cover_sql(spec))
    def mine(spark, d):
        x = Data(spark, d, spec)
        # support is relative to the rows that remain; items that can become frequent later must be kept
        found = cover.cover_mine(x.every_row(), k, MinSup(spec.theta), max_len=spec.max_len, max_iter=spec.iterations)
        return _cover_frame(spark, found)

    if spec.whole:
        @query(f"{spec.name}_cover_whole")
        def mine_whole(spark, d):
            x = Data(spark, d, spec)
            return _cover_frame(spark, cover.cover_mine(x.every_row(), k, MinSup(spec.theta)))


for _spec in W.SPECS.values():
    _data_set_queries(_spec)


def queries() -> dict:
    from sparkcover.plans import relational
    from sparkcover.streaming import events

    return {**QUERIES, **relational.QUERIES, **events.QUERIES}


def oracle_sql() -> dict[str, str]:
    from sparkcover.plans import relational
    from sparkcover.streaming import events

    return {**ORACLES, **relational.ORACLES, **events.ORACLES}
