"""The scores as SQL functions of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession

from sparkcover.functions import bounds, measures


def register(spark: SparkSession) -> None:
    """Two-class ``sc_info_gain(n1, n0, p, n)``, ``sc_fisher``, ``sc_chi2``, ``sc_gini``, ``sc_bound`` and ``sc_covers(items, pattern)``."""
    for name in measures.MEASURES:
        body = measures.score_sql(name, ["n1", "n0"], ["p", "n"])
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sc_{name}(n1 BIGINT, n0 BIGINT, p BIGINT, n BIGINT) RETURNS DOUBLE RETURN {body}")
    body = bounds.class_vertex_sql(["n1", "n0"], ["p", "n"], "s")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sc_bound(n1 BIGINT, n0 BIGINT, p BIGINT, n BIGINT, s BIGINT) RETURNS DOUBLE RETURN {body}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sc_covers(items ARRAY<STRING>, pattern ARRAY<STRING>) RETURNS BOOLEAN RETURN size(array_except(pattern, items)) = 0")
