"""Scores of a 0/1 pattern against class labels, from counts alone.

Each measure has one text form, an SQL expression that Spark and DuckDB both evaluate, and one
numpy form for tasks that search in memory. ``ns`` are the rows per class that hold the pattern and
``ts`` all rows per class. Logarithms are base 2; guards keep ANSI mode from failing on empty classes.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

MEASURES = ("info_gain", "fisher", "chi2", "gini")
#: A feature without variance inside the classes: the Fisher score's value in place of infinity.
FISHER_CAP = 1e12


def _d(x: str) -> str:
    return f"CAST({x} AS DOUBLE)"


def _sum(xs: list[str]) -> str:
    return "(" + " + ".join(_d(x) for x in xs) + ")"


def _plogp(x: str, total: str) -> str:
    """-(x/total) log2(x/total), and 0 where either is not positive."""
    return f"(CASE WHEN {_d(x)} > 0 AND {total} > 0 THEN -({_d(x)} / {total}) * log2({_d(x)} / {total}) ELSE 0e0 END)"


def entropy_sql(xs: list[str]) -> str:
    return "(" + " + ".join(_plogp(x, _sum(xs)) for x in xs) + ")"


def _rest(ns: list[str], ts: list[str]) -> list[str]:
    return [f"(({t}) - ({n}))" for n, t in zip(ns, ts)]


def conditional_entropy_sql(ns: list[str], ts: list[str]) -> str:
    n, t, r = _sum(ns), _sum(ts), _sum(_rest(ns, ts))
    return f"(CASE WHEN {t} > 0 THEN ({n} * {entropy_sql(ns)} + {r} * {entropy_sql(_rest(ns, ts))}) / {t} ELSE 0e0 END)"


def info_gain_sql(ns: list[str], ts: list[str]) -> str:
    return f"({entropy_sql(ts)} - {conditional_entropy_sql(ns, ts)})"


def fisher_sql(ns: list[str], ts: list[str]) -> str:
    """Variance of the feature's class means over its variance inside the classes."""
    mean = f"(CASE WHEN {_sum(ts)} > 0 THEN {_sum(ns)} / {_sum(ts)} ELSE 0e0 END)"
    between = " + ".join(f"(CASE WHEN {_d(t)} > 0 THEN {_d(t)} * power({_d(n)} / {_d(t)} - {mean}, 2) ELSE 0e0 END)" for n, t in zip(ns, ts))
    within = " + ".join(f"(CASE WHEN {_d(t)} > 0 THEN {_d(n)} * (1 - {_d(n)} / {_d(t)}) ELSE 0e0 END)" for n, t in zip(ns, ts))
    return f"(CASE WHEN ({within}) > 1e-12 THEN least({FISHER_CAP}, ({between}) / ({within})) WHEN ({between}) > 1e-12 THEN {FISHER_CAP} ELSE 0e0 END)"


def chi2_sql(ns: list[str], ts: list[str]) -> str:
    n, t, r = _sum(ns), _sum(ts), _sum(_rest(ns, ts))
    parts = []
    for xs, side in ((ns, n), (_rest(ns, ts), r)):
        for x, c in zip(xs, ts):
            e = f"({side} * {_d(c)} / {t})"
            parts.append(f"(CASE WHEN {t} > 0 AND {side} > 0 AND {_d(c)} > 0 THEN power({_d(x)} - {e}, 2) / {e} ELSE 0e0 END)")
    return "(" + " + ".join(parts) + ")"


def _impurity(xs: list[str]) -> str:
    s = _sum(xs)
    return f"(CASE WHEN {s} > 0 THEN 1 - " + " - ".join(f"power({_d(x)} / {s}, 2)" for x in xs) + " ELSE 0e0 END)"


def gini_sql(ns: list[str], ts: list[str]) -> str:
    n, t, r = _sum(ns), _sum(ts), _sum(_rest(ns, ts))
    return f"({_impurity(ts)} - (CASE WHEN {t} > 0 THEN ({n} * {_impurity(ns)} + {r} * {_impurity(_rest(ns, ts))}) / {t} ELSE 0e0 END))"


def score_sql(measure: str, ns: list[str], ts: list[str]) -> str:
    return {"info_gain": info_gain_sql, "fisher": fisher_sql, "chi2": chi2_sql, "gini": gini_sql}[measure](ns, ts)


def score(measure: str, ns: list[str], ts: list[int | str]) -> Column:
    """Column form; ``ts`` may be literals."""
    return F.expr(score_sql(measure, ns, [str(t) for t in ts]))


# -- numpy ------------------------------------------------------------------------------------------
def _entropy(x: np.ndarray) -> np.ndarray:
    total = x.sum(-1, keepdims=True)
    with np.errstate(divide="ignore", invalid="ignore"):
        p = np.where(total > 0, x / total, 0.0)
        return np.where(p > 0, -p * np.log2(p), 0.0).sum(-1)


def scores(measure: str, n: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Scores of many patterns: ``n`` is patterns x classes, ``t`` classes; for information gain also patterns x classes."""
    n, t = np.asarray(n, float), np.asarray(t, float)
    if t.ndim == 2 and measure == "info_gain":
        size, total, r = n.sum(-1), t.sum(-1), t - n
        with np.errstate(divide="ignore", invalid="ignore"):
            rest = np.where(total > 0, (size * _entropy(n) + (total - size) * _entropy(r)) / total, 0.0)
        return _entropy(t) - rest
    size, total, r = n.sum(-1), t.sum(), t - n
    if total <= 0:
        return np.zeros(n.shape[:-1])
    with np.errstate(divide="ignore", invalid="ignore"):
        if measure == "info_gain":
            return _entropy(t) - (size * _entropy(n) + (total - size) * _entropy(r)) / total
        if measure == "gini":
            impurity = lambda x: np.where(x.sum(-1) > 0, 1 - (np.nan_to_num(x / x.sum(-1, keepdims=True)) ** 2).sum(-1), 0.0)
            return impurity(t) - (size * impurity(n) + (total - size) * impurity(r)) / total
        if measure == "fisher":
            share = np.nan_to_num(n / t)
            between = (t * (share - (size / total)[..., None]) ** 2 * (t > 0)).sum(-1)
            within = (n * (1 - share) * (t > 0)).sum(-1)
            return np.where(within > 1e-12, np.minimum(FISHER_CAP, between / np.maximum(within, 1e-300)), np.where(between > 1e-12, FISHER_CAP, 0.0))
        out = np.zeros(n.shape[:-1])
        for x, side in ((n, size), (r, total - size)):
            e = side[..., None] * t / total
            out = out + np.where(e > 0, (x - e) ** 2 / e, 0.0).sum(-1)
        return out
