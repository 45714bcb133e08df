"""Upper bounds of a score below a prefix of the search.

``literal``       the best of the two feasible purity extremes at exactly the size of the conditional
                  database. Not safe: smaller sub-patterns may score more. Kept to compare with.
``monotone``      the best pure part of any size up to that size; safe.
``class_vertex``  the best vertex of what sub-patterns with at least the minimum support may hold of the
                  prefix's own class counts; safe for any score that is convex in the counts, and tighter.
Texts are SQL for Spark and DuckDB alike, as in ``measures``.
"""

from __future__ import annotations

from itertools import product

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from sparkcover.functions import measures

BOUNDS = ("none", "literal", "monotone", "class_vertex")


def extreme_high_sql(m: str, p: str, n: str, measure: str = "info_gain") -> str:
    """Score of ``m`` rows with as many of the first class as there can be."""
    top = f"least({m}, {p})"
    return measures.score_sql(measure, [top, f"(({m}) - {top})"], [p, n])


def extreme_low_sql(m: str, p: str, n: str, measure: str = "info_gain") -> str:
    """Score of ``m`` rows with as few of the first class as there can be."""
    top = f"least({m}, {n})"
    return measures.score_sql(measure, [f"(({m}) - {top})", top], [p, n])


def literal_sql(m: str, p: str, n: str, measure: str = "info_gain") -> str:
    return f"greatest({extreme_high_sql(m, p, n, measure)}, {extreme_low_sql(m, p, n, measure)})"


def monotone_sql(m: str, p: str, n: str, measure: str = "info_gain") -> str:
    one = measures.score_sql(measure, [f"least({m}, {p})", "0"], [p, n])
    other = measures.score_sql(measure, ["0", f"least({m}, {n})"], [p, n])
    return f"greatest({one}, {other})"


def class_vertex_sql(ns: list[str], ts: list[str], s: str = "1", measure: str = "info_gain") -> str:
    """For two classes tightened by the minimum support ``s``; for more, all class subsets."""
    if len(ns) == 2:
        a, b = ns
        one = measures.score_sql(measure, [a, f"least({b}, greatest(0, ({s}) - ({a})))"], ts)
        other = measures.score_sql(measure, [f"least({a}, greatest(0, ({s}) - ({b})))", b], ts)
        return f"greatest({one}, {other})"
    parts = [measures.score_sql(measure, [x if k else "0" for x, k in zip(ns, keep)], ts) for keep in product((0, 1), repeat=len(ns)) if any(keep)]
    return f"greatest({', '.join(parts)})"


def bound(kind: str, ns: list[str], ts: list[int | str], s: int, measure: str = "info_gain") -> Column:
    """Column form over count columns."""
    ts = [str(t) for t in ts]
    if kind == "none":
        return F.lit(float("inf"))
    if kind == "class_vertex":
        return F.expr(class_vertex_sql(ns, ts, str(s), measure))
    if len(ns) != 2:
        raise ValueError(f"the bound {kind} is for two classes")
    size = "(" + " + ".join(ns) + ")"
    return F.expr({"literal": literal_sql, "monotone": monotone_sql}[kind](size, ts[0], ts[1], measure))


def bounds(kind: str, n: np.ndarray, t: np.ndarray, s: int, measure: str = "info_gain", low: np.ndarray | None = None) -> np.ndarray:
    """Numpy form: ``n`` is prefixes x classes. ``low`` are rows that no extension leaves out, for ``class_vertex``: then its box ends there, not at 0."""
    n, t = np.asarray(n, float), np.asarray(t, float)
    low = np.zeros_like(n) if low is None else np.broadcast_to(np.asarray(low, float), n.shape)
    score = lambda *xs: measures.scores(measure, np.stack(xs, -1), t)
    if kind == "none":
        return np.full(n.shape[:-1], np.inf)
    if kind == "class_vertex":
        if n.shape[-1] == 2:
            a, b = n[..., 0], n[..., 1]
            return np.maximum(score(a, np.minimum(b, np.maximum(low[..., 1], s - a))), score(np.minimum(a, np.maximum(low[..., 0], s - b)), b))
        return np.max([measures.scores(measure, np.where(np.array(keep, bool), n, low), t) for keep in product((0, 1), repeat=n.shape[-1]) if any(keep)], axis=0)
    if n.shape[-1] != 2:
        raise ValueError(f"the bound {kind} is for two classes")
    m, zero = n.sum(-1), np.zeros(n.shape[:-1])
    p, q = np.minimum(m, t[0]), np.minimum(m, t[1])
    if kind == "literal":
        return np.maximum(score(p, m - p), score(m - q, q))
    return np.maximum(score(p, zero), score(zero, q))
