"""Two-step baseline: mine every frequent (closed) set, score all, then select in sequence."""

from __future__ import annotations

from pyspark.sql import DataFrame

from sparkcover.operators import encode, enumerate, select
from sparkcover.operators.costs import Ledger
from sparkcover.runtime import materialize


def run(compacted: DataFrame, classes: int, min_sup: encode.MinSup, closed: bool = True, max_len: int | None = None, rescore: str = "initial", measure: str = "info_gain") -> tuple[list, int, Ledger]:
    """(features, number of mined patterns, ledger)."""
    ledger = Ledger("two_step")
    totals = encode.class_totals(compacted, classes)
    least = min_sup.rows(sum(totals), sum(totals))
    with ledger.phase("mine") as facts:
        frequent = enumerate.levelwise(compacted, classes, least, max_len)
        if closed:
            frequent = enumerate.closed(frequent)
        scored = materialize(enumerate.scored(frequent, compacted, classes, totals, measure), "two-step")
        facts["scored"] = mined = scored.count()
    with ledger.phase("select"):
        features = select.sequential_select(scored, compacted, classes, rescore, measure=measure)
    return features, mined, ledger
