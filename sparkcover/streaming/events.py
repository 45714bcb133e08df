"""Streams of events: windows, joins, deduplication, stateful coverage counters, re-mining per batch.

Each query reads the event table as a file stream, runs it to its end (``availableNow``) into a Parquet sink with a
checkpoint in the shared folder, and returns the sink: so results are the same after a restart.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from sparkcover.runtime import scratch_path, ship, table

QUERIES, ORACLES = {}, {}


def st(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[f"st_{name}"] = f
        if oracle is not None:
            ORACLES[f"st_{name}"] = oracle
        return f

    return put


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events with ``ts`` as a timestamp, since watermarks don't take timestamps without zone."""
    ship(spark)
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what there is and return what it wrote."""
    path = scratch_path(df.sparkSession, "stream")
    q = df.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{path}/checkpoint").option("path", f"{path}/out").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/out")


def drain_complete(df: DataFrame) -> DataFrame:
    """As ``drain`` for results that change: each batch replaces the result."""
    path = scratch_path(df.sparkSession, "stream")
    put = lambda batch, _: batch.write.mode("overwrite").parquet(f"{path}/out")
    df.writeStream.outputMode("complete").option("checkpointLocation", f"{path}/checkpoint").foreachBatch(put).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/out")


def N():
    return F.count(F.lit(1)).alias("n")


@st("tumbling", "SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts)) AS BIGINT) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling(spark, d):
    w = stream(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(N())
    return drain_complete(w.select(F.unix_timestamp("w.start").alias("start"), "event_type", "n"))


@st("sliding", "SELECT CAST(epoch(b - i * INTERVAL 12 HOUR) AS BIGINT) AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 12 HOUR, ts) AS b, unnest([0, 1]) AS i FROM events) GROUP BY 1")
def sliding(spark, d):
    w = stream(spark, d).groupBy(F.window("ts", "1 day", "12 hours").alias("w")).agg(N())
    return drain_complete(w.select(F.unix_timestamp("w.start").alias("start"), "n"))


@st("session", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
    s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(DISTINCT k) AS sessions, count(*) AS n FROM s GROUP BY 1""")
def session(spark, d):
    w = stream(spark, d).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(N())
    return drain_complete(w.select("user_id", "n")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


@st("dedup", "SELECT DISTINCT event_id FROM events")
def dedup(spark, d):
    """The stream met twice: each id is passed on once."""
    both = stream(spark, d).unionByName(stream(spark, d))
    return drain(both.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


@st("stream_static", "SELECT e.event_id, CASE WHEN e.event_type = 'purchase' THEN 1 ELSE 0 END + CASE WHEN e.value > 50 THEN 1 ELSE 0 END AS matched, c.c_mktsegment FROM events e JOIN customer c ON e.user_id = c.c_custkey")
def stream_static(spark, d):
    """Events scored with two fixed features and joined with a static table."""
    e = stream(spark, d).select("event_id", "user_id", ((F.col("event_type") == "purchase").cast("int") + (F.col("value") > 50).cast("int")).alias("matched"))
    return drain(e.join(table(spark, d, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "matched", "c_mktsegment"))


@st("stream_stream", "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 2 HOUR")
def stream_stream(spark, d):
    c = stream(spark, d).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("ts").alias("t0")).withWatermark("t0", "1 hour")
    p = stream(spark, d).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    return drain(c.join(p, (F.col("u") == F.col("user_id")) & (F.col("t1") >= F.col("t0")) & (F.col("t1") <= F.col("t0") + F.expr("INTERVAL 2 HOURS"))).select("click_id", "purchase_id"))


@st("stateful_counters", "SELECT user_id, sum(CASE WHEN event_type = 'error' THEN 1 ELSE 0 END + CASE WHEN value > 50 THEN 1 ELSE 0 END)::BIGINT AS cnt FROM events GROUP BY 1")
def stateful_counters(spark, d):
    """Coverage counter per user, kept as state; the largest value of each user is its last."""

    def count(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        total = state.get[0] if state.exists else 0
        for p in parts:
            total += int((p.event_type == "error").sum() + (p.value > 50).sum())
        state.update((total,))
        yield pd.DataFrame({"user_id": [key[0]], "cnt": [total]})

    out = stream(spark, d).select("user_id", "event_type", "value").groupBy("user_id").applyInPandasWithState(count, "user_id long, cnt long", "total long", "append", GroupStateTimeout.NoTimeout)
    return drain(out).groupBy("user_id").agg(F.max("cnt").alias("cnt"))


@st("late_rows")
def late_rows(spark, d):
    """Rows kept and dropped by a watermark when the first half of the days comes after the second: (batch, n)."""
    path = scratch_path(spark, "late")
    e = table(spark, d, "events")
    mid = e.agg(F.percentile(F.unix_seconds(F.col("ts").cast("timestamp")), 0.5)).first()[0]
    e.where(F.unix_seconds(F.col("ts").cast("timestamp")) >= mid).coalesce(1).write.parquet(f"{path}/in/a")
    seen = []

    def note(batch: DataFrame, i: int) -> None:
        seen.append((i, batch.count()))

    def once() -> dict:
        s = spark.readStream.schema(e.schema).parquet(f"{path}/in/*").withColumn("ts", F.col("ts").cast("timestamp"))
        q = s.withWatermark("ts", "1 minute").groupBy(F.window("ts", "1 hour")).agg(N()).writeStream.outputMode("update").option("checkpointLocation", f"{path}/checkpoint").foreachBatch(note).trigger(availableNow=True).start()
        q.awaitTermination()
        return sum(o.get("numRowsDroppedByWatermark", 0) for p in q.recentProgress for o in map(dict, p["stateOperators"]))

    first = once()
    e.where(F.unix_seconds(F.col("ts").cast("timestamp")) < mid).coalesce(1).write.parquet(f"{path}/in/b")
    return spark.createDataFrame([("early", int(first)), ("late", int(once()))], "part string, dropped long")


@st("remine")
def remine(spark, d):
    """The best pattern of each batch of user days: drift of the first feature."""
    from sparkcover.operators import encode, search

    found: list = []

    def mine(batch: DataFrame, i: int) -> None:
        day = F.to_date("ts")
        sets = batch.groupBy("user_id", day.alias("day")).agg(F.array_sort(F.collect_set(F.when(F.col("event_type") != "purchase", F.col("event_type")))).alias("items"), F.max((F.col("event_type") == "purchase").cast("int")).alias("label"))
        compacted = encode.compact(sets, 2)
        totals = encode.class_totals(compacted, 2)
        best = search.best_pattern(compacted, 2, max(1, sum(totals) // 20), strategy="local", totals=totals).best
        found.append((i, " & ".join(best.items) if best else None, sum(totals)))

    path = scratch_path(spark, "remine")
    stream(spark, d).writeStream.option("checkpointLocation", path).foreachBatch(mine).trigger(availableNow=True).start().awaitTermination()
    return spark.createDataFrame(found, "batch int, pattern string, rows long")
