"""Structured Streaming operators over the event trace; each query reads the stream to its end and returns the result table."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.sources.store import shared_folder


def events(s: SparkSession, d: str) -> DataFrame:
    """The event file as a stream; a watermark needs a timestamp with zone."""
    path = f"{d}/events.parquet"
    stream = s.readStream.schema(s.read.parquet(path).schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Runs the stream over what is there and gives the sink's table."""
    name = f"sink_{uuid.uuid4().hex}"
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", shared_folder(df.sparkSession, "stream")).trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.table(name)


def drained_to_files(df: DataFrame, last: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Runs the stream over what is there in complete mode; ``last`` of its table is written by the executors at every batch.

    For tables that grow with the trace: nothing of them passes the driver.
    """
    folder = shared_folder(df.sparkSession, "stream")
    query = df.writeStream.foreachBatch(lambda batch, _: last(batch).write.mode("overwrite").parquet(f"{folder}/out")).outputMode("complete").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.read.parquet(f"{folder}/out")


def late_counts(s: SparkSession, d: str, chunks: int = 4) -> DataFrame:
    """Daily counts of a trace that arrives by hash in several parts, each far behind its watermark but for the first.

    Rows later than the watermark are dropped and counted; kept and dropped rows make up the trace.
    """
    folder = shared_folder(s, "stream")
    part = F.pmod(F.xxhash64("event_id"), F.lit(chunks))
    trace = s.read.parquet(f"{d}/events.parquet")
    for k in range(chunks):
        trace.filter(part == k).coalesce(1).write.parquet(f"{folder}/in/{k}")
    stream = s.readStream.schema(trace.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{folder}/in")
    days = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    name = f"sink_{uuid.uuid4().hex}"
    query = days.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    late = sum(x["numRowsDroppedByWatermark"] for p in query.recentProgress for x in p["stateOperators"])
    closed = s.table(name).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("closed"))
    return closed.select("closed", F.lit(late).cast("long").alias("dropped_groups"), F.lit(trace.count()).alias("events"))


def continuous_selection(s: SparkSession, d: str, alpha: float = 0.9, chunks: int = 6) -> DataFrame:
    """Which of the events' three cost models is cheapest, judged after every micro-batch of the arriving trace.

    A batch adds its counts, sums and cross products to a small state (exact decimals); the choice, its probability and
    whether it holds are reported batch by batch.  The arrivals are dealt by hash, so what has arrived is a random sample.
    """
    from bestpick.functions import prob
    from bestpick.sources.populations import NAMES, population

    folder, rows = shared_folder(s, "stream"), population(s, d, "events")
    size = rows.count()
    for k in range(chunks):
        rows.filter(F.pmod(F.xxhash64("id"), F.lit(chunks)) == k).coalesce(1).write.parquet(f"{folder}/in/{k}")
    state, out = {"n": 0, **{c: 0 for c in NAMES}, **{(a, b): 0 for a in NAMES for b in NAMES if a < b}}, []

    def step(batch: DataFrame, number: int) -> None:
        big = "decimal(38,0)"
        got = batch.agg(F.count(F.lit(1)), *(F.sum(F.col(c).cast(big)) for c in NAMES), *(F.sum(((F.col(a) - F.col(b)) * (F.col(a) - F.col(b))).cast(big)) for a in NAMES for b in NAMES if a < b)).first()
        for key, value in zip(state, got, strict=True):
            state[key] += int(value or 0)
        n, best = state["n"], min(NAMES, key=lambda c: state[c])
        pairs = []
        for c in NAMES:
            if c != best and n > 1:
                gap, square = state[c] - state[best], state[min(c, best), max(c, best)]
                var = max(0, n * square - gap * gap) / (n * (n - 1)) * size * size * (1 / n - 1 / size)
                pairs.append(prob.pair_value(gap / n * size, var**0.5, exhausted=n >= size))
        out.append((number, n, best, round(prob.union_bound(pairs)[0], 6)))

    stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{folder}/in")
    query = stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return s.createDataFrame(out, "batch long, n long, chosen string, prcs double").withColumn("holds", F.col("prcs") > alpha)


def tumbling(s: SparkSession, d: str) -> DataFrame:
    counts = events(s, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(counts, "complete").select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def sliding(s: SparkSession, d: str) -> DataFrame:
    counts = events(s, d).groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(counts, "complete").select(F.date_format("w.start", "yyyy-MM-dd HH").alias("hour"), "n")


def sessions(s: SparkSession, d: str) -> DataFrame:
    found = events(s, d).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained_to_files(found, lambda all_: all_.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest")))


def distinct_statements(s: SparkSession, d: str) -> DataFrame:
    once = events(s, d).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")
    return drained(once, "append")


def template_moments(s: SparkSession, d: str) -> DataFrame:
    """Stateful count, sum and sum of squares by template, in integer cents."""
    schema = "event_type string, n long, s1 long, s2 long"

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, s1, s2 = state.get if state.exists else (0, 0, 0)
        for rows in batches:
            c = rows["cents"].astype("int64")
            n, s1, s2 = n + len(c), s1 + int(c.sum()), s2 + int((c * c).sum())
        state.update((n, s1, s2))
        yield pd.DataFrame([(key[0], n, s1, s2)], columns=["event_type", "n", "s1", "s2"])

    cents = events(s, d).select("event_type", F.floor(F.col("value") * 100).cast("long").alias("cents"))
    out = cents.groupBy("event_type").applyInPandasWithState(update, schema, "n long, s1 long, s2 long", "update", "NoTimeout")
    got = drained(out, "update")
    return got.groupBy("event_type").agg(F.max_by(F.struct("n", "s1", "s2"), "n").alias("x")).select("event_type", "x.*")


def with_names(s: SparkSession, d: str) -> DataFrame:
    """Stream-static join: buyers by market segment."""
    buyers = events(s, d).filter("event_type = 'purchase'").join(s.read.parquet(f"{d}/customer.parquet"), F.col("user_id") == F.col("c_custkey"))
    return drained(buyers.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete")


def viewed_then_bought(s: SparkSession, d: str) -> DataFrame:
    """Stream-stream interval join with watermarks on both sides."""
    views = events(s, d).filter("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("ts").alias("seen"), F.col("event_id").alias("view_id")).withWatermark("seen", "40 days")
    buys = events(s, d).filter("event_type = 'purchase'").select("user_id", "ts", "event_id").withWatermark("ts", "40 days")
    return drained(buys.join(views, F.expr("user_id = viewer and seen <= ts and seen > ts - interval 2 hours")).select("event_id", "view_id"), "append")


def reservoir(s: SparkSession, d: str) -> DataFrame:
    """Bounded sample of the trace by hash threshold: a filter, no state."""
    return drained(events(s, d).filter(F.md5(F.concat(F.lit("42:"), F.col("event_id").cast("string"))) < "08").select("event_id"), "append")


def register(add) -> None:
    add("st_late", late_counts)
    add("st_selection", continuous_selection)
    add("st_tumbling", tumbling, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
    add("st_sliding", sliding, "SELECT strftime(date_trunc('hour', ts) - k * INTERVAL 1 HOUR, '%Y-%m-%d %H') AS hour, count(*) AS n FROM events, range(6) t(k) GROUP BY 1")
    add("st_sessions", sessions, "WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTES THEN 1 ELSE 0 END AS cut FROM events), h AS (SELECT user_id, sum(cut) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g), c AS (SELECT user_id, k, count(*) AS n FROM h GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY 1")
    add("st_distinct", distinct_statements, "SELECT DISTINCT user_id, event_type FROM events")
    add("st_moments", template_moments, "SELECT event_type, count(*) AS n, sum(floor(value * 100)::BIGINT)::BIGINT AS s1, sum(floor(value * 100)::BIGINT * floor(value * 100)::BIGINT)::BIGINT AS s2 FROM events GROUP BY 1")
    add("st_stream_static", with_names, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey WHERE event_type = 'purchase' GROUP BY 1")
    add("st_interval_join", viewed_then_bought, "SELECT p.event_id, v.event_id AS view_id FROM events p JOIN events v ON p.user_id = v.user_id AND v.ts <= p.ts AND v.ts > p.ts - INTERVAL 2 HOURS WHERE p.event_type = 'purchase' AND v.event_type = 'view'")
    add("st_reservoir", reservoir, "SELECT event_id FROM events WHERE md5('42:' || event_id) < '08'")
