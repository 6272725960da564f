"""Spans and searches over streams: events replayed by Structured Streaming.

Every query runs with ``availableNow`` into Parquet in the shared folder and returns what
was written, so it equals its batch form.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.backbone import path
from ..plans.shared import new_path
from ..sources.datasets import relation, relation_sql

EVENTS = "event_id long, user_id long, ts timestamp_ntz, event_type string, value double, props string"


#: Days of one file of arrivals, how many files later a late event comes, and which events do.
DAYS, DELAY, LATE = 4, 3, "event_id % 97 = 0"
_ARRIVED: dict[tuple, str] = {}


def arrivals(spark: SparkSession, sf_dir: str, late: bool) -> str:
    """The events as files in order of arrival, four days a file; with ``late`` some come three files after their time. Written once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, late)
    if key not in _ARRIVED:
        path = new_path(spark, "arrivals")
        rows = spark.read.parquet(f"{sf_dir}/events.parquet")
        number = F.floor(F.datediff("ts", F.lit("2024-01-01").cast("date")) / DAYS)
        placed = rows.withColumn("file", number + (F.when(F.expr(LATE), DELAY).otherwise(0) if late else F.lit(0)))
        for n in sorted(r.file for r in placed.select("file").distinct().collect()):  # a few files: a month of events
            placed.filter(F.col("file") == n).drop("file").coalesce(1).write.mode("append").parquet(path)
        _ARRIVED[key] = path
    return _ARRIVED[key]


def events(spark: SparkSession, sf_dir: str, late: bool = False) -> DataFrame:
    """The events as a stream; one file a trigger, so every query runs over several micro-batches."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(arrivals(spark, sf_dir, late)).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream to the end of its input and read what it wrote."""
    spark = stream.sparkSession
    out, state = new_path(spark, "stream"), new_path(spark, "stream-state")
    stream.writeStream.format("parquet").outputMode(mode).option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def drain_complete(stream: DataFrame) -> DataFrame:
    """The same for complete-mode aggregates: each batch replaces the table, the last one stays."""
    spark = stream.sparkSession
    base, state, last = new_path(spark, "stream"), new_path(spark, "stream-state"), {"n": 0}

    def write(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/{n}")
        last["n"] = n

    stream.writeStream.outputMode("complete").foreachBatch(write).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{base}/{last['n']}")


def replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drain(events(spark, sf_dir).select("event_id", "user_id"))


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain_complete(counted.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n"))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = events(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drain_complete(counted.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n"))


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions are spans: closed by six hours without an event."""
    found = events(spark, sf_dir).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain_complete(found.select("user_id", "n", F.date_format("session_window.start", "yyyy-MM-dd HH:mm:ss").alias("first")))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event twice; the repeat is dropped within the watermark."""
    e = events(spark, sf_dir)
    return drain(e.unionByName(e).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


def on_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily counts behind a watermark of a day: late events come after their window has closed and are dropped; windows that no watermark has passed stay open."""
    e = events(spark, sf_dir, late=True).withWatermark("ts", "1 day")
    counted = e.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(counted.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n"))


def closed_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Now-ended spans: each event's span is closed by the user's next event; the latest stays in state."""
    import pandas as pd

    def close(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(parts)).sort_values(["at", "event_id"])
        if state.exists:
            at, event = state.get
            rows = pd.concat([pd.DataFrame({"user_id": [key[0]], "event_id": [event], "at": [at]}), rows])
        state.update((int(rows["at"].iloc[-1]), int(rows["event_id"].iloc[-1])))
        yield pd.DataFrame({"event_id": rows["event_id"].iloc[:-1], "lo": rows["at"].iloc[:-1], "hi": rows["at"].iloc[1:].to_numpy()})

    second = 1 + (F.unix_timestamp("ts") - F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp")))
    rows = events(spark, sf_dir).select("user_id", "event_id", second.alias("at"))
    made = rows.groupBy("user_id").applyInPandasWithState(close, "event_id long, lo long, hi long", "at long, event long", "append", "NoTimeout")
    return drain(made)


def indexed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index maintenance: each micro-batch appends a registered run; a batch that is tried again overwrites its own run."""
    from ..plans.backbone import fork_node

    base, state = new_path(spark, "stream-index"), new_path(spark, "stream-state")
    at = F.hour("ts") * 60 + F.minute("ts") + 1
    spans = events(spark, sf_dir).select(F.col("event_id").alias("id"), at.cast("long").alias("lo"), (at + 30).cast("long").alias("hi"), F.col("user_id").alias("value"))

    def append(batch: DataFrame, n: int) -> None:
        batch.withColumn("node", fork_node(F.col("lo"), F.col("hi"))).write.mode("overwrite").parquet(f"{base}/run={n}")

    spans.writeStream.foreachBatch(append).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    from ..operators.search import in_memory, intersect

    return intersect(in_memory(spark.read.parquet(base).drop("run"), 11, ("nb",)), 600, 615)


def stabbed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Standing spans stabbed by events; per event the number of spans. Equal spans stand once, with
    their number, and a micro-batch stabs each of its points once, by an equi-join on the nodes of
    its root path, so its work does not grow with events times spans. A batch that is tried again
    overwrites its own run."""
    from ..plans.backbone import root_path
    from ..plans.shared import cut

    day = F.datediff("ts", F.lit("2024-01-01").cast("date")) * 80 + 1
    points = events(spark, sf_dir).filter("event_type = 'purchase'").select("event_id", day.cast("long").alias("p"))
    spans = cut(relation(spark, sf_dir, "ship_supp").groupBy("node", "lo", "hi").agg(F.count(F.lit(1)).alias("m")))
    base, state = new_path(spark, "stream-stabs"), new_path(spark, "stream-state")

    def stab(batch: DataFrame, n: int) -> None:
        probes = batch.select("p").distinct().select("p", F.explode(root_path(F.col("p"), 12)).alias("node"))
        depth = spans.join(probes, "node").filter("lo <= p AND hi >= p").groupBy("p").agg(F.sum("m").alias("n"))
        batch.join(depth, "p").select("event_id", "n").write.mode("overwrite").parquet(f"{base}/run={n}")

    points.writeStream.foreachBatch(stab).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("event_id long, n long").parquet(base).select("event_id", "n")


def joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams: purchases within an hour after a click of the same user."""
    e = events(spark, sf_dir)
    clicks = e.filter("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("ts").alias("c")).withWatermark("c", "40 days")
    buys = e.filter("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("p")).withWatermark("p", "40 days")
    near = (F.col("u") == F.col("user_id")) & (F.col("p") >= F.col("c")) & (F.col("p") <= F.col("c") + F.expr("INTERVAL 1 HOUR"))
    return drain(clicks.join(buys, near).select("click_id", "purchase_id"))


def queries() -> dict[str, tuple[Callable, str | None]]:
    at = "hour(ts) * 60 + minute(ts) + 1"
    day = "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) * 80 + 1"
    return {
        "stream_replay": (replay, "SELECT event_id, user_id FROM events"),
        "stream_tumbling": (tumbling, "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2"),
        "stream_sliding": (sliding, "SELECT strftime(d, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS d FROM events) x GROUP BY 1"),
        "stream_session": (sessions, "SELECT user_id, count(*) AS n, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS first FROM (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS s FROM events) a) b GROUP BY user_id, g"),
        "stream_dedup": (deduplicated, "SELECT event_id FROM events"),
        "stream_late": (on_time, f"SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events WHERE NOT ({LATE}) AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events) GROUP BY 1, 2"),
        "stream_close_spans": (closed_spans, f"SELECT CAST(id AS BIGINT) AS event_id, lo, hi FROM ({relation_sql('presence')}) r WHERE hi IS NOT NULL"),
        "stream_index": (indexed, f"SELECT event_id AS id FROM (SELECT event_id, {at} AS lo, {at} + 30 AS hi FROM events) x WHERE lo <= 615 AND hi >= 600"),
        "stream_stab": (stabbed, f"SELECT event_id, count(*) AS n FROM (SELECT event_id, {day} AS p FROM events WHERE event_type = 'purchase') e JOIN ({relation_sql('ship_supp')}) r ON lo <= p AND hi >= p GROUP BY 1"),
        "stream_interval_join": (joined, "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR"),
    }


def path_literals(point: int, height: int) -> list[int]:
    """Nodes to probe for one point of a standing query."""
    return path(point, height)
