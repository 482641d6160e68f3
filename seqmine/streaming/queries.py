"""Streaming forms over the events: a window is the transaction, and a watch list of patterns fires once a user."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from seqmine.stages import stage_root

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
#: Patterns watched for: sequences of event types.
WATCH = {"click>purchase": ("click", "purchase"), "error>error>purchase": ("error", "error", "purchase")}


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files, with a one-day watermark on ts."""
    return spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/events.parquet*").withWatermark("ts", "1 day")


def baskets(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """(user_id, start, itemset): the distinct types of a user's window are one transaction."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    sets = events.groupBy("user_id", window.alias("w")).agg(F.array_join(F.array_sort(F.collect_set("event_type")), " ").alias("itemset"))
    return sets.select("user_id", F.col("w.start").alias("start"), "itemset")


def daily_counts(events: DataFrame) -> DataFrame:
    """Events of each type and day; in update mode a day is told again when late events change it."""
    return events.groupBy("event_type", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), "n")


def with_segments(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join: each purchase with its user's market segment (users without one are kept)."""
    static = customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return events.where("event_type = 'purchase'").join(static, "user_id", "left").select("event_id", F.coalesce("c_mktsegment", F.lit("none")).alias("segment"))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    sets = events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return sets.select("user_id", F.col("w.start").alias("start"), "n")


def first_seen(events: DataFrame) -> DataFrame:
    """Replayed events are dropped within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def purchases_after_clicks(events: DataFrame) -> DataFrame:
    """Stream-stream interval join: purchases within an hour after a click of the same user."""
    clicks = events.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("click_ts"), F.col("event_id").alias("click"))
    bought = events.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase"))
    return bought.join(clicks, F.expr("user_id = u AND ts >= click_ts AND ts <= click_ts + INTERVAL 1 HOUR")).select("purchase", "click")


def _watch(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Matched lengths of each watched pattern; events of one type after another extend the earliest match."""
    done = list(state.get) if state.exists else [0] * len(WATCH)
    rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
    fired = []
    for event, kind in zip(rows["event_id"], rows["event_type"], strict=True):
        for k, (name, wanted) in enumerate(WATCH.items()):
            if done[k] < len(wanted) and kind == wanted[done[k]]:
                done[k] += 1
                if done[k] == len(wanted):
                    fired.append((int(key[0]), name, int(event)))
    state.update(tuple(done))
    yield pd.DataFrame(fired, columns=["user_id", "watched", "event_id"])


def watch_list(events: DataFrame) -> DataFrame:
    """(user_id, watched, event_id): the event with which a user first supports a watched pattern. More events never
    undo a match, so each fires once; the state of a user is one number a pattern."""
    state = ", ".join(f"m{k} int" for k in range(len(WATCH)))
    return events.select("user_id", "ts", "event_id", "event_type").groupBy("user_id").applyInPandasWithState(_watch, "user_id long, watched string, event_id long", state, "append", GroupStateTimeout.NoTimeout)


def re_mine(spark: SparkSession, events: DataFrame, minsup: str, sink):
    """foreachBatch: mine each micro-batch's window of baskets with the batch miner and hand the patterns to ``sink``."""
    from seqmine.operators.miners import mine_count_all
    from seqmine.plans.workloads import prepare_purchases

    def refresh(batch: DataFrame, epoch: int) -> None:
        bought = batch.select(F.col("user_id").alias("cid"), F.date_trunc("week", "ts").alias("t"), F.col("event_type").alias("item"))
        n = bought.agg(F.count_distinct("cid")).first()[0]
        if n:
            p = prepare_purchases(bought, n, minsup)
            sink(mine_count_all(p.encoded, p.litemsets, p.min_count).patterns(p.litemsets, n), epoch)

    return events.writeStream.foreachBatch(refresh)


def run_once(spark: SparkSession, stream: DataFrame, mode: str) -> DataFrame:
    """Process what there is and return the result: appended rows go to a file sink, whole or updated tables to files of
    their own for each micro-batch, of which the last counts for a complete result and, for updates, the last row of
    each key. State, progress and results lie in the shared folder."""
    root = f"{stage_root(spark)}/stream_{uuid.uuid4().hex}"
    writer = stream.writeStream.option("checkpointLocation", f"{root}/progress").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{root}/rows").outputMode(mode).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{root}/rows")
    last: list[int] = []

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/rows/{epoch:08}")
        last.append(epoch)

    writer.foreachBatch(keep).outputMode(mode).start().awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{root}/rows/{last[-1]:08}")
    keys = [c for c in ("user_id", "start", "event_type") if c in stream.columns]
    every = spark.read.schema(stream.schema).parquet(*(f"{root}/rows/{e:08}" for e in last)).withColumn("at", F.input_file_name())
    newest = every.groupBy(*keys).agg(F.max("at").alias("at"))
    return every.join(newest, [*keys, "at"]).drop("at")


QUERIES = {
    "stream_day_baskets": lambda spark, d: run_once(spark, baskets(events_stream(spark, d)), "complete").select("user_id", "itemset", F.date_format("start", "yyyy-MM-dd").alias("day")),
    "stream_sliding_baskets": lambda spark, d: run_once(spark, baskets(events_stream(spark, d), "2 days", "1 day"), "complete").groupBy("user_id").agg(F.count("*").alias("windows")),
    "stream_sessions": lambda spark, d: run_once(spark, sessions(events_stream(spark, d)), "complete").groupBy("user_id").agg(F.count("*").alias("sessions")),
    "stream_daily_updates": lambda spark, d: run_once(spark, daily_counts(events_stream(spark, d)), "update").select("event_type", "n", F.date_format("start", "yyyy-MM-dd").alias("day")),
    "stream_static_join": lambda spark, d: run_once(spark, with_segments(events_stream(spark, d), spark.read.parquet(f"{d}/customer.parquet")), "append"),
    "stream_dedup": lambda spark, d: run_once(spark, first_seen(events_stream(spark, d)), "append").groupBy("event_type").agg(F.count("*").alias("n")),
    "stream_interval_join": lambda spark, d: run_once(spark, purchases_after_clicks(events_stream(spark, d)), "append"),
    "stream_watch_list": lambda spark, d: run_once(spark, watch_list(events_stream(spark, d)), "append"),
}
ORACLES = {
    "stream_day_baskets": "SELECT user_id, string_agg(DISTINCT event_type, ' ' ORDER BY event_type) AS itemset, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day FROM events GROUP BY user_id, date_trunc('day', ts)",
    "stream_sliding_baskets": "SELECT user_id, count(*) AS windows FROM (SELECT DISTINCT user_id, w FROM (SELECT user_id, date_trunc('day', ts) AS w FROM events UNION ALL SELECT user_id, date_trunc('day', ts) - INTERVAL 1 DAY FROM events)) GROUP BY user_id",
    "stream_sessions": "SELECT user_id, CAST(sum(starts) AS BIGINT) AS sessions FROM (SELECT user_id, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR > ts THEN 0 ELSE 1 END AS starts FROM events) GROUP BY user_id",
    "stream_daily_updates": "SELECT event_type, count(*) AS n, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day FROM events GROUP BY event_type, date_trunc('day', ts)",
    "stream_static_join": "SELECT event_id, coalesce(c_mktsegment, 'none') AS segment FROM events LEFT JOIN customer ON c_custkey = user_id WHERE event_type = 'purchase'",
    "stream_dedup": "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type",
    "stream_interval_join": "SELECT p.event_id AS purchase, c.event_id AS click FROM events p JOIN events c ON p.user_id = c.user_id AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE p.event_type = 'purchase' AND c.event_type = 'click'",
    "stream_watch_list": """WITH c AS (SELECT user_id, min(ts) AS a FROM events WHERE event_type = 'click' GROUP BY user_id),
x AS (SELECT e.user_id, min_by(e.event_id, e.ts) AS event_id FROM events e JOIN c ON c.user_id = e.user_id AND e.ts > c.a WHERE e.event_type = 'purchase' GROUP BY e.user_id),
r AS (SELECT user_id, ts, row_number() OVER (PARTITION BY user_id ORDER BY ts) AS i FROM events WHERE event_type = 'error'),
y AS (SELECT e.user_id, min_by(e.event_id, e.ts) AS event_id FROM events e JOIN r ON r.user_id = e.user_id AND r.i = 2 AND e.ts > r.ts WHERE e.event_type = 'purchase' GROUP BY e.user_id)
SELECT user_id, 'click>purchase' AS watched, event_id FROM x UNION ALL SELECT user_id, 'error>error>purchase', event_id FROM y""",
}
