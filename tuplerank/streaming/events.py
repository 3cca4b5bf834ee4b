"""Event streams: sources, windows, sessions, joins and per-user state.

All functions take a batch or a streaming table of events (event_id, ts, user_id,
event_type, value, props), so a replay can be compared with one batch run.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tuplerank.tensors import event_code, weekly_slot

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Replay of a folder of event files, with the fixed schema."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def timed(events: DataFrame, late: str | None = "1 day") -> DataFrame:
    """Event time as a zoned timestamp (UTC) with a watermark; batch tables ignore it."""
    out = events.withColumn("at", F.to_timestamp(F.col("ts").cast("string")))
    return out.withWatermark("at", late) if late else out


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    """One row per event id within the watermark."""
    rows = timed(events, late)
    return rows.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else rows.dropDuplicates(["event_id"])


def tumbling_counts(events: DataFrame, every: str = "1 day") -> DataFrame:
    """(start, event_type, n) per window."""
    w = F.window("at", every)
    return timed(events).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding_counts(events: DataFrame, length: str = "7 days", step: str = "1 day") -> DataFrame:
    w = F.window("at", length, step)
    return timed(events).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_baskets(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """(user_id, start, end, n, slots): one row per user session, its slots as a hyperedge."""
    rows = timed(events, late).withColumn("slot", weekly_slot("ts"))
    s = F.session_window("at", gap)
    return (
        rows.groupBy("user_id", s.alias("s")).agg(F.count("*").alias("n"), F.sort_array(F.collect_set("slot")).alias("slots"))
        .select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n", "slots")
    )


def tuples(events: DataFrame) -> DataFrame:
    """(i1, i2, i3) = user, event type, weekly slot of each event."""
    return events.select(F.col("user_id").alias("i1"), event_code().alias("i2"), weekly_slot("ts").alias("i3"))


def score_arrivals(events: DataFrame, ranked: list[DataFrame]) -> DataFrame:
    """Arriving tuples with their potentials' places in each mode (stream-static joins)."""
    out = tuples(events)
    for n, r in enumerate(ranked):
        out = out.join(r.select(F.col("idx").alias(f"i{n + 1}"), F.col("rank").alias(f"place{n + 1}")), f"i{n + 1}", "left")
    return out


def view_to_purchase(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of a view and a later purchase of the same user within an interval."""
    rows = timed(events)
    v = rows.where("event_type = 'view'").select(F.col("user_id").alias("user"), F.col("event_id").alias("view_id"), F.col("at").alias("viewed"))
    p = rows.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("at").alias("bought"))
    near = F.expr(f"user = user_id AND bought > viewed AND bought <= viewed + INTERVAL {within}")
    return v.join(p, near).select("user_id", "view_id", "purchase_id")


def slot_state(events: DataFrame, ttl_ms: int | None = None) -> DataFrame:
    """(user_id, seen): running number of distinct (type, slot) pairs of each user.

    With ``ttl_ms`` a user's state goes after that time without events; a query with
    time-outs never ends by itself.
    """
    rows = events.select("user_id", event_code().alias("code"), weekly_slot("ts").alias("slot"))

    def update(key, batches, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        bits = set(state.get[0]) if state.exists else set()
        for pdf in batches:
            bits |= {int(c) * 10_000 + int(s) for c, s in zip(pdf["code"], pdf["slot"])}
        state.update((sorted(bits),))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame({"user_id": [key[0]], "seen": [len(bits)]})

    return rows.groupBy("user_id").applyInPandasWithState(
        update, "user_id long, seen long", "bits array<long>", "update",
        GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout,
    )
