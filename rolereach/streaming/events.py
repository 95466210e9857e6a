"""Requests and updates as streams (2.14, A1, F-events)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rolereach.functions import ids
from rolereach.functions.ids import role_id
from rolereach.operators.access import authorise

EVENTS = T.StructType(
    [T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())]
)
#: What each event type asks for, fixed values.
OPS = {"click": "request", "view": "request", "signup": "insert_cross", "error": "delete_cross", "purchase": "grant"}


def parsed(events: DataFrame) -> DataFrame:
    """Events as operations (event_id, ts, op, user_id, k). Works on tables and streams alike."""
    op = F.coalesce(*(F.when(F.col("event_type") == k, F.lit(v)) for k, v in OPS.items()))
    return events.select("event_id", "ts", op.alias("op"), "user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


def as_pairs(ops: DataFrame, order_domain: DataFrame) -> DataFrame:
    """Operations with src (the user's customer role) and dst (the order with key k in its priority domain)."""
    named = order_domain.select(F.col("o_orderkey").alias("k"), F.substring("o_orderpriority", 1, 1).cast("long").alias("d"))
    out = ops.join(named, "k")
    return out.select("event_id", "ts", "op", role_id(0, ids.CUSTOMER, F.col("user_id")).alias("src"), role_id(F.col("d"), ids.ORDER, F.col("k")).alias("dst"))


def stream_of(spark: SparkSession, folder: str, pattern: str = "events.parquet") -> DataFrame:
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).parquet(folder)


def unique_on_time(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event once, within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def decide(requests: DataFrame, closure: Callable[[], DataFrame], sink: Callable[[DataFrame, int], None], checkpoint: str):
    """Decide a request stream against the closure as it stands when each micro-batch starts."""

    def batch(df: DataFrame, number: int) -> None:
        sink(authorise(df, closure()), number)

    return requests.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def apply_updates(updates: DataFrame, apply: Callable[[DataFrame, str], None], checkpoint: str):
    """Hand each micro-batch of updates, ordered by (ts, event_id), to ``apply`` with an id that makes replays harmless."""

    def batch(df: DataFrame, number: int) -> None:
        apply(df.orderBy("ts", "event_id"), f"batch-{number}")

    return updates.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def window_counts(decided: DataFrame, length: str = "1 day", slide: str | None = None) -> DataFrame:
    """Allowed and denied requests per window; on a stream, give it a watermark first."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return decided.groupBy(w).agg(F.count(F.when(F.col("allowed"), 1)).alias("allowed"), F.count(F.when(~F.col("allowed"), 1)).alias("denied"))


def session_counts(decided: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Requests per role and session."""
    return decided.groupBy("src", F.session_window("ts", gap)).agg(F.count("*").alias("requests"))


def denial_streaks(decided: DataFrame) -> DataFrame:
    """Per role and request the number of denials in a row so far, kept as state between micro-batches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(key, frames, state: GroupState):
        (streak,) = state.get if state.exists else (0,)
        for pdf in frames:
            pdf = pdf.sort_values(["ts", "event_id"])
            out = []
            for ok in pdf["allowed"]:
                streak = 0 if ok else streak + 1
                out.append(streak)
            yield pd.DataFrame({"src": key[0], "event_id": pdf["event_id"].to_numpy(), "streak": out})
        state.update((streak,))

    return decided.groupBy("src").applyInPandasWithState(run, "src long, event_id long, streak int", "streak int", "append", GroupStateTimeout.NoTimeout)


def enabled_requests(requests: DataFrame, grants: DataFrame, within: str = "1 day") -> DataFrame:
    """Requests joined with the grant of their pair that came before them within an interval (stream-stream join)."""
    g = grants.select(F.col("src").alias("g_src"), F.col("dst").alias("g_dst"), F.col("ts").alias("g_ts"))
    near = (F.col("g_ts") <= F.col("ts")) & (F.col("g_ts") >= F.col("ts") - F.expr(f"INTERVAL {within}"))
    return requests.join(g, (F.col("src") == F.col("g_src")) & (F.col("dst") == F.col("g_dst")) & near).select(*requests.columns, "g_ts")
