"""Games per window of an event stream: what each event type or user is worth in a day, an hour's slide or a session.

The same functions take static tables; watermarks bound the state when the input is a stream, and late rows are dropped there.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def event_stream(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def timed(events: DataFrame, late: str = "2 hours", once: bool = True) -> DataFrame:
    """Event time as a timestamp, a watermark, and each event id once within it (streams)."""
    rows = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if not events.isStreaming:
        return rows.dropDuplicates(["event_id"]) if once else rows
    rows = rows.withWatermark("ts", late)
    return rows.dropDuplicatesWithinWatermark(["event_id"]) if once else rows


def additive_windows(events: DataFrame, size: str = "1 day", slide: str | None = None, player: str = "event_type") -> DataFrame:
    """(start, player, phi) for the sum of values: a player's value is its own sum."""
    window = F.window("ts", size, slide or size)
    return events.groupBy(window.alias("w"), F.col(player).alias("player")).agg(F.sum("value").alias("phi")).select(F.col("w.start").alias("start"), "player", "phi")


def peak_windows(events: DataFrame, size: str = "1 day", player: str = "event_type") -> DataFrame:
    """(start, player, peak): each player's largest value, from which :func:`ceiling_values` gives exact values of the largest."""
    return events.groupBy(F.window("ts", size).alias("w"), F.col(player).alias("player")).agg(F.max("value").alias("peak")).select(F.col("w.start").alias("start"), "player", "peak")


def ceiling_values(peaks: DataFrame) -> DataFrame:
    """(start, player, phi): the closed form per window; a window's players are few."""
    from pyspark.sql import Window

    up = Window.partitionBy("start").orderBy("peak", "player")
    steps = peaks.withColumn("step", (F.col("peak") - F.coalesce(F.lag("peak").over(up), F.lit(0.0))) / (F.count(F.lit(1)).over(Window.partitionBy("start")) - F.row_number().over(up) + 1))
    return steps.select("start", "player", F.sum("step").over(up.rowsBetween(Window.unboundedPreceding, 0)).alias("phi"))


def session_values(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, owners, value) by session windows; a session ends ``gap`` after its last event."""
    rows = events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.sort_array(F.collect_set("event_type")).alias("owners"), F.sum("value").alias("value"), F.count(F.lit(1)).alias("events"))
    return rows.select("user_id", F.col("w.start").alias("start"), "owners", "value", "events")


def credited(left: DataFrame, right: DataFrame, within: Column) -> DataFrame:
    """Interval join of two event sets on user and time: the left event credits right events of the same user inside ``within``."""
    return left.join(right, (F.col("l_user") == F.col("r_user")) & within)


def last_touch(events: DataFrame) -> DataFrame:
    """Each user's last event type so far, kept per user across micro-batches: (user_id, event_type, touches)."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(key, frames, state: GroupState):
        seen, ts, kind = state.get if state.exists else (0, None, None)
        for pdf in frames:
            seen += len(pdf)
            top = pdf.sort_values(["ts", "event_id"]).iloc[-1]
            if ts is None or top["ts"].timestamp() >= ts:
                ts, kind = top["ts"].timestamp(), top["event_type"]
        state.update((seen, ts, kind))
        yield pd.DataFrame({"user_id": [key[0]], "event_type": [kind], "touches": [seen]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, event_type string, touches long", "seen long, ts double, kind string", "update", GroupStateTimeout.NoTimeout)
