"""Counts of watched itemsets over a stream, with event-time windows.

The counts n, m, x, y are sums, so windows add up whatever arrives before the watermark.
Bounds hold for the data seen so far only: further transactions can make an unpromising
itemset promising, so a user re-mines from time to time (``remine``).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.functions import measures as ms


def session_baskets(events: DataFrame, gap: str = "30 minutes", watermark: str | None = "1 hour") -> DataFrame:
    """user_id, start, stop, items of the event types in each session; works on streams and tables."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark) if watermark and events.isStreaming else events
    grouped = e.groupBy("user_id", F.session_window("ts", gap)).agg(F.collect_set("event_type").alias("items"), F.count(F.lit(1)).alias("n_events"))
    return grouped.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("stop"), F.array_sort("items").alias("items"), "n_events")


def stream_contingency(baskets: DataFrame, watch_list: list[list[str]], conclusion: Column, ts: str = "ts", window: str = "1 hour", slide: str | None = None, watermark: str = "10 minutes") -> DataFrame:
    """start, itemset, n, m, x, y per window for every watched itemset; rows later than the watermark are dropped."""
    # watermarks take instants only; files may hold local timestamps
    b = baskets.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, watermark) if baskets.isStreaming else baskets
    over = F.window(ts, window, slide) if slide else F.window(ts, window)
    holds = [F.forall(F.array(*map(F.lit, w)), lambda i: F.array_contains("items", i)).cast("long") for w in watch_list]
    c = conclusion.cast("long")
    counts = [F.count(F.lit(1)).alias("n"), F.sum(c).alias("m")]
    for k, h in enumerate(holds):
        counts += [F.sum(h).alias(f"x{k}"), F.sum(h * c).alias(f"y{k}")]
    wide = b.groupBy(over.alias("win")).agg(*counts)
    rows = F.explode(F.array(*(F.struct(F.lit("|".join(w)).alias("itemset"), F.col(f"x{k}").alias("x"), F.col(f"y{k}").alias("y")) for k, w in enumerate(watch_list))))
    return wide.select(F.col("win.start").alias("start"), "n", "m", rows.alias("r")).select("start", "r.itemset", "n", "m", "r.x", "r.y")


def with_measures(counts: DataFrame) -> DataFrame:
    """chi2 where the conclusion is neither always nor never there."""
    n, m, x, y = (F.col(c) for c in ("n", "m", "x", "y"))
    fine = (m > 0) & (m < n)
    diff = ms.cross_difference(n, m, x, y).cast("double")
    chi = F.try_divide(n * diff * diff, x.cast("double") * (n - x) * m * (n - m))
    return counts.withColumn("chi2", F.when(fine, F.coalesce(chi, F.lit(0.0))))


def remine(stream: DataFrame, mine: Callable[[DataFrame], None], checkpoint: str, trigger_seconds: int = 60):
    """Run ``mine`` on every micro-batch's table: the way back to exact answers over all that has come."""

    def each(batch: DataFrame, _epoch: int) -> None:
        mine(batch)

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(processingTime=f"{trigger_seconds} seconds").start()
