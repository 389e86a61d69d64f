"""One-pass samplers on unbounded streams: state per window is r slots."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import SEED, u01


def timed(sdf: DataFrame, column: str = "ts") -> DataFrame:
    """Event time as TIMESTAMP: watermarks refuse timestamps without a zone."""
    return sdf.withColumn(column, F.col(column).cast("timestamp"))


def stream_cf(sdf: DataFrame, f: float, rid: list[str], seed: int = SEED) -> DataFrame:
    """Coins: stateless, so any output mode."""
    return sdf.where(u01(seed, "cf", *rid) < f)


def observed(sdf: DataFrame, name: str) -> DataFrame:
    """``sdf`` with its rows counted in each batch's progress, as the metric ``name``."""
    return sdf.observe(name, F.count(F.lit(1)).alias("rows"))


def deduplicated(sdf: DataFrame, rid: list[str], delay: str, time: str = "ts") -> DataFrame:
    """Replayed rows go before sampling."""
    return timed(sdf, time).withWatermark(time, delay).dropDuplicatesWithinWatermark(rid)


def window_sample(df: DataFrame, r: int, rid: list[str], window: str, slide: str | None = None, session: str | None = None, group: list[str] = (), weight: str | None = None, delay: str | None = None, time: str = "ts", seed: int = SEED) -> DataFrame:
    """r slots per window, each with its smallest (exponential) key: a reservoir with replacement.

    Tumbling, sliding (``slide``) or session windows (``session`` gap, per
    ``group``); batch or stream; rows later than ``delay`` are dropped, and a
    closed window's sample is final.
    """
    rows = timed(df, time)
    if delay:
        rows = rows.withWatermark(time, delay)
    if weight:
        rows = rows.where(F.col(weight) > 0)
    columns = [c for c in rows.columns if c != time]
    wide = rows.withColumn("draw_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(r - 1).cast("long"))))
    u = u01(seed, "wslot" if weight else "slot", "draw_id", *rid)
    key = -F.log(u + F.lit(0.5 / (1 << 52))) / F.col(weight) if weight else u
    span = F.session_window(time, session) if session else F.window(time, window, slide) if slide else F.window(time, window)
    best = wide.groupBy(span.alias("w"), *group, "draw_id").agg(F.min_by(F.struct(*columns), F.struct(key, *rid)).alias("row"))
    out = [c for c in columns if c not in group]
    return best.select(F.col("w.start").alias("window_start"), *group, "draw_id", *[F.col("row")[c].alias(c) for c in out])


def stream_join_sample(sdf: DataFrame, stats: DataFrame, index: DataFrame, on: str, r: int, rid: list[str], window: str, delay: str | None = None, time: str = "ts", seed: int = SEED) -> DataFrame:
    """The weighted-stream strategy on a stream: totals are unknown, so slots race with m2 as weight, per window; then one partner by ordinal."""
    weighted = sdf.join(stats.select(F.col("key").alias(on), F.col("m").alias("m2")), on)
    drawn = window_sample(weighted, r, rid, window, weight="m2", delay=delay, time=time, seed=seed)
    asked = drawn.withColumn("ord", F.floor(u01(seed, "partner", "window_start", "draw_id") * F.col("m2")).cast("long"))
    return asked.join(index, [on, "ord"])


def interval_join(a: DataFrame, b: DataFrame, on: str, within: str, delay: str) -> DataFrame:
    """Rows of two streams with equal keys, b at most ``within`` after a."""
    x = timed(a).withWatermark("ts", delay).select(F.col(on), F.col("ts").alias("ts1"), F.col("event_id").alias("id1"))
    y = timed(b).withWatermark("ts", delay).select(F.col(on).alias("k2"), F.col("ts").alias("ts2"), F.col("event_id").alias("id2"))
    return x.join(y, F.expr(f"{on} = k2 AND ts2 >= ts1 AND ts2 <= ts1 + INTERVAL {within}"))


def running_sample(r: int, rid: list[str], target: str, weight: str | None = None, seed: int = SEED) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that keeps the reservoir since the start in the Parquet folder ``target``/<batch>.

    Slots keep their keys, so a batch merges by the smaller key per slot; a
    repeated batch rewrites the same folder from the same predecessor.
    """

    def merge(batch: DataFrame, number: int) -> None:
        rows = batch.where(F.col(weight) > 0) if weight else batch
        wide = rows.withColumn("draw_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(r - 1).cast("long"))))
        u = u01(seed, "slot", "draw_id", *rid)
        own = wide.withColumn("race", -F.log(u + F.lit(0.5 / (1 << 52))) / F.col(weight) if weight else u)
        if number > 0:
            own = own.unionByName(batch.sparkSession.read.schema(own.schema).parquet(f"{target}/{number - 1}"))
        best = own.groupBy("draw_id").agg(F.min_by(F.struct(*[c for c in own.columns if c != "draw_id"]), F.struct("race", *rid)).alias("row"))
        best.select("draw_id", "row.*").select(*own.columns).write.mode("overwrite").parquet(f"{target}/{number}")

    return merge
