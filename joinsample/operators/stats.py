"""Frequencies, end-biased histograms, join sizes, and the ordinal layout that stands in for an index."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .prefix import with_range

#: Broadcast only what is known to have at most this many (narrow) rows.
BROADCAST_ROWS = 1_000_000


def small(df: DataFrame, rows: int | None = None) -> DataFrame:
    """``df`` to be broadcast if it is known to have few rows; else as it is, and AQE decides by its measured size."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_ROWS else df


def full_frequencies(df: DataFrame, key: str = "a") -> DataFrame:
    """(key, m): one shuffle of partial counts; null keys never match, so they are left out."""
    return df.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key")).agg(F.count(F.lit(1)).alias("m"))


def threshold_rows(n2: int, pct: float) -> int:
    return math.ceil(pct / 100 * n2 - 1e-9)


def end_biased(df: DataFrame, key: str = "a", pct: float = 2.0, strict: bool = False, sketch: bool = False) -> DataFrame:
    """(key, m) of the values that hold ``pct`` percent of the rows or more (more than, if ``strict``).

    With ``sketch`` candidates come from a frequent-items sketch, which misses
    none, and only those are counted; at most 100/pct values remain either way.
    """
    t = max(1, threshold_rows(df.count(), pct))
    rows = df.select(key)
    if sketch and pct >= 0.01:
        found = rows.freqItems([key], support=min(1.0, max(1e-4, pct / 100))).first()[0] or []
        # a semi-join and not a filter, which would be pushed through the view that makes the key
        wanted = df.sparkSession.createDataFrame([(x,) for x in found], rows.schema)
        rows = rows.join(F.broadcast(wanted), key, "left_semi")
    m = full_frequencies(rows, key)
    return m.where(F.col("m") > t if strict else F.col("m") >= t)


def max_frequency(stats: DataFrame, threshold: int = 0) -> int:
    """Upper bound on any frequency; with partial statistics, the rest lies below the threshold."""
    top = stats.agg(F.max("m")).first()[0] or 0
    return max(int(top), max(0, threshold - 1))


def moments(f1: DataFrame, f2: DataFrame):
    """(sum m1 m2, sum m1 m2^2, values) in one row: the first an exact decimal, the second a double, exact as long as m1 m2 < 10^28 and m2 < 10^10."""
    both = f1.select("key", F.col("m").cast("decimal(19,0)").alias("m1")).join(f2.select("key", F.col("m").cast("decimal(19,0)").alias("m2")), "key")
    both = both.withColumn("x", (F.col("m1") * F.col("m2")).cast("decimal(38,0)"))
    narrow = F.col("x").try_cast("decimal(28,0)") * F.col("m2").try_cast("decimal(10,0)")
    fits = F.count(narrow) == F.count(F.lit(1))
    total = lambda c, none: F.coalesce(F.sum(c), none)
    nm2 = F.when(fits, total(narrow.cast("decimal(38,0)"), F.lit(0).cast("decimal(38,0)")).cast("double")).otherwise(total(F.col("x").cast("double") * F.col("m2").cast("double"), F.lit(0.0)))
    return both.agg(total(F.col("x"), F.lit(0).cast("decimal(38,0)")).alias("n"), nm2.alias("nm2"), F.count(F.lit(1)).alias("d"))


def join_size(f1: DataFrame, f2: DataFrame) -> int:
    """n without the join, exactly, for any frequencies."""
    both = f1.select("key", F.col("m").cast("decimal(19,0)").alias("m1")).join(f2.select("key", F.col("m").cast("decimal(19,0)").alias("m2")), "key")
    return int(both.agg(F.coalesce(F.sum((F.col("m1") * F.col("m2")).cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)"))).first()[0])


def split(df: DataFrame, hist: DataFrame, key: str = "a") -> DataFrame:
    """``df`` with ``hi``: whether its key is in the histogram (100/pct rows, so broadcast)."""
    return df.join(small(hist.select(F.col("key").alias("__key"), F.lit(True).alias("__hi"))), F.col(key) == F.col("__key"), "left").withColumn("hi", F.col("__hi").isNotNull()).drop("__key", "__hi")


def attach(df: DataFrame, stats: DataFrame, key: str = "a") -> DataFrame:
    """Rows with a partner, and its number ``m2``: broadcast if the statistics are few, else shuffled by key."""
    return df.join(small(stats.select(F.col("key").alias("__key"), F.col("m").alias("m2"))), F.col(key) == F.col("__key")).drop("__key")


def ordinals(df: DataFrame, key: str, rid: list[str]) -> DataFrame:
    """``df`` with ``ord``: 0, 1, ... within its key in the order of ``rid``.

    A key's rows are cut in ranges of rid, counted, and numbered per range, so a
    very common key is numbered by many tasks.
    """
    rows = with_range(df.where(F.col(key).isNotNull()), "__range", rid[0])
    sizes = rows.groupBy(key, "__range").agg(F.count(F.lit(1)).alias("__n"))
    before = F.sum("__n").over(Window.partitionBy(key).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1))
    sizes = sizes.select(F.col(key).alias("__k"), F.col("__range").alias("__r"), F.coalesce(before, F.lit(0)).alias("__before"))
    rows = rows.join(sizes, (F.col(key) == F.col("__k")) & (F.col("__range") == F.col("__r")))
    number = F.row_number().over(Window.partitionBy(key, "__range").orderBy(*rid)) - 1
    return rows.withColumn("ord", (F.col("__before") + number).cast("long")).drop("__k", "__r", "__range", "__before")


def save_index(df: DataFrame, key: str, rid: list[str], name: str, buckets: int = 32) -> None:
    """The ordinal layout as a bucketed table: lookups by (key, ord) read it without a shuffle."""
    ordinals(df, key, rid).write.mode("overwrite").bucketBy(buckets, key, "ord").sortBy(key, "ord").saveAsTable(name)
