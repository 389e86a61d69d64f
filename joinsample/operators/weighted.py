"""Weighted one-pass samplers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.rng import SEED, race, u01
from .prefix import draw, first_rows, prefix_sums
from .sequential import slots


def wr_weighted(df: DataFrame, weight: Column, r: int, rid: list[str], seed: int = SEED, tag: str = "draw") -> DataFrame:
    """Known total: r positions in [0, W) located in the prefix sums of integer weights; ``off`` is the position inside."""
    prefix = prefix_sums(df, rid, weight)
    if not prefix.total or r <= 0:
        return df.limit(0).select(F.lit(0).cast("long").alias("draw_id"), *df.columns, F.lit(0).cast("long").alias("off"))
    return draw(prefix, r, df.columns, seed, tag).select("draw_id", *df.columns, "off")


def wr_weighted_skip(df: DataFrame, weight: Column, r: int, rid: list[str], seed: int = SEED, tag: str = "draw") -> DataFrame:
    """The skip form: positions are drawn in the prefix sums of a narrow table (rid, w); only rows that get a copy are fetched."""
    narrow = wr_weighted(df.select(*rid, weight.cast("long").alias("__w")), F.col("__w"), r, rid, seed, tag)
    return narrow.drop("__w", "off").join(df, rid).select("draw_id", *df.columns)


def wr_weighted_reservoir(df: DataFrame, weight: str, r: int, rid: list[str], seed: int = SEED, tag: str = "wslot") -> DataFrame:
    """Total unknown: each slot keeps its smallest exponential key with the weight as rate. Real weights; zero is never drawn."""
    alive = df.where(F.col(weight) > 0)
    return slots(alive, r, rid, lambda u: -F.log(u + F.lit(0.5 / (1 << 52))) / F.col(weight), seed, tag)


def wor_weighted(df: DataFrame, weight: str, r: int, rid: list[str], seed: int = SEED, tag: str = "race") -> DataFrame:
    """Successive weighted draws without repetition: the r smallest exponential keys."""
    alive = df.where(F.col(weight) > 0).withColumn("__e", race(seed, tag, F.col(weight), *rid))
    return first_rows(alive, ["__e", *rid], r).drop("__e")


def cf_weighted(df: DataFrame, weight: str, f: float, rid: list[str], seed: int = SEED, tag: str = "cfw") -> DataFrame:
    """Coins for each of a row's w copies: kept if any copy is, with probability 1 - (1-f)^w."""
    return df.where((F.col(weight) > 0) & (u01(seed, tag, *rid) < 1 - F.pow(F.lit(1.0 - f), F.col(weight))))


def cf_weighted_counts(df: DataFrame, weight: str, f: float, rid: list[str], seed: int = SEED, tag: str = "cfc") -> DataFrame:
    """Rows with the number of their copies that coins keep (for moderate weights: one coin each)."""
    hits = F.aggregate(F.sequence(F.lit(1), F.col(weight).cast("int")), F.lit(0), lambda n, i: n + F.when(u01(seed, tag, *rid, i) < f, 1).otherwise(0))
    return df.where(F.col(weight) >= 1).withColumn("copies", hits).where("copies > 0")


def expand_by_weight(df: DataFrame, weight: str) -> DataFrame:
    """Every row as often as its integer weight says: the definition, for tests."""
    return df.where(F.col(weight) >= 1).withColumn("copy", F.explode(F.sequence(F.lit(1), F.col(weight).cast("int"))))
