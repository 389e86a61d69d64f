"""Aggregates of the join estimated from a sample, with normal confidence intervals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.rng import SEED, uint_below

Z95 = 1.959963984540054


def estimate(sample: DataFrame, value: Column, n: int, mode: str = "WR", fraction: float | None = None, where: Column | None = None) -> DataFrame:
    """One row: r, sum, avg, count and the sum's interval. ``where`` is a selection on top: other rows count as zero."""
    x = value if where is None else F.when(where, value).otherwise(0)
    hit = F.lit(1.0) if where is None else F.when(where, 1.0).otherwise(0.0)
    if mode == "CF":
        f = float(fraction)
        out = sample.agg(F.count(F.lit(1)).alias("r"), F.coalesce(F.sum(x), F.lit(0.0)).alias("s"), F.coalesce(F.sum(x * x), F.lit(0.0)).alias("q"), F.coalesce(F.sum(hit), F.lit(0.0)).alias("h"))
        half = F.lit(Z95) * F.sqrt(F.lit(1 - f) * F.col("q")) / f
        return out.select("r", (F.col("s") / f).alias("est_sum"), (F.col("s") / F.col("h")).alias("est_avg"), (F.col("h") / f).alias("est_count"), (F.col("s") / f - half).alias("lo"), (F.col("s") / f + half).alias("hi"))
    out = sample.agg(F.count(F.lit(1)).alias("r"), F.avg(x).alias("m"), F.stddev_samp(x).alias("sd"), F.avg(hit).alias("p"))
    correction = F.sqrt(F.greatest(F.lit(0.0), 1 - F.col("r") / F.lit(float(n)))) if mode == "WOR" else F.lit(1.0)
    half = F.lit(Z95) * F.coalesce(F.col("sd"), F.lit(0.0)) * correction / F.sqrt("r") * n
    total = F.col("m") * F.lit(float(n))
    return out.select("r", total.alias("est_sum"), (F.col("m") / F.col("p")).alias("est_avg"), (F.col("p") * F.lit(float(n))).alias("est_count"), (total - half).alias("lo"), (total + half).alias("hi"))


def estimate_by(sample: DataFrame, keys: list[str], value: Column, n: int, kind: str = "groupBy") -> DataFrame:
    """Sums and counts per group (groupBy, rollup or cube) with intervals; groups that the sample missed are absent."""
    r = sample.count()
    grouped = getattr(sample.withColumn("__x", value), kind)(*keys)
    out = grouped.agg(F.count(F.lit(1)).alias("seen"), F.sum("__x").alias("s"), F.sum(F.col("__x") * F.col("__x")).alias("q"))
    scale, mean = F.lit(n / r if r else 0.0), F.col("s") / F.lit(float(max(1, r)))
    half = F.lit(Z95) * F.sqrt(F.greatest(F.lit(0.0), F.col("q") / F.lit(float(max(1, r))) - mean * mean) / F.lit(float(max(1, r)))) * F.lit(float(n))
    return out.select(*keys, "seen", (F.col("s") * scale).alias("est_sum"), (F.col("seen") * scale).alias("est_count"), (F.col("s") * scale - half).alias("lo"), (F.col("s") * scale + half).alias("hi"))


def unseen(groups: DataFrame, estimated: DataFrame, keys: list[str]) -> DataFrame:
    """Groups of which the sample has no row."""
    return groups.join(estimated.select(*keys), keys, "left_anti")


def quantiles(sample: DataFrame, value: str, at: list[float]) -> DataFrame:
    return sample.agg(F.percentile_approx(value, F.array(*[F.lit(q) for q in at]), F.lit(10_000)).alias("quantiles"))


def bootstrap(sample: DataFrame, value: str, rounds: int = 200, seed: int = SEED) -> DataFrame:
    """(lo, hi): the mean's 95 % interval from resamples, each row's place drawn with a key."""
    r = sample.count()
    places = sample.select(F.col("draw_id").alias("place"), F.col(value).alias("x"))
    asked = sample.sparkSession.range(rounds * r).select(F.floor(F.col("id") / max(1, r)).alias("round"), uint_below(seed, "boot", r, "id").alias("place"))
    means = asked.join(F.broadcast(places) if r <= 1_000_000 else places, "place").groupBy("round").agg(F.avg("x").alias("m"))
    return means.agg(F.percentile("m", F.lit(0.025)).alias("lo"), F.percentile("m", F.lit(0.975)).alias("hi"))


def chi_square(observed: DataFrame, expected: DataFrame, r: int) -> DataFrame:
    """(statistic, cells): cells (key, m1m2 share p) against counts (key, c)."""
    both = expected.join(observed, "key", "left").withColumn("e", F.col("p") * r)
    term = (F.coalesce("c", F.lit(0)) - F.col("e")) * (F.coalesce("c", F.lit(0)) - F.col("e")) / F.col("e")
    return both.agg(F.sum(term).alias("statistic"), F.count(F.lit(1)).alias("cells"))


def ks_distance(sample: DataFrame, position: str, total: int) -> DataFrame:
    """Largest gap between the sample's distribution of positions and the uniform one, from counts per 1/1000 of the range."""
    cell = F.floor(F.col(position) / F.lit(float(total)) * 1000)
    counts = sample.groupBy(cell.alias("cell")).agg(F.count(F.lit(1)).alias("c"))
    from pyspark.sql import Window

    share = F.sum("c").over(Window.orderBy("cell")) / F.sum("c").over(Window.partitionBy())
    return counts.select(F.abs(share - (F.col("cell") + 1) / 1000).alias("d")).agg(F.max("d").alias("distance"))
