"""The three sample semantics and the conversions among them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import SEED, binomial, draws, oversampling_fraction, u01, uint_below
from ..plans.spec import SampleSpec
from .prefix import first_rows
from .sequential import cf_scan, draws_for, wor_reservoir, wr_known_size


class ImpossibleConversion(ValueError):
    """A fixed-size sample does not hold what a coin sample needs."""


def sample(df: DataFrame, spec: SampleSpec, rid: list[str], n: int | None = None) -> DataFrame:
    """``df`` sampled under ``spec``; n is counted if a fraction needs it."""
    if spec.mode == "CF":
        return cf_scan(df, spec.fraction, rid, spec.seed)
    r = spec.size if spec.size is not None else spec.resolve(df.count() if n is None else n)
    return wr_known_size(df, r, rid, spec.seed) if spec.mode == "WR" else wor_reservoir(df, r, rid, spec.seed)


def wr_to_wor(drawn: DataFrame, rid: list[str], r: int) -> DataFrame:
    """Repeats of a row drawn before go; the first r that stay are the sample (fewer if the draws ran short)."""
    first = drawn.withColumn("__n", F.row_number().over(Window.partitionBy(*rid).orderBy("draw_id"))).where("__n = 1").drop("__n")
    return first_rows(first, ["draw_id"], r)


def wor_by_draws(df: DataFrame, r: int, rid: list[str], n: int, seed: int = SEED) -> DataFrame:
    """Without replacement from draws with replacement, as many at once as r distinct ones are expected to take; more than half is drawn as the rows left out."""
    r = min(r, n)
    if 2 * r > n:
        gone = wor_by_draws(df.select(*rid), n - r, rid, n, seed).select(*rid)
        return first_rows(df.join(gone, rid, "left_anti"), rid, r).select("draw_id", *df.columns)
    more = draws_for(n, r)
    while True:
        out = wr_to_wor(wr_known_size(df, more, rid, seed), rid, r)
        if out.count() >= r:
            return out
        more += r


def cf_to_wor(df: DataFrame, f: float, rid: list[str], n: int, seed: int = SEED, delta: float = 1e-6) -> DataFrame:
    """Coins at a slightly larger fraction, then the r smallest: the sort sees about f*n rows, not n."""
    r, raised = SampleSpec("WOR", fraction=f).resolve(n), oversampling_fraction(f, n, delta)
    while True:
        coins = df.where(u01(seed, "wor", *rid) < raised)
        if raised >= 1 or coins.count() >= r:
            return wor_reservoir(coins, r, rid, seed)
        raised = min(1.0, 2 * raised)


def wor_to_wr(distinct: DataFrame, n: int, r: int, seed: int = SEED, tag: str = "label") -> DataFrame:
    """r draws with replacement from n, given r distinct rows (draw_id 0..r-1 in random order).

    Only the pattern of repeats matters: draw labels in [0, n); the j-th label
    that appears for the first time is the j-th distinct row.
    """
    labels = draws(distinct.sparkSession, r).withColumn("label", uint_below(seed, tag, n, "draw_id"))
    first = labels.groupBy("label").agg(F.min("draw_id").alias("at"))
    ranked = first_rows(first, ["at"], r).withColumnRenamed("draw_id", "rank")
    columns = [c for c in distinct.columns if c != "draw_id"]
    named = distinct.select(F.col("draw_id").alias("rank"), *columns)
    return labels.join(ranked.select("label", "rank"), "label").join(named, "rank").select("draw_id", *columns)


def cf_via_size(df: DataFrame, f: float, rid: list[str], n: int, seed: int = SEED) -> DataFrame:
    """A coin sample as a binomial size and a sample of that size without replacement."""
    return wor_reservoir(df, binomial(n, f, seed, "cf-size"), rid, seed)


def to_cf(fixed: DataFrame, f: float) -> DataFrame:
    raise ImpossibleConversion("coins on a fixed-size sample do not give independent coins on the relation; sample the relation with mode CF")
