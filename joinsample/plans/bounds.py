"""Negative results as checks: when samples of both operands cannot do."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def oblivious_feasible(f1: float, f2: float, f: float) -> bool:
    """Independent uniform samples of both sides give a sample of the join only if nothing was left out (or asked for)."""
    return f <= 0 or (f1 >= 1 and f2 >= 1)


def uniform_case_min_fractions(f: float, m1: int, m2: int) -> tuple[float, float] | None:
    """Least (f1, f2) where no value occurs more than m1 and m2 times; None in the gap that no bound covers."""
    if f <= 1 / max(m1, m2):
        return f * m2 / 2, f * m1 / 2
    return (0.5, 0.5) if f >= 1 / min(m1, m2) else None


def min_fraction_product(f: float) -> float:
    """f1 * f2 is at least this, however the samples are chosen."""
    return f


def min_equal_fraction(f: float) -> float:
    return math.sqrt(f)


def key_counts_agree(sample: DataFrame, key: str, rid1: str, rid2: str) -> DataFrame:
    """Per key, draws seen from either side of a join sample: they must agree."""
    return sample.groupBy(key).agg(F.count(rid1).alias("from_r1"), F.count(rid2).alias("from_r2"))
