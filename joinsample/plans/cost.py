"""Expected costs of the strategies, from frequencies alone."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.stats import max_frequency, moments


@dataclass(frozen=True)
class Sizes:
    """n1, n2, join size n, sum of m1 m2^2, common values d, top frequency; and the same sums over hi and lo values."""

    n1: int
    n2: int
    n: int
    nm2: int
    d: int
    top: int
    n_hi: int
    nm2_hi: int

    @property
    def n_lo(self) -> int:
        return self.n - self.n_hi


def sizes(f1: DataFrame, f2: DataFrame, hist: DataFrame | None = None) -> Sizes:
    whole = moments(f1, f2).first()
    hi = moments(f1, hist).first() if hist is not None else None
    total = lambda f: int(f.agg(F.coalesce(F.sum("m"), F.lit(0))).first()[0])
    return Sizes(total(f1), total(f2), int(whole["n"]), int(whole["nm2"]), int(whole["d"]), max_frequency(f2), int(hi["n"]) if hi else 0, int(hi["nm2"]) if hi else 0)


def rejection_iterations(s: Sizes) -> float:
    """Expected iterations per output: M n1 / n (a draw is accepted with probability n / (M n1))."""
    return s.top * s.n1 / s.n if s.n else float("inf")


def grouped_alpha(s: Sizes, r: int) -> float:
    """Expected share of the join that the grouped strategy computes; may exceed 1."""
    return r * s.nm2 / s.n**2 if s.n else 0.0


def equal_frequency_alpha(r: int, m: int, d: int) -> float:
    return r / (m * d)


def partition_alpha(s: Sizes, r: int) -> float:
    hi = r * s.nm2_hi / s.n_hi if s.n_hi else 0.0
    return (s.n_lo + hi) / s.n if s.n else 0.0


def indexed_alpha(s: Sizes, r: int) -> float:
    return (r + s.n_lo) / s.n if s.n else 0.0


def intermediate_rows(strategy: str, s: Sizes, r: int) -> float:
    """Rows between the scans and the sample, by strategy."""
    return {
        "full_join": float(s.n),
        "rejection": r * rejection_iterations(s),
        "weighted_stream": float(r),
        "grouped": grouped_alpha(s, r) * s.n,
        "freq_partition": partition_alpha(s, r) * s.n,
        "indexed_hi": float(r + s.n_lo),
        "count_matched": float(r),
        "hybrid_count": float(r + s.n_lo),
    }[strategy]
