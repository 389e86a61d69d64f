"""What is asked for, and what is known."""

from __future__ import annotations

from dataclasses import dataclass, field

from ..functions.rng import SEED

STATS = ("NONE", "PARTIAL", "FULL")


@dataclass(frozen=True)
class SampleSpec:
    """``size`` rows or a ``fraction``, with replacement (WR), without (WOR), or by coins (CF, fraction only)."""

    mode: str = "WR"
    size: int | None = None
    fraction: float | None = None
    seed: int = SEED

    def __post_init__(self) -> None:
        if self.mode not in ("WR", "WOR", "CF"):
            raise ValueError(f"unknown mode {self.mode!r}")
        if (self.size is None) == (self.fraction is None):
            raise ValueError("give a size or a fraction")
        if self.mode == "CF" and self.fraction is None:
            raise ValueError("coins need a fraction")
        if self.fraction is not None and not 0 <= self.fraction <= 1 or self.size is not None and self.size < 0:
            raise ValueError("size and fraction must not be negative, a fraction at most 1")

    def resolve(self, n: int) -> int:
        """Rows to draw from n: a fraction is rounded half up; WOR never exceeds n."""
        r = self.size if self.size is not None else int(self.fraction * n + 0.5)
        return min(r, n) if self.mode == "WOR" else r if n else 0


@dataclass(frozen=True)
class Info:
    """What is known of one side: statistics, and whether rows of a key can be fetched at random."""

    stats: str = "NONE"
    indexed: bool = False

    def has(self, need: str) -> bool:
        return STATS.index(self.stats) >= STATS.index(need)


@dataclass
class Cost:
    """Counts of one run: rows made between the scans and the sample, lookups, iterations."""

    strategy: str
    r: int
    n: int | None = None
    rows_intermediate: int | None = None
    lookups: int | None = None
    iterations: int | None = None
    alpha_expected: float | None = None
    notes: dict = field(default_factory=dict)
