"""Counters of a run: what is known while a plan is made, and what is seen while it runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


class Meter:
    """Numbers that a strategy notes, and rows of frames that it watches, counted in passing as they are computed."""

    def __init__(self) -> None:
        self.known: dict[str, int] = {}
        self.watched: list[tuple[str, Observation]] = []

    def note(self, **numbers: int) -> None:
        self.known |= numbers

    def watch(self, df: DataFrame, name: str) -> DataFrame:
        """``df``, whose rows are added to ``name`` when it runs; the first run counts."""
        seen = Observation(f"{name}-{len(self.watched)}")
        self.watched.append((name, seen))
        return df.observe(seen, F.count(F.lit(1)).alias("rows"))

    def read(self) -> dict[str, int]:
        """All counters; waits for a watched frame, so it is for after an action."""
        out = dict(self.known)
        for name, seen in self.watched:
            out[name] = out.get(name, 0) + int(seen.get["rows"])
        return out
