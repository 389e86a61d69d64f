"""Where a sample may move in a plan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame

from ..operators.semantics import sample
from .bounds import oblivious_feasible
from .spec import SampleSpec


class NotCommutable(ValueError):
    """Moving the sample would change the distribution."""


def sample_where(df: DataFrame, condition: Column, spec: SampleSpec, rid: list[str]) -> DataFrame:
    """A sample of the selection. Coins commute with it; a fixed size is drawn from the selected rows."""
    return sample(df.where(condition), spec, rid)


def sample_select(df: DataFrame, columns: list[str], spec: SampleSpec, rid: list[str]) -> DataFrame:
    """A projection that keeps duplicates commutes: only rid and the columns travel."""
    drawn = sample(df.select(*dict.fromkeys([*rid, *columns])), spec, rid)
    return drawn.select(*(["draw_id"] if "draw_id" in drawn.columns else []), *columns)


def sample_distinct(df: DataFrame, columns: list[str], spec: SampleSpec, pushed: bool = False) -> DataFrame:
    """DISTINCT first, then the sample; the other order is refused."""
    if pushed:
        raise NotCommutable("a sample below DISTINCT favours values that occur often")
    return sample(df.select(*columns).distinct(), spec, columns)


def push_both(f1: float, f2: float, f: float) -> None:
    if not oblivious_feasible(f1, f2, f):
        raise NotCommutable("independent samples of both operands cannot give a sample of the join")


def hoist(fractions: list[float], modes: list[str]) -> SampleSpec:
    """Samples on one lineage as one at its root: coins multiply; fixed sizes are refused."""
    if any(m != "CF" for m in modes):
        raise NotCommutable("only coin samples combine")
    f = 1.0
    for x in fractions:
        f *= x
    return SampleSpec("CF", fraction=f)
