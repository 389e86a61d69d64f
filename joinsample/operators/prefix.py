"""Prefix sums and positions at scale: the form in which fixed-size samples are drawn.

A fixed number of draws with replacement from weighted rows is r positions,
uniform in [0, W), located in the prefix sums of the weights. Prefix sums are
taken in two levels: rows are cut in ranges of their identity (quantiles of the
first identity column), ranges are summed, and only within a range are rows
sorted. The result equals one global running sum, whatever the ranges are, but
no task sees more than a range. Positions are then found by a sort of draws and
interval starts within a range (an as-of join), never by comparing pairs. For a
few draws, only the ranges that they fall in are made again.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from ..functions.rng import DRIVER_DRAWS, SEED, bisected, constants, draws, uint_below, uints

#: Ranges at least; more with more shuffle partitions, up to RANGES_MOST (the bound of the arrays sent to tasks).
RANGES_LEAST, RANGES_MOST = 64, 4096


def ranges_for(df: DataFrame) -> int:
    """As many ranges as the session shuffles into, within bounds; asking the plan itself would run its stages."""
    return min(RANGES_MOST, max(RANGES_LEAST, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))


def place_of(df: DataFrame, column: str) -> tuple[Column, str]:
    """The column as something that has quantiles, in the same order, and its type."""
    kind = df.schema[column].dataType
    if isinstance(kind, StringType):
        # the first seven bytes as a number rise with the string
        return F.conv(F.rpad(F.hex(F.substring(F.encode(F.col(column), "UTF-8"), 1, 7)), 14, "0"), 16, 10).cast("long"), "bigint"
    return F.col(column), kind.simpleString()


def range_cuts(df: DataFrame, column: str, parts: int) -> list:
    """Sorted distinct quantiles that cut ``df`` in at most ``parts`` ranges."""
    place, _ = place_of(df, column)
    shares = F.array(*[F.lit(i / parts) for i in range(1, parts)])
    cuts = df.agg(F.percentile_approx(place, shares, F.lit(max(1000, 20 * parts)))).first()[0] if parts > 1 else None
    return sorted(set(cuts or []))


def with_range(df: DataFrame, out: str, column: str, cuts_from: DataFrame | None = None, cuts: list | None = None) -> DataFrame:
    """Adds ``out``: the number of the quantile range of an identity column; nulls in range 0.

    ``cuts_from``: a cheaper table with that column, to take the quantiles from.
    """
    place, kind = place_of(df, column)
    cuts = range_cuts(df if cuts_from is None else cuts_from, column, ranges_for(df)) if cuts is None else cuts
    return bisected(df.withColumn("__place", place), out, cuts, "__place", kind).drop("__place")


#: Stretches of ranges that a scan is told of.
STRETCHES = 256


def in_ranges(place: Column, cuts: list, wanted: list[int]) -> Column | None:
    """Whether a row is in one of the ranges, as intervals of its identity (which a scan can prune by); None if that is not worth it."""
    stretches: list[list[int]] = []
    for k in sorted(wanted):
        if stretches and stretches[-1][1] == k - 1:
            stretches[-1][1] = k
        else:
            stretches.append([k, k])
    if not wanted or len(stretches) > STRETCHES or stretches == [[0, len(cuts)]]:
        return None
    out = F.lit(False)
    for a, b in stretches:
        low, high = None if a == 0 else place >= F.lit(cuts[a - 1]), None if b == len(cuts) else place < F.lit(cuts[b])
        both = [c for c in (low, high) if c is not None]
        inside = both[0] if len(both) == 1 else both[0] & both[1]
        out = out | (F.coalesce(inside, F.lit(True)) if a == 0 else inside)
    return out


@dataclass(frozen=True)
class Prefix:
    """Weighted rows (with ``range`` and ``w``), the ranges' offsets, and the total."""

    weighed: DataFrame
    offsets: list[tuple[int, int]]
    total: int
    rid: list[str]
    cuts: list

    @property
    def rows(self) -> DataFrame:
        """All rows with ``lo``, the exclusive running sum."""
        return self.summed(self.weighed)

    def only(self, wanted: list[int]) -> DataFrame:
        """``rows`` of these ranges, and perhaps of others: whole ranges are chosen before they are summed."""
        inside = in_ranges(place_of(self.weighed, self.rid[0])[0], self.cuts, wanted)
        return self.rows if inside is None else self.summed(self.weighed.where(inside))

    def summed(self, rows: DataFrame) -> DataFrame:
        known = dict(self.offsets)
        before = F.get(constants([known.get(p, 0) for p in range(max(known, default=0) + 1)]), F.col("range"))
        inside = Window.partitionBy("range").orderBy(*self.rid).rowsBetween(Window.unboundedPreceding, -1)
        return rows.withColumn("lo", before.cast("long") + F.coalesce(F.sum("w").over(inside), F.lit(0)))


def prefix_sums(df: DataFrame, rid: list[str], weight: Column | None = None, cuts_from: DataFrame | None = None) -> Prefix:
    """Integer weights (1 if none) summed in the order of ``rid``; rows of weight 0 are dropped, which is a semi-join.

    ``cuts_from``: a cheaper table with rid's first column, to take the quantiles from.
    """
    return prefix_parts(df, rid, weight, cuts_from)[0]


def prefix_parts(df: DataFrame, rid: list[str], weight: Column | None = None, cuts_from: DataFrame | None = None, part: str | None = None) -> list[Prefix]:
    """Prefix sums of the rows with ``part`` false and of those with it true, summed in one pass; of all rows if none."""
    w = (F.lit(1) if weight is None else weight).cast("long")
    cuts = range_cuts(df if cuts_from is None else cuts_from, rid[0], ranges_for(df))
    rows = with_range(df.withColumn("w", w).where("w > 0"), "range", rid[0], cuts=cuts)
    own = F.lit(False) if part is None else F.col(part)
    # one small row per range reaches the driver
    sums = sorted((r[0], r[1], int(r[2])) for r in rows.groupBy(own.alias("part"), "range").agg(F.sum(F.col("w").cast("decimal(38,0)"))).collect())
    out = []
    for side in (False, True)[: 1 if part is None else 2]:
        offsets, total = [], 0
        for _, at, s in (x for x in sums if x[0] == side):
            offsets.append((at, total))
            total += s
        out.append(Prefix(rows if part is None else rows.where(own if side else ~own), offsets, total, rid, cuts))
    return out


def draw(prefix: Prefix, r: int, columns: list[str], seed: int = SEED, tag: str = "draw", keep: Column | None = None) -> DataFrame:
    """r uniform positions located: (draw_id, pos, columns, off); only draws that satisfy ``keep``, a condition on draw_id."""
    asked = draws(prefix.weighed.sparkSession, r).withColumn("pos", uint_below(seed, tag, max(1, prefix.total), "draw_id"))
    hits = None
    if r <= DRIVER_DRAWS and prefix.offsets:
        starts = [o for _, o in prefix.offsets]
        hits = sorted({prefix.offsets[bisect_right(starts, x) - 1][0] for x in uints(seed, tag, prefix.total, r)})
    return locate(prefix, asked if keep is None else asked.where(keep), columns, hits)


def locate(prefix: Prefix, positions: DataFrame, columns: list[str], hits: list[int] | None = None) -> DataFrame:
    """``positions`` (draw_id, pos) with ``columns`` of the row whose interval holds pos, and ``off`` = pos - lo.

    ``hits``: the ranges that positions fall in, if they are known; no other is looked at.
    """
    if not prefix.offsets:
        empty = prefix.weighed.select(*[F.col(c) for c in columns])
        return positions.join(empty.limit(0), F.lit(True)).withColumn("off", F.lit(0).cast("long"))
    starts, parts = [o for _, o in prefix.offsets], [p for p, _ in prefix.offsets]
    asked = bisected(positions, "__at", starts[1:], "pos")
    asked = asked.select(F.get(constants(parts, "int"), F.col("__at")).alias("range"), F.col("pos").alias("at"), F.lit(1).alias("ask"), "draw_id", F.lit(None).alias("row"))
    row = F.struct(*columns, "lo")
    rows = prefix.rows if hits is None else prefix.only(hits)
    held = rows.select("range", F.col("lo").alias("at"), F.lit(0).alias("ask"), F.lit(None).cast("long").alias("draw_id"), row.alias("row"))
    order = Window.partitionBy("range").orderBy("at", "ask").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = held.unionByName(asked).withColumn("row", F.last("row", True).over(order)).where("ask = 1")
    return both.select("draw_id", F.col("at").alias("pos"), *[F.col("row")[c].alias(c) for c in columns], (F.col("at") - F.col("row.lo")).alias("off"))


def first_rows(df: DataFrame, order: list[str], r: int) -> DataFrame:
    """The first r rows in the order of ``order``, numbered from 0 by ``draw_id`` (which may be a column of it).

    A few rows are gathered in one task; more are numbered range by range, and ranges beyond the r-th row are dropped first.
    """
    if r <= DRIVER_DRAWS:
        top = df.orderBy(*order).limit(max(0, r))
        return top.withColumn("draw_id", F.row_number().over(Window.orderBy(*order)).cast("long") - 1)
    prefix = prefix_sums(df, order)
    near = [p for p, o in prefix.offsets if o < r]
    return prefix.only(near).where(F.col("lo") < r).withColumn("draw_id", F.col("lo")).drop("lo", "range", "w")
