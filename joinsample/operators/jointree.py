"""Samples of linear join trees and stars: statistics of all later tables weigh the first one's rows."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import SEED, draws, uint_below
from .prefix import locate, prefix_sums, with_range
from .semantics import wr_to_wor
from .sequential import wr_known_size
from .stats import full_frequencies, small
from .strategies import is_local, settled


@dataclass(frozen=True)
class Link:
    """A table of a chain: its rows' identity, the key towards the previous table (none for the first) and towards the next (none for the last)."""

    rows: DataFrame
    rid: str
    back: str | None
    ahead: str | None


class BushyTree(ValueError):
    """No way is known to push a sample to both operands."""


def weigh(chain: list[Link]) -> list[DataFrame]:
    """Each table as (rid, back, ahead, w): w counts the join rows of later tables that a row leads to."""
    out, after = [], None
    for link in reversed(chain):
        rows = link.rows.select(F.col(link.rid).alias("rid"), (F.col(link.back) if link.back else F.lit(None)).alias("back"), (F.col(link.ahead) if link.ahead else F.lit(None)).alias("ahead"))
        if after is None:
            rows = rows.withColumn("w", F.lit(1).cast("long"))
        else:
            sums = after.where("back is not null").groupBy(F.col("back").alias("ahead")).agg(F.sum("w").alias("w"))
            rows = rows.join(small(sums), "ahead").select("rid", "back", "ahead", "w")
        out.append(rows)
        after = rows
    return out[::-1]


def descend(drawn: DataFrame, rows: DataFrame, name: str, cuts_from: DataFrame) -> DataFrame:
    """``drawn`` (draw_id, ahead, off, ...) with the row of the next table whose weight interval, within the key, holds off.

    Only keys that were drawn are numbered; a key's rows are cut in ranges of
    rid, so a common key's running sums are taken by many tasks; ``cuts_from``
    is the plain table, for the quantiles.
    """
    asked = drawn.select(F.col("ahead").alias("back")).distinct()
    asked = F.broadcast(asked) if is_local(drawn) else asked
    own = with_range(rows.join(asked, "back", "left_semi"), "part", "rid", cuts_from)
    sums = own.groupBy("back", "part").agg(F.sum("w").alias("s"))
    before = F.coalesce(F.sum("s").over(Window.partitionBy("back").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sums = sums.withColumn("base", before)
    placed = drawn.withColumnRenamed("ahead", "key").join(sums, F.col("key") == F.col("back")).where((F.col("off") >= F.col("base")) & (F.col("off") < F.col("base") + F.col("s")))
    kept = [c for c in drawn.columns if c not in ("ahead", "off")]
    placed = placed.select("back", "part", (F.col("off") - F.col("base")).alias("at"), F.lit(1).alias("ask"), F.struct(*kept).alias("draw"), F.lit(None).alias("row"))
    lo = F.coalesce(F.sum("w").over(Window.partitionBy("back", "part").orderBy("rid").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    held = own.withColumn("at", lo).select("back", "part", "at", F.lit(0).alias("ask"), F.lit(None).alias("draw"), F.struct("rid", "ahead", "at").alias("row"))
    order = Window.partitionBy("back", "part").orderBy("at", "ask").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = held.unionByName(placed).withColumn("row", F.last("row", True).over(order)).where("ask = 1")
    return both.select("draw.*", F.col("row.rid").alias(name), F.col("row.ahead").alias("ahead"), (F.col("at") - F.col("row.at")).alias("off"))


def sample_chain(chain: list[Link], r: int, seed: int = SEED, mode: str = "WR") -> DataFrame:
    """(draw_id, rid1, rid2, ...) of r rows of the chain's join: one position each, divided among partners table by table."""
    if len(chain) < 2:
        raise ValueError("a chain has two tables or more")
    tables = weigh(chain)
    prefix = prefix_sums(tables[0], ["rid"], F.col("w"), plain(chain[0]))
    names = [f"rid{i + 1}" for i in range(len(chain))]
    if not prefix.total or r <= 0:
        empty = chain[0].rows.limit(0)
        return empty.select(F.lit(0).cast("long").alias("draw_id"), *[F.col(chain[0].rid).cast("long").alias(n) for n in names])
    spark, more = chain[0].rows.sparkSession, r
    while True:
        asked = draws(spark, more).withColumn("pos", uint_below(seed, "draw", prefix.total, "draw_id"))
        if mode != "WOR":
            break
        asked = wr_to_wor(asked, ["pos"], min(r, prefix.total))
        if asked.count() >= min(r, prefix.total):
            break
        more += r
    # a few draws are settled table by table, so that no table is read again for those behind it
    drawn = settled(locate(prefix, asked, ["rid", "ahead"]).select("draw_id", F.col("rid").alias("rid1"), "ahead", "off"), r)
    for rows, name, link in zip(tables[1:], names[1:], chain[1:], strict=True):
        drawn = settled(descend(drawn, rows, name, plain(link)), r)
    return drawn.select("draw_id", *names)


def sample_stepwise(chain: list[Link], r: int, seed: int = SEED) -> DataFrame:
    """The same law by repeated single-join sampling: every edge draws anew, with the composed statistics of what is left."""
    tables = weigh(chain)
    prefix = prefix_sums(tables[0], ["rid"], F.col("w"), plain(chain[0]))
    asked = draws(chain[0].rows.sparkSession, r).withColumn("pos", uint_below(seed, "draw", prefix.total, "draw_id"))
    drawn = settled(locate(prefix, asked, ["rid", "ahead", "w"]).select("draw_id", F.col("rid").alias("rid1"), "ahead", "w"), r)
    for i, rows in enumerate(tables[1:], 2):
        drawn = settled(drawn.withColumn("off", uint_below(seed, f"step{i}", F.col("w"), "draw_id")).drop("w"), r)
        drawn = settled(descend(drawn, rows, f"rid{i}", plain(chain[i - 1])).drop("off"), r)
        drawn = settled(drawn.join(rows.select(F.col("rid").alias(f"rid{i}"), "w"), f"rid{i}"), r)
    return drawn.select("draw_id", *[f"rid{i + 1}" for i in range(len(chain))])


def plain(link: Link) -> DataFrame:
    return link.rows.select(F.col(link.rid).alias("rid"))


def chain_size(chain: list[Link]) -> int:
    return int(weigh(chain)[0].agg(F.coalesce(F.sum(F.col("w").cast("decimal(38,0)")), F.lit(0))).first()[0])


def sample_star(fact: DataFrame, rid: list[str], dimensions: list[tuple[DataFrame, str, str]], r: int, seed: int = SEED) -> DataFrame:
    """r rows of a fact table with one partner in each dimension (rows, fact key, dimension key): weight is the product of the partners' numbers."""
    rows = fact
    weight = F.lit(1).cast("long")
    for i, (dim, own, key) in enumerate(dimensions):
        stats = full_frequencies(dim, key).select(F.col("key").alias(f"__k{i}"), F.col("m").alias(f"__m{i}"))
        rows = rows.join(small(stats), F.col(own) == F.col(f"__k{i}")).drop(f"__k{i}")
        weight = weight * F.col(f"__m{i}")
    prefix = prefix_sums(rows, rid, weight)
    asked = draws(fact.sparkSession, r).withColumn("pos", uint_below(seed, "draw", max(1, prefix.total), "draw_id"))
    keep = list(dict.fromkeys([*rid, *[own for _, own, _ in dimensions], *[f"__m{i}" for i in range(len(dimensions))]]))
    drawn = settled(locate(prefix, asked, keep), r)
    from .stats import ordinals

    for i, (dim, own, key) in enumerate(dimensions):
        # the position inside the weight, in mixed radix, picks one partner of each dimension
        drawn = drawn.withColumn(f"__o{i}", F.pmod("off", F.col(f"__m{i}"))).withColumn("off", F.floor(F.col("off") / F.col(f"__m{i}")))
        index = ordinals(dim.join(small(drawn.select(F.col(own).alias(key)).distinct()), key, "left_semi"), key, [dim.columns[0]])
        named = index.select(F.col(key).alias("__k"), F.col("ord").alias("__o"), F.col(dim.columns[0]).alias(f"dim{i + 1}"))
        drawn = settled(drawn.join(named, (F.col(own) == F.col("__k")) & (F.col(f"__o{i}") == F.col("__o"))).drop("__k", "__o"), r)
    return drawn.select("draw_id", *rid, *[f"dim{i + 1}" for i in range(len(dimensions))])


def sample_tree(tree, r: int, seed: int = SEED, linearised: DataFrame | None = None, rid: list[str] | None = None) -> DataFrame:
    """Bushy trees: refused, or, given their evaluated join, sampled by the baseline."""
    if linearised is None:
        raise BushyTree("a bushy tree has no known two-sided pushdown; give its evaluated join, or write it as a chain")
    return wr_known_size(linearised, r, rid or linearised.columns, seed)
