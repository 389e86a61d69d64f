"""Unweighted one-pass samplers, in exact positional and in physical (per-partition) forms."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import DRIVER_DRAWS, SEED, coin, draws, generator, u01, uint_below
from .prefix import draw, first_rows, locate, prefix_sums


def cf_scan(df: DataFrame, f: float, rid: list[str], seed: int = SEED, tag: str = "cf", fast: bool = False) -> DataFrame:
    """Independent coins: a filter in the scan, no shuffle, order kept."""
    return df.where(u01(seed, tag, *rid, fast=fast) < f)


def coins_with_skips(rows: DataFrame, weight: str, f: float, rid: list[str], seed: int = SEED, tag: str = "cfo") -> DataFrame:
    """Coins on each row's ``weight`` copies: (rows, ord) of those kept, without a coin per copy.

    Copies stand in stretches of about 1 / f. One uniform per stretch says whether
    it holds a hit and, as a skip, where the first is; only the copies behind it
    toss their own coins. A row's copies are listed block by block, never at once.
    """
    if f <= 0:
        return rows.limit(0).withColumn("ord", F.lit(0).cast("long"))
    stretch = skip_stretch(f)
    block = stretch * (65536 // stretch)
    own = rows.where(F.col(weight) > 0).withColumn("__block", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col(weight) - 1) / block))))
    # a small table is scanned by one task, and its copies are many: its blocks are dealt to as many tasks as the session shuffles into
    spark = rows.sparkSession
    own = own.repartition(max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), *rid, "__block")
    here = F.least(F.lit(block).cast("long"), F.col(weight) - F.col("__block") * block)
    own = own.withColumn("__s", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((here - 1) / stretch)))).withColumn("__s", F.col("__block") * (block // stretch) + F.col("__s"))
    u = u01(seed, tag, *rid, "__s")
    skip = F.lit(0).cast("long") if f >= 1 else F.floor(F.log(1 - u) / F.lit(math.log1p(-f))).cast("long")
    own = own.withColumn("__skip", skip).where((F.col("__skip") < stretch) & (F.col("__s") * stretch + F.col("__skip") < F.col(weight)))
    first = F.col("__s") * stretch + F.col("__skip")
    last = F.least((F.col("__s") + 1) * stretch, F.col(weight)) - 1
    # a row per copy, and not a function over an array, which would be interpreted
    own = own.withColumn("__first", first).withColumn("ord", F.explode(F.sequence(F.col("__first"), last)))
    kept = own.where((F.col("ord") == F.col("__first")) | coin(seed, tag + "-copy", f, *rid, "ord"))
    return kept.drop("__block", "__s", "__skip", "__first")


def skip_stretch(f: float) -> int:
    """Copies that share the uniform of a skip."""
    return max(1, min(1024, round(1 / f)))


def wor_reservoir(df: DataFrame, r: int, rid: list[str], seed: int = SEED, tag: str = "wor") -> DataFrame:
    """r distinct rows: the smallest keyed uniforms, as a mergeable top-r; a large r is numbered by ranges."""
    return first_rows(df.withColumn("__u", u01(seed, tag, *rid)), ["__u", *rid], r).drop("__u")


def wor_with_skips(df: DataFrame, r: int, rid: list[str], n: int, seed: int = SEED, tag: str = "skip") -> DataFrame:
    """r distinct rows of n by skips: sorted distinct positions are drawn first, and only ranges that hold one are read again."""
    prefix = prefix_sums(df.select(*rid), rid)
    asked = distinct_positions(df.sparkSession, min(n, prefix.total), r, seed, tag)
    return locate(prefix, asked, rid).select("draw_id", *rid).join(df, rid).select("draw_id", *df.columns)


def distinct_positions(spark, n: int, r: int, seed: int = SEED, tag: str = "draw") -> DataFrame:
    """(draw_id, pos): r distinct positions below n. More than half are drawn as those left out; else as many draws at once as r distinct ones are expected to take."""
    r = max(0, min(r, n))
    if 2 * r > n:
        gone = distinct_positions(spark, n, n - r, seed, tag + "-out")
        kept = spark.range(n).select(F.col("id").alias("pos")).join(gone.select("pos"), "pos", "left_anti")
        return first_rows(kept, ["pos"], r).select("draw_id", "pos")
    more = draws_for(n, r)
    while True:
        asked = draws(spark, more).withColumn("pos", uint_below(seed, tag, max(1, n), "draw_id"))
        first = asked.groupBy("pos").agg(F.min("draw_id").alias("draw_id"))
        if first.count() >= r:
            return first_rows(first, ["draw_id"], r).select("draw_id", "pos")
        more += r


def draws_for(n: int, r: int) -> int:
    """Draws with replacement from n that hold r distinct ones, but for about four deviations."""
    if not r:
        return 0
    expected = -n * math.log1p(-r / n) if r < n else n * (math.log(max(n, 2)) + 1)
    return math.ceil(max(r, expected) + 4 * math.sqrt(max(0.0, expected - r)) + 4)


def wr_known_size(df: DataFrame, r: int, rid: list[str], seed: int = SEED, tag: str = "draw", cuts_from: DataFrame | None = None) -> DataFrame:
    """r copies with replacement: r positions, uniform in the row numbers, located by rid order."""
    prefix = prefix_sums(df, rid, cuts_from=cuts_from)
    if not prefix.total or r <= 0:
        return df.limit(0).select(F.lit(0).cast("long").alias("draw_id"), *df.columns)
    return draw(prefix, r, df.columns, seed, tag).select("draw_id", *df.columns)


def wr_skip(df: DataFrame, r: int, rid: list[str], seed: int = SEED, tag: str = "draw") -> DataFrame:
    """The skip form: only rows that get a copy are fetched, by a semi-join of the narrow draw with the rows."""
    narrow = wr_known_size(df.select(*rid), r, rid, seed, tag)
    return narrow.join(df, rid)


def blocks(files: DataFrame) -> DataFrame:
    """(file_path, block_start, rows) of a table read with positions."""
    return files.groupBy("file_path", "block_start").agg(F.count(F.lit(1)).alias("rows"))


def wr_blocks(files: DataFrame, r: int, seed: int = SEED, tag: str = "block") -> DataFrame:
    """r draws from rows read with positions: blocks get their quota first; only rows of blocks with one are numbered and joined."""
    place = ["file_path", "block_start"]
    prefix = prefix_sums(blocks(files), ["block_start", "file_path"], F.col("rows"))
    if not prefix.total or r <= 0:
        return files.limit(0).select(F.lit(0).cast("long").alias("draw_id"), *files.columns)
    positions = draws(files.sparkSession, r).withColumn("pos", uint_below(seed, tag, prefix.total, "draw_id"))
    quota = locate(prefix, positions, place).select("draw_id", *place, "off")
    if r <= DRIVER_DRAWS:
        # the quotas are at most r rows: files without one are not opened, other blocks' rows go in the scan
        told = quota.collect()
        quota = files.sparkSession.createDataFrame(told, quota.schema)
        files = files.where(F.col("file_path").isin(sorted({q["file_path"] for q in told})))
    rows = files.join(quota.select(*place).distinct(), place, "left_semi")
    rows = rows.withColumn("off", F.row_number().over(Window.partitionBy(*place).orderBy("row_index")).cast("long") - 1)
    return rows.join(quota, [*place, "off"]).select("draw_id", *files.columns)


def wr_reservoir_slots(df: DataFrame, r: int, rid: list[str], seed: int = SEED, tag: str = "slot") -> DataFrame:
    """Size unknown: each slot keeps the row with its smallest key; the same law as replacing with odds 1/N. r hashes a row: for small r."""
    return slots(df, r, rid, lambda u: u, seed, tag)


def slots(df: DataFrame, r: int, rid: list[str], key, seed: int, tag: str) -> DataFrame:
    """Each slot's smallest key. r hashes a row, aggregated before they are shuffled: for small r; `reservoirs` has one pass whatever r is."""
    numbers = F.sequence(F.lit(0), F.lit(max(0, r - 1))).cast("array<bigint>")
    wide = df.withColumn("draw_id", F.explode(numbers)) if r > 0 else df.limit(0).withColumn("draw_id", F.lit(0).cast("long"))
    best = wide.groupBy("draw_id").agg(F.min_by(F.struct(*df.columns), F.struct(key(u01(seed, tag, "draw_id", *rid)), *rid)).alias("row"))
    return best.select("draw_id", "row.*")


def two_level(df: DataFrame, r: int, weight: str | None = None, seed: int = SEED) -> DataFrame:
    """The physical form: partition totals, a multinomial over partitions, then conditional binomials inside each.

    The first pass sends one total per partition; the second emits copies as
    rows stream by, in O(1) memory, and stops once its quota is spent. Both
    passes must see the same partitions, so ``df`` should be a scan, not the
    output of an adaptive shuffle.
    """
    columns = df.columns
    schema = df.schema

    def totals(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        total = 0.0
        for p in it:
            total += float(len(p) if weight is None else p[weight].clip(lower=0).sum())
        yield pd.DataFrame({"part": [TaskContext.get().partitionId()], "total": [total]})

    own = df.select(weight) if weight else df.select(F.lit(1).alias("one"))
    sums = dict((int(a), float(b)) for a, b in own.mapInPandas(totals, "part int, total double").collect())
    whole = sum(sums.values())
    parts = sorted(sums)
    quota = dict(zip(parts, generator(seed, "two-level", r).multinomial(r, [sums[p] / whole for p in parts]).tolist(), strict=True)) if whole > 0 else {}

    def copies(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        left, mass, rng = quota.get(part, 0), sums.get(part, 0.0), generator(seed, "two-level-part", part)
        for p in it:
            if left <= 0:
                return
            w = np.ones(len(p)) if weight is None else p[weight].clip(lower=0).to_numpy(dtype=float)
            if w.sum() <= 0:
                continue
            # a batch takes its share of what is left, its rows share that
            k = rng.binomial(left, min(1.0, w.sum() / mass)) if w.sum() < mass else left
            mass -= w.sum()
            left -= k
            if k:
                yield p.iloc[np.repeat(np.arange(len(p)), rng.multinomial(k, w / w.sum()))]

    return df.select(*columns).mapInPandas(copies, schema)


def reservoirs(df: DataFrame, r: int, weight: str | None = None, seed: int = SEED) -> DataFrame:
    """The physical reservoir: one per partition in numpy, merged slot by slot with odds W_b / (W_a + W_b).

    A slot's merge is again a race: a partition's slot carries its weight, and
    the winner is the smallest exponential key over it, so the merge is one
    partial and one final aggregation.
    """
    columns, schema = df.columns, df.schema

    def local(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        rng, total, held = generator(seed, "reservoir", part), 0.0, None
        for p in it:
            w = np.ones(len(p)) if weight is None else p[weight].clip(lower=0).to_numpy(dtype=float)
            s = w.sum()
            if s <= 0:
                continue
            total += s
            taken = rng.random(r) < s / total
            pick = p.iloc[rng.choice(len(p), int(taken.sum()), p=w / s)].reset_index(drop=True)
            if held is None:
                held = pick
            elif len(pick):
                held.iloc[np.flatnonzero(taken)] = pick.to_numpy(dtype=object)
        if held is not None and len(held) == r:
            held.insert(0, "draw_id", np.arange(r))
            held.insert(1, "mass", total)
            held.insert(2, "race", rng.exponential(size=r) / total)
            yield held

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
    parts = df.select(*columns).mapInPandas(local, f"draw_id long, mass double, race double, {fields}")
    return parts.groupBy("draw_id").agg(F.min_by(F.struct(*columns), "race").alias("row")).select("draw_id", "row.*")


def one_per_group(df: DataFrame, group: list[str], rid: list[str], seed: int = SEED, tag: str = "one") -> DataFrame:
    """One uniform row of each group, with partial aggregation."""
    picked = df.groupBy(*group).agg(F.min_by(F.struct(*[c for c in df.columns if c not in group]), F.struct(u01(seed, tag, *group, *rid), *rid)).alias("row"))
    return picked.select(*group, "row.*")


def wr_per_group(numbered: DataFrame, demand: DataFrame, group: str, seed: int = SEED, tag: str = "cnt") -> DataFrame:
    """``demand`` (group, k, m): k draws with replacement from the m rows of each group, numbered by ``ord``."""
    asked = demand.withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("k").cast("long") - 1)))
    asked = asked.where("k > 0").select(group, "i", uint_below(seed, tag, F.col("m"), group, "i").alias("ord"))
    return asked.join(numbered, [group, "ord"])


def wor_per_group(df: DataFrame, group: str, k: Column | int, rid: list[str], seed: int = SEED, tag: str = "worg", salts: int = 64) -> DataFrame:
    """At most k distinct rows of each group: the smallest uniforms of each salted part, then those of the group, so a hot group is sorted in parts."""
    u, salt = u01(seed, tag, group, *rid), F.pmod(F.xxhash64(*rid), F.lit(salts))
    rows = df.withColumn("__u", u).withColumn("__salt", salt)
    for keys in ([group, "__salt"], [group]):
        rows = rows.withColumn("__n", F.row_number().over(Window.partitionBy(*keys).orderBy("__u", *rid))).where(F.col("__n") <= k)
    return rows.drop("__n", "__u", "__salt")


def keep_order(sample: DataFrame, rid: list[str]) -> DataFrame:
    """A fixed-size sample in the order of its input: r rows are sorted, not the input."""
    return sample.orderBy(*rid, "draw_id")
