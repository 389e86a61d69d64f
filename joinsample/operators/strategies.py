"""Join-sampling strategies: r rows of an equi-join, with replacement, without and by coins.

All take two sides with a key ``a`` and an identity ``rid`` (renamed to rid1 and
rid2), and return draw_id, a, rid1, rid2; payload is fetched for the r rows at
the end (`fetch`). Full join, weighted stream and chains use one position per
draw for both choices, so with the same tag they return the same sample.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F

from ..functions.rng import DRIVER_DRAWS, SEED, binomial, bits52, u01, uint_below
from .meter import Meter
from .prefix import draw, first_rows, locate, prefix_parts, prefix_sums
from .semantics import wr_to_wor
from .sequential import cf_scan, coins_with_skips, distinct_positions, draws_for, wr_known_size
from .stats import attach, end_biased, full_frequencies, join_size, max_frequency, ordinals, small
from .weighted import wr_weighted, wr_weighted_reservoir

COLUMNS = ["draw_id", "a", "rid1", "rid2"]


def left(r1: DataFrame) -> DataFrame:
    return r1.select("a", F.col("rid").alias("rid1")).where("a is not null")


def right(r2: DataFrame) -> DataFrame:
    return r2.select("a", F.col("rid").alias("rid2")).where("a is not null")


def joined(r1: DataFrame, r2: DataFrame) -> DataFrame:
    return left(r1).join(right(r2), "a")


def none(r1: DataFrame, r2: DataFrame) -> DataFrame:
    return joined(r1.limit(0), r2.limit(0)).select(F.lit(0).cast("long").alias("draw_id"), "a", "rid1", "rid2")


def fetch(sample: DataFrame, r1: DataFrame, r2: DataFrame) -> DataFrame:
    """The sampled rows with all columns of both sides (the key once)."""
    one = r1.withColumnRenamed("rid", "rid1").drop("a")
    two = r2.withColumnRenamed("rid", "rid2").drop("a")
    return sample.join(one, "rid1").join(two, "rid2")


def settled(drawn: DataFrame, r: int) -> DataFrame:
    """A few draws (at most r rows) as a table of their own, so that what follows does not make them again; many stay as they are."""
    return few_rows(drawn, drawn.collect()) if r <= DRIVER_DRAWS else drawn


def few_rows(drawn: DataFrame, rows: list) -> DataFrame:
    """Collected rows of ``drawn`` as a table that knows that it is small, and its largest ``m2``."""
    few = drawn.sparkSession.createDataFrame(rows, drawn.schema)
    few._few, few._most = True, max((x["m2"] for x in rows), default=0) if "m2" in drawn.columns else None
    return few


def largest(drawn: DataFrame) -> int | None:
    """The largest number of partners of a draw, if that is known without a run."""
    return drawn._most if is_local(drawn) else None


def counted(r1: DataFrame, r2: DataFrame) -> DataFrame:
    """(a, rid1, m2): rows of the join streamed and counted by outer row."""
    return joined(r1, r2).groupBy("rid1").agg(F.any_value("a").alias("a"), F.count(F.lit(1)).alias("m2"))


def full_join(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED, tag: str = "draw", meter: Meter | None = None) -> DataFrame:
    """Baseline: the whole join, streamed into an unweighted sampler by position in (rid1, rid2) order.

    The join is evaluated once; what is kept of it are numbers per outer row.
    Of the outer rows that draws fall on, the partner is then looked up in its order.
    """
    prefix = prefix_sums(counted(r1, r2), ["rid1"], F.col("m2"), left(r1))
    if meter is not None:
        meter.note(rows_intermediate=prefix.total, n=prefix.total)
    if not prefix.total or r <= 0:
        return none(r1, r2)
    return partners(settled(draw(prefix, r, ["a", "rid1", "m2"], seed, tag), r), r2)


def full_join_cf(r1: DataFrame, r2: DataFrame, f: float, seed: int = SEED) -> DataFrame:
    return cf_scan(joined(r1, r2), f, ["rid1", "rid2"], seed).select("a", "rid1", "rid2")


def weighted_draw(r1: DataFrame, stats: DataFrame, r: int, seed: int, tag: str = "draw", sampler: str = "known_total") -> DataFrame:
    """S1: r draws of R1 with the number of partners as weight; ``off`` (known total) is uniform in [0, m2)."""
    rows = attach(left(r1), stats)
    if sampler == "known_total":
        prefix = prefix_sums(rows, ["rid1"], F.col("m2"), left(r1))
        if not prefix.total or r <= 0:
            return rows.limit(0).select(F.lit(0).cast("long").alias("draw_id"), *rows.columns, F.lit(0).cast("long").alias("off"))
        return settled(draw(prefix, r, rows.columns, seed, tag).select("draw_id", *rows.columns, "off"), r)
    drawn = wr_weighted_reservoir(rows, "m2", r, ["rid1"], seed, tag).withColumn("off", uint_below(seed, tag + "-partner", F.col("m2"), "draw_id"))
    return settled(drawn, r)


#: Rows of a key that one task numbers.
NUMBERED = 250_000


def numbered(r2: DataFrame, asked: DataFrame, most: int | None) -> DataFrame:
    """R2's rows of the keys in ``asked`` with their ordinals; a key of more than ``NUMBERED`` rows (or of unknown size) is numbered range by range."""
    rows = right(r2).join(asked, "a", "left_semi")
    if most is not None and most <= NUMBERED:
        return rows.withColumn("ord", F.row_number().over(Window.partitionBy("a").orderBy("rid2")).cast("long") - 1)
    return ordinals(rows, "a", ["rid2"])


def partners(drawn: DataFrame, r2: DataFrame, index: DataFrame | None = None, meter: Meter | None = None) -> DataFrame:
    """The partner with ordinal ``off`` of each draw: one equi-join on (key, ordinal), so a common key is spread."""
    asked = drawn.select("draw_id", "a", "rid1", F.col("off").alias("ord"))
    if index is None:
        local = is_local(drawn)
        index = numbered(r2, F.broadcast(drawn.select("a").distinct()) if local else drawn.select("a").distinct(), largest(drawn))
    if is_local(drawn):
        asked = F.broadcast(asked)
    out = index.select("a", "ord", "rid2").join(asked, ["a", "ord"]).select(*COLUMNS)
    return out if meter is None else meter.watch(out, "lookups")


def is_local(df: DataFrame) -> bool:
    """Whether `settled` made ``df``, a table of at most ``DRIVER_DRAWS`` rows."""
    return getattr(df, "_few", False) is True


def weighted_stream(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED, stats: DataFrame | None = None, index: DataFrame | None = None, sampler: str = "known_total", independent_partner: bool = False, meter: Meter | None = None) -> DataFrame:
    """Weighted draws of R1, one random partner each: no rejection, r lookups."""
    stats = full_frequencies(r2) if stats is None else stats
    drawn = weighted_draw(r1, stats, r, seed, sampler=sampler)
    if independent_partner:
        drawn = drawn.withColumn("off", uint_below(seed, "partner", F.col("m2"), "draw_id"))
    return partners(drawn, r2, index, meter)


def expand(drawn: DataFrame, r2: DataFrame, r: int | None = None) -> DataFrame:
    """Every partner of every draw: the intermediate rows of the grouped strategy. The draws are broadcast if r is known to be small."""
    return small(drawn.select("draw_id", "a", "rid1"), r).join(right(r2), "a")


def pick_one(pairs: DataFrame, seed: int, fast: bool = False) -> DataFrame:
    """One random row of each draw's group, aggregated before it is shuffled; a number as rid2 lets a hash table do it."""
    kind = pairs.schema["rid2"].dataType.simpleString()
    if kind in ("bigint", "int"):
        best = pairs.groupBy("draw_id").agg(F.any_value("a").alias("a"), F.any_value("rid1").alias("rid1"), F.min_by("rid2", bits52(seed, "pick", "draw_id", "rid2", fast=fast)).alias("rid2"))
        return best
    best = pairs.groupBy("draw_id").agg(F.min_by(F.struct("a", "rid1", "rid2"), F.struct(u01(seed, "pick", "draw_id", "rid2", fast=fast), "rid2")).alias("row"))
    return best.select("draw_id", "row.*")


def grouped(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED, stats: DataFrame | None = None, sampler: str = "known_total", fast: bool = False, meter: Meter | None = None) -> DataFrame:
    """Weighted draws, joined with all their partners, one kept of each group: statistics but no index."""
    stats = full_frequencies(r2) if stats is None else stats
    return pick_of(weighted_draw(r1, stats, r, seed, sampler=sampler), r2, r, seed, fast, meter)


def pick_of(drawn: DataFrame, r2: DataFrame, r: int, seed: int, fast: bool = False, meter: Meter | None = None) -> DataFrame:
    pairs = expand(drawn, r2, r)
    return pick_one(pairs if meter is None else meter.watch(pairs, "rows_intermediate"), seed, fast).select(*COLUMNS)


def count_matched(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED, stats: DataFrame | None = None, meter: Meter | None = None) -> DataFrame:
    """Weighted draws counted by key; as many partners per key drawn in one scan of R2; the two matched at random inside a key."""
    stats = full_frequencies(r2) if stats is None else stats
    return matched_by_count(weighted_draw(r1, stats, r, seed), r2, seed, meter)


def matched_by_count(drawn: DataFrame, r2: DataFrame, seed: int, meter: Meter | None = None, stream: bool = False) -> DataFrame:
    """Draws counted by key, that many partners drawn for each key, matched inside the key.

    ``stream``: the matching order of a stream that emits a key's partners as they
    come: the j-th partner in R2's order goes to a random draw that is still free.
    Else partners and draws are matched by a random order of the draws. Both give
    every matching the same odds.
    """
    asked = drawn.withColumn("i", F.row_number().over(Window.partitionBy("a").orderBy("draw_id")).cast("long") - 1)
    asked = asked.select("a", "i", "m2", uint_below(seed, "cnt", F.col("m2"), "a", "i").alias("ord"))
    local = is_local(drawn)
    keys = drawn.select("a").distinct()
    index = numbered(r2, F.broadcast(keys) if local else keys, largest(drawn))
    second = index.join(F.broadcast(asked) if local else asked, ["a", "ord"]).select("a", "i", "ord", "rid2")
    if meter is not None:
        second = meter.watch(second, "rows_intermediate")
    if stream:
        second = second.withColumn("i", F.row_number().over(Window.partitionBy("a").orderBy("ord", "i")).cast("long") - 1)
    mixed = drawn.withColumn("i", F.row_number().over(Window.partitionBy("a").orderBy(u01(seed, "match", "draw_id"), "draw_id")).cast("long") - 1)
    return mixed.join(second.drop("ord"), ["a", "i"]).select(*COLUMNS)


def partitioned(r1: DataFrame, r2: DataFrame, r: int, pct: float, seed: int, hist: DataFrame | None, high_part, coins_first: bool, meter: Meter | None = None) -> DataFrame:
    """The partial-statistics plan: a histogram of R2's frequent values is all that is known.

    One pass over R1 flags its rows by the histogram, which also weighs the
    frequent ones (n_hi falls out of it); the rare ones are joined with R2's
    rare rows, counted by outer row as the join streams (n_lo falls out of
    that). r coins with odds n_hi : n_lo say which part each draw comes from;
    staged draws are i.i.d., so a draw keeps its number.
    """
    spark = r1.sparkSession
    known = (end_biased(r2, "a", pct) if hist is None else hist).select(F.col("key").alias("__key"), F.col("m").alias("m2"))
    known = F.broadcast(spark.createDataFrame(known.collect(), known.schema))  # at most 100 / pct rows
    flagged = left(r1).join(known, F.col("a") == F.col("__key"), "left").drop("__key")
    rare = right(r2).join(known, F.col("a") == F.col("__key"), "left_anti")
    low = flagged.where("m2 is null").drop("m2").join(rare.select("a"), "a").groupBy("rid1").agg(F.any_value("a").alias("a"), F.count(F.lit(1)).alias("m2"))
    rows = flagged.where("m2 is not null").select("a", "rid1", "m2", F.lit(True).alias("hi")).unionByName(low.select("a", "rid1", "m2", F.lit(False).alias("hi")))
    lo, hi = prefix_parts(rows, ["rid1"], F.col("m2"), left(r1), "hi")
    if meter is not None:
        meter.note(n=lo.total + hi.total, n_lo=lo.total, n_hi=hi.total, rows_intermediate=lo.total)
    if lo.total + hi.total == 0 or r <= 0:
        return none(r1, r2)
    coin = u01(seed, "coin", "draw_id") < F.lit(hi.total / (hi.total + lo.total))
    columns, parts = ["a", "rid1", "m2"], []
    high = draw(hi, r, columns, seed, keep=coin if coins_first else None)
    low = draw(lo, r, columns, seed, keep=~coin)
    if r <= DRIVER_DRAWS:
        # both parts' draws in one run
        rows = high.withColumn("hi", F.lit(True)).unionByName(low.withColumn("hi", F.lit(False))).collect() if hi.total and lo.total else [*(high if hi.total else low).withColumn("hi", F.lit(bool(hi.total))).collect()]
        high, low = (few_of(high, rows, side) for side in (True, False))
    if hi.total:
        parts.append(high_part(high, right(r2).withColumnRenamed("rid2", "rid")).where(coin))
    if lo.total:
        parts.append(partners(low, rare.withColumnRenamed("rid2", "rid")))
    out = parts[0].select(*COLUMNS)
    return out if len(parts) == 1 else out.unionByName(parts[1].select(*COLUMNS))


def few_of(drawn: DataFrame, rows: list, side: bool) -> DataFrame:
    """The collected draws of one part."""
    return few_rows(drawn, [Row(**{c: x[c] for c in drawn.columns}) for x in rows if x["hi"] == side])


def freq_partition(r1: DataFrame, r2: DataFrame, r: int, pct: float = 2.0, seed: int = SEED, hist: DataFrame | None = None, fast: bool = False, meter: Meter | None = None) -> DataFrame:
    """Full join on the rare values, grouped sampling on the frequent ones, mixed by coins: a small histogram is all it needs."""
    return partitioned(r1, r2, r, pct, seed, hist, lambda drawn, two: pick_of(drawn, two, r, seed, fast, meter), True, meter)


def indexed_hi(r1: DataFrame, r2: DataFrame, r: int, pct: float = 2.0, seed: int = SEED, hist: DataFrame | None = None, index: DataFrame | None = None, meter: Meter | None = None) -> DataFrame:
    """As above, with an index on the frequent values (or on all) instead of their expansion."""
    return partitioned(r1, r2, r, pct, seed, hist, lambda drawn, two: partners(drawn, two, index, meter), True, meter)


def hybrid_count(r1: DataFrame, r2: DataFrame, r: int, pct: float = 2.0, seed: int = SEED, hist: DataFrame | None = None, meter: Meter | None = None) -> DataFrame:
    """As above, with a counting scan of the frequent values instead of an index."""
    return partitioned(r1, r2, r, pct, seed, hist, lambda drawn, two: matched_by_count(drawn, two, seed, meter), False, meter)


def rejection(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED, max_iterations: int = 10_000_000, stats: DataFrame | None = None, index: DataFrame | None = None) -> tuple[DataFrame, dict]:
    """Baseline: uniform row, uniform partner, accepted with m2 / M; candidates are tried in batches until r are accepted.

    What it knows are R2's frequencies and R1's size; how many candidates a
    sample takes it learns from the batches. Returns the sample and
    {"iterations", "accepted", "batches"}; raises when ``max_iterations``
    candidates did not suffice.
    """
    spark = r1.sparkSession
    stats = full_frequencies(r2) if stats is None else stats
    top = max_frequency(stats)
    rows = prefix_sums(left(r1), ["rid1"])
    if not top or not rows.total or r <= 0:
        return none(r1, r2), {"iterations": 0, "accepted": 0, "batches": 0}
    tried, batches, accepted, size = 0, [], 0, 2 * r + 16
    while accepted < r:
        size = min(size, max_iterations - tried)
        if size <= 0:
            raise RuntimeError(f"{accepted} of {r} accepted after {tried} candidates")
        candidates = spark.range(tried, tried + size).select(F.col("id").alias("draw_id"))
        drawn = locate(rows, candidates.withColumn("pos", uint_below(seed, "c1", rows.total, "draw_id")), ["a", "rid1"])
        met = drawn.join(small(stats.select(F.col("key").alias("a"), F.col("m").alias("m2"))), "a")
        kept = met.where(u01(seed, "acc", "draw_id") < F.col("m2") / F.lit(top)).withColumn("off", uint_below(seed, "c2", F.col("m2"), "draw_id")).select("draw_id", "a", "rid1", "m2", "off")
        kept = settled(first_rows_of(kept, r - accepted), r)
        batches.append(kept)
        accepted += kept.count()
        tried += size
        # about as many as are missing, by the odds seen so far
        size = int(1.2 * (r - accepted) * tried / accepted) + 16 if accepted else 4 * size
    found = batches[0]
    for b in batches[1:]:
        found = found.unionByName(b)
    last = found.agg(F.max("draw_id")).first()[0]
    chosen = settled(first_rows(found, ["draw_id"], r), r)
    return partners(chosen, r2, index), {"iterations": int(last) + 1, "accepted": r, "batches": len(batches)}


def first_rows_of(kept: DataFrame, r: int) -> DataFrame:
    """The first r rows by draw_id, which they keep."""
    numbered_ = first_rows(kept.withColumn("__id", F.col("draw_id")), ["draw_id"], r)
    return numbered_.withColumn("draw_id", F.col("__id")).drop("__id")


def oblivious(r1: DataFrame, r2: DataFrame, f1: float, f2: float, seed: int = SEED) -> DataFrame:
    """Negative control: coins on both sides, then the join. Not a sample of the join."""
    return cf_scan(left(r1), f1, ["rid1"], seed, "ob1").join(cf_scan(right(r2), f2, ["rid2"], seed, "ob2"), "a").select("a", "rid1", "rid2")


def without_replacement(strategy, r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED, **options) -> DataFrame:
    """Any strategy without replacement: repeats go; as much is drawn at once as r distinct rows are expected to take (r is capped at the join's size).

    More than half of the join is drawn as distinct positions, as conversion would draw it many times over.
    """
    n = join_size(full_frequencies(r1), full_frequencies(r2))
    r = min(r, n)
    if 2 * r > n:
        return positions_without_replacement(r1, r2, r, seed)
    more = draws_for(n, r)
    while r:
        out = wr_to_wor(strategy(r1, r2, more, seed=seed, **options), ["rid1", "rid2"], r)
        if out.count() >= r:
            return out.select(*COLUMNS)
        more += r
    return none(r1, r2)


def positions_without_replacement(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED) -> DataFrame:
    """Directly: distinct positions of the join that is never made, then one lookup each."""
    stats = full_frequencies(r2)
    prefix = prefix_sums(attach(left(r1), stats), ["rid1"], F.col("m2"), left(r1))
    r = min(prefix.total, r)
    if r <= 0:
        return none(r1, r2)
    asked = distinct_positions(r1.sparkSession, prefix.total, r, seed)
    return partners(settled(locate(prefix, asked, ["a", "rid1", "m2"]), r), r2)


def weighted_stream_cf(r1: DataFrame, r2: DataFrame, f: float, seed: int = SEED) -> DataFrame:
    """Coins on the join without it: each row of R1 tosses for its partners' ordinals, by skips, so the cost is about the hits and not the join."""
    rows = attach(left(r1), full_frequencies(r2))
    asked = coins_with_skips(rows, "m2", f, ["rid1"], seed).select("a", "rid1", "ord")
    # R1's keys, and not those asked for, as these would toss every coin again; the hits, far more than R2's rows, are not sorted
    index = ordinals(right(r2).join(small(left(r1).select("a").distinct()), "a", "left_semi"), "a", ["rid2"])
    return asked.join(index.hint("shuffle_hash"), ["a", "ord"]).select("a", "rid1", "rid2")


def by_coins(strategy, r1: DataFrame, r2: DataFrame, f: float, seed: int = SEED, **options) -> DataFrame:
    """Any strategy as a coin sample: a binomial number of rows, then that many without replacement."""
    n = join_size(full_frequencies(r1), full_frequencies(r2))
    return without_replacement(strategy, r1, r2, binomial(n, f, seed, "cf-join"), seed, **options).select("a", "rid1", "rid2")


def foreign_key(fact: DataFrame, dimension: DataFrame, r: int, seed: int = SEED) -> DataFrame:
    """The key is unique in R2: a sample of R1's rows with a partner, then r lookups."""
    kept = left(fact).join(right(dimension).select("a"), "a", "left_semi")
    return wr_known_size(kept, r, ["rid1"], seed).join(right(dimension), "a").select(*COLUMNS)


def left_outer(r1: DataFrame, r2: DataFrame, r: int, seed: int = SEED) -> DataFrame:
    """A sample of the left outer join: a row without a partner weighs 1 and keeps a null partner."""
    stats = full_frequencies(r2).select(F.col("key").alias("a"), F.col("m").alias("m2"))
    rows = r1.select("a", F.col("rid").alias("rid1")).join(stats, "a", "left").withColumn("weight", F.greatest(F.coalesce("m2", F.lit(0)), F.lit(1)))
    drawn = wr_weighted(rows, F.col("weight"), r, ["rid1"], seed)
    index = ordinals(right(r2), "a", ["rid2"]).select("a", F.col("ord").alias("off"), "rid2")
    return drawn.select("draw_id", "a", "rid1", "off").join(index, ["a", "off"], "left").select(*COLUMNS)


def null_safe(df: DataFrame, key: str = "a") -> DataFrame:
    """``df`` with the key boxed in an array, so that null keys match each other in any strategy."""
    return df.withColumn(key, F.array(key))


def condition_join(r1: DataFrame, r2: DataFrame, condition: Column, r: int, seed: int = SEED) -> DataFrame:
    """Any join condition: only the full-join baseline applies. R2 is broadcast if it is counted to be small."""
    one, two = r1.select(F.col("rid").alias("rid1"), F.col("a").alias("a1")), r2.select(F.col("rid").alias("rid2"), F.col("a").alias("a2"))
    return wr_known_size(one.join(small(two, two.count()), condition), r, ["rid1", "rid2"], seed)


STRATEGIES = {"full_join": full_join, "weighted_stream": weighted_stream, "grouped": grouped, "freq_partition": freq_partition, "indexed_hi": indexed_hi, "count_matched": count_matched, "hybrid_count": hybrid_count}
