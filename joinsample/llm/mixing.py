"""Mixing sources to target weights by exponential keys and prefix sums; DataFrame functions only.

Size of a document: its words, maximal runs other than 0x20 and 0x09-0x0D
(null: 0). Sources in code point order, null last, get the weights of a cycle;
all targets share the corpus's total size by weight, except that a target stops
at ``epochs`` times its source's size, the excess going to the others by weight
(the water level is found in one pass over the sources, sorted by cap over
weight).

A source first repeats completely as often as its target allows. The rest is
filled by sampling: a document's key is -ln(u) / quality, u a keyed hash of its
id, so smaller keys go to documents of higher quality with matching odds;
documents are taken in key order while at least half of each fits. The order
within a source is a two-level prefix sum: keys fall in narrow ranges, ranges
are summed per source, and only within a range are rows sorted, so the largest
source is spread over as many tasks as it has ranges.

Quality is 0.1 plus 0.9 times the share of words among words and runs of signs
that are neither letters nor white space. Null ids and equal rows are kept as
rows of their own; empty documents are never counted; an empty table gives an
empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import bisected, constants
from .exchange import saved

WORD = r"[^\x20\x09-\x0D]+"
SIGNS = r"[^\p{L}\x20\x09-\x0D]+"


def unit(tag: str, *columns: Column) -> Column:
    """Keyed uniform in (0, 1): 52 bits of MD5, the same in any SQL engine."""
    text = F.concat_ws("|", F.lit(tag), *[F.coalesce(c.cast("string"), F.lit("")) for c in columns])
    return (F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long").cast("double") + 0.5) / F.lit(4503599627370496.0)


class Mixing:
    def __init__(self, weights: tuple[float, ...] = (1.0, 2.0, 3.0), epochs: int = 3, seed: str = "mix", rows_per_range: int = 20_000):
        self.weights, self.epochs, self.seed, self.rows_per_range = weights, epochs, seed, rows_per_range

    def targets(self, sized: DataFrame) -> DataFrame:
        """(source, source_size, target) from (source, size); one row per source."""
        per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
        order = Window.orderBy(F.col("source").asc_nulls_last())
        place = F.pmod(F.row_number().over(order) - 1, F.lit(len(self.weights)))
        per = per.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in self.weights]), (place + 1).cast("int")))
        per = per.withColumn("cap", (F.lit(self.epochs) * F.col("source_size")).cast("double"))
        rising = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
        total = F.sum("source_size").over(Window.partitionBy())
        stopped = F.coalesce(F.sum("cap").over(rising.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
        left = F.sum("weight").over(rising.rowsBetween(Window.currentRow, Window.unboundedFollowing))
        per = per.withColumn("level", (total - stopped) / left).withColumn("place", F.row_number().over(rising))
        free = F.col("level") < F.col("cap") / F.col("weight")
        level = F.min(F.when(free, F.struct("place", "level"))).over(Window.partitionBy())["level"]
        per = per.withColumn("water", level)
        target = F.when(F.col("water").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("water") * F.col("weight")))
        return per.select("source", "source_size", target.alias("target"))

    def plan(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
        """Per row: id, source, size, source_size, target, taken, times."""
        text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
        size, signs = F.regexp_count(text, F.lit(WORD)).cast("long"), F.regexp_count(text, F.lit(SIGNS))
        rows = docs.select(F.col(id_col).alias("id"), F.col(source_col).cast("string").alias("source"), size.alias("size"), signs.alias("signs"))
        quality = F.lit(0.1) + F.lit(0.9) * F.col("size") / F.greatest(F.col("size") + F.col("signs"), F.lit(1))
        rows = saved(rows.select("id", "source", "size", (-F.log(unit(self.seed, F.col("id"))) / quality).alias("key")))
        # quantiles of the keys, each cut evenly, so ranges hold about as many rows whatever the qualities
        count, cuts = rows.agg(F.count(F.lit(1)), F.percentile_approx("key", F.array(*[F.lit(i / 64) for i in range(65)]), F.lit(10_000))).first()
        cuts = sorted(set(cuts or [0.0]))
        fine = max(1, -(-count // (64 * self.rows_per_range)))
        rows = bisected(rows, "cell", cuts[1:-1], "key", "double")
        edge = lambda at: F.get(constants([repr(c) for c in cuts], "double"), at)
        low, high = edge(F.col("cell")), F.coalesce(edge(F.col("cell") + 1), F.lit(cuts[-1]))
        part = F.floor((F.col("key") - low) / F.greatest(high - low, F.lit(1e-300)) * fine)
        rows = rows.withColumn("range", (F.col("cell") * fine + F.greatest(F.lit(0), F.least(F.lit(fine - 1), part))).cast("long")).drop("cell")
        sums = rows.groupBy("source", "range").agg(F.sum("size").alias("range_size"))
        before = F.sum("range_size").over(Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1))
        sums = sums.select("source", "range", F.coalesce(before, F.lit(0)).alias("before"))
        both = sums.join(self.targets(rows).withColumnRenamed("source", "own"), F.col("source").eqNullSafe(F.col("own"))).drop("own")
        both = both.withColumnsRenamed({"source": "s", "range": "r"})
        joined = rows.join(both, F.col("source").eqNullSafe(F.col("s")) & (F.col("range") == F.col("r"))).drop("s", "r")
        inside = Window.partitionBy("source", "range").orderBy("key", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
        joined = joined.withColumn("start", F.col("before") + F.coalesce(F.sum("size").over(inside), F.lit(0)))
        whole = F.floor(F.col("target") / F.greatest("source_size", F.lit(1)))
        rest = F.col("target") - whole * F.col("source_size")
        times = whole + F.when((F.col("size") > 0) & (F.col("start") + F.col("size") / 2 <= rest), 1).otherwise(0)
        times = F.when(F.col("size") > 0, F.least(times, F.lit(self.epochs))).otherwise(0)
        return joined.select("id", "source", "size", "source_size", "target", times.cast("int").alias("times")).withColumn("taken", (F.col("size") * F.col("times")).cast("long")).withColumnRenamed("id", id_col)

    def apply(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
        """The mixed corpus: rows of ``docs``, each as often as it is taken. Rows of one id count as one."""
        plan = self.plan(docs, id_col, text_col, source_col).where("times > 0").groupBy(F.col(id_col).alias("__id")).agg(F.max("times").alias("__times"))
        mixed = docs.join(plan, docs[id_col].eqNullSafe(F.col("__id")))
        return mixed.withColumn("__copy", F.explode(F.sequence(F.lit(1), "__times"))).select(*docs.columns)


def oracle_sql() -> str:
    """The same rows of op6 in DuckDB."""
    return rf"""
WITH sized AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         len(regexp_extract_all(coalesce(text, ''), '[^\p{{L}}\x20\x09-\x0D]+')) AS signs FROM documents),
keyed AS (
  SELECT doc_id, source, size, -ln((('0x' || substr(md5('mix|' || doc_id::VARCHAR), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0)
         / (0.1::DOUBLE + 0.9::DOUBLE * size / greatest(size + signs, 1)) AS key FROM sized),
per AS (SELECT source, sum(size)::BIGINT AS source_size, (3 * sum(size))::DOUBLE AS cap FROM keyed GROUP BY source),
weighed AS (SELECT *, [1.0, 2.0, 3.0][((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS weight FROM per),
levels AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
         / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level,
         row_number() OVER (ORDER BY cap / weight, source NULLS LAST) AS place FROM weighed),
water AS (SELECT arg_min(level, place) AS water FROM levels WHERE level < cap / weight),
targets AS (SELECT source, source_size, CASE WHEN water IS NULL THEN cap ELSE least(cap, water * weight) END AS target FROM levels, (SELECT max(water) AS water FROM water)),
placed AS (SELECT k.*, t.source_size, t.target,
         coalesce(sum(size) OVER (PARTITION BY k.source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
         FROM keyed k JOIN targets t ON k.source IS NOT DISTINCT FROM t.source),
fits AS (SELECT *, floor(target / greatest(source_size, 1)) AS whole FROM placed)
SELECT doc_id, size, source_size, target,
  (size * CASE WHEN size > 0 THEN least(whole + CASE WHEN start + size / 2 <= target - whole * source_size THEN 1 ELSE 0 END, 3) ELSE 0 END)::BIGINT AS taken
FROM fits"""
