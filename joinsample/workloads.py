"""The experiments: skewed outer and inner tables, sweeps over fraction, skew and threshold."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import strategies as st
from .operators.jointree import Link
from .operators.stats import end_biased, full_frequencies, ordinals
from .plans import cost
from .sources.tables import customer_z, orders_z, table, tokens

THRESHOLDS = (0.1, 0.5, 1.0, 2.0, 5.0, 10.0, 20.0)


def fractions(n: int) -> dict[str, int]:
    """Sample sizes of the fraction sweep."""
    return {"100": 100, "sqrt": int(math.sqrt(n)), "1%": round(n / 100), "5%": round(n / 20), "10%": round(n / 10)}


#: (outer skew, inner skew) of the fraction sweep.
FRACTION_SKEWS = ((0, 0), (2, 3))


def fraction_cells(spark: SparkSession, d: str) -> list[tuple[int, int, float, int]]:
    """(z1, z2, pct, r) of the fraction sweep, r from the join size of the given tables."""
    cells = []
    for z1, z2 in FRACTION_SKEWS:
        n = int(cost.sizes(*(full_frequencies(x) for x in pair(spark, d, z1, z2))).n)
        cells += [(z1, z2, 5.0, r) for r in fractions(n).values()]
    return cells


def fk_chain(spark: SparkSession, d: str) -> list[Link]:
    return [
        Link(table(spark, d, "region"), "r_regionkey", None, "r_regionkey"),
        Link(table(spark, d, "nation"), "n_nationkey", "n_regionkey", "n_nationkey"),
        Link(table(spark, d, "customer"), "c_custkey", "c_nationkey", "c_custkey"),
        Link(table(spark, d, "orders"), "o_orderkey", "o_custkey", "o_orderkey"),
    ]


def fk_chain_lines(spark: SparkSession, d: str) -> list[Link]:
    """The chain of keys down to lineitem, the largest table."""
    lines = table(spark, d, "lineitem").select("l_orderkey", line_id())
    return [*fk_chain(spark, d), Link(lines, "line_id", "l_orderkey", None)]


def mn_chain(spark: SparkSession, d: str) -> list[Link]:
    """Many-to-many: customer ~ nation ~ supplier, then the supplier's lines (identified by one number)."""
    lines = table(spark, d, "lineitem").select("l_suppkey", line_id())
    return [
        Link(table(spark, d, "customer"), "c_custkey", None, "c_nationkey"),
        Link(table(spark, d, "supplier"), "s_suppkey", "s_nationkey", "s_suppkey"),
        Link(lines, "line_id", "l_suppkey", None),
    ]


def line_id():
    """One number for the identity of a lineitem row: its four parts, in bases that hold them at scale factor 1000 and below."""
    parts = F.col("l_orderkey").cast("decimal(20,0)") * 200_000_000 + F.col("l_partkey")
    return ((parts.cast("decimal(28,0)") * 10_000_000 + F.col("l_suppkey")).cast("decimal(36,0)") * 10 + F.col("l_linenumber")).cast("decimal(38,0)").alias("line_id")


def pair(spark: SparkSession, d: str, z1: int, z2: int) -> tuple[DataFrame, DataFrame]:
    return customer_z(spark, d, z1), orders_z(spark, d, z2)


def timed(work: Callable[[], DataFrame], repeat: int = 1) -> float:
    """Seconds to run a frame to nothing; the median of ``repeat`` runs."""
    took = []
    for _ in range(repeat):
        t = time.perf_counter()
        work().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return sorted(took)[len(took) // 2]


def prepared(r1: DataFrame, r2: DataFrame, pct: float = 5.0) -> dict:
    """What an index and statistics give: built once, outside the timing, as the experiments assume."""
    stats = full_frequencies(r2).persist()
    index = ordinals(st.right(r2), "a", ["rid2"]).select("a", "ord", "rid2").persist()
    hist = end_biased(r2, "a", pct).persist()
    for x in (stats, index, hist):
        x.count()
    return {"stats": stats, "index": index, "hist": hist}


#: The strategies of the figures; the others are timed where a cell asks for them.
FIGURE = ("full_join", "rejection", "weighted_stream", "freq_partition")


def compare(spark: SparkSession, d: str, z1: int, z2: int, r: int, pct: float = 5.0, names=FIGURE, index: bool = True, repeat: int = 1) -> dict[str, float]:
    """Seconds per strategy on one cell of a sweep, and times relative to the full join (``rel``).

    Without ``index`` and statistics, whoever needs them builds them inside the timing; a histogram is always there.
    """
    r1, r2 = (x.select("rid", "a").persist() for x in pair(spark, d, z1, z2))
    n1 = r1.count()
    ready = prepared(r1, r2, pct)
    s = cost.sizes(full_frequencies(r1), ready["stats"])
    known = {k: ready[k] for k in ("stats", "index")} if index else {}
    stats = {k: v for k, v in known.items() if k == "stats"}
    runs = {
        "full_join": lambda: st.full_join(r1, r2, r),
        "rejection": lambda: st.rejection(r1, r2, r, max_iterations=10**12, **known)[0],
        "weighted_stream": lambda: st.weighted_stream(r1, r2, r, **known),
        "grouped": lambda: st.grouped(r1, r2, r, fast=True, **stats),
        "freq_partition": lambda: st.freq_partition(r1, r2, r, pct, hist=ready["hist"], fast=True),
        "indexed_hi": lambda: st.indexed_hi(r1, r2, r, pct, hist=ready["hist"], index=known.get("index")),
        "count_matched": lambda: st.count_matched(r1, r2, r, **stats),
        "hybrid_count": lambda: st.hybrid_count(r1, r2, r, pct, hist=ready["hist"]),
    }
    out = {"n": s.n, "n1": n1} | {name: round(timed(runs[name], repeat), 3) for name in names}
    if out.get("full_join"):
        out["rel"] = {name: round(out[name] / out["full_join"], 3) for name in names if name != "full_join"}
    for x in (r1, r2, *ready.values()):
        x.unpersist()
    return out


def sweep_table(spark: SparkSession, d: str, cells: list[tuple[int, int, float, int]]) -> DataFrame:
    """Expected costs (z1, z2, pct, r): join size, iterations per output, shares of the join computed, rows of the histogram."""
    out = None
    for z1, z2, pct, r in cells:
        r1, r2 = pair(spark, d, z1, z2)
        f1, f2 = full_frequencies(r1), full_frequencies(r2)
        both = f1.select("key", F.col("m").cast("double").alias("m1")).join(f2.select("key", F.col("m").cast("double").alias("m2")), "key")
        n2 = f2.agg(F.sum("m").alias("n2"), F.max("m").cast("double").alias("top"), F.count(F.lit(1)).alias("d2"))
        t = F.ceil(F.lit(pct) / 100 * F.col("n2") - 1e-9)
        n1 = f1.agg(F.sum("m").cast("double").alias("n1"))
        hi = F.col("m2") >= F.col("t")
        x, y = F.col("m1") * F.col("m2"), F.col("m1") * F.col("m2") * F.col("m2")
        row = both.crossJoin(F.broadcast(n2.withColumn("t", t))).groupBy("top", "t").agg(
            F.sum(x).alias("n"), F.sum(y).alias("nm2"), F.sum(F.when(hi, x).otherwise(0.0)).alias("n_hi"), F.sum(F.when(hi, y).otherwise(0.0)).alias("nm2_hi"), F.sum(F.when(hi, 1).otherwise(0)).alias("n_values_hi")
        ).crossJoin(F.broadcast(n1))
        row = row.select(
            F.lit(z1).alias("z1"), F.lit(z2).alias("z2"), F.lit(float(pct)).alias("pct"), F.lit(r).alias("r"), F.col("n").cast("long").alias("n"),
            F.round(F.col("top") * F.col("n1") / F.col("n"), 6).alias("iterations"),
            F.round(F.lit(float(r)) * F.col("nm2") / (F.col("n") * F.col("n")), 9).alias("alpha_grouped"),
            F.round((F.col("n") - F.col("n_hi") + F.when(F.col("n_hi") > 0, F.lit(float(r)) * F.col("nm2_hi") / F.col("n_hi")).otherwise(0.0)) / F.col("n"), 9).alias("alpha_partition"),
            F.round((F.lit(float(r)) + F.col("n") - F.col("n_hi")) / F.col("n"), 9).alias("alpha_indexed"), F.col("n_values_hi").cast("long").alias("hist_rows"),
        )
        out = row if out is None else out.unionByName(row)
    return out


def token_pair(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Natural skew: words of the benchmark against words of the documents; identities are (row, position) in one number."""
    ids = lambda df, key: tokens(df, key).select("a", (F.col(key) * 1_000_000 + F.col("pos")).alias("rid"))
    return ids(table(spark, d, "benchmark"), "item_id"), ids(table(spark, d, "documents"), "doc_id")
