"""Keyed randomness: every random choice is a function of seed, purpose and identity.

Values never depend on partition numbers or row order, so retries, AQE and
speculation reproduce a sample. The default is 52 bits of MD5 over text, which
any SQL engine reproduces bit for bit; ``fast=True`` is xxhash64, for callers that
make one choice per intermediate row (`strategies.grouped`, coins).
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SEED = 7
SCALE = 1 << 52


def bits52(seed: int, tag: str, *cols: Column | str, fast: bool = False) -> Column:
    parts = [F.col(c) if isinstance(c, str) else c for c in cols]
    if fast:
        return F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(tag), *parts), 12)
    text = F.concat_ws("|", F.lit(str(seed)), F.lit(tag), *[p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")


def u01(seed: int, tag: str, *cols: Column | str, fast: bool = False) -> Column:
    """Uniform in [0, 1)."""
    return bits52(seed, tag, *cols, fast=fast).cast("double") / F.lit(float(SCALE))


def coin(seed: int, tag: str, f: float, *cols: Column | str) -> Column:
    """``u01(seed, tag, *cols) < f``, told by the hash's digits as text: no number is made of them."""
    least = math.ceil(f * SCALE)
    if least >= SCALE:
        return F.lit(True)
    text = F.concat_ws("|", F.lit(str(seed)), F.lit(tag), *[(F.col(c) if isinstance(c, str) else c).cast("string") for c in cols])
    return F.substring(F.md5(text), 1, 13) < F.lit(f"{max(0, least):013x}")


def uint_below(seed: int, tag: str, n: Column | int, *cols: Column | str) -> Column:
    """Uniform integer in [0, n). Above 2**32, where 52 bits would show a bias, two hashes are combined in decimals."""
    if isinstance(n, int) and n > 1 << 32:
        wide = bits52(seed, tag, *cols).cast("decimal(38,0)") * F.lit(1 << 30).cast("decimal(10,0)") + F.shiftright(bits52(seed, tag + "'", *cols), 22).cast("decimal(10,0)")
        # wide < 2**82; the product is formed in two halves, so it stays within 38 digits
        high, low = F.floor(wide / F.lit(1 << 41)).cast("decimal(38,0)"), F.pmod(wide, F.lit(1 << 41).cast("decimal(38,0)"))
        size = F.lit(n).cast("decimal(20,0)")
        return F.floor((high * size + F.floor(low * size / F.lit(1 << 41).cast("decimal(20,0)"))) / F.lit(1 << 41).cast("decimal(20,0)")).cast("long")
    size = F.lit(n) if isinstance(n, int) else n
    return F.floor(u01(seed, tag, *cols) * size).cast("long")


def race(seed: int, tag: str, weight: Column, *cols: Column | str) -> Column:
    """Exponential key with rate ``weight``: the smallest keys are a weighted choice without repetition."""
    return -F.log((bits52(seed, tag, *cols).cast("double") + 0.5) / F.lit(float(SCALE))) / weight


def draws(spark: SparkSession, r: int) -> DataFrame:
    """r draw numbers, made in the executors."""
    return spark.range(r).select(F.col("id").alias("draw_id"))


#: Draws whose positions the driver works out too, to tell which ranges they fall in.
DRIVER_DRAWS = 4096


def uints(seed: int, tag: str, n: int, r: int) -> list[int]:
    """The values of ``uint_below(seed, tag, n, draw_id)`` for draws 0 to r - 1, on the driver."""
    bits = lambda t, i: int(hashlib.md5(f"{seed}|{t}|{i}".encode()).hexdigest()[:13], 16)
    if n > 1 << 32:
        return [((bits(tag, i) << 30) + (bits(tag + "'", i) >> 22)) * n >> 82 for i in range(r)]
    return [math.floor(bits(tag, i) / SCALE * n) for i in range(r)]


def generator(seed: int, *parts) -> np.random.Generator:
    """A numpy generator keyed like the columns."""
    text = "|".join(str(p) for p in (seed, *parts))
    return np.random.default_rng(int(hashlib.md5(text.encode()).hexdigest()[:16], 16))


def binomial(n: int, p: float, seed: int, *parts) -> int:
    return int(generator(seed, "binomial", *parts).binomial(n, min(1.0, max(0.0, p)))) if n > 0 else 0


def oversampling_fraction(f: float, n: int, delta: float = 1e-6) -> float:
    """The least fraction at which a coin sample of n rows falls short of f*n with probability delta at most (Chernoff)."""
    if f >= 1 or n == 0:
        return 1.0
    low, high = f, 1.0
    for _ in range(60):
        mid = (low + high) / 2
        if math.exp(-((1 - f / mid) ** 2) * mid * n / 2) <= delta:
            high = mid
        else:
            low = mid
    return high


def bisected(df: DataFrame, out: str, edges: list, value: str, kind: str = "bigint") -> DataFrame:
    """Adds ``out``: how many of the sorted ``edges`` are at or below the column ``value`` (null: none).

    A projection per step of a bisection, each reading the one before as a column, so all of it is generated
    code. ``out`` is never null, so no null check is pushed through the steps; do not filter on it, as that would be.
    """
    n, at = len(edges), F.col(out)
    df = df.withColumn(out, F.lit(0))
    # beyond the end lie nulls, which nothing reaches
    ends = constants(edges, kind) if n else None
    for step in (1 << i for i in reversed(range(n.bit_length()))):
        df = df.withColumn(out, at + F.when(F.coalesce(F.get(ends, at + (step - 1)) <= F.col(value), F.lit(False)), F.lit(step)).otherwise(F.lit(0)))
    return df


def constants(values: list, kind: str = "bigint") -> Column:
    """An array constant, written as one string: the optimizer folds it once, where a literal per element would slow every rule."""
    return F.split(F.lit(",".join(str(v) for v in values)), ",").cast(f"array<{kind}>")


def sql_u01(tag: str, *cols: str, seed: int = SEED) -> str:
    """The same uniform in DuckDB."""
    return f"(('0x' || substr(md5(concat_ws('|', '{seed}', '{tag}', {', '.join(cols)})), 1, 13))::BIGINT::DOUBLE / {SCALE}::DOUBLE)"
