"""Inputs: the given tables, skewed views of them, and tokens."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import bisected

DOMAIN = 1000
MASS = 10**12
#: Row identities.
IDENTITY = {
    "region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"],
    "orders": ["o_orderkey"], "events": ["event_id"], "documents": ["doc_id"], "pages": ["page_id"], "benchmark": ["item_id"],
    "embeddings": ["vec_id"], "labels": ["doc_id"], "conversations": ["conv_id", "turn"],
    "lineitem": ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"],
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def with_row_position(spark: SparkSession, path: str) -> DataFrame:
    """Rows with the position they have in their file: an identity for tables without a key."""
    return spark.read.parquet(path).select("*", F.col("_metadata.file_path").alias("file_path"), F.col("_metadata.row_index").alias("row_index"), F.col("_metadata.file_block_start").alias("block_start"))


def cumulative(z: int, domain: int = DOMAIN) -> list[int]:
    """Starts of the half-open intervals of values 1..domain, and the end."""
    out = [0]
    for k in range(1, domain + 1):
        out.append(out[-1] + MASS // k**z)
    return out


def zipf_position(key: str, tag: str, z: int, domain: int = DOMAIN) -> Column:
    """The place of a row's key in the intervals of `cumulative`."""
    h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(f"{tag}{z}"), F.col(key).cast("string"))), 1, 13), 16, 10).cast("long")
    return F.floor(h.cast("double") / F.lit(float(1 << 52)) * F.lit(float(cumulative(z, domain)[-1]))).cast("long")


def zipf_view(df: DataFrame, key: str, tag: str, z: int, domain: int = DOMAIN) -> DataFrame:
    """``df`` with rid and the skewed column a; value 1 is the most frequent for any z above 0."""
    edges = cumulative(z, domain)
    # the value whose interval holds the position
    rows = bisected(df.withColumn("__pos", zipf_position(key, tag, z, domain)), "__at", edges[1:-1], "__pos")
    return rows.select(F.col(key).alias("rid"), (F.col("__at") + 1).cast("long").alias("a"), *df.columns)


def customer_z(spark: SparkSession, sf_dir: str, z: int) -> DataFrame:
    return zipf_view(table(spark, sf_dir, "customer"), "c_custkey", "c", z)


def orders_z(spark: SparkSession, sf_dir: str, z: int) -> DataFrame:
    return zipf_view(table(spark, sf_dir, "orders"), "o_orderkey", "o", z)


def tokens(df: DataFrame, id_col: str, text_col: str = "text") -> DataFrame:
    """(id, pos, a): lower-cased words at their positions."""
    return df.select(id_col, F.posexplode(F.split(F.lower(F.col(text_col)), " ")).alias("pos", "a")).where("a <> ''")


def worked_example(spark: SparkSession, sf_dir: str, k: int) -> tuple[DataFrame, DataFrame]:
    """Two tables of k + 1 rows whose join has 2k: one row of either carries half of it."""
    o = table(spark, sf_dir, "orders").where(F.col("o_orderkey") <= k)
    c = table(spark, sf_dir, "customer").where(F.col("c_custkey") <= k)
    r1 = o.select(F.col("o_orderkey").alias("rid"), F.when(F.col("o_orderkey") == 0, "a1").otherwise("a2").alias("a"))
    r2 = c.select(F.col("c_custkey").alias("rid"), F.when(F.col("c_custkey") == 0, "a2").otherwise("a1").alias("a"))
    return r1, r2


def sql_zipf(name: str, source: str, key: str, tag: str, z: int, domain: int = DOMAIN) -> str:
    """The same view as a DuckDB common table expression (rid, a, columns)."""
    edges = cumulative(z, domain)
    return f"""{name}_k AS (SELECT k, (sum(m) OVER (ORDER BY k) - m)::BIGINT AS lo, (sum(m) OVER (ORDER BY k))::BIGINT AS hi FROM (
  SELECT k, (1000000000000 // (k ** {z})::BIGINT)::BIGINT AS m FROM range(1, {domain + 1}) t(k))),
{name}_p AS (SELECT *, floor(('0x' || substr(md5('{tag}{z}|' || {key}::VARCHAR), 1, 13))::BIGINT::DOUBLE / 4503599627370496::DOUBLE * {edges[-1]}::DOUBLE)::BIGINT AS pos FROM {source}),
{name} AS (SELECT p.{key} AS rid, k.k::BIGINT AS a FROM {name}_p p JOIN {name}_k k ON p.pos >= k.lo AND p.pos < k.hi)"""
