"""Statistics and samples on disk: Parquet with a JSON record, and other formats for samples."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class StaleStatistics(RuntimeError):
    """The table has changed since its statistics were taken."""


@dataclass(frozen=True)
class StatsRecord:
    rows: int
    digest: str
    threshold: int


def fingerprint(df: DataFrame, key: str) -> tuple[int, str]:
    """Row count and an order-free digest of the key column, in one narrow scan."""
    row = df.agg(F.count(F.lit(1)), F.sum(F.xxhash64(key).cast("decimal(38,0)"))).first()
    return int(row[0]), str(row[1])


def save_stats(stats: DataFrame, df: DataFrame, key: str, path: str, threshold: int = 0) -> None:
    """Sorted by key, so lookups prune row groups; the record is a one-row JSON table beside it."""
    rows, digest = fingerprint(df, key)
    stats.sort("key").write.mode("overwrite").parquet(f"{path}/stats")
    record = json.dumps(asdict(StatsRecord(rows, digest, threshold)))
    stats.sparkSession.range(1).select(F.lit(record).alias("value")).write.mode("overwrite").text(f"{path}/record")


def load_stats(spark: SparkSession, path: str) -> tuple[DataFrame, StatsRecord]:
    record = StatsRecord(**json.loads(spark.read.text(f"{path}/record").first()[0]))
    return spark.read.parquet(f"{path}/stats"), record


def assert_fresh(record: StatsRecord, df: DataFrame, key: str) -> None:
    if (record.rows, record.digest) != fingerprint(df, key):
        raise StaleStatistics(f"statistics describe {record.rows} rows of another state of the table")


def save_sample(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    df.write.mode("overwrite").options(**({"header": "true"} if fmt == "csv" else {})).format(fmt).save(path)


def load_sample(spark: SparkSession, path: str, schema, fmt: str = "parquet") -> DataFrame:
    """Read with the declared schema; nothing is inferred."""
    return spark.read.schema(schema).options(**({"header": "true"} if fmt == "csv" else {})).format(fmt).load(path)
