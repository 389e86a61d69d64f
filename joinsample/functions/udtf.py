"""Table functions for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..sources.tables import cumulative


@udtf(returnType="value: bigint, lo: bigint, hi: bigint")
class ZipfIntervals:
    """zipf_intervals(z, domain): the half-open interval of positions of each value of a skewed column."""

    def eval(self, z: int, domain: int):
        edges = cumulative(z, domain)
        for value in range(1, domain + 1):
            yield value, edges[value - 1], edges[value]


def register(spark: SparkSession) -> None:
    spark.udtf.register("zipf_intervals", ZipfIntervals)
