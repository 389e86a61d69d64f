"""Catalogue queries against their SQL twins on the smallest tables."""

from __future__ import annotations

from collections import Counter
from pathlib import Path

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from joinsample import queries as catalogue
from joinsample.operators import sequential as sq

from .conftest import SF001

SLOW = {"threshold_sweep_table", "skew_sweep_table", "fraction_sweep_table"}


def canonical(df: pd.DataFrame) -> pd.DataFrame:
    columns = sorted(df.columns)
    out = pd.DataFrame({c: ["~" if pd.isna(v) else repr(round(float(v), 6)) if not isinstance(v, (str, pd.Timestamp)) else str(v) for v in df[c].tolist()] for c in columns})
    return out.sort_values(columns).reset_index(drop=True)


@pytest.mark.parametrize("name", [n for n in catalogue.queries() if n in catalogue.oracle_sql() and n not in SLOW])
def test_query(spark, name):
    con = duckdb.connect()
    for p in Path(SF001).glob("*.parquet"):
        con.execute(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    got, want = canonical(catalogue.queries()[name](spark, SF001).toPandas()), canonical(con.execute(catalogue.oracle_sql()[name]).df())
    pd.testing.assert_frame_equal(got, want)


def test_lineitem_forms(spark):
    """The forms around the largest table are registered, and a chain's paths are its lines."""
    assert {"join_fk_lineitem_orders", "chain_fk_region_lineitem", "star_orders_part_supplier"} <= set(catalogue.oracle_sql())
    lines = spark.read.parquet(f"{SF001}/lineitem.parquet").count()
    assert sum(r.w for r in catalogue.queries()["chain_weights_lineitem"](spark, SF001).collect()) == lines
    assert catalogue.queries()["chain_stepwise_lineitem"](spark, SF001).count() == 200


def test_fractions_of_the_given_tables(spark):
    """Sample sizes follow the join size, 5 % and 10 % for each skew; blocks' draws are rows of the table."""
    import bench

    for n, rs in ((k, [r.r for r in g]) for k, g in groups(catalogue.queries()["fraction_sweep_shares_table"](spark, SF001).collect())):
        assert sorted(rs) == sorted(catalogue.wl.fractions(n).values())
    assert {c[2] for c in bench.THRESHOLD_CELLS} == set(catalogue.wl.THRESHOLDS)
    drawn = catalogue.queries()["wr_blocks"](spark, SF001).collect()
    keys = {r.o_orderkey for r in spark.read.parquet(f"{SF001}/orders.parquet").select("o_orderkey").collect()}
    assert sorted(r.draw_id for r in drawn) == list(range(200)) and {r.o_orderkey for r in drawn} <= keys


def test_blocks_quota(spark):
    """Every block gets about its share, and its rows are drawn by their place in it."""
    files = spark.range(4000).select((F.col("id") % 1000).alias("row_index"), F.concat(F.lit("f"), F.floor(F.col("id") / 1000)).alias("file_path"), F.floor(F.col("id") % 1000 / 500).alias("block_start"), "id")
    drawn = sq.wr_blocks(files, 4000).collect()
    count = Counter((r.file_path, r.block_start) for r in drawn)
    assert len(drawn) == 4000 and len(count) == 8 and all(400 < m < 600 for m in count.values())
    assert 0.6 < len({r.id for r in drawn}) / 4000 < 0.67


def groups(rows):
    by = {}
    for r in rows:
        by.setdefault(r.n, []).append(r)
    return by.items()


@pytest.mark.parametrize(("name", "source"), [("bounds_table", "orders"), ("draws_from_data_source", "orders"), ("draws_ks_distance", "orders"), ("zipf_intervals_udtf", "orders"), ("zipf_sums_recursive", "orders")])
def test_results_follow_a_given_table(spark, tmp_path, name, source):
    """Another table, another result: the query reads it."""
    for p in Path(SF001).glob("*.parquet"):
        if p.stem != source:
            (tmp_path / p.name).symlink_to(p)
    spark.read.parquet(f"{SF001}/{source}.parquet").where("o_orderkey % 3 <> 0").write.parquet(f"{tmp_path}/{source}.parquet")
    whole, part = (canonical(catalogue.queries()[name](spark, d).toPandas()) for d in (SF001, str(tmp_path)))
    assert not whole.equals(part)


def test_entry(spark):
    assert entry.entry(spark).count() == 100
    assert set(entry.oracle_sql()) <= set(entry.queries())
