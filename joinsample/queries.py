"""The catalogue: each method as a query over the given tables, and the same rows in DuckDB's SQL."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads as wl
from .functions.rng import sql_u01 as U
from .functions.rng import u01
from .operators import estimators as es
from .operators import jointree as jt
from .operators import semantics as sem
from .operators import sequential as sq
from .operators import stats as stx
from .operators import strategies as st
from .operators import weighted as wt
from .plans import bounds
from .plans.spec import SampleSpec
from .sources.tables import customer_z, orders_z, sql_zipf, table, tokens, worked_example, zipf_position
from .streaming.samples import interval_join, stream_cf, stream_join_sample, window_sample

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def register(f):
        Q[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return register


def two(z1: int, z2: int) -> str:
    return f"WITH {sql_zipf('r1', 'customer', 'c_custkey', 'c', z1)}, {sql_zipf('r2', 'orders', 'o_orderkey', 'o', z2)}, "


M2 = "m2 AS (SELECT a, count(*) AS m FROM r2 WHERE a IS NOT NULL GROUP BY a)"


def draw_sql(r: int, one: str = "r1", stats: str = "m2", out: str = "s1") -> str:
    """S1 of r draws by weight, positions located in prefix sums."""
    return f"""{out}_w AS (SELECT x.rid, x.a, s.m, (sum(s.m) OVER (ORDER BY x.rid) - s.m)::BIGINT AS lo, (sum(s.m) OVER (ORDER BY x.rid))::BIGINT AS hi FROM {one} x JOIN {stats} s ON x.a = s.a),
{out}_t AS (SELECT coalesce(sum(m), 0)::BIGINT AS n FROM {out}_w),
{out}_d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * n)::BIGINT AS pos FROM range({r}) t(i), {out}_t),
{out} AS (SELECT draw_id, a, rid AS rid1, m, pos - lo AS off FROM {out}_d JOIN {out}_w ON pos >= lo AND pos < hi)"""


def ords_sql(two_: str = "r2", out: str = "o2") -> str:
    return f"{out} AS (SELECT a, rid AS rid2, row_number() OVER (PARTITION BY a ORDER BY rid) - 1 AS ord FROM {two_})"


def full_sql(r: int, one: str = "r1", other: str = "r2", out: str = "fj") -> str:
    return f"""{out}_j AS (SELECT x.a, x.rid AS rid1, y.rid AS rid2, row_number() OVER (ORDER BY x.rid, y.rid) - 1 AS pos FROM {one} x JOIN {other} y ON x.a = y.a),
{out}_t AS (SELECT count(*) AS n FROM {out}_j),
{out}_d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * n)::BIGINT AS pos FROM range({r}) t(i), {out}_t),
{out} AS (SELECT draw_id, a, rid1, rid2 FROM {out}_d JOIN {out}_j USING (pos))"""


STREAM = "SELECT draw_id, a, rid1, rid2 FROM s1 JOIN o2 USING (a) WHERE ord = off"
PICK = f"SELECT draw_id, any_value(a) AS a, any_value(rid1) AS rid1, arg_min(rid2, {U('pick', 'draw_id', 'rid2')}) AS rid2 FROM {{s}} JOIN (SELECT a, rid AS rid2 FROM {{r}}) USING (a) GROUP BY draw_id"


def count_sql(s: str, two_: str, out: str) -> str:
    return f"""{out}_i AS (SELECT *, row_number() OVER (PARTITION BY a ORDER BY draw_id) - 1 AS i FROM {s}),
{out}_2 AS (SELECT a, i, floor({U('cnt', 'a', 'i')} * m)::BIGINT AS ord FROM {out}_i),
{ords_sql(two_, out + '_o')},
{out}_x AS (SELECT *, row_number() OVER (PARTITION BY a ORDER BY {U('match', 'draw_id')}, draw_id) - 1 AS i FROM {s}),
{out} AS (SELECT draw_id, a, rid1, rid2 FROM {out}_x JOIN {out}_2 USING (a, i) JOIN {out}_o USING (a, ord))"""


def part_sql(r: int, pct: float, high: str) -> str:
    """The frequency-partitioned family: ``high`` makes relation ``hs`` of staged draws from h1, h2 and hm."""
    return f"""{M2}, n2 AS (SELECT count(*) AS n FROM r2),
hm AS (SELECT a, m FROM m2, n2 WHERE m >= greatest(1, ceil({pct / 100}::DOUBLE * n - 1e-9))),
h1 AS (SELECT * FROM r1 WHERE a IN (SELECT a FROM hm)), l1 AS (SELECT * FROM r1 WHERE a NOT IN (SELECT a FROM hm)),
h2 AS (SELECT * FROM r2 WHERE a IN (SELECT a FROM hm)), l2 AS (SELECT * FROM r2 WHERE a NOT IN (SELECT a FROM hm)),
{draw_sql(r, 'h1', 'hm', 's1')}, {high}, {full_sql(r, 'l1', 'l2', 'ls')},
odds AS (SELECT (SELECT n FROM s1_t)::DOUBLE / ((SELECT n FROM s1_t) + (SELECT n FROM ls_t)) AS p)
SELECT hs.* FROM hs, odds WHERE {U('coin', 'draw_id')} < p UNION ALL SELECT ls.* FROM ls, odds WHERE NOT ({U('coin', 'draw_id')} < p)"""


# -- statistics ----------------------------------------------------------
@query(two(0, 2) + M2 + " SELECT a AS key, m FROM m2")
def freq_full_orders_zipf(s, d):
    return stx.full_frequencies(orders_z(s, d, 2))


@query(two(0, 2) + M2 + ", n2 AS (SELECT count(*) AS n FROM r2) SELECT a AS key, m FROM m2, n2 WHERE m >= ceil(0.02::DOUBLE * n - 1e-9)")
def freq_endbiased_2pct(s, d):
    return stx.end_biased(orders_z(s, d, 2), pct=2.0, sketch=True)


@query(two(2, 3) + "a1 AS (SELECT a, count(*) m FROM r1 GROUP BY a), " + M2 + " SELECT sum(a1.m::HUGEINT * m2.m)::BIGINT AS n, sum(a1.m::HUGEINT * m2.m * m2.m)::DOUBLE AS nm2, count(*) AS d FROM a1 JOIN m2 USING (a)")
def join_size_from_stats(s, d):
    f1, f2 = (stx.full_frequencies(x) for x in wl.pair(s, d, 2, 3))
    return stx.moments(f1, f2).select(F.col("n").cast("long"), F.col("nm2").cast("double"), "d")


@query(two(0, 3) + M2 + " SELECT max(m) AS top FROM m2")
def max_frequency(s, d):
    return stx.full_frequencies(orders_z(s, d, 3)).agg(F.max("m").alias("top"))


@query(two(0, 2) + M2 + ", n2 AS (SELECT count(*) AS n FROM r2), hm AS (SELECT a FROM m2, n2 WHERE m >= ceil(0.02::DOUBLE * n - 1e-9)) SELECT a IN (SELECT a FROM hm) AS hi, count(*) AS rows, count(DISTINCT a) AS keys FROM r2 GROUP BY 1")
def split_hi_lo(s, d):
    r2 = orders_z(s, d, 2)
    return stx.split(r2, stx.end_biased(r2, pct=2.0)).groupBy("hi").agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("a").alias("keys"))


@query(two(0, 3) + ords_sql() + " SELECT a, rid2, ord FROM o2")
def ordinal_layout(s, d):
    return stx.ordinals(st.right(orders_z(s, d, 3)), "a", ["rid2"]).select("a", "rid2", "ord")


# -- samplers ------------------------------------------------------------
ROWS = "ix AS (SELECT {k}, row_number() OVER (ORDER BY {k}) - 1 AS pos FROM {t}), n AS (SELECT count(*) AS n FROM {t})"


def known_sql(r: int, k: str, t: str) -> str:
    return f"{ROWS.format(k=k, t=t)}, d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * n)::BIGINT AS pos FROM range({r}) t(i), n), wr AS (SELECT draw_id, {k} FROM d JOIN ix USING (pos))"


@query("WITH " + known_sql(500, "o_orderkey", "orders") + " SELECT draw_id, o_orderkey, o_custkey, o_totalprice FROM wr JOIN orders USING (o_orderkey)")
def wr_known_size_orders(s, d):
    return sq.wr_skip(table(s, d, "orders").select("o_orderkey", "o_custkey", "o_totalprice"), 500, ["o_orderkey"]).select("draw_id", "o_orderkey", "o_custkey", "o_totalprice")


@query("WITH " + known_sql(500, "o_orderkey", "orders") + " SELECT * FROM wr ORDER BY o_orderkey, draw_id")
def wr_known_size_in_order(s, d):
    return sq.keep_order(sq.wr_known_size(table(s, d, "orders").select("o_orderkey"), 500, ["o_orderkey"]), ["o_orderkey"])


@query(f"SELECT i AS draw_id, arg_min(c_custkey, {U('slot', 'i', 'c_custkey')}) AS c_custkey FROM customer, range(50) t(i) GROUP BY i")
def wr_reservoir_slots(s, d):
    return sq.wr_reservoir_slots(table(s, d, "customer").select("c_custkey"), 50, ["c_custkey"])


LINES = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]


@query(f"""WITH w AS (SELECT *, l_quantity::BIGINT AS w FROM lineitem), p AS (SELECT *, (sum(w) OVER (ORDER BY {', '.join(LINES)}))::BIGINT AS hi FROM w),
n AS (SELECT sum(w)::BIGINT AS n FROM w), d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * n)::BIGINT AS pos FROM range(500) t(i), n)
SELECT draw_id, {', '.join(LINES)}, l_quantity FROM d JOIN p ON pos >= hi - w AND pos < hi""")
def wr_weighted_lineitem_qty(s, d):
    lines = table(s, d, "lineitem").select(*LINES, "l_quantity")
    return wt.wr_weighted(lines, F.col("l_quantity"), 500, LINES).select("draw_id", *LINES, "l_quantity")


@query(f"SELECT i AS draw_id, arg_min(c_custkey, -ln({U('wslot', 'i', 'c_custkey')} + 0.5::DOUBLE / 4503599627370496) / c_acctbal) AS c_custkey FROM customer, range(50) t(i) WHERE c_acctbal > 0 GROUP BY i")
def wr_weighted_reservoir_slots(s, d):
    rows = table(s, d, "customer").select("c_custkey", F.greatest("c_acctbal", F.lit(0.0)).alias("w"))
    return wt.wr_weighted_reservoir(rows, "w", 50, ["c_custkey"]).select("draw_id", "c_custkey")


@query(f"SELECT row_number() OVER (ORDER BY u, o_orderkey) - 1 AS draw_id, o_orderkey FROM (SELECT o_orderkey, {U('wor', 'o_orderkey')} AS u FROM orders ORDER BY u, o_orderkey LIMIT 300)")
def wor_topk_hash(s, d):
    return sq.wor_reservoir(table(s, d, "orders").select("o_orderkey"), 300, ["o_orderkey"]).select("draw_id", "o_orderkey")


RACE = "-ln((('0x' || substr(md5(concat_ws('|', '7', 'race', c_custkey)), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496::DOUBLE) / c_acctbal"


@query(f"SELECT row_number() OVER (ORDER BY e, c_custkey) - 1 AS draw_id, c_custkey FROM (SELECT c_custkey, {RACE} AS e FROM customer WHERE c_acctbal > 0 ORDER BY e, c_custkey LIMIT 200)")
def wor_weighted_race(s, d):
    return wt.wor_weighted(table(s, d, "customer").select("c_custkey", "c_acctbal"), "c_acctbal", 200, ["c_custkey"]).select("draw_id", "c_custkey")


@query(f"SELECT event_id, user_id FROM events WHERE {U('cf', 'event_id')} < 0.05::DOUBLE")
def cf_scan(s, d):
    return sq.cf_scan(table(s, d, "events"), 0.05, ["event_id"]).select("event_id", "user_id")


@query(f"SELECT {', '.join(LINES)} FROM lineitem WHERE l_quantity > 0 AND {U('cfw', *LINES)} < 1 - pow(1 - 0.001::DOUBLE, l_quantity)")
def cf_weighted(s, d):
    return wt.cf_weighted(table(s, d, "lineitem"), "l_quantity", 0.001, LINES).select(*LINES)


@query("WITH " + known_sql(400, "o_orderkey", "orders") + ", f AS (SELECT *, row_number() OVER (PARTITION BY o_orderkey ORDER BY draw_id) AS k FROM wr) SELECT row_number() OVER (ORDER BY draw_id) - 1 AS draw_id, o_orderkey FROM (SELECT * FROM f WHERE k = 1 ORDER BY draw_id LIMIT 300)")
def wr_to_wor(s, d):
    drawn = sq.wr_known_size(table(s, d, "orders").select("o_orderkey"), 400, ["o_orderkey"])
    return sem.wr_to_wor(drawn, ["o_orderkey"], 300).select("draw_id", "o_orderkey")


@query(f"SELECT row_number() OVER (ORDER BY u, event_id) - 1 AS draw_id, event_id FROM (SELECT event_id, {U('wor', 'event_id')} AS u FROM events ORDER BY u, event_id LIMIT (SELECT floor(0.03::DOUBLE * count(*) + 0.5)::BIGINT FROM events))")
def cf_to_wor(s, d):
    rows = table(s, d, "events").select("event_id")
    return sem.cf_to_wor(rows, 0.03, ["event_id"], rows.count()).select("draw_id", "event_id")


@query(f"""WITH w AS (SELECT row_number() OVER (ORDER BY u, o_orderkey) - 1 AS rank, o_orderkey FROM (SELECT o_orderkey, {U('wor', 'o_orderkey')} AS u FROM orders ORDER BY u, o_orderkey LIMIT 300)),
l AS (SELECT i AS draw_id, floor({U('label', 'i')} * (SELECT count(*) FROM orders))::BIGINT AS label FROM range(300) t(i)),
f AS (SELECT label, row_number() OVER (ORDER BY min(draw_id)) - 1 AS rank FROM l GROUP BY label) SELECT draw_id, o_orderkey FROM l JOIN f USING (label) JOIN w USING (rank)""")
def wor_to_wr(s, d):
    rows = table(s, d, "orders").select("o_orderkey")
    return sem.wor_to_wr(sq.wor_reservoir(rows, 300, ["o_orderkey"]), rows.count(), 300).select("draw_id", "o_orderkey")


@query(f"SELECT o_custkey, arg_min(o_orderkey, {U('one', 'o_custkey', 'o_orderkey')}) AS o_orderkey FROM orders GROUP BY o_custkey")
def one_per_group(s, d):
    return sq.one_per_group(table(s, d, "orders").select("o_custkey", "o_orderkey"), ["o_custkey"], ["o_orderkey"])


@query(f"""WITH o AS (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1 AS ord, count(*) OVER (PARTITION BY o_custkey) AS m FROM orders),
q AS (SELECT DISTINCT o_custkey, i, floor({U('cnt', 'o_custkey', 'i')} * m)::BIGINT AS ord FROM o, range(3) t(i)) SELECT o_custkey, i, o_orderkey FROM q JOIN o USING (o_custkey, ord)""")
def wr_per_group(s, d):
    rows = table(s, d, "orders").select("o_custkey", "o_orderkey")
    demand = rows.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("m")).withColumn("k", F.lit(3))
    return sq.wr_per_group(stx.ordinals(rows, "o_custkey", ["o_orderkey"]), demand, "o_custkey").select("o_custkey", "i", "o_orderkey")


@query(f"SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY {U('worg', 'o_custkey', 'o_orderkey')}, o_orderkey) AS k FROM orders) WHERE k <= 3")
def wor_per_group(s, d):
    return sq.wor_per_group(table(s, d, "orders").select("o_custkey", "o_orderkey"), "o_custkey", 3, ["o_orderkey"])


# -- joins ---------------------------------------------------------------
@query(two(0, 2) + full_sql(200) + " SELECT * FROM fj")
def join_full_wr(s, d):
    return st.full_join(*wl.pair(s, d, 0, 2), 200)


@query(two(0, 2) + full_sql(400) + ", f AS (SELECT *, row_number() OVER (PARTITION BY rid1, rid2 ORDER BY draw_id) AS k FROM fj) SELECT row_number() OVER (ORDER BY draw_id) - 1 AS draw_id, a, rid1, rid2 FROM (SELECT * FROM f WHERE k = 1 ORDER BY draw_id LIMIT 200)")
def join_full_wor(s, d):
    return sem.wr_to_wor(st.full_join(*wl.pair(s, d, 0, 2), 400), ["rid1", "rid2"], 200).select(*st.COLUMNS)


@query(two(0, 2) + f"j AS (SELECT r1.a, r1.rid AS rid1, r2.rid AS rid2 FROM r1 JOIN r2 ON r1.a = r2.a) SELECT * FROM j WHERE {U('cf', 'rid1', 'rid2')} < 0.02::DOUBLE")
def join_full_cf(s, d):
    return st.full_join_cf(*wl.pair(s, d, 0, 2), 0.02)


@query(two(3, 2) + M2 + f""", {ords_sql()}, mx AS (SELECT max(m) AS top FROM m2), ix AS (SELECT rid, a, row_number() OVER (ORDER BY rid) - 1 AS pos FROM r1), n AS (SELECT count(*) AS n FROM r1),
c AS (SELECT j, floor({U('c1', 'j')} * n)::BIGINT AS pos FROM range(4000) t(j), n),
k AS (SELECT j, a, rid AS rid1, m FROM c JOIN ix USING (pos) JOIN m2 USING (a), mx WHERE {U('acc', 'j')} < m / top::DOUBLE),
f AS (SELECT *, row_number() OVER (ORDER BY j) - 1 AS draw_id, floor({U('c2', 'j')} * m)::BIGINT AS ord FROM k ORDER BY j LIMIT 100) SELECT draw_id, a, rid1, rid2 FROM f JOIN o2 USING (a, ord)""")
def join_rejection_wr(s, d):
    return st.rejection(*wl.pair(s, d, 3, 2), 100)[0]


@query(two(2, 3) + M2 + ", " + draw_sql(200) + ", " + ords_sql() + " " + STREAM)
def join_weighted_stream_wr(s, d):
    return st.weighted_stream(*wl.pair(s, d, 2, 3), 200)


@query(two(0, 2) + M2 + ", " + draw_sql(400) + ", " + ords_sql() + ", x AS (" + STREAM + "), f AS (SELECT *, row_number() OVER (PARTITION BY rid1, rid2 ORDER BY draw_id) AS k FROM x) SELECT row_number() OVER (ORDER BY draw_id) - 1 AS draw_id, a, rid1, rid2 FROM (SELECT * FROM f WHERE k = 1 ORDER BY draw_id LIMIT 200)")
def join_weighted_stream_wor(s, d):
    return sem.wr_to_wor(st.weighted_stream(*wl.pair(s, d, 0, 2), 400), ["rid1", "rid2"], 200).select(*st.COLUMNS)


LN = f"{math.log1p(-0.02)!r}::DOUBLE"


@query(two(0, 2) + M2 + f""", {ords_sql()}, g AS (SELECT r1.rid, r1.a, m, s, {U('cfo', 'r1.rid', 's')} AS u FROM r1 JOIN m2 USING (a), range(0, 100000) t(s) WHERE s * {sq.skip_stretch(0.02)} < m),
h AS (SELECT *, s * {sq.skip_stretch(0.02)} + floor(ln(1 - u) / {LN})::BIGINT AS first, least((s + 1) * {sq.skip_stretch(0.02)}, m) AS stop FROM g WHERE floor(ln(1 - u) / {LN}) < {sq.skip_stretch(0.02)}),
k AS (SELECT rid, a, first AS ord FROM h WHERE first < stop UNION ALL SELECT rid, h.a, ord FROM h JOIN o2 ON h.a = o2.a WHERE ord > first AND ord < stop AND {U('cfo-copy', 'rid', 'ord')} < 0.02::DOUBLE)
SELECT k.a, k.rid AS rid1, rid2 FROM k JOIN o2 ON k.a = o2.a AND k.ord = o2.ord""")
def join_weighted_stream_cf(s, d):
    return st.weighted_stream_cf(*wl.pair(s, d, 0, 2), 0.02)


@query(two(0, 2) + M2 + ", " + draw_sql(100) + " " + PICK.format(s="s1", r="r2"))
def join_grouped_wr(s, d):
    return st.grouped(*wl.pair(s, d, 0, 2), 100)


@query(two(2, 3) + part_sql(100, 2.0, "hs AS (" + PICK.format(s="s1", r="h2") + ")"))
def join_freq_partition_wr(s, d):
    return st.freq_partition(*wl.pair(s, d, 2, 3), 100, 2.0)


@query(two(0, 2) + part_sql(100, 5.0, "hs AS (" + PICK.format(s="s1", r="h2") + ")"))
def join_freq_partition_mixed_wr(s, d):
    return st.freq_partition(*wl.pair(s, d, 0, 2), 100, 5.0)


@query(two(0, 2) + part_sql(100, 2.0, ords_sql("h2") + ", hs AS (" + STREAM + ")"))
def join_indexed_hi_wr(s, d):
    return st.indexed_hi(*wl.pair(s, d, 0, 2), 100, 2.0)


@query(two(2, 3) + M2 + ", " + draw_sql(200) + ", " + count_sql("s1", "r2", "cm") + " SELECT * FROM cm")
def join_count_matched_wr(s, d):
    return st.count_matched(*wl.pair(s, d, 2, 3), 200)


@query(two(0, 2) + part_sql(100, 2.0, count_sql("s1", "h2", "hs")))
def join_hybrid_count_wr(s, d):
    return st.hybrid_count(*wl.pair(s, d, 0, 2), 100, 2.0)


def fk_sides(s, d):
    lines = table(s, d, "lineitem").select(F.col("l_orderkey").alias("a"), wl.line_id().alias("rid"))
    return lines, table(s, d, "orders").select(F.col("o_orderkey").alias("a"), F.col("o_orderkey").alias("rid"))


LINE_ID = "(((l_orderkey * 200000000::HUGEINT + l_partkey) * 10000000 + l_suppkey) * 10 + l_linenumber)"


@query(f"WITH i AS (SELECT {LINE_ID} AS rid, l_orderkey AS a FROM lineitem), k AS (SELECT * FROM i WHERE a IN (SELECT o_orderkey FROM orders)), " + known_sql(300, "rid", "k") + " SELECT draw_id, a, rid::VARCHAR AS rid1, a AS rid2 FROM wr JOIN k USING (rid)")
def join_fk_lineitem_orders(s, d):
    return st.foreign_key(*fk_sides(s, d), 300).withColumn("rid1", F.col("rid1").cast("string"))


@query("WITH i AS (SELECT o_orderkey AS rid, o_custkey AS a FROM orders), k AS (SELECT * FROM i WHERE a IN (SELECT c_custkey FROM customer)), " + known_sql(300, "rid", "k") + " SELECT draw_id, a, rid AS rid1, a AS rid2 FROM wr JOIN k USING (rid)")
def join_fk_orders_customer(s, d):
    orders = table(s, d, "orders").select(F.col("o_custkey").alias("a"), F.col("o_orderkey").alias("rid"))
    customers = table(s, d, "customer").select(F.col("c_custkey").alias("a"), F.col("c_custkey").alias("rid"))
    return st.foreign_key(orders, customers, 300)


@query(two(0, 1) + f"x AS (SELECT * FROM r1 WHERE {U('ob1', 'rid')} < 0.2::DOUBLE), y AS (SELECT * FROM r2 WHERE {U('ob2', 'rid')} < 0.2::DOUBLE) SELECT x.a, x.rid AS rid1, y.rid AS rid2 FROM x JOIN y ON x.a = y.a")
def join_oblivious_control(s, d):
    return st.oblivious(*wl.pair(s, d, 0, 1), 0.2, 0.2)


@query(two(0, 3) + M2 + f""", w AS (SELECT r1.rid, r1.a, greatest(coalesce(m, 0), 1) AS w FROM r1 LEFT JOIN m2 USING (a)), p AS (SELECT *, (sum(w) OVER (ORDER BY rid))::BIGINT AS hi FROM w),
n AS (SELECT sum(w)::BIGINT AS n FROM w), d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * n)::BIGINT AS pos FROM range(200) t(i), n), {ords_sql()},
s AS (SELECT draw_id, a, rid AS rid1, pos - (hi - w) AS ord FROM d JOIN p ON pos >= hi - w AND pos < hi) SELECT draw_id, s.a, rid1, rid2 FROM s LEFT JOIN o2 ON s.a = o2.a AND s.ord = o2.ord""")
def join_left_outer_wr(s, d):
    return st.left_outer(*wl.pair(s, d, 0, 3), 200)


@query(f"""WITH j AS (SELECT n_nationkey AS rid1, r_regionkey AS rid2, n_nationkey AS a1, r_regionkey AS a2, row_number() OVER (ORDER BY n_nationkey, r_regionkey) - 1 AS pos FROM nation, region WHERE n_nationkey > r_regionkey),
d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * (SELECT count(*) FROM j))::BIGINT AS pos FROM range(60) t(i)) SELECT draw_id, rid1, a1, rid2, a2 FROM d JOIN j USING (pos)""")
def join_theta_wr(s, d):
    n = table(s, d, "nation").select(F.col("n_nationkey").alias("rid"), F.col("n_nationkey").alias("a"))
    r = table(s, d, "region").select(F.col("r_regionkey").alias("rid"), F.col("r_regionkey").alias("a"))
    return st.condition_join(n, r, F.col("a1") > F.col("a2"), 60)


EVENTS = "WITH r1 AS (SELECT o_orderkey AS rid, o_custkey AS a FROM orders), r2 AS (SELECT event_id AS rid, user_id AS a FROM events), "


@query(EVENTS + M2 + ", " + draw_sql(200) + ", " + ords_sql() + " " + STREAM)
def events_orders_user_join(s, d):
    r1 = table(s, d, "orders").select(F.col("o_orderkey").alias("rid"), F.col("o_custkey").alias("a"))
    r2 = table(s, d, "events").select(F.col("event_id").alias("rid"), F.col("user_id").alias("a"))
    return st.weighted_stream(r1, r2, 200)


TOK = "(SELECT {k}, g.i - 1 AS pos, split_part(lower(text), ' ', g.i) AS a FROM {t}, range(1, length(text) + 2) g(i) WHERE g.i <= length(text) - length(replace(text, ' ', '')) + 1)"


@query("""WITH b AS (SELECT item_id, string_split(lower(text), ' ') AS w FROM benchmark), c AS (SELECT doc_id, string_split(lower(text), ' ') AS w FROM documents),
r1 AS (SELECT * FROM (SELECT item_id * 1000000 + unnest(range(len(w))) AS rid, unnest(w) AS a FROM b) WHERE a <> ''), r2 AS (SELECT * FROM (SELECT doc_id * 1000000 + unnest(range(len(w))) AS rid, unnest(w) AS a FROM c) WHERE a <> ''), """ + M2 + ", " + draw_sql(200) + ", " + ords_sql() + " " + STREAM)
def tokens_weighted_stream(s, d):
    return st.weighted_stream(*wl.token_pair(s, d), 200)


@query("WITH r1 AS (SELECT doc_id AS rid, text AS a FROM documents), r2 AS (SELECT * FROM r1), " + M2 + ", " + draw_sql(200) + ", " + ords_sql() + " SELECT draw_id, md5(a) AS a, rid1, rid2 FROM s1 JOIN o2 USING (a) WHERE ord = off")
def documents_dup_text_join(s, d):
    docs = table(s, d, "documents").select(F.col("doc_id").alias("rid"), F.col("text").alias("a"))
    return st.weighted_stream(docs, docs, 200).withColumn("a", F.md5("a"))


@query("WITH r1 AS (SELECT vec_id AS rid, label AS a FROM embeddings), r2 AS (SELECT * FROM r1), " + part_sql(100, 2.0, "hs AS (" + PICK.format(s="s1", r="h2") + ")").replace("(SELECT n FROM ls_t)", "(SELECT n FROM ls_t)"))
def embeddings_label_all_hi(s, d):
    e = table(s, d, "embeddings").select(F.col("vec_id").alias("rid"), F.col("label").alias("a"))
    return st.freq_partition(e, e, 100, 2.0)


PART = f"WITH r1 AS (SELECT p_partkey AS rid, p_partkey AS a FROM part), r2 AS (SELECT {LINE_ID} AS rid, l_partkey AS a FROM lineitem), "


def part_sides(s, d):
    lines = table(s, d, "lineitem").select(wl.line_id().alias("rid"), F.col("l_partkey").alias("a"))
    return table(s, d, "part").select(F.col("p_partkey").alias("rid"), F.col("p_partkey").alias("a")), lines


@query(PART + M2 + ", " + draw_sql(200) + ", " + ords_sql() + ", x AS (" + STREAM + ") SELECT draw_id, a, rid1, rid2::VARCHAR AS rid2 FROM x")
def join_part_lineitem_wr(s, d):
    return st.weighted_stream(*part_sides(s, d), 200).withColumn("rid2", F.col("rid2").cast("string"))


@query(PART + M2 + ", " + draw_sql(100) + ", x AS (" + PICK.format(s="s1", r="r2") + ") SELECT draw_id, a, rid1, rid2::VARCHAR AS rid2 FROM x")
def join_part_lineitem_grouped(s, d):
    return st.grouped(*part_sides(s, d), 100).withColumn("rid2", F.col("rid2").cast("string"))


NATION = "WITH r1 AS (SELECT c_custkey AS rid, c_nationkey AS a FROM customer), r2 AS (SELECT s_suppkey AS rid, s_nationkey AS a FROM supplier), "


def nation_sides(s, d):
    return table(s, d, "customer").select(F.col("c_custkey").alias("rid"), F.col("c_nationkey").alias("a")), table(s, d, "supplier").select(F.col("s_suppkey").alias("rid"), F.col("s_nationkey").alias("a"))


@query(NATION + full_sql(200) + " SELECT * FROM fj")
def join_customer_supplier_full(s, d):
    return st.full_join(*nation_sides(s, d), 200)


@query(NATION + part_sql(200, 5.0, "hs AS (" + PICK.format(s="s1", r="h2") + ")"))
def join_customer_supplier_partition(s, d):
    return st.freq_partition(*nation_sides(s, d), 200, 5.0)


@query(NATION + M2 + ", " + draw_sql(200) + ", " + count_sql("s1", "r2", "cm") + " SELECT * FROM cm")
def join_customer_supplier_counted(s, d):
    return st.count_matched(*nation_sides(s, d), 200)


TOKENS = """WITH b AS (SELECT item_id, string_split(lower(text), ' ') AS w FROM benchmark), c AS (SELECT doc_id, string_split(lower(text), ' ') AS w FROM documents),
r1 AS (SELECT * FROM (SELECT item_id * 1000000 + unnest(range(len(w))) AS rid, unnest(w) AS a FROM b) WHERE a <> ''), r2 AS (SELECT * FROM (SELECT doc_id * 1000000 + unnest(range(len(w))) AS rid, unnest(w) AS a FROM c) WHERE a <> ''), """


@query(TOKENS + part_sql(100, 2.0, "hs AS (" + PICK.format(s="s1", r="h2") + ")"))
def tokens_freq_partition(s, d):
    return st.freq_partition(*wl.token_pair(s, d), 100, 2.0)


@query(TOKENS + M2 + ", " + draw_sql(100) + ", " + count_sql("s1", "r2", "cm") + " SELECT * FROM cm")
def tokens_count_matched(s, d):
    return st.count_matched(*wl.token_pair(s, d), 100)


COPIES = "WITH r1 AS (SELECT doc_id AS rid, text AS a FROM documents), r2 AS (SELECT * FROM r1), "


def text_sides(s, d):
    docs = table(s, d, "documents").select(F.col("doc_id").alias("rid"), F.col("text").alias("a"))
    return docs, docs


@query(COPIES + M2 + ", " + draw_sql(100) + ", x AS (" + PICK.format(s="s1", r="r2") + ") SELECT draw_id, md5(a) AS a, rid1, rid2 FROM x")
def documents_dup_text_grouped(s, d):
    return st.grouped(*text_sides(s, d), 100).withColumn("a", F.md5("a"))


@query(COPIES + part_sql(100, 0.2, "hs AS (" + PICK.format(s="s1", r="h2") + ")").replace("SELECT hs.* FROM hs", "SELECT draw_id, md5(a) AS a, rid1, rid2 FROM hs").replace("SELECT ls.* FROM ls", "SELECT draw_id, md5(a) AS a, rid1, rid2 FROM ls"))
def documents_dup_text_partition(s, d):
    return st.freq_partition(*text_sides(s, d), 100, 0.2).withColumn("a", F.md5("a"))


# -- join trees ----------------------------------------------------------
def chain_sql(tables: list[tuple[str, str, str, str]], r: int) -> str:
    """(relation, rid, back, ahead) each: all paths in mixed-radix order are the join in lexicographic order of identities."""
    names = [f"t{i}" for i in range(len(tables))]
    joins = f"{tables[0][0]} t0" + "".join(f" JOIN {t[0]} {n} ON {p}.{q[3]} = {n}.{t[2]}" for t, n, p, q in zip(tables[1:], names[1:], names[:-1], tables[:-1], strict=True))
    rids = [f"{n}.{t[1]}" for n, t in zip(names, tables, strict=True)]
    return f"""j AS (SELECT {', '.join(f'{x} AS rid{i + 1}' for i, x in enumerate(rids))}, row_number() OVER (ORDER BY {', '.join(rids)}) - 1 AS pos FROM {joins}),
d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * (SELECT count(*) FROM j))::BIGINT AS pos FROM range({r}) t(i)) SELECT draw_id, {', '.join(f'rid{i + 1}' for i in range(len(rids)))} FROM d JOIN j USING (pos)"""


@query("WITH " + chain_sql([("region", "r_regionkey", "", "r_regionkey"), ("nation", "n_nationkey", "n_regionkey", "n_nationkey"), ("customer", "c_custkey", "c_nationkey", "c_custkey"), ("orders", "o_orderkey", "o_custkey", "o_orderkey")], 200))
def chain_fk_region_orders(s, d):
    return jt.sample_chain(wl.fk_chain(s, d), 200)


LINE_CHAIN = [("region", "r_regionkey", "", "r_regionkey"), ("nation", "n_nationkey", "n_regionkey", "n_nationkey"), ("customer", "c_custkey", "c_nationkey", "c_custkey"), ("orders", "o_orderkey", "o_custkey", "o_orderkey"), (f"(SELECT l_orderkey, {LINE_ID} AS k FROM lineitem)", "k", "l_orderkey", "")]


@query("WITH " + chain_sql(LINE_CHAIN, 200).replace("SELECT draw_id, rid1, rid2, rid3, rid4, rid5 FROM", "SELECT draw_id, rid1, rid2, rid3, rid4, rid5::VARCHAR AS rid5 FROM"))
def chain_fk_region_lineitem(s, d):
    return jt.sample_chain(wl.fk_chain_lines(s, d), 200).withColumn("rid5", F.col("rid5").cast("string"))


def stepwise_sql(tables: list[tuple[str, str, str, str]], r: int) -> str:
    """Each edge draws anew among the partners, whose weights count the paths behind them."""
    k = len(tables)
    out = [f"v{k} AS (SELECT {tables[-1][1]} AS rid, {tables[-1][2]} AS back, NULL AS ahead, 1::BIGINT AS w FROM {tables[-1][0]} x)"]
    for i in range(k - 1, 0, -1):
        source, rid, back, ahead = tables[i - 1]
        out.append(f"v{i} AS (SELECT {rid} AS rid, {back or 'NULL'} AS back, {ahead} AS ahead, s.w FROM {source} x JOIN (SELECT back AS k, sum(w)::BIGINT AS w FROM v{i + 1} GROUP BY 1) s ON s.k = {ahead})")
    out.append("p1 AS (SELECT *, (sum(w) OVER (ORDER BY rid))::BIGINT AS hi FROM v1)")
    out.append(f"d1 AS (SELECT draw_id, rid AS rid1, ahead, w FROM (SELECT i AS draw_id, floor({U('draw', 'i')} * (SELECT sum(w) FROM v1))::BIGINT AS pos FROM range({r}) t(i)) JOIN p1 ON pos >= hi - w AND pos < hi)")
    for i in range(2, k + 1):
        held = ", ".join(f"rid{j}" for j in range(1, i))
        out.append(f"p{i} AS (SELECT *, (sum(w) OVER (PARTITION BY back ORDER BY rid))::BIGINT AS hi FROM v{i})")
        out.append(f"d{i} AS (SELECT draw_id, {held}, rid AS rid{i}, p.ahead, p.w FROM (SELECT *, floor({U(f'step{i}', 'draw_id')} * w)::BIGINT AS off FROM d{i - 1}) d JOIN p{i} p ON p.back = d.ahead AND off >= hi - p.w AND off < hi)")
    return "WITH " + ", ".join(out) + f" SELECT draw_id, {', '.join(f'rid{j}' for j in range(1, k + 1))} FROM d{k}"


@query(stepwise_sql(LINE_CHAIN, 200).replace("rid4, rid5 FROM d5", "rid4, rid5::VARCHAR AS rid5 FROM d5"))
def chain_stepwise_lineitem(s, d):
    return jt.sample_stepwise(wl.fk_chain_lines(s, d), 200).withColumn("rid5", F.col("rid5").cast("string"))


@query("SELECT n.n_regionkey AS rid, count(*) AS w FROM nation n JOIN customer c ON c.c_nationkey = n.n_nationkey JOIN orders o ON o.o_custkey = c.c_custkey JOIN lineitem l ON l.l_orderkey = o.o_orderkey GROUP BY 1")
def chain_weights_lineitem(s, d):
    return jt.weigh(wl.fk_chain_lines(s, d))[0].select("rid", "w")


@query("WITH " + chain_sql([("customer", "c_custkey", "", "c_nationkey"), ("supplier", "s_suppkey", "s_nationkey", "s_suppkey"), (f"(SELECT l_suppkey, {LINE_ID} AS k FROM lineitem)", "k", "l_suppkey", "")], 200))
def chain_mn_customer_supplier_lineitem(s, d):
    return jt.sample_chain(wl.mn_chain(s, d), 200).withColumn("rid3", F.col("rid3").cast("string"))


SQL["chain_mn_customer_supplier_lineitem"] = SQL["chain_mn_customer_supplier_lineitem"].replace("SELECT draw_id, rid1, rid2, rid3 FROM", "SELECT draw_id, rid1, rid2, rid3::VARCHAR AS rid3 FROM")


@query(stepwise_sql(LINE_CHAIN[:4], 200))
def chain_stepwise(s, d):
    return jt.sample_stepwise(wl.fk_chain(s, d), 200)


@query("WITH w AS (SELECT n.n_regionkey AS r, count(*) AS w FROM nation n JOIN customer c ON c.c_nationkey = n.n_nationkey JOIN orders o ON o.o_custkey = c.c_custkey GROUP BY 1) SELECT r AS rid, w FROM w")
def chain_weights(s, d):
    return jt.weigh(wl.fk_chain(s, d))[0].select("rid", "w")


@query(f"""WITH w AS (SELECT o_orderkey, o_custkey, c.c_nationkey FROM orders JOIN customer c ON c_custkey = o_custkey), m AS (SELECT s_nationkey, count(*) AS m FROM supplier GROUP BY 1),
p AS (SELECT w.*, m, (sum(m) OVER (ORDER BY o_orderkey))::BIGINT AS hi FROM w JOIN m ON s_nationkey = c_nationkey), d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * (SELECT max(hi) FROM p))::BIGINT AS pos FROM range(150) t(i)),
x AS (SELECT draw_id, o_orderkey, o_custkey, c_nationkey, pos - (hi - m) AS ord FROM d JOIN p ON pos >= hi - m AND pos < hi),
s AS (SELECT s_suppkey, s_nationkey, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) - 1 AS ord FROM supplier) SELECT draw_id, o_orderkey, o_custkey AS dim1, s_suppkey AS dim2 FROM x JOIN s ON s_nationkey = c_nationkey AND x.ord = s.ord""")
def star_orders_customer_supplier(s, d):
    fact = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "o_custkey", "c_nationkey")
    customers = table(s, d, "customer").select("c_custkey")
    suppliers = table(s, d, "supplier").select("s_suppkey", "s_nationkey")
    return jt.sample_star(fact, ["o_orderkey"], [(customers, "o_custkey", "c_custkey"), (suppliers, "c_nationkey", "s_nationkey")], 150)


@query(f"""WITH w AS (SELECT {', '.join(LINES)} FROM lineitem JOIN part ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey), ix AS (SELECT *, row_number() OVER (ORDER BY {', '.join(LINES)}) - 1 AS pos FROM w),
d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * (SELECT count(*) FROM ix))::BIGINT AS pos FROM range(150) t(i)) SELECT draw_id, {', '.join(LINES)}, l_partkey AS dim1, l_suppkey AS dim2 FROM d JOIN ix USING (pos)""")
def star_orders_part_supplier(s, d):
    """lineitem is the fact; part and supplier are its dimensions."""
    fact = table(s, d, "lineitem").select(*LINES)
    return jt.sample_star(fact, LINES, [(table(s, d, "part").select("p_partkey"), "l_partkey", "p_partkey"), (table(s, d, "supplier").select("s_suppkey"), "l_suppkey", "s_suppkey")], 150)


# -- costs and bounds ----------------------------------------------------
def cells_sql(cells: list[tuple[int, int, float, int | str]]) -> str:
    """``r`` is a number, or an expression of the join size n."""
    parts = []
    for i, (z1, z2, pct, r) in enumerate(cells):
        real = f"({r})" if isinstance(r, str) else float(r)
        parts.append(f"""SELECT * FROM (WITH {sql_zipf('r1', 'customer', 'c_custkey', 'c', z1)}, {sql_zipf('r2', 'orders', 'o_orderkey', 'o', z2)}, m1 AS (SELECT a, count(*)::DOUBLE AS m FROM r1 GROUP BY a), m2 AS (SELECT a, count(*)::DOUBLE AS m FROM r2 GROUP BY a),
k AS (SELECT ceil({pct / 100}::DOUBLE * (SELECT sum(m) FROM m2) - 1e-9) AS t, (SELECT max(m) FROM m2) AS top, (SELECT sum(m) FROM m1) AS n1),
g AS (SELECT sum(m1.m * m2.m) AS n, sum(m1.m * m2.m * m2.m) AS nm2, sum(CASE WHEN m2.m >= t THEN m1.m * m2.m ELSE 0 END) AS nh, sum(CASE WHEN m2.m >= t THEN m1.m * m2.m * m2.m ELSE 0 END) AS nmh, sum(CASE WHEN m2.m >= t THEN 1 ELSE 0 END) AS h FROM m1 JOIN m2 USING (a), k)
SELECT {z1} AS z1, {z2} AS z2, {float(pct)}::DOUBLE AS pct, {r} AS r, n::BIGINT AS n, round(top * n1 / n, 6) AS iterations, round({real}::DOUBLE * nm2 / (n * n), 9) AS alpha_grouped,
round((n - nh + CASE WHEN nh > 0 THEN {real}::DOUBLE * nmh / nh ELSE 0 END) / n, 9) AS alpha_partition, round(({real}::DOUBLE + n - nh) / n, 9) AS alpha_indexed, h::BIGINT AS hist_rows FROM g, k) q{i}""")
    return " UNION ALL ".join(parts)


THRESHOLD_CELLS = [(z1, z2, p, 100) for z1, z2 in ((0, 1), (2, 3)) for p in wl.THRESHOLDS]
SKEW_CELLS = [(z1, z2, 5.0, 100) for z1 in (0, 3) for z2 in (0, 1, 2, 3)]
FRACTION_CELLS = [(0, 0, 5.0, r) for r in (100, 150, 224, 1120)] + [(2, 3, 5.0, r) for r in (100, 3459, 119625)]


@query(cells_sql(THRESHOLD_CELLS))
def threshold_sweep_table(s, d):
    return wl.sweep_table(s, d, THRESHOLD_CELLS)


@query(cells_sql(SKEW_CELLS))
def skew_sweep_table(s, d):
    return wl.sweep_table(s, d, SKEW_CELLS)


@query(cells_sql(FRACTION_CELLS))
def fraction_sweep_table(s, d):
    return wl.sweep_table(s, d, FRACTION_CELLS)


#: The shares of ``wl.fractions`` as expressions of n.
SHARES_SQL = ("100", "floor(sqrt(n))::BIGINT", "round_even(n / 100, 0)::BIGINT", "round_even(n / 20, 0)::BIGINT", "round_even(n / 10, 0)::BIGINT")


@query(cells_sql([(z1, z2, 5.0, r) for z1, z2 in wl.FRACTION_SKEWS for r in SHARES_SQL]))
def fraction_sweep_shares_table(s, d):
    """Sample sizes are shares of the join of the given tables."""
    return wl.sweep_table(s, d, wl.fraction_cells(s, d))


def one_cell(s, d, column: str) -> DataFrame:
    return wl.sweep_table(s, d, [(0, 2, 2.0, 100)]).select("n", "r", column)


for _name, _column in (("alpha_grouped", "alpha_grouped"), ("alpha_freq_partition", "alpha_partition"), ("alpha_indexed_hi", "alpha_indexed"), ("iterations_rejection", "iterations")):
    Q[_name] = lambda s, d, c=_column: one_cell(s, d, c)
    SQL[_name] = f"SELECT n, r, {_column} FROM ({cells_sql([(0, 2, 2.0, 100)])}) t"


@query(two(0, 2) + M2 + ", " + draw_sql(100) + " SELECT count(*) AS rows_intermediate FROM s1 JOIN r2 USING (a)")
def alpha_grouped_observed(s, d):
    r1, r2 = wl.pair(s, d, 0, 2)
    drawn = st.weighted_draw(r1, stx.full_frequencies(r2), 100, 7)
    return st.expand(drawn, r2).agg(F.count(F.lit(1)).alias("rows_intermediate"))


@query("""WITH c AS (SELECT max(m)::INT AS m FROM (SELECT count(*) AS m FROM orders GROUP BY o_custkey)), e AS (SELECT max(m)::INT AS m FROM (SELECT count(*) AS m FROM events GROUP BY user_id)),
t AS (SELECT f, c.m AS m1, e.m AS m2 FROM (VALUES (0.01::DOUBLE), (0.05::DOUBLE), (1.0::DOUBLE)) v(f), c, e)
SELECT f, m1, m2, round(CASE WHEN f <= 1.0::DOUBLE / greatest(m1, m2) THEN f * m1 / 2 WHEN f >= 1.0::DOUBLE / least(m1, m2) THEN 0.5 END, 12) AS min_f2,
round(CASE WHEN f <= 1.0::DOUBLE / greatest(m1, m2) THEN f * m2 / 2 WHEN f >= 1.0::DOUBLE / least(m1, m2) THEN 0.5 END, 12) AS min_f1, round(sqrt(f), 12) AS min_equal FROM t""")
def bounds_table(s, d):
    """Bounds for samples of orders and events, by the most that a customer has of either."""
    m1, m2 = (stx.max_frequency(stx.full_frequencies(table(s, d, name), key)) for name, key in (("orders", "o_custkey"), ("events", "user_id")))
    rows = []
    for f in (0.01, 0.05, 1.0):
        low = bounds.uniform_case_min_fractions(f, m1, m2)
        f1, f2 = (None, None) if low is None else (round(x, 12) for x in low)
        rows.append((f, m1, m2, f2, f1, round(bounds.min_equal_fraction(f), 12)))
    return s.createDataFrame(rows, "f double, m1 int, m2 int, min_f2 double, min_f1 double, min_equal double")


EXAMPLE = "WITH r1 AS (SELECT o_orderkey AS rid, CASE WHEN o_orderkey = 0 THEN 'a1' ELSE 'a2' END AS a FROM orders WHERE o_orderkey <= 100), r2 AS (SELECT c_custkey AS rid, CASE WHEN c_custkey = 0 THEN 'a2' ELSE 'a1' END AS a FROM customer WHERE c_custkey <= 100), "


def example_sql(k: int) -> str:
    return EXAMPLE.replace("<= 100", f"<= {k}") + M2 + ", " + draw_sql(400) + ", " + ords_sql() + ", x AS (" + STREAM + ") SELECT a, count(*) AS draws FROM x GROUP BY a"


@query(example_sql(10))
def worked_example_k10(s, d):
    return st.weighted_stream(*worked_example(s, d, 10), 400).groupBy("a").agg(F.count(F.lit(1)).alias("draws"))


@query(example_sql(100))
def worked_example_k100(s, d):
    return st.weighted_stream(*worked_example(s, d, 100), 400).groupBy("a").agg(F.count(F.lit(1)).alias("draws"))


@query(example_sql(1000))
def worked_example_k1000(s, d):
    return st.weighted_stream(*worked_example(s, d, 1000), 400).groupBy("a").agg(F.count(F.lit(1)).alias("draws"))


# -- estimates -----------------------------------------------------------
OLAP = "olap AS (SELECT r_name, l_extendedprice * (1 - l_discount) AS x, {ids} FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1998-01-15')".format(ids=", ".join(LINES))


def olap(s, d) -> DataFrame:
    orders = table(s, d, "orders").where("o_orderdate >= timestamp_ntz'1998-01-01' AND o_orderdate < timestamp_ntz'1998-01-15'")
    rows = table(s, d, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.select("r_name", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("x"), *LINES)


@query("WITH " + OLAP + " SELECT r_name, round(sum(x), 2) AS total, count(*) AS rows FROM olap GROUP BY r_name")
def olap_region_exact(s, d):
    return olap(s, d).groupBy("r_name").agg(F.round(F.sum("x"), 2).alias("total"), F.count(F.lit(1)).alias("rows"))


OLAP_WR = f"WITH {OLAP}, ix AS (SELECT *, row_number() OVER (ORDER BY {', '.join(LINES)}) - 1 AS pos FROM olap), n AS (SELECT count(*) AS n FROM olap), d AS (SELECT i AS draw_id, floor({U('draw', 'i')} * n)::BIGINT AS pos FROM range(100) t(i), n), wr AS (SELECT * FROM d JOIN ix USING (pos))"


@query(OLAP_WR + " SELECT r_name, count(*) AS seen, round(sum(x) * (SELECT n FROM n) / 100.0, 4) AS est_sum, round(count(*) * (SELECT n FROM n) / 100.0, 4) AS est_count FROM wr GROUP BY r_name")
def olap_region_estimate(s, d):
    rows = olap(s, d)
    drawn = sq.wr_known_size(rows, 100, LINES)
    return es.estimate_by(drawn, ["r_name"], F.col("x"), rows.count()).select("r_name", "seen", F.round("est_sum", 4).alias("est_sum"), F.round("est_count", 4).alias("est_count"))


@query(OLAP_WR + " SELECT r_name, l_linenumber, count(*) AS seen, round(sum(x) * (SELECT n FROM n) / 100.0, 4) AS est_sum FROM wr GROUP BY ROLLUP (r_name, l_linenumber)")
def rollup_estimate(s, d):
    rows = olap(s, d)
    return es.estimate_by(sq.wr_known_size(rows, 100, LINES), ["r_name", "l_linenumber"], F.col("x"), rows.count(), "rollup").select("r_name", "l_linenumber", "seen", F.round("est_sum", 4).alias("est_sum"))


@query(OLAP_WR + " SELECT count(*) AS r, round(avg(x) * (SELECT n FROM n), 3) AS est_sum, round((avg(x) - 1.959963984540054 * stddev_samp(x) / sqrt(100)) * (SELECT n FROM n), 3) AS lo, round((avg(x) + 1.959963984540054 * stddev_samp(x) / sqrt(100)) * (SELECT n FROM n), 3) AS hi FROM wr")
def total_estimate_interval(s, d):
    rows = olap(s, d)
    out = es.estimate(sq.wr_known_size(rows, 100, LINES), F.col("x"), rows.count())
    return out.select("r", F.round("est_sum", 3).alias("est_sum"), F.round("lo", 3).alias("lo"), F.round("hi", 3).alias("hi"))


PERIOD = "o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1998-01-15'"
OLAP_CHAIN = [("region", "r_regionkey", "", "r_regionkey"), ("nation", "n_nationkey", "n_regionkey", "n_nationkey"), ("customer", "c_custkey", "c_nationkey", "c_custkey"), (f"(SELECT * FROM orders WHERE {PERIOD})", "o_orderkey", "o_custkey", "o_orderkey"), (f"(SELECT l_orderkey, {LINE_ID} AS k FROM lineitem)", "k", "l_orderkey", "")]


def olap_chain_sql(r: int) -> str:
    return f"""WITH {chain_sql(OLAP_CHAIN, r).replace("SELECT draw_id, rid1", "SELECT draw_id, (SELECT count(*) FROM j) AS n, rid1")}"""


def olap_chain(s, d, r: int):
    """The estimate without the join: r paths of the chain, the selection pushed into orders, payload of r lines only."""
    chain = wl.fk_chain_lines(s, d)
    orders = table(s, d, "orders").where("o_orderdate >= timestamp_ntz'1998-01-01' AND o_orderdate < timestamp_ntz'1998-01-15'")
    chain[3] = jt.Link(orders, "o_orderkey", "o_custkey", "o_orderkey")
    drawn = jt.sample_chain(chain, r).select("draw_id", F.col("rid1").alias("r_regionkey"), F.col("rid5").alias("line_id"))
    lines = table(s, d, "lineitem").select(wl.line_id(), (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("x"))
    rows = lines.join(F.broadcast(drawn), "line_id").join(table(s, d, "region"), "r_regionkey")
    return es.estimate_by(rows, ["r_name"], F.col("x"), jt.chain_size(chain)).select("r_name", "seen", F.round("est_sum", 3).alias("est_sum"))


def olap_estimate_sql(r: int) -> str:
    return f"SELECT r_name, count(*) AS seen, round(sum(l_extendedprice * (1 - l_discount)) * (any_value(n) / {float(r)}::DOUBLE), 3) AS est_sum FROM ({olap_chain_sql(r)}) q JOIN (SELECT *, {LINE_ID} AS k FROM lineitem) l ON l.k = q.rid5 JOIN region ON r_regionkey = q.rid1 GROUP BY r_name"


@query(olap_estimate_sql(100))
def olap_chain_estimate_r100(s, d):
    return olap_chain(s, d, 100)


@query(olap_estimate_sql(1000))
def olap_chain_estimate_r1000(s, d):
    return olap_chain(s, d, 1000)


# -- streams, as their batch twins ---------------------------------------
@query(f"WITH x AS (SELECT event_id, user_id, date_trunc('day', ts) AS window_start, i AS draw_id FROM events, range(5) t(i)) SELECT window_start, draw_id, arg_min(event_id, {U('slot', 'draw_id', 'event_id')}) AS event_id FROM x GROUP BY window_start, draw_id")
def stream_window_reservoir(s, d):
    out = window_sample(table(s, d, "events").select("ts", "event_id", "user_id"), 5, ["event_id"], "1 day")
    return out.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "draw_id", "event_id")


@query(f"""WITH r2 AS (SELECT o_orderkey AS rid, o_custkey AS a FROM orders), {M2}, {ords_sql()}, x AS (SELECT event_id, user_id, m, date_trunc('day', ts) AS window_start, i AS draw_id FROM events JOIN m2 ON user_id = a, range(5) t(i)),
b AS (SELECT window_start, draw_id, arg_min(event_id, -ln({U('wslot', 'draw_id', 'event_id')} + 0.5::DOUBLE / 4503599627370496) / m) AS event_id FROM x GROUP BY ALL) SELECT window_start, draw_id, event_id, user_id FROM b JOIN (SELECT event_id, user_id FROM events) USING (event_id)""")
def stream_static_weighted(s, d):
    r2 = table(s, d, "orders").select(F.col("o_custkey").alias("user_id"), F.col("o_orderkey").alias("rid2"))
    index = stx.ordinals(r2, "user_id", ["rid2"]).select("user_id", "ord", "rid2")
    out = stream_join_sample(table(s, d, "events").select("ts", "event_id", "user_id"), stx.full_frequencies(r2, "user_id"), index, "user_id", 5, ["event_id"], "1 day")
    return out.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "draw_id", "event_id", "user_id")


@query("SELECT x.user_id, x.event_id AS id1, y.event_id AS id2 FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL 10 MINUTE")
def stream_interval_join(s, d):
    e = table(s, d, "events").select("ts", "event_id", "user_id")
    return interval_join(e, e, "user_id", "10 MINUTES", "1 hour").select("user_id", "id1", "id2")


# -- physical forms (rows only) ------------------------------------------
@query()
def two_level_physical(s, d):
    return sq.two_level(table(s, d, "orders").select("o_orderkey", "o_totalprice"), 500, "o_totalprice")


@query()
def reservoir_numpy(s, d):
    return sq.reservoirs(table(s, d, "orders").select("o_orderkey", "o_totalprice"), 100, "o_totalprice")


# at the compared size a file is one block, and its rows stand in the order of their keys
@query(f"WITH ix AS (SELECT o_orderkey, row_number() OVER (ORDER BY o_orderkey) - 1 AS pos FROM orders), d AS (SELECT i AS draw_id, floor({U('block', 'i')} * (SELECT count(*) FROM orders))::BIGINT AS pos FROM range(200) t(i)) SELECT draw_id, o_orderkey FROM d JOIN ix USING (pos)")
def wr_blocks(s, d):
    from .sources.tables import with_row_position

    rows = with_row_position(s, f"{d}/orders.parquet").select("row_index", "file_path", "block_start", "o_orderkey")
    return sq.wr_blocks(rows, 200).select("draw_id", "o_orderkey")


# -- operators around the methods ----------------------------------------
@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def cube_exact(s, d):
    return table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def semi_join_positive_weight(s, d):
    return table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT' AND o_custkey IS NOT NULL)")
def anti_join_dangling(s, d):
    urgent = table(s, d, "orders").where("o_orderpriority = '1-URGENT'")
    return table(s, d, "customer").join(urgent, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query(two(0, 1) + "j AS (SELECT count(*) AS n FROM r1 JOIN r2 ON r1.a = r2.a) SELECT m AS method, n FROM j, (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) t(m)")
def join_methods_agree(s, d):
    r1, r2 = wl.pair(s, d, 0, 1)
    out = [st.left(r1).join(st.right(r2).hint(m), "a").agg(F.lit(m).alias("method"), F.count(F.lit(1)).alias("n")) for m in ("broadcast", "merge", "shuffle_hash")]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query("WITH " + known_sql(500, "o_orderkey", "orders") + " SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM wr JOIN orders USING (o_orderkey) GROUP BY 1")
def pivot_of_sample(s, d):
    drawn = sq.wr_skip(table(s, d, "orders").select("o_orderkey", "o_orderpriority", "o_orderstatus"), 500, ["o_orderkey"])
    wide = drawn.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)
    return wide.select("o_orderpriority", F.col("F").alias("f"), F.col("O").alias("o"), F.col("P").alias("p"))


@query("WITH " + known_sql(300, "o_orderkey", "orders") + ", x AS (SELECT draw_id, o_orderkey, o_custkey % 10 AS g FROM wr JOIN orders USING (o_orderkey)) SELECT draw_id, g, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 9) AS place FROM x WINDOW w AS (PARTITION BY g ORDER BY draw_id)")
def analytic_windows_of_sample(s, d):
    drawn = sq.wr_skip(table(s, d, "orders").select("o_orderkey", "o_custkey"), 300, ["o_orderkey"]).withColumn("g", F.col("o_custkey") % 10)
    w = Window.partitionBy("g").orderBy("draw_id")
    return drawn.select("draw_id", "g", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 9).alias("place"))


@query("SELECT 'both' AS kind, count(*) AS keys FROM (SELECT c_custkey FROM customer INTERSECT SELECT o_custkey FROM orders) UNION ALL SELECT 'only customers', count(*) FROM (SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders) UNION ALL SELECT 'rows left over', count(*) FROM (SELECT o_custkey FROM orders EXCEPT ALL SELECT c_custkey FROM customer)")
def set_operations_on_keys(s, d):
    c, o = table(s, d, "customer").select(F.col("c_custkey").alias("k")), table(s, d, "orders").select(F.col("o_custkey").alias("k"))
    count = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("keys"))
    return count(c.intersect(o), "both").unionByName(count(c.subtract(o), "only customers")).unionByName(count(o.exceptAll(c), "rows left over"))


@query("SELECT r_name, n_name AS nation, count(*) AS customers FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY ALL")
def frequencies_as_maps(s, d):
    """A histogram per region held as one map and read back by key."""
    rows = table(s, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("m")).join(table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    maps = rows.groupBy("r_name").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "m"))).alias("hist"))
    return maps.select("r_name", F.explode("hist").alias("nation", "customers"))


@query(two(0, 1).replace("WITH ", "WITH RECURSIVE ", 1) + M2 + ", h AS (SELECT t.k, coalesce(m, 0)::BIGINT AS m FROM range(1, 41) t(k) LEFT JOIN m2 ON a = t.k), z(k, total) AS (SELECT k, m FROM h WHERE k = 1 UNION ALL SELECT h.k, (total + h.m)::BIGINT FROM z JOIN h ON h.k = z.k + 1) SELECT k, total FROM z")
def zipf_sums_recursive(s, d):
    """Running sums of the rows of the 40 most common values, value by value; their frequencies are counted once."""
    m = stx.full_frequencies(orders_z(s, d, 1)).where("key <= 40")
    held = s.range(1, 41).join(m, F.col("id") == F.col("key"), "left").select(F.col("id").alias("k"), F.coalesce("m", F.lit(0)).cast("long").alias("m"))
    s.createDataFrame(held.collect(), held.schema).createOrReplaceTempView("zipf_frequencies")
    return s.sql("WITH RECURSIVE z(k, total) AS (SELECT k, m FROM zipf_frequencies WHERE k = 1 UNION ALL SELECT h.k, total + h.m FROM z JOIN zipf_frequencies h ON h.k = z.k + 1) SELECT k, total FROM z")


@query(two(2, 3) + M2 + ", " + draw_sql(200) + ", " + ords_sql() + ", x AS (" + STREAM + ") SELECT count(*) AS r, count(DISTINCT (rid1, rid2)) AS distinct_pairs, round((count(*) - count(DISTINCT (rid1, rid2))) / count(*)::DOUBLE, 9) AS collisions FROM x")
def collision_rate(s, d):
    from .plans.api import collision_rate as rate

    return rate(st.weighted_stream(*wl.pair(s, d, 2, 3), 200)).select("r", "distinct_pairs", F.round("collisions", 9).alias("collisions"))


@query(two(0, 2) + M2 + ", " + draw_sql(200) + ", " + ords_sql() + ", x AS (" + STREAM + ") SELECT round(count(DISTINCT rid1) / (SELECT count(*) FROM r1)::DOUBLE, 9) AS f1, round(count(DISTINCT rid2) / (SELECT count(*) FROM r2)::DOUBLE, 9) AS f2, round(count(*) / (SELECT n FROM s1_t)::DOUBLE, 12) AS f FROM x")
def touched_fractions(s, d):
    from .plans.api import touched

    r1, r2 = wl.pair(s, d, 0, 2)
    return touched(st.weighted_stream(r1, r2, 200), r1, r2).select(F.round("f1", 9).alias("f1"), F.round("f2", 9).alias("f2"), F.round("f", 12).alias("f"))


@query(two(0, 2) + "SELECT k.k AS value, k.lo, k.hi, count(pos) AS rows, min(pos) AS first, max(pos) AS last FROM r2_k k LEFT JOIN r2_p p ON p.pos >= k.lo AND p.pos < k.hi WHERE k.k <= 50 GROUP BY ALL")
def zipf_intervals_udtf(s, d):
    """The intervals of the most common values, and what of the skewed orders lies in each."""
    from .functions.udtf import register

    register(s)
    rows = orders_z(s, d, 2).select("a", zipf_position("rid", "o", 2).alias("pos")).groupBy("a")
    rows = rows.agg(F.count("pos").alias("rows"), F.min("pos").alias("first"), F.max("pos").alias("last"))
    held = s.sql("SELECT value, lo, hi FROM zipf_intervals(2, 50)").join(rows, F.col("a") == F.col("value"), "left")
    return held.select("value", "lo", "hi", F.coalesce("rows", F.lit(0)).alias("rows"), "first", "last")


@query(f"WITH o AS (SELECT o_orderkey, o_totalprice, row_number() OVER (ORDER BY o_orderkey) - 1 AS pos FROM orders), n AS (SELECT count(*) AS n FROM orders), d AS (SELECT i AS draw_id, {U('draw', 'i')} AS u FROM range(500) t(i)) SELECT draw_id, u, o_orderkey, o_totalprice FROM d, n, o WHERE o.pos = floor(u * n)::BIGINT")
def draws_from_data_source(s, d):
    """Orders at the places that uniforms from the data source point to."""
    from .operators.prefix import locate, prefix_sums
    from .sources.draws import KeyedDraws

    s.dataSource.register(KeyedDraws)
    drawn = s.read.format("keyed_draws").option("rows", 500).option("seed", 7).option("tag", "draw").load()
    prefix = prefix_sums(table(s, d, "orders").select("o_orderkey", "o_totalprice"), ["o_orderkey"])
    found = locate(prefix, drawn.withColumn("pos", F.floor(F.col("u") * prefix.total).cast("long")), ["o_orderkey", "o_totalprice"])
    return found.join(drawn, "draw_id").select("draw_id", "u", "o_orderkey", "o_totalprice")


@query(EVENTS + M2 + ", " + draw_sql(150) + ", " + ords_sql() + ", x AS (" + STREAM + ") SELECT count(*) AS rows, count(DISTINCT a) AS keys, sum(o_totalprice)::BIGINT AS total FROM x JOIN (SELECT o_orderkey AS rid1, floor(o_totalprice) AS o_totalprice FROM orders) USING (rid1)")
def payload_by_key_table(s, d):
    """The sample's keys as a named table, and the payload fetched by it in SQL."""
    r1 = table(s, d, "orders").select(F.col("o_orderkey").alias("rid"), F.col("o_custkey").alias("a"))
    r2 = table(s, d, "events").select(F.col("event_id").alias("rid"), F.col("user_id").alias("a"))
    st.weighted_stream(r1, r2, 150).createOrReplaceTempView("sampled_keys")
    table(s, d, "orders").createOrReplaceTempView("orders_payload")
    return s.sql("SELECT count(*) AS rows, count(DISTINCT a) AS keys, CAST(sum(floor(o_totalprice)) AS BIGINT) AS total FROM sampled_keys JOIN orders_payload ON o_orderkey = rid1")


@query()
def native_sample_for_comparison(s, d):
    """What the engine's own Bernoulli sampling gives; it depends on the layout of files, so nothing is compared with it."""
    return table(s, d, "orders").sample(0.05, seed=7).select("o_orderkey")


@query("WITH x AS (SELECT DISTINCT lang, source FROM documents), s AS (SELECT lang, source, " + U("wor", "lang", "source") + " AS u FROM x ORDER BY u LIMIT 10) SELECT lang, source FROM s")
def distinct_then_sample(s, d):
    from .plans.rewrite import sample_distinct

    return sample_distinct(table(s, d, "documents"), ["lang", "source"], SampleSpec("WOR", size=10)).select("lang", "source")


@query("SELECT event_id, (SELECT arg_max(o_orderkey, (o_orderdate, o_orderkey)) FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate <= e.ts) AS o_orderkey FROM events e WHERE user_id IN (SELECT o_custkey FROM orders)")
def asof_latest_order(s, d):
    events = table(s, d, "events").join(table(s, d, "orders").select(F.col("o_custkey").alias("user_id")).distinct(), "user_id", "left_semi")
    a = table(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(0).alias("ask"), "o_orderkey", F.lit(None).cast("long").alias("event_id"))
    b = events.select(F.col("user_id").alias("k"), F.col("ts").alias("t"), F.lit(1).alias("ask"), F.lit(None).cast("long").alias("o_orderkey"), "event_id")
    order = Window.partitionBy("k").orderBy("t", "ask", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn("o_orderkey", F.last("o_orderkey", True).over(order)).where("ask = 1").select("event_id", "o_orderkey")


@query("SELECT k AS key, count(*) AS n FROM (SELECT event_id, json_extract_string(props, '$.k') AS k FROM events) WHERE " + U("cf", "event_id") + " < 0.2::DOUBLE GROUP BY k")
def json_sample_counts(s, d):
    rows = stream_cf(table(s, d, "events"), 0.2, ["event_id"])
    return rows.groupBy(F.get_json_object("props", "$.k").alias("key")).agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT round(max(abs(c - p)), 9) AS distance FROM (SELECT row_number() OVER (ORDER BY u, o_orderkey) / (SELECT count(*) FROM orders)::DOUBLE AS c, u AS p FROM (SELECT o_orderkey, {U('draw', 'o_orderkey')} AS u FROM orders))")
def draws_ks_distance(s, d):
    """Largest gap between the orders' keyed uniforms, ranked range by range, and the uniform distribution."""
    from .operators.prefix import prefix_sums

    prefix = prefix_sums(table(s, d, "orders").select("o_orderkey", u01(7, "draw", "o_orderkey").alias("p")), ["p", "o_orderkey"])
    c = (F.col("lo") + 1) / F.lit(float(prefix.total))
    return prefix.rows.select(F.abs(c - F.col("p")).alias("x")).agg(F.round(F.max("x"), 9).alias("distance"))


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
