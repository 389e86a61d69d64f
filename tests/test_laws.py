"""Laws, invariants, bounds and plans of the samplers and strategies."""

from __future__ import annotations

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from joinsample.functions.rng import oversampling_fraction, u01, uint_below
from joinsample.operators import estimators as es
from joinsample.operators import jointree as jt
from joinsample.operators import semantics as sem
from joinsample.operators import sequential as sq
from joinsample.operators import stats as stx
from joinsample.operators import strategies as st
from joinsample.operators import weighted as wt
from joinsample.plans import bounds, chooser, cost, rewrite
from joinsample.plans.spec import Info, SampleSpec
from joinsample.sources import store
from joinsample.sources.tables import table, worked_example
from joinsample.streaming.samples import running_sample, stream_cf, window_sample

from .conftest import SF001


def critical(cells: int) -> float:
    """Chi-square bound at about 1e-5."""
    d = cells - 1
    return d * (1 - 2 / (9 * d) + 4.3 * math.sqrt(2 / (9 * d))) ** 3


@pytest.fixture(scope="module")
def sides(spark):
    r1 = spark.createDataFrame([(i, i % 4 if i < 24 else 9) for i in range(30)] + [(99, None)], "rid long, a long").cache()
    r2 = spark.createDataFrame([(i, 0) for i in range(20)] + [(100 + i, 1) for i in range(4)] + [(200, 2), (201, 7), (202, None)], "rid long, a long").cache()
    return r1, r2


def law(sample, n1=(6, 6, 6), n2=(20, 4, 1)):
    """Chi-square of a sample over the cells (a, rid2) of the join of ``sides``."""
    counts = {(r.a, r.rid2): r["count"] for r in sample.groupBy("a", "rid2").count().collect()}
    total = sum(counts.values())
    cells = [(0, i) for i in range(20)] + [(1, 100 + i) for i in range(4)] + [(2, 200)]
    assert set(counts) <= set(cells)
    e = total / len(cells)
    return sum((counts.get(c, 0) - e) ** 2 / e for c in cells), len(cells)


@pytest.mark.parametrize("name", list(st.STRATEGIES))
def test_strategies_are_uniform(spark, sides, name):
    options = {"pct": 30.0} if name in ("freq_partition", "indexed_hi", "hybrid_count") else {}
    statistic, cells = law(st.STRATEGIES[name](*sides, 2000, seed=3, **options))
    assert statistic < critical(cells)


def test_same_positions_same_sample(sides):
    full, stream = (sorted(map(tuple, f(*sides, 50).collect())) for f in (st.full_join, st.weighted_stream))
    assert full == stream and [r[0] for r in full] == list(range(50))


def test_rejection(sides):
    sample, seen = st.rejection(*sides, 600)
    statistic, cells = law(sample)
    f1, f2 = stx.full_frequencies(sides[0]), stx.full_frequencies(sides[1])
    expected = cost.rejection_iterations(cost.sizes(f1, f2))
    assert statistic < critical(cells) and abs(seen["iterations"] / 600 - expected * 30 / 30) < 0.25 * expected
    with pytest.raises(RuntimeError):
        st.rejection(*sides, 600, max_iterations=10)


def test_oblivious_is_rejected(sides):
    """The control must fail: over many seeds its cells are far from uniform, or its size is far off."""
    sizes = [st.oblivious(*sides, 0.3, 0.3, seed=s).count() for s in range(12)]
    n = 6 * 25
    assert np.var(sizes) > 3 * n * 0.09
    with pytest.raises(rewrite.NotCommutable):
        rewrite.push_both(0.5, 1.0, 0.1)


def test_join_edges(spark, sides):
    r1, r2 = sides
    none = r2.where("a > 100")
    for f in st.STRATEGIES.values():
        assert f(r1, none, 5).count() == 0 and f(r1, r2, 0).count() == 0
    for pct in (0.0001, 100.0):
        assert st.freq_partition(r1, r2, 20, pct).count() == 20
    assert st.without_replacement(st.weighted_stream, r1, r2, 10_000).distinct().count() == 150
    wor = st.positions_without_replacement(r1, r2, 100)
    assert wor.count() == wor.select("rid1", "rid2").distinct().count() == 100
    assert st.weighted_stream_cf(r1, r2, 1.0).count() == 150 and st.full_join_cf(r1, r2, 0.0).count() == 0
    boxed = st.full_join(st.null_safe(r1), st.null_safe(r2), 10)
    assert boxed.count() == 10
    outer = st.left_outer(r1, r2, 300)
    assert outer.where("rid2 is null").count() > 0 and outer.count() == 300
    assert bounds.key_counts_agree(st.count_matched(r1, r2, 100), "a", "rid1", "rid2").where("from_r1 <> from_r2").count() == 0


def test_partition_layout_does_not_matter(spark, sides):
    r1, r2 = sides
    want = sorted(map(tuple, st.freq_partition(r1, r2, 60, 30.0).collect()))
    for parts, aqe in (("1", "true"), ("16", "false")):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        spark.conf.set("spark.sql.adaptive.enabled", aqe)
        try:
            assert sorted(map(tuple, st.freq_partition(r1.repartition(5), r2.repartition(3), 60, 30.0).collect())) == want
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", "4")
            spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_costs(spark, sides):
    r1, r2 = sides
    f1, f2, hist = stx.full_frequencies(r1), stx.full_frequencies(r2), stx.end_biased(r2, pct=30.0)
    s = cost.sizes(f1, f2, hist)
    assert (s.n, s.nm2, s.d, s.top, s.n_hi) == (150, 6 * 400 + 6 * 16 + 6, 3, 20, 120)
    drawn = st.weighted_draw(r1, f2, 300, 5)
    seen = st.expand(drawn, r2).count()
    assert abs(seen - cost.grouped_alpha(s, 300) * s.n) < 5 * math.sqrt(300) * 8
    assert cost.partition_alpha(s, 10) == pytest.approx((30 + 10 * 2400 / 120) / 150)
    assert cost.indexed_alpha(s, 10) == pytest.approx(40 / 150)
    assert cost.equal_frequency_alpha(10, 5, 4) == 0.5


def test_worked_example(spark):
    r1, r2 = worked_example(spark, SF001, 100)
    f1, f2 = stx.full_frequencies(r1), stx.full_frequencies(r2)
    s = cost.sizes(f1, f2)
    assert s.n == 200 and cost.rejection_iterations(s) == pytest.approx(101 / 2) and cost.grouped_alpha(s, 8) == pytest.approx(8 * 101 / 400)
    half = st.weighted_stream(r1, r2, 400).where("a = 'a1'").count()
    assert 140 < half < 260


def test_bounds():
    assert bounds.min_equal_fraction(0.01) == pytest.approx(0.1) and bounds.min_fraction_product(0.01) == 0.01
    assert bounds.uniform_case_min_fractions(0.01, 2, 3) == pytest.approx((0.015, 0.01))
    assert bounds.uniform_case_min_fractions(0.6, 2, 2) == (0.5, 0.5) and bounds.uniform_case_min_fractions(0.4, 2, 4) is None
    assert bounds.oblivious_feasible(1, 1, 0.5) and not bounds.oblivious_feasible(1, 0.9, 0.5)


def test_chooser(spark, sides):
    s = cost.Sizes(1000, 10_000, 5_000_000, 10**12, 50, 9000, 4_900_000, 10**12)
    assert chooser.feasible(Info(), Info()) == ["full_join"]
    assert "rejection" not in chooser.feasible(Info(), Info("FULL", True)) and "rejection" in chooser.feasible(Info(indexed=True), Info("FULL", True))
    assert chooser.choose(Info(), Info("FULL", True), s, 100) == "weighted_stream"
    assert chooser.choose(Info(), Info("PARTIAL"), s, 100) in ("hybrid_count", "count_matched")
    assert chooser.orient(Info("FULL"), Info()) and not chooser.orient(Info(), Info("FULL"))


def test_samplers(spark):
    df = spark.range(40).select(F.col("id").alias("rid"), (F.col("id") % 4).alias("w")).cache()
    for sample, expected in (
        (sq.wr_known_size(df, 4000, ["rid"]), lambda r: 1.0),
        (sq.two_level(df, 4000), lambda r: 1.0),
        (wt.wr_weighted(df, F.col("w"), 4000, ["rid"]), lambda r: r % 4),
        (sq.two_level(df, 4000, "w"), lambda r: r % 4),
        (sq.wr_reservoir_slots(df, 2000, ["rid"]), lambda r: 1.0),
        (wt.wr_weighted_reservoir(df, "w", 2000, ["rid"]), lambda r: r % 4),
        (sq.reservoirs(df, 2000, "w"), lambda r: r % 4),
        (sq.reservoirs(df, 2000), lambda r: 1.0),
        (sq.wr_known_size(wt.expand_by_weight(df, "w"), 4000, ["rid", "copy"]), lambda r: r % 4),
    ):
        counts = {r.rid: r["count"] for r in sample.groupBy("rid").count().collect()}
        total, mass = sum(counts.values()), sum(expected(r) for r in range(40))
        assert total in (2000, 4000)
        cells = [r for r in range(40) if expected(r)]
        assert set(counts) <= set(cells)
        statistic = sum((counts.get(r, 0) - total * expected(r) / mass) ** 2 / (total * expected(r) / mass) for r in cells)
        assert statistic < critical(len(cells))
    assert wt.wor_weighted(df, "w", 100, ["rid"]).count() == 30
    assert wt.cf_weighted(df, "w", 1.0, ["rid"]).count() == 30 and wt.cf_weighted_counts(df, "w", 1.0, ["rid"]).agg(F.sum("copies")).first()[0] == 60


def test_semantics(spark):
    df = spark.range(200).withColumnRenamed("id", "rid").cache()
    assert sem.sample(df, SampleSpec("WR", fraction=0.1), ["rid"]).count() == 20
    wor = sem.sample(df, SampleSpec("WOR", size=500), ["rid"])
    assert wor.count() == 200 == wor.select("rid").distinct().count()
    for r in (30, 150):
        assert sem.wor_by_draws(df, r, ["rid"], 200).select("rid").distinct().count() == r
    assert sem.cf_to_wor(df, 0.2, ["rid"], 200).count() == 40
    back = sem.wor_to_wr(sem.sample(df, SampleSpec("WOR", size=50), ["rid"]), 200, 50)
    assert back.count() == 50 and 35 <= back.select("rid").distinct().count() <= 50
    assert 0 < sem.cf_via_size(df, 0.2, ["rid"], 200).count() < 90
    with pytest.raises(sem.ImpossibleConversion):
        sem.to_cf(wor, 0.1)
    with pytest.raises(ValueError):
        SampleSpec("CF", size=3)
    assert 0.2 < oversampling_fraction(0.2, 10_000) < 0.3


def test_uniforms(spark):
    rows = spark.range(20_000).select(u01(7, "t", "id").alias("u"), uint_below(7, "t", 10, "id").alias("k"), uint_below(7, "w", 10**15, "id").alias("big"))
    row = rows.agg(F.avg("u"), F.min("k"), F.max("k"), F.min("big"), F.max("big"), F.avg(F.col("big").cast("double"))).first()
    assert abs(row[0] - 0.5) < 0.01 and (row[1], row[2]) == (0, 9) and 0 <= row[3] and row[4] < 10**15 and abs(row[5] / 10**15 - 0.5) < 0.02


def test_chains_agree_with_the_join(spark):
    from joinsample import workloads as wl

    chain = wl.fk_chain(spark, SF001)
    assert jt.chain_size(chain) == table(spark, SF001, "orders").join(table(spark, SF001, "customer"), F.col("o_custkey") == F.col("c_custkey")).count()
    distinct = jt.sample_chain(chain, 100, mode="WOR")
    assert distinct.select("rid4").distinct().count() == 100
    with pytest.raises(jt.BushyTree):
        jt.sample_tree(None, 5)
    assert jt.sample_chain([chain[0], jt.Link(chain[1].rows.limit(0), "n_nationkey", "n_regionkey", None)], 5).count() == 0


def test_statistics_on_disk(spark, sides, tmp_path):
    r2 = sides[1]
    stats = stx.full_frequencies(r2)
    store.save_stats(stats, r2, "a", str(tmp_path / "s"))
    loaded, record = store.load_stats(spark, str(tmp_path / "s"))
    assert sorted(map(tuple, loaded.collect())) == sorted(map(tuple, stats.collect()))
    store.assert_fresh(record, r2, "a")
    with pytest.raises(store.StaleStatistics):
        store.assert_fresh(record, r2.where("rid > 3"), "a")
    for fmt in ("csv", "json", "orc", "parquet"):
        store.save_sample(r2, str(tmp_path / fmt), fmt)
        assert store.load_sample(spark, str(tmp_path / fmt), r2.schema, fmt).count() == r2.count()


def test_intervals_cover(spark):
    df = spark.range(500).select(F.col("id").alias("rid"), (F.col("id") % 37).cast("double").alias("x")).cache()
    total, hits = df.agg(F.sum("x")).first()[0], 0
    for seed in range(20):
        row = es.estimate(sq.wr_known_size(df, 80, ["rid"], seed), F.col("x"), 500).first()
        hits += row.lo <= total <= row.hi
    assert hits >= 16
    whole = es.estimate(sem.sample(df, SampleSpec("WOR", size=500), ["rid"]), F.col("x"), 500, "WOR").first()
    assert whole.est_sum == pytest.approx(total) and whole.lo == pytest.approx(total)
    assert es.estimate(df, F.col("x"), 500, "CF", 1.0).first().est_sum == pytest.approx(total)
    low, high = es.bootstrap(sq.wr_known_size(df, 80, ["rid"]), "x", 100).first()
    assert low < total / 500 + 6 and high > total / 500 - 6


def test_no_single_task_window(spark, sides):
    """Prefix sums partition by range, and positions are found without comparing pairs."""
    plan = sq.wr_known_size(spark.range(1000).withColumnRenamed("id", "rid"), 10, ["rid"])._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan and "NestedLoop" not in plan and "Cartesian" not in plan


def test_streams(spark, tmp_path):
    events = table(spark, SF001, "events").select("ts", "event_id", "user_id").repartition(4)
    events.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))

    def run(df, mode, name):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name)

    coins = run(stream_cf(stream, 0.3, ["event_id"]), "append", "coins")
    assert sorted(r.event_id for r in coins.collect()) == sorted(r.event_id for r in stream_cf(events, 0.3, ["event_id"]).collect())
    whole = run(window_sample(stream, 3, ["event_id"], "5 days"), "complete", "windows")
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, window_sample(events, 3, ["event_id"], "5 days").collect()))
    assert window_sample(events, 2, ["event_id"], "2 days", slide="1 day").count() > 2 * 29
    assert window_sample(events, 2, ["event_id"], "", session="1 hour", group=["user_id"]).count() > 0
    target = str(tmp_path / "running")
    q = stream.writeStream.foreachBatch(running_sample(5, ["event_id"], target)).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "cp")).start()
    q.awaitTermination()
    last = max(int(p.name) for p in (tmp_path / "running").iterdir() if p.name.isdigit())
    got = sorted((r.draw_id, r.event_id) for r in spark.read.parquet(f"{target}/{last}").collect())
    assert got == sorted((r.draw_id, r.event_id) for r in sq.wr_reservoir_slots(events.select("event_id"), 5, ["event_id"]).collect())


def test_sample_join_runs_its_choice(spark, sides):
    """The chooser's strategy runs, operands swap when the other side is known, and counters come from the run."""
    from joinsample.plans.api import SampleRequest, collision_rate, sample_join, touched

    r1, r2 = sides
    wr = SampleSpec("WR", size=60)
    for info1, info2, names in (
        (Info(), Info(), {"full_join", "count_matched"}), (Info(), Info("PARTIAL"), {"freq_partition", "hybrid_count", "count_matched", "full_join"}),
        (Info(), Info("FULL", True), {"weighted_stream", "count_matched", "rejection"}), (Info("FULL", True), Info(), {"weighted_stream", "count_matched"}),
    ):
        made = sample_join(r1, r2, SampleRequest(wr, info1, info2, pct=30.0))
        assert made.strategy in names and made.swapped == (info2 == Info() and info1 != Info())
        law(made.rows)
        assert made.rows.columns == st.COLUMNS and made.rows.count() == 60
    for name in st.STRATEGIES:
        made = sample_join(r1, r2, SampleRequest(wr, strategy=name, pct=30.0))
        assert made.rows.count() == 60
        seen = made.cost
        assert seen.r == 60 and seen.n == 150
        if name == "full_join":
            assert seen.rows_intermediate == 150 and seen.notes["alpha_observed"] == 1
        if name == "grouped":
            assert abs(seen.rows_intermediate - made.expected.alpha_expected * 150) < 5 * math.sqrt(60) * 8
        if name in ("freq_partition", "indexed_hi"):
            assert seen.notes["n_lo"] == 30 and seen.notes["n_hi"] == 120 and seen.rows_intermediate >= 30
        if name in ("weighted_stream", "indexed_hi"):
            assert seen.lookups and seen.lookups <= 60
    assert sample_join(r1, r2, SampleSpec("WOR", size=100)).rows.distinct().count() == 100
    coins = [sample_join(r1, r2, SampleRequest(SampleSpec("CF", fraction=0.3, seed=s), strategy=name)).rows.count() for s in range(4) for name in ("weighted_stream", "count_matched")]
    assert 25 < np.mean(coins) < 65
    few = st.weighted_stream(r1, r2, 400)
    row = collision_rate(few).first()
    assert row.r == 400 and row.distinct_pairs <= 150 and row.collisions >= 0.6
    t = touched(few, r1, r2).first()
    assert 0.5 < t.f1 <= 18 / 31 + 1e-9 and 0.5 < t.f2 <= 25 / 27 + 1e-9 and t.f == pytest.approx(400 / 150)


def test_partial_statistics_stay_partial(spark):
    """No aggregation by the join key over rare values: only the histogram is taken by key, and the rare join is counted by outer row."""
    r1, r2 = (spark.range(4000).select(F.col("id").alias("rid"), (F.pmod(F.xxhash64("id", F.lit(t)), F.lit(m))).cast("long").alias("a")) for t, m in (("x", 50), ("y", 300)))
    r2 = r2.withColumn("a", F.when(F.col("rid") % 3 == 0, F.lit(7)).otherwise(F.col("a")).cast("long"))
    hist = stx.end_biased(r2, "a", 10.0)
    hist = spark.createDataFrame(hist.collect(), hist.schema)
    for f in (st.freq_partition, st.indexed_hi, st.hybrid_count):
        out = f(r1, r2, 50, 10.0, hist=hist)
        plan = out._jdf.queryExecution().optimizedPlan().toString()
        assert out.count() == 50 and not any("Aggregate [a#" in line and "count(" in line for line in plan.splitlines())


@pytest.mark.parametrize("name", list(st.STRATEGIES))
def test_large_samples_use_no_single_task(spark, name):
    """At 5 % of the join no plan gathers its rows in one task, with replacement or without."""
    r1, r2 = (spark.range(4000).select(F.col("id").alias("rid"), (F.pmod(F.xxhash64("id", F.lit(t)), F.lit(30))).cast("long").alias("a")) for t in "xy")
    r = 4000 * 4000 // 30 // 20
    f = st.STRATEGIES[name]
    plan = f(r1, r2, r)._jdf.queryExecution().executedPlan().toString()
    assert r > 20_000 and "SinglePartition" not in plan and "TakeOrdered" not in plan
    rows = sem.wr_to_wor(f(r1, r2, r), ["rid1", "rid2"], 6000)
    assert "SinglePartition" not in rows._jdf.queryExecution().executedPlan().toString()
    if name == "weighted_stream":
        got = rows.agg(F.count(F.lit(1)), F.count_distinct("draw_id"), F.max("draw_id"), F.count_distinct("rid1", "rid2")).first()
        assert tuple(got) == (6000, 6000, 5999, 6000)


def test_huge_frequencies(spark):
    """Join sizes with a billion rows of a key, and coins on a row with ten million partners."""
    f1, f2 = (spark.createDataFrame([(1, m), (2, 3)], "key long, m long") for m in (2_000_000_000, 5_000_000_000))
    assert stx.join_size(f1, f2) == 10**19 + 9 and stx.moments(f1, f2).first().nm2 == pytest.approx(5e28)
    huge = spark.createDataFrame([(1, 4 * 10**18), (2, 3)], "key long, m long")
    assert stx.join_size(huge, huge) == 16 * 10**36 + 9 and stx.moments(huge, huge).first().nm2 == pytest.approx(64e54)
    rows = spark.createDataFrame([(1, 10_000_000), (2, 0), (3, 1)], "rid1 long, m2 long")
    hits = sq.coins_with_skips(rows, "m2", 0.001, ["rid1"])
    row = hits.where("rid1 = 1").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("ord").alias("d"), F.min("ord").alias("a"), F.max("ord").alias("b")).first()
    assert abs(row.n - 10_000) < 500 and row.n == row.d and 0 <= row.a < 10_000 and 9_990_000 < row.b < 10_000_000
    mean = [sq.coins_with_skips(spark.createDataFrame([(i, 37) for i in range(400)], "rid1 long, m2 long"), "m2", 0.2, ["rid1"], seed).count() for seed in range(4)]
    assert abs(np.mean(mean) - 400 * 37 * 0.2) < 150


def test_size_law_of_coins(spark, sides):
    """A coin sample's size is binomial: mean n f, variance n f (1 - f)."""
    for f in (st.weighted_stream_cf, st.full_join_cf):
        sizes = [f(*sides, 0.3, seed=s).count() for s in range(30)]
        assert abs(np.mean(sizes) - 45) < 4.5 and 8 < np.var(sizes) < 90


def test_skips_and_string_ids(spark, sides):
    df = spark.range(500).select(F.format_string("k%05d", "id").alias("rid"), (F.col("id") % 3).alias("w"))
    assert sq.wr_known_size(df, 50, ["rid"]).count() == 50
    assert sorted(map(tuple, wt.wr_weighted_skip(df, F.col("w"), 80, ["rid"]).collect())) == sorted(map(tuple, wt.wr_weighted(df, F.col("w"), 80, ["rid"]).drop("off").collect()))
    for r in (60, 400):
        got = sq.wor_with_skips(df, r, ["rid"], 500)
        assert got.count() == r == got.select("rid").distinct().count()
    drawn = st.weighted_draw(*[sides[0], stx.full_frequencies(sides[1])], 2000, 3)
    statistic, cells = law(st.matched_by_count(drawn, sides[1], 3, stream=True))
    assert statistic < critical(cells)


def test_streams_with_late_rows(spark, tmp_path):
    """On real streams: closed windows are final, late and repeated rows go, streams join tables and each other, metrics come with batches."""
    from datetime import datetime, timedelta

    from joinsample.streaming.samples import deduplicated, interval_join, observed, stream_join_sample

    day = lambda n, h=0: datetime(2024, 1, 1) + timedelta(days=n, hours=h)
    schema = "ts timestamp, event_id long, user_id long"
    batches = [
        [(day(0, h), h, h % 3) for h in range(20)],
        [(day(3, h), 100 + h, h % 3) for h in range(20)] + [(day(3, 0), 100, 0)],
        [(day(0, 5), 999, 1), (day(6), 200, 0)],  # the first is later than any watermark
        [(day(9), 300, 1)],
    ]
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / f"b{i}"))

    def run(build, name, mode="append"):
        source = tmp_path / f"in-{name}"
        source.mkdir()
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(source))
        q = build(stream).writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"cp-{name}")).start()
        for i in range(len(batches)):
            for f in sorted((tmp_path / f"b{i}").glob("part-*.parquet")):
                (source / f"{i}-{f.name}").write_bytes(f.read_bytes())
            q.processAllAvailable()
        progress = [p for p in q.recentProgress if p.numInputRows]
        q.stop()
        return spark.table(name).collect(), progress

    rows, _ = run(lambda s: window_sample(s, 4, ["event_id"], "1 day", delay="1 day"), "late")
    whole = {(r.window_start, r.draw_id): r.event_id for r in window_sample(spark.createDataFrame(batches[0] + batches[1][:-1], schema), 4, ["event_id"], "1 day").collect()}
    got = {(r.window_start, r.draw_id): r.event_id for r in rows}
    assert 999 not in got.values() and {k: v for k, v in got.items() if k in whole} == whole and len(got) >= 8
    rows, _ = run(lambda s: deduplicated(s, ["event_id"], "2 days"), "once")
    assert sorted(r.event_id for r in rows).count(100) == 1
    orders = spark.createDataFrame([(u, 1000 * u + i) for u in range(2) for i in range(5 + 5 * u)], "user_id long, rid2 long")
    index = stx.ordinals(orders, "user_id", ["rid2"]).select("user_id", "ord", "rid2")
    rows, _ = run(lambda s: stream_join_sample(s, stx.full_frequencies(orders, "user_id"), index, "user_id", 3, ["event_id"], "1 day", delay="1 day"), "static")
    assert rows and all(r.rid2 // 1000 == r.user_id for r in rows) and {r.draw_id for r in rows} == {0, 1, 2} and 999 not in {r.event_id for r in rows}
    rows, _ = run(lambda s: interval_join(s, s, "user_id", "2 HOURS", "1 day").select("id1", "id2"), "near")
    pairs = {(r.id1, r.id2) for r in rows}
    assert (0, 0) in pairs and all(abs(a - b) < 3 for a, b in pairs if max(a, b) < 20)
    rows, progress = run(lambda s: observed(stream_cf(s, 0.5, ["event_id"]), "kept"), "metrics")
    assert sum(p.observedMetrics["kept"]["rows"] for p in progress if "kept" in p.observedMetrics) == len(rows)


def test_coins_of_stretches_are_tossed_once(spark):
    """Coins by digits equal coins by numbers; they are generated code, in one branch of the plan."""
    from joinsample.functions.rng import coin, u01

    for f in (0.0, 1e-9, 0.02, 0.25, 0.7, 1.0):
        assert spark.range(3000).where(coin(7, "x", f, "id") != (u01(7, "x", "id") < f)).count() == 0
    rows = spark.range(3000).select((F.col("id") % 7).alias("a"), F.col("id").alias("rid"))
    out = st.weighted_stream_cf(rows.where("rid < 300"), rows, 0.02)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert "lambda" not in plan and plan.count("cfo-copy") == 1
    # copies of a table that one task scans are tossed by many
    tossed = sq.coins_with_skips(rows.coalesce(1).withColumn("m2", F.lit(500)), "m2", 0.02, ["rid"])
    assert tossed.rdd.getNumPartitions() > 1
