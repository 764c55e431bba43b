"""Worked examples and properties of the forecasting and outlier methods."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from loadlens.functions import columns as c
from loadlens.functions.registry import register_all
from loadlens.operators import forecast, history, medians, outliers, sliding, slots, weights, workloads
from loadlens.operators.histogram import AdaptiveHistogram, RunningMedian, SortedMedian
from loadlens.operators.measures import error_cdf, outlier_agreement
from loadlens.sources.readings import malformed_lines, parsed_csv, read_csv, readings_from_events, seasonal

SF = "/root/testdata/sf0.001"


def frame(spark, rows):
    """READING rows from (t, house, plug, load)."""
    data = [(i, t, h, 0, p, float(x), round(x * 100)) for i, (t, h, p, x) in enumerate(rows)]
    return spark.createDataFrame(data, "seq long, t long, house_id long, household_id long, plug_id long, load double, load_c long")


def test_boundary_readings_belong_to_one_slot(spark):
    r = frame(spark, [(29, 1, 1, 1), (30, 1, 1, 2), (59, 1, 1, 4), (60, 1, 1, 8)])
    got = {(x["slot"], x["n"], x["avg"]) for x in slots.slot_averages(slots.base_partials(r), [60]).collect()}
    assert got == {(0, 3, 7 / 3), (1, 1, 8.0)}
    assert slots.base_partials(r).count() == 3
    with pytest.raises(ValueError):
        slots.slot_averages(slots.base_partials(r), [45])


def test_empty_slots_forecast_zero_and_teach_nothing(spark):
    r = frame(spark, [(0, 1, 1, 5), (3 * 3600, 1, 1, 7)])
    out = {x["issued_at"]: (x["pl"], x["is_empty"]) for x in forecast.forecast_loads(r, [3600], empty_slot="zero").collect()}
    assert out == {3600: (5.0, False), 7200: (0.0, True), 10800: (0.0, True), 14400: (7.0, False)}


@pytest.mark.parametrize("horizon", [1, 2])
def test_targets_cross_midnight(spark, horizon):
    r = frame(spark, [(0, 1, 1, 3), (3600, 1, 1, 9), (22 * 3600, 1, 1, 4), (23 * 3600, 1, 1, 6)])
    got = {x["slot"]: (x["target_slot"], x["hm"], x["hist_n"]) for x in history.align_targets(slots.slot_averages(slots.base_partials(r), [3600]), horizon).collect()}
    assert got[23] == ((24, 3.0, 1) if horizon == 1 else (25, 9.0, 1))
    assert got[0][1] is None


def test_known_weight_and_the_printed_sign():
    assert weights.step(0.5, 10, 20, 14, 2.0) == pytest.approx(61 / 102)
    assert weights.step(0.5, 10, 20, 14, 2.0, "as_printed") == pytest.approx(-59 / 102)
    assert weights.step(0.5, 10, 10, 14, 2.0) == 0.5


@settings(max_examples=200, deadline=None)
@given(st.floats(-50, 50), st.floats(-50, 50), st.floats(-50, 50), st.floats(-2, 2), st.sampled_from([0.01, 2.0, 100.0]))
def test_the_step_minimises_its_objective(hm, ca, al, w, lam):
    loss = lambda v: (al - (v * hm + (1 - v) * ca)) ** 2 + lam * (v - w) ** 2
    best = weights.step(w, hm, ca, al, lam)
    assert all(loss(best) <= loss(best + e) + 1e-6 for e in (-1e-2, 1e-2))
    assert weights.step(w, hm, ca, al, 1e15) == pytest.approx(w, abs=1e-6)


def test_fold_scan_and_units(spark):
    s = slots.slot_averages(slots.base_partials(readings_from_events(spark, SF)), [7200])
    t = history.triples(s)
    a = {(x["house_id"], x["slot"]): x["w"] for x in weights.adapt_weights(t, 100.0).collect()}
    b = {(x["house_id"], x["slot"]): x["w"] for x in weights.adapt_weights(t, 100.0, strategy="scan").collect()}
    assert a.keys() == b.keys() and all(a[k] == pytest.approx(b[k], abs=1e-9) for k in a)
    assert weights.adapt_weights(t, clamp=True).where("w < 0 OR w > 1").count() == 0


def test_sums_agree_between_slices(spark):
    p = slots.base_partials(readings_from_events(spark, SF))
    by = slots.slot_averages(p, [60, 7200]).groupBy("slice_s").agg(F.sum("n").alias("n"), F.sum("sum_c").alias("c")).collect()
    assert len({(x["n"], x["c"]) for x in by}) == 1 and by[0]["n"] == 1000


def test_odd_even_running_median():
    m, out = RunningMedian(), []
    for x in (1, 3, 2, 4):
        m.insert(x)
        out.append(m.median())
    assert out == [1, 2, 2, 2.5]


@settings(max_examples=100, deadline=None)
@given(st.lists(st.floats(-1e6, 1e6), min_size=1, max_size=80))
def test_heap_median_is_exact(values):
    import statistics

    m = RunningMedian()
    for i, x in enumerate(values):
        m.insert(x)
        assert m.median() == pytest.approx(statistics.median(values[: i + 1]), rel=1e-12, abs=1e-9)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 60), min_size=1, max_size=200), st.integers(2, 12), st.randoms())
def test_histogram_counts_bounds_and_emptying(values, bins, rnd):
    h, held = AdaptiveHistogram(bins), []
    for x in values:
        h.insert(float(x))
        held.append(float(x))
        if rnd.random() < 0.3:
            h.delete(held.pop(0))
        assert h.n == len(held)
        if h.first is None:
            assert sum(h.counts) == h.n and len(h.counts) <= bins and len(h.edges) == len(h.counts) + 1
            assert h.upto == sum(h.counts[: h.at + 1])
            assert h.edges == sorted(h.edges)
        if held:
            assert h.low <= h.median() <= h.high
    while held:
        h.delete(held.pop(0))
    assert h.n == 0 and h.median() is None


def test_histogram_is_exact_before_its_bins_and_close_after():
    draw = random.Random(1)
    h, s = AdaptiveHistogram(100), SortedMedian()
    for i in range(5000):
        x = draw.gauss(50, 10)
        h.insert(x)
        s.insert(x)
        if i < 99:
            assert h.median() == s.median()
    assert abs(h.median() - s.median()) < 0.5 and h.splits and h.merges


def test_halo_blocks_equal_one_task(spark):
    r = readings_from_events(spark, SF)
    whole = {tuple(x) for x in sliding.global_medians(r, 86400, None).collect()}
    for block in (3600 * 7, 86400 * 3):
        for method in ("kernel", "frame"):
            assert {tuple(x) for x in sliding.global_medians(r, 86400, block, method=method).collect()} == whole


@pytest.mark.parametrize("window", [1, 60, 977])
def test_panes_equal_frames(spark, window):
    """Ties, repeated seconds, gaps, and panes shorter and longer than the window."""
    draw = random.Random(window)
    rows = [(draw.randint(0, 3000) + (20_000 if draw.random() < 0.1 else 0), draw.randint(0, 4), draw.randint(0, 9), draw.choice([1.0, 2.0, 2.5, draw.random(), 7.0, draw.gauss(3, 2)])) for _ in range(1500)]
    r = frame(spark, rows)
    want = {tuple(x) for x in sliding.global_medians(r, window, method="frame").collect()}
    for pane in (None, max(window // 50, 1), max(window // 7, 1), window, 5 * window + 1):
        assert {tuple(x) for x in sliding.global_medians(r, window, pane_s=pane).collect()} == want
    assert sliding.global_medians(r.limit(0), window).count() == 0


def medians_by_hand(rows, window):
    """(t, median, number) from every frame's sorted loads; rows without time are one frame."""
    out = set()
    for now in {t for t, _ in rows}:
        inside = [x for t, x in rows if (t is None if now is None else t is not None and now - window < t <= now)]
        held = sorted(x for x in inside if x is not None)
        out.add((now, (held[(len(held) - 1) // 2] + held[len(held) // 2]) / 2 if held else None, len(inside)))
    return out


@pytest.mark.parametrize("block", [7, 500])
def test_frames_of_odd_readings(spark, block):
    """Seconds whose readings have no load, infinite and negative loads, readings without time, ties, gaps, negative times."""
    draw = random.Random(block)
    rows = [(draw.choice([None, -50, 1000]) if draw.random() < 0.1 else draw.randint(-20, 300), draw.choice([None, -1.0, 2.0, 2.0, float("inf"), draw.gauss(0, 3)])) for _ in range(400)]
    r = spark.createDataFrame(rows, "t long, load double")
    for window in (1, 40):
        assert {tuple(x) for x in sliding.global_medians(r, window, block, method="frame").collect()} == medians_by_hand(rows, window)


@pytest.mark.parametrize("rows", [1, 30, 10**6])
def test_frames_of_one_task(spark, rows):
    """Odd readings and any number of rows at a time, less than a window's and a second's too; no aggregate over a moving frame."""
    draw = random.Random(rows)
    data = [(None if draw.random() < 0.02 else draw.choice([7, draw.randint(-20, 300)]), draw.choice([None, -1.0, 2.0, float("inf"), draw.gauss(0, 3)])) for _ in range(400)]
    r = spark.createDataFrame(data, "t long, load double")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "20")
    try:
        for window in (1, 40):
            got = sliding.sliding_median_frames(r, window, None, rows)
            assert sorted(map(tuple, got.collect()), key=str) == sorted(medians_by_hand(data, window), key=str)
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert "specifiedwindowframe" not in sliding.global_medians(r, 40, None, method="frame")._jdf.queryExecution().toString()


def test_frames_of_many_readings(spark):
    """A frame's cost does not grow with its readings: no aggregate over a moving frame, and 120,000 frames of up to 100,000 readings."""
    r = spark.range(120_000).select((F.col("id") % 100_000).alias("t"), F.pmod(F.xxhash64("id"), F.lit(50_000)).cast("double").alias("load"))
    got = sliding.global_medians(r, 86400, method="frame")
    assert "specifiedwindowframe" not in got._jdf.queryExecution().toString()
    at = {x["t"]: (x["g"], x["n"]) for x in got.collect()}
    t, load = (np.array(x) for x in zip(*r.collect(), strict=True))
    assert len(at) == 100_000
    for now in (0, 1, 50_000, 86_399, 86_400, 99_999):
        inside = load[(t <= now) & (t > now - 86400)]
        assert at[now] == (np.median(inside), len(inside))


@pytest.mark.parametrize("window", [1, 60, 977])
def test_medians_in_order_equal_frames(spark, window):
    draw = random.Random(window + 1)
    r = frame(spark, [(draw.randint(0, 3000), h := draw.randint(0, 2), 10 * h + draw.randint(0, 3), float(draw.randint(0, 5))) for _ in range(800)])
    frames = {(x["plug_id"], x["t"]): x["median"] for x in sliding.sliding_median_exact(r, window, ["plug_id"]).collect()}
    inside = [tuple(x) for x in sliding.plug_median_intervals(r, window).select("plug_id", "t", "until", "median").collect()]
    for (plug, t), m in frames.items():
        assert [x for p, a, b, x in inside if p == plug and a <= t < b] == [m]
    assert all(a < b for _, a, b, _ in inside) and len(inside) == len({(p, a) for p, a, _, _ in inside})
    got = {(x["plug_id"], x["t"]): x[f"median_{window}"] for x in sliding.window_medians(r, [window]).collect()}
    assert got == frames
    bounds = {tuple(x) for x in sliding.window_bounds(r, window, 500).collect()}
    assert bounds == {tuple(x) for x in sliding.window_bounds(r, window).collect()} and len(bounds) == len({t for _, t in frames})


def test_ranks_over_blocks(spark):
    """Houses that fall silent in a later block, and any length of block."""
    draw = random.Random(5)
    r = frame(spark, [(draw.choice([0, 5000, 40_000]) + draw.randint(0, 400), h := draw.randint(0, 3), 10 * h + draw.randint(0, 5), draw.gauss(5, 2)) for _ in range(400)])
    want = {tuple(x) for x in outliers.detect_outliers(r, [50, 900], strategy="interval_join").collect()}
    assert want == {tuple(x) for x in outliers.detect_outliers(r, [50, 900]).collect()}
    inside, at = sliding.plug_median_intervals(r, 900), sliding.global_medians(r, 900).select("t", "g")
    whole = {tuple(x) for x in outliers.ranked_outliers(r, inside, at, 900, 10**6).collect()}
    assert whole == {tuple(x) for x in outliers.ranked_outliers(r, inside, at, 900, 70).collect()} == {tuple(x) for x in outliers.match_intervals(inside, at, 900).select("t", "house_id", "n_out", "n_plugs").collect()}


def test_runs_stay_whole_after_a_join_by_their_key(spark):
    """A sorted join that turns out to be small enough for a broadcast must not break keys up over tasks."""
    conf = {"spark.sql.autoBroadcastJoinThreshold": "20000", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        rows = spark.range(0, 20_000, 1, 8).select((F.col("id") % 10).alias("k"), "id")
        few = spark.range(100_000).where("id * id < 100").select(F.col("id").alias("k"))
        got = sliding.by_runs(rows.join(few, "k"), ["k"], [], lambda x: x.group_by("k").aggregate([("id", "count")]).rename_columns(["k", "n"]), "k long, n long")
        assert sorted(tuple(x) for x in got.collect()) == [(k, 2000) for k in range(10)]
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def test_all_plugs_without_pairs(spark):
    """20,000 intervals of a house and 50,000 instants: rows of counts, not of plugs and instants; equal to ranks and to a count by hand."""
    base, spot = spark.range(20_000), F.pmod(F.xxhash64("id"), F.lit(1000))
    inside = base.select(F.lit(1).cast("long").alias("house_id"), (F.col("id") % 60_000).alias("t"), (F.col("id") % 60_000 + 1 + spot * 90).alias("until"), (spot / 10.0).alias("median"))
    at = spark.range(50_000).select((F.col("id") * 3 - 100).alias("t"), (F.pmod(F.xxhash64("id"), F.lit(900)) / 9.0).alias("g"))
    counted = outliers.match_intervals(inside, at, 86400)
    assert "(since" not in (plan := counted._jdf.queryExecution().toString()) and " < until" not in plan
    got = {x["t"]: (x["n_out"], x["n_plugs"]) for x in counted.collect()}
    readings = inside.select("house_id", "t")
    ranked = outliers.ranked_outliers(readings, inside, at, 86401, 86400)
    assert got == {x["t"]: (x["n_out"], x["n_plugs"]) for x in ranked.collect()}
    since, until, median = (np.array(x) for x in zip(*inside.select("t", "until", "median").collect(), strict=True))
    for t, g in at.where("t % 5000 < 3").collect():
        holds = (since <= t) & (t < until)
        assert got.get(t, (0, 0)) == ((holds & (median > g)).sum(), holds.sum())


def test_strategies_agree(spark):
    r = readings_from_events(spark, SF)
    a = {tuple(x) for x in outliers.outlier_percentages(r, 86400).collect()}
    assert a == {tuple(x) for x in outliers.outlier_percentages(r, 86400, strategy="interval_join").collect()}
    assert outlier_agreement(outliers.outlier_percentages(r, 86400), outliers.outlier_percentages(r, 86400, strategy="interval_join")).first()["recall"] == 1.0
    scaled = r.withColumn("load", F.col("load") * 2)
    assert a == {tuple(x) for x in outliers.outlier_percentages(scaled, 86400).collect()}


def test_emission_forms(spark):
    rows = [(10, 1, 1, 1.0), (10, 1, 2, 9.0), (12, 2, 3, 5.0), (40, 1, 1, 1.0), (300, 2, 3, 2.0)]
    r = frame(spark, rows)
    expiry = outliers.detect_outliers(r, [60], emit="per_expiry").collect()
    event = outliers.detect_outliers(r, [60], emit="per_event").collect()
    second = outliers.detect_outliers(r, [60]).collect()
    assert any(x["step"] > 0 for x in expiry)
    last = lambda rows, key: {(key(x), x["house_id"]): x["pct"] for x in sorted(rows, key=lambda x: (x["t"], x["seq"] if "seq" in x else 0, x["step"] if "step" in x else 0))}
    share = lambda rows: {h: p for (_, h), p in sorted(last(rows, lambda x: x["t"]).items())}
    assert share(expiry) == share(event) == share(second)
    assert share(second)[1] == 0.0


def test_no_outlier_when_all_are_equal_and_one_plug_is_none(spark):
    r = frame(spark, [(i, i % 3, i % 5, 4.0) for i in range(50)])
    assert outliers.detect_outliers(r, [20]).count() == 0
    one = frame(spark, [(i, 1, 1, float(i % 7)) for i in range(50)])
    assert outliers.detect_outliers(one, [20]).count() == 0


def test_window_starts_at_the_next_second_with_readings(spark):
    r = frame(spark, [(0, 1, 1, 1), (5, 1, 1, 2), (9, 1, 1, 3)])
    got = {x["t"]: (x["tau"], x["first_t"]) for x in sliding.window_bounds(r, 6).collect()}
    assert got == {0: (-5, 0), 5: (0, 0), 9: (4, 5)}


def test_two_pass_and_sketches(spark):
    df = spark.range(1001).select(F.lit(1).alias("k"), (F.col("id") * 1.0).alias("x"))
    assert medians.two_pass_median(df, "x").first()["median"] == 500.0
    assert medians.two_pass_median(df.where("x < 1000"), "x").first()["median"] == 499.5
    ties = spark.range(20_000).select(F.floor(F.col("id") / 7000).alias("x"))
    assert medians.two_pass_median(ties, "x").first()["median"] == 1.0 and medians.two_pass_median(ties, "x").first()["n"] == 20_000
    halves = spark.range(10).select(F.when(F.col("id") < 5, 1.0).otherwise(4.0).alias("x"))
    assert medians.two_pass_median(halves, "x").first()["median"] == 2.5
    for method in ("adaptive", "gk", "kll", "hn", "equiwidth"):
        assert medians.approx_median(df, ["k"], "x", method).first()["median"] == pytest.approx(500, abs=6), method
    assert medians.two_pass_median(df.where("x < 0"), "x").first()["median"] is None


def test_more_bins_err_less(spark):
    got = {x["bins"]: x["m"] for x in medians.bin_sweep(workloads.random_runs(spark, 6, 20_000), (20, 1200)).groupBy("bins").agg(F.avg("rel_err").alias("m")).collect()}
    assert got[1200] < got[20] and got[1200] < 1e-3


def test_learning_shows_on_seasonal_readings(spark):
    r = seasonal(readings_from_events(spark, "/root/testdata/sf0.01"))
    got = {x["variant"]: x["mse"] for x in workloads.forecast_ablation(r, (7200,)).collect()}
    big = {x["lam"]: x["mse"] for x in workloads.lambda_errors(r, (7200,), (2.0, 1e4)).collect()}
    assert got["history_only"] < got["current_only"] and big[1e4] < big[2.0]


def test_error_cdf_and_columns(spark):
    df = spark.createDataFrame([(1.0,), (3.0,), (2.0,)], "rel_err double")
    assert sorted((x["rel_err"], round(x["cdf"], 3)) for x in error_cdf(df).collect()) == [(1.0, 0.333), (2.0, 0.667), (3.0, 1.0)]
    row = spark.range(1).select(c.floor_div(F.lit(-1), 30).alias("a"), c.outlier_pct(F.lit(1), F.lit(0)).alias("b"), c.blend(F.lit(0.25), F.lit(4.0), F.lit(8.0)).alias("d")).first()
    assert tuple(row) == (-1, 0.0, 7.0)


def test_sql_surface(spark):
    register_all(spark)
    assert spark.sql("SELECT load_blend(0.25, 4, 8), slot_index(61, 30), next_weight(0.5, 10, 20, 14, 2)").first()[1] == 2
    assert spark.sql("SELECT adaptive_median(id * 1.0), heap_median(id * 1.0) FROM range(11)").first()[0] == 5.0
    assert spark.sql("SELECT * FROM slots_between(10, 70, 30)").count() == 3
    assert spark.sql("SELECT * FROM expand_expiries(10, 60)").count() == 2


def test_csv_feed_with_bad_lines(spark, tmp_path):
    (tmp_path / "f.csv").write_text("1,10,1,0,1,2.5\nbroken\n2,11,1,0,1,3.25\n")
    text = read_csv(spark, str(tmp_path)).cache()
    assert [x["load_c"] for x in parsed_csv(text).orderBy("seq").collect()] == [250, 325]
    assert malformed_lines(text).count() == 1


def test_no_nested_loop_over_readings(spark):
    plan = outliers.detect_outliers(readings_from_events(spark, SF), [3600])._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    scan = forecast.forecast_loads(readings_from_events(spark, SF), [7200])._jdf.queryExecution().toString()
    assert "props" not in scan.split("ReadSchema")[-1]
