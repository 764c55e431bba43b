"""Streams against batch."""

import pytest
from pyspark.sql import functions as F

from loadlens.operators.forecast import forecast_loads, forecast_ticks
from loadlens.operators.measures import late_rows, latency_percentiles, state_usage
from loadlens.operators.outliers import detect_outliers, emit_changes, outlier_percentages
from loadlens.operators.slots import base_partials, fill_slots, slot_averages
from loadlens.sources.readings import parsed_csv, readings_from_events, stream_csv, stream_parquet, stream_rate
from loadlens.sources.sinks import start_each_batch, start_files
from loadlens.streaming.forecast import close_slots, forecast_stream, silent_plugs, sliding_averages, slots_on_time, with_dimension
from loadlens.streaming.outliers import edges_of, outlier_panes, outlier_stream, pane_changes, pane_counts, pane_shares

SF = "/root/testdata/sf0.001"
MARK = 2_000_000_000


def feed(spark, tmp_path, files=10, twice=False, last=False):
    """Readings cut into files in order of time; last adds one of a house of its own far ahead, which closes all before."""
    r = readings_from_events(spark, SF).cache()
    n = r.count()
    for i in range(files):
        part = r.where(f"seq * {files} div {n} = {i}")
        if twice:
            part = part.unionByName(part)
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "feed"))
    if last:
        end = r.limit(1).withColumns({"seq": F.lit(10**9).cast("long"), "t": F.lit(MARK).cast("long"), "ts": F.timestamp_seconds(F.lit(MARK)), "house_id": F.lit(-1).cast("long")})
        end.coalesce(1).write.mode("append").parquet(str(tmp_path / "feed"))
    return r, stream_parquet(spark, str(tmp_path / "feed"), r.schema)


def run(stream, tmp_path, name, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"ck-{name}")).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def drained(stream, tmp_path, name, mode="append"):
    run(stream, tmp_path, name, mode)
    return stream.sparkSession.table(name)


def test_closed_slots_equal_batch(spark, tmp_path):
    r, s = feed(spark, tmp_path, twice=True, last=True)
    got = {tuple(x) for x in drained(close_slots(s, 7200, "1 second", once=True), tmp_path, "slots").where("house_id >= 0").select("house_id", "slot", "n", "avg").collect()}
    assert got == {tuple(x) for x in slot_averages(base_partials(r), [7200]).select("house_id", "slot", "n", "avg").collect()}


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    r, s = feed(spark, tmp_path)
    old = r.where("seq < 5").withColumn("seq", F.col("seq") + 10**6)
    old.coalesce(1).write.mode("append").parquet(str(tmp_path / "feed"))
    q = run(close_slots(s, 3600), tmp_path, "late")
    assert late_rows(q) >= 1 and state_usage(q)["numRowsTotal"] >= 0
    got = {tuple(x) for x in spark.table("late").select("house_id", "slot", "n").collect()}
    assert got <= {tuple(x) for x in slot_averages(base_partials(r), [3600]).select("house_id", "slot", "n").collect()}


def test_sliding_averages_equal_batch(spark, tmp_path):
    r, s = feed(spark, tmp_path, last=True)
    got = {tuple(x) for x in drained(sliding_averages(s, 3600, 900), tmp_path, "sliding").where("house_id >= 0").select("house_id", "since", "n", "sum_c").collect()}
    every = r.groupBy("house_id", F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n"), F.sum("load_c").alias("c"))
    assert got == {tuple(x) for x in every.select("house_id", F.unix_seconds("w.start"), "n", "c").collect()}


def test_timers_close_slots_without_readings(spark, tmp_path):
    r, s = feed(spark, tmp_path)
    got = {(x["house_id"], x["slot"]): (x["n"], x["avg"], x["is_empty"]) for x in drained(slots_on_time(s, 7200), tmp_path, "timers").collect()}
    want = {(x["house_id"], x["slot"]): (x["n"], x["avg"], x["is_empty"]) for x in fill_slots(slot_averages(base_partials(r), [7200])).collect()}
    both = got.keys() & want.keys()
    assert all(got[k] == want[k] for k in both) and any(e for _, _, e in got.values())
    last = {h: max(s for x, s in got if x == h) for h, _ in got}
    mark = max(last.values())
    assert all(v >= mark - 1 for v in last.values())  # silent houses are closed too
    assert len([k for k in want if k[1] < mark - 1 and k not in got]) == 0


@pytest.mark.parametrize("plugs", [False, True])
def test_forecasts_equal_batch(spark, tmp_path, plugs):
    r, s = feed(spark, tmp_path)
    cols = ["house_id", "plug_id", "issued_at", "target_slot", F.round("hm", 6), F.round("w", 6), F.round("pl", 6)]
    out = drained(forecast_stream(s, [7200], plugs=plugs), tmp_path, f"forecasts{plugs}")
    got = {tuple(x) for x in out.select(*cols).collect()}
    want = {tuple(x) for x in forecast_loads(r, [7200]).select(*cols).collect()}
    if plugs:
        want |= {tuple(x) for x in forecast_loads(r, [7200], "plug").select(*cols).collect()}
    last = {x["house_id"]: x["m"] for x in r.groupBy("house_id").agg(F.max(F.floor(F.col("t") / 7200)).alias("m")).collect()}
    assert got == {x for x in want if x[2] <= last[x[0]] * 7200}  # a house's last slot stays open


def test_forecasts_at_ticks_equal_batch(spark, tmp_path):
    r, s = feed(spark, tmp_path)
    cols = ["house_id", "plug_id", "slice_s", "issued_at", "target_slot", F.round("ca", 6), F.round("hm", 6), F.round("pl", 6)]
    got = {tuple(x) for x in drained(forecast_stream(s, [900, 7200], plugs=True, ticks=True), tmp_path, "ticks").select(*cols).collect()}
    want = {tuple(x) for x in forecast_ticks(r, [900, 7200]).select(*cols).collect()}
    last = {x["house_id"]: x["m"] for x in r.groupBy("house_id").agg(F.max(F.floor(F.col("t") / 30)).alias("m")).collect()}
    assert got == {x for x in want if x[3] <= last[x[0]] * 30}


def test_outliers_equal_batch(spark, tmp_path):
    r, s = feed(spark, tmp_path)
    cols = ["window_s", "seq", "house_id", "pct"]
    out = drained(outlier_stream(s.withColumn("arrived", F.unix_micros(F.col("_metadata.file_modification_time")) / 1e6)), tmp_path, "outliers")
    assert {tuple(x) for x in out.select(*cols).collect()} == {tuple(x) for x in detect_outliers(r, emit="per_event").select(*cols).collect()}
    late = latency_percentiles(out, ["window_s"]).collect()
    assert len(late) == 2 and all(0 < x["p10"] <= x["p50"] <= x["p90"] for x in late)


def test_outliers_in_two_stages(spark, tmp_path):
    """Shares of closed panes equal those of batch counts, and are near the exact ones."""
    r, s = feed(spark, tmp_path, last=True)
    edges, pane = edges_of(r, 100), 3600
    outlier_panes(s, edges, str(tmp_path / "out"), (86400,), pane).awaitTermination()
    got = {(x["t"], x["house_id"]): (x["n_out"], x["n_plugs"]) for x in spark.read.parquet(str(tmp_path / "out/shares")).where("house_id >= 0").collect()}
    bins = sum((F.when(F.col("load") >= e, 1).otherwise(0) for e in edges), F.lit(0))
    counts = r.groupBy(F.floor(F.col("t") / pane).cast("long").alias("pane"), "house_id", "plug_id", bins.alias("bin")).agg(F.count("*").alias("n"))
    want = {(x["t"], x["house_id"]): (x["n_out"], x["n_plugs"]) for x in pane_shares(counts, counts.select(F.col("pane").alias("end")).distinct(), edges, 86400, pane).collect()}
    assert got == want
    changes = pane_changes(spark, str(tmp_path / "out")).where("house_id >= 0").count()
    assert 0 < changes <= len(got)
    exact = outlier_percentages(r, 86400)
    near = emit_changes(exact).count()
    assert near > 0
    plugs = {(x["t"], x["house_id"]): x["n_plugs"] for x in exact.collect()}
    ends = {k: v for k, v in got.items() if k in plugs}
    assert all(v[1] == plugs[k] for k, v in ends.items())


def test_pane_counts(spark, tmp_path):
    r, s = feed(spark, tmp_path, last=True)
    got = drained(pane_counts(s, [10.0, 50.0]), tmp_path, "panes").where("house_id >= 0").agg(F.sum("n")).first()[0]
    assert got == r.count()


def test_csv_and_rate_streams(spark, tmp_path):
    (tmp_path / "csv").mkdir()
    (tmp_path / "csv" / "f.csv").write_text("1,10,1,0,1,2.5\nbroken\n2,11,1,0,1,3.25\n")
    got = drained(parsed_csv(stream_csv(spark, str(tmp_path / "csv"))), tmp_path, "csv")
    assert sorted(x["load_c"] for x in got.collect()) == [250, 325]
    q = stream_rate(spark, 100).writeStream.format("memory").queryName("rate").start()
    try:
        q.processAllAvailable()
        for _ in range(30):
            if spark.table("rate").count():
                break
            q.awaitTermination(0.5)
    finally:
        q.stop()
    assert spark.table("rate").where("load_c >= 0 AND house_id BETWEEN 0 AND 39").count() > 0


def test_sessions_dimensions_and_sinks(spark, tmp_path):
    r, s = feed(spark, tmp_path, last=True)
    got = {tuple(x) for x in drained(silent_plugs(s), tmp_path, "sessions").select("plug_id", "since", "n").collect()}
    want = r.groupBy("plug_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("plug_id", F.unix_seconds("w.start"), "n")
    assert {tuple(x) for x in want.collect()} <= got | {(x[0], MARK, 1) for x in got}
    names = r.select("house_id").distinct().withColumn("block", F.concat(F.lit("b"), "house_id"))
    named = drained(with_dimension(s, names, "house_id"), tmp_path, "named")
    assert named.where("house_id >= 0 AND block IS NULL").count() == 0 and named.where("house_id >= 0").count() == r.count()
    start_files(s.select("seq", "t", "load"), str(tmp_path / "files"), str(tmp_path / "ck-files")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "files")).count() == r.count() + 1
    seen = []
    start_each_batch(s, lambda batch, number: seen.append((number, batch.count())), str(tmp_path / "ck-each")).awaitTermination()
    assert sum(n for _, n in seen) == r.count() + 1
