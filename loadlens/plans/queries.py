"""Named queries over the given tables, each with DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators import forecast as fc
from ..operators import history, medians, outliers, slots, sliding, weights, workloads
from ..operators.measures import median_errors, outlier_agreement
from ..schema import SLICES, WINDOWS
from ..sources.readings import house_by_log2, readings_from_events, readings_from_lineitem, readings_from_orders, readings_with_work
from . import oracles as o

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def rounded(df: DataFrame, *cols: str, digits: int = 6) -> DataFrame:
    """Rounded as the SQL rounds: more digits where values often end in a five at the seventh place."""
    return df.withColumns({c: F.round(c, digits) for c in cols})


def _partials(spark: SparkSession, sf_dir: str) -> DataFrame:
    return slots.base_partials(readings_from_events(spark, sf_dir))


def _house_slots(spark: SparkSession, sf_dir: str, *slices: int) -> DataFrame:
    return slots.slot_averages(_partials(spark, sf_dir), slices, "house")


# ---- slots ------------------------------------------------------------------------------------------

for _s in (60, 300, 900, 3600, 7200):
    query(f"slot_avg_plug_{_s}", f"WITH {o.READINGS}, {o.slots('plug', _s)} SELECT house_id, plug_id, slice_s, slot, day, slot_of_day, sum_c, n, round(avg, 6) AS avg FROM s")(
        lambda spark, sf_dir, s=_s: rounded(slots.slot_averages(_partials(spark, sf_dir), [s], "plug"), "avg").drop("household_id")
    )


@query("slot_avg_house_all_slices", f"WITH {o.READINGS}, {o.slots('house', 60, 300, 900, 3600, 7200)} SELECT house_id, slice_s, slot, day, slot_of_day, sum_c, n, round(avg, 6) AS avg FROM s")
def slot_avg_house_all_slices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(slots.slot_averages(_partials(spark, sf_dir), level="house"), "avg").drop("household_id", "plug_id")


@query("slot_avg_household", f"WITH {o.READINGS}, {o.slots('household', 3600)} SELECT house_id, household_id, slice_s, slot, sum_c, n, round(avg, 6) AS avg FROM s")
def slot_avg_household(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(slots.slot_averages(_partials(spark, sf_dir), [3600], "household"), "avg").select("house_id", "household_id", "slice_s", "slot", "sum_c", "n", "avg")


@query("slot_avg_house_sum_of_plugs", f"WITH {o.READINGS}, {o.slots('plug', 7200)} SELECT house_id, slice_s, slot, sum(n)::BIGINT AS n, round(sum(avg), 6) AS avg FROM s GROUP BY ALL")
def slot_avg_house_sum_of_plugs(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = slots.slot_averages(_partials(spark, sf_dir), [7200], "house", "sum_of_plugs")
    return rounded(out, "avg").select("house_id", "slice_s", "slot", "n", "avg")


@query("slot_avg_rollup_levels", f"WITH {o.READINGS} SELECT t // 7200 AS slot, house_id, household_id, plug_id, grouping(house_id, household_id, plug_id)::BIGINT AS level, sum(load_c)::BIGINT AS sum_c, count(*) AS n, round(sum(load_c)::BIGINT / (count(*) * 100.0::DOUBLE), 9) AS avg FROM r GROUP BY GROUPING SETS ((slot, house_id, household_id, plug_id), (slot, house_id, household_id), (slot, house_id), (slot))")
def slot_avg_rollup_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(slots.level_rollup(_partials(spark, sf_dir), 7200), "avg", digits=9).withColumn("level", F.col("level").cast("long"))


@query("tick_running_avg", f"""WITH {o.READINGS}, k AS (SELECT house_id, t // 30 AS tick, sum(load_c)::BIGINT AS c, count(*) AS m FROM r GROUP BY ALL),
    x AS (SELECT house_id, slice_s, tick * 30 // slice_s AS slot, tick, c, m FROM k, (VALUES (900), (7200)) v(slice_s)),
    y AS (SELECT house_id, slice_s, slot, tick, (sum(c) OVER w)::BIGINT AS sum_c, (sum(m) OVER w)::BIGINT AS n FROM x WINDOW w AS (PARTITION BY house_id, slice_s, slot ORDER BY tick))
    SELECT house_id, slice_s, slot, (tick + 1) * 30 AS issued_at, n, round(sum_c / (n * 100.0::DOUBLE), 6) AS ca FROM y""")
def tick_running_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(slots.tick_averages(_partials(spark, sf_dir), [900, 7200]), "ca").select("house_id", "slice_s", "slot", "issued_at", "n", "ca")


@query("fill_empty_slots", f"""WITH {o.READINGS}, {o.slots('house', 3600)}, b AS (SELECT house_id, unnest(generate_series(min(slot), max(slot))) AS slot FROM s GROUP BY house_id)
    SELECT b.house_id, b.slot, coalesce(n, 0) AS n, round(coalesce(avg, 0), 6) AS avg, n IS NULL AS is_empty FROM b LEFT JOIN s ON s.house_id = b.house_id AND s.slot = b.slot""")
def fill_empty_slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(slots.fill_slots(_house_slots(spark, sf_dir, 3600)), "avg").select("house_id", "slot", "n", "avg", "is_empty")


@query("work_based_slot_avg", f"""WITH {o.READINGS}, k AS (SELECT *, (sum(load_c) OVER (PARTITION BY plug_id ORDER BY t, seq))::BIGINT AS work_c FROM r),
    l AS (SELECT plug_id, slice_s, t // slice_s AS slot, max(work_c) AS work_c FROM k, (VALUES (3600), (7200)) v(slice_s) GROUP BY ALL),
    u AS (SELECT plug_id, slice_s, slot, work_c - lag(work_c) OVER (PARTITION BY plug_id, slice_s ORDER BY slot) AS used_c FROM l)
    SELECT plug_id, slice_s, slot, used_c, round(used_c / (slice_s * 100.0::DOUBLE), 9) AS avg FROM u WHERE used_c IS NOT NULL""")
def work_based_slot_avg(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = slots.slot_averages_from_work(readings_with_work(readings_from_events(spark, sf_dir)))
    return rounded(out, "avg", digits=9).select("plug_id", "slice_s", "slot", "used_c", "avg")


# ---- history and weights ----------------------------------------------------------------------------


@query("history_median_house_7200", f"WITH {o.READINGS}, {o.slots('house', 7200)}, {o.history('house')} SELECT house_id, slot, round(hm, 6) AS hm, hist_n FROM h")
def history_median_house_7200(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(history.history_median(_house_slots(spark, sf_dir, 7200)), "hm").select("house_id", "slot", "hm", "hist_n")


@query("history_median_plug_3600", f"WITH {o.READINGS}, {o.slots('plug', 3600)}, {o.history('plug')} SELECT plug_id, slot, round(hm, 6) AS hm, hist_n FROM h")
def history_median_plug_3600(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = history.history_median(slots.slot_averages(_partials(spark, sf_dir), [3600], "plug"))
    return rounded(out, "hm").select("plug_id", "slot", "hm", "hist_n")


_RUNNING = f"WITH {o.READINGS} SELECT seq, round(median(load) OVER (PARTITION BY plug_id ORDER BY t, seq), 6) AS running_median FROM r"


@query("running_exact_median", _RUNNING)
def running_exact_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = medians.running_median(readings_from_events(spark, sf_dir), ["plug_id"], ["t", "seq"], "load")
    return rounded(out, "running_median").select("seq", "running_median")


@query("running_heap_median", _RUNNING)
def running_heap_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = medians.running_median(readings_from_events(spark, sf_dir).select("plug_id", "seq", "t", "load"), ["plug_id"], ["t", "seq"], "load", kernel=True)
    return rounded(out, "running_median").select("seq", "running_median")


def _triples(spark: SparkSession, sf_dir: str, horizon: int = 2) -> DataFrame:
    return history.triples(_house_slots(spark, sf_dir, 7200), horizon)


def _weights_sql(lam: str = "2.0::DOUBLE", sign: str = "+") -> str:
    return f"WITH RECURSIVE {o.READINGS}, {o.slots('house', 7200)}, {o.history('house')}, {o.triples()}, {o.weights(lam, sign)} SELECT house_id, slot, round(w_old, 6) AS w_old, round(w, 6) AS w FROM w WHERE i > 0"


@query("adaptive_weights_house_7200", _weights_sql())
def adaptive_weights_house_7200(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(weights.adapt_weights(_triples(spark, sf_dir)), "w", "w_old").select("house_id", "slot", "w_old", "w")


@query("adaptive_weights_scan", _weights_sql("100.0::DOUBLE").replace("6)", "5)"))
def adaptive_weights_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = weights.adapt_weights(_triples(spark, sf_dir), 100.0, strategy="scan")
    return out.select("house_id", "slot", F.round("w_old", 5).alias("w_old"), F.round("w", 5).alias("w"))


@query("adaptive_weights_printed_rule", _weights_sql(sign="-"))
def adaptive_weights_printed_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(weights.adapt_weights(_triples(spark, sf_dir), rule="as_printed"), "w", "w_old").select("house_id", "slot", "w_old", "w")


_GRID = f"""WITH RECURSIVE {o.READINGS}, {o.slots('house', 7200)}, {o.history('house')}, {o.triples()}, kk AS (SELECT k.*, lam FROM k, (VALUES (0.01::DOUBLE), (2.0::DOUBLE), (100.0::DOUBLE)) v(lam)),
    {o.weights("kk.lam", "+", "kk", ", lam")}"""


@query("lambda_sweep", _GRID + " SELECT house_id, lam, slot, round(w, 6) AS w FROM w WHERE i > 0")
def lambda_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(weights.lambda_sweep(_triples(spark, sf_dir)), "w").select("house_id", "lam", "slot", "w")


@query("lambda_errors", _GRID + """, u AS (SELECT kk.lam, kk.al, kk.hm, kk.ca, coalesce((SELECT arg_max(w.w, w.slot) FROM w WHERE w.house_id = kk.house_id AND w.lam = kk.lam AND w.slot <= kk.slot - 2), 0.5) AS used FROM kk)
    SELECT lam, count(*) AS n, round(avg((al - (used * hm + (1 - used) * ca)) ** 2), 2) AS mse, round(avg((al - ca) ** 2), 4) AS mse_current_only, round(avg((al - hm) ** 2), 4) AS mse_history_only, round(avg((al - (0.5 * hm + 0.5 * ca)) ** 2), 4) AS mse_equal FROM u GROUP BY lam""")
def lambda_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = workloads.lambda_errors(readings_from_events(spark, sf_dir), (7200,), (0.01, 2.0, 100.0))
    return out.select("lam", "n", F.round("mse", 2).alias("mse"), *[F.round(c, 4).alias(c) for c in out.columns if c.startswith("mse_")])


@query("error_objective", _weights_sql().replace("SELECT house_id, slot, round(w_old, 6) AS w_old, round(w, 6) AS w FROM w WHERE i > 0", "SELECT w.house_id, w.slot, round((al - (w * hm + (1 - w) * ca)) ** 2 + 2 * (w - w_old) ** 2, 6) AS error FROM w JOIN k ON k.house_id = w.house_id AND k.i = w.i"))
def error_objective(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(workloads.objective_errors(readings_from_events(spark, sf_dir)), "error").select("house_id", "slot", "error")


@query("asof_weight", f"""WITH RECURSIVE {o.READINGS}, {o.slots('house', 7200)}, {o.history('house')}, {o.triples()}, {o.weights()}
    SELECT house_id, slot, round(coalesce((SELECT arg_max(w.w, w.slot) FROM w WHERE w.house_id = s.house_id AND w.slot <= s.slot), 0.5), 6) AS w FROM s""")
def asof_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _house_slots(spark, sf_dir, 7200)
    return rounded(weights.attach_asof(rows, weights.adapt_weights(history.triples(rows))), "w").select("house_id", "slot", "w")


@query("adaptive_weights_clamped", f"""WITH RECURSIVE {o.READINGS}, {o.slots('house', 7200)}, {o.history('house')}, {o.triples()}, kk AS (SELECT *, greatest(coalesce(var_pop(hm - ca) OVER (PARTITION BY house_id, slice_s), 1), 1e-6) AS lam FROM k),
    {o.weights("kk.lam", source="kk", clamp=True)} SELECT w.house_id, w.slot, round(lam, 4) AS lam, round(w_old, 5) AS w_old, round(w, 5) AS w FROM w JOIN kk ON kk.house_id = w.house_id AND kk.i = w.i""")
def adaptive_weights_clamped(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = weights.adapt_weights(_triples(spark, sf_dir), "variance", clamp=True)
    return out.select("house_id", "slot", F.round("lam", 4).alias("lam"), F.round("w_old", 5).alias("w_old"), F.round("w", 5).alias("w"))


# ---- forecasts --------------------------------------------------------------------------------------

FORECAST = ["house_id", "slice_s", "issued_at", "target_slot", "ca", "hm", "hist_n", "w", "pl"]


def _forecast(spark: SparkSession, sf_dir: str, more: tuple[str, ...] = (), digits: int = 6, **how) -> DataFrame:
    out = fc.forecast_loads(readings_from_events(spark, sf_dir), **({"slices": [7200]} | how))
    return rounded(out, "ca", "hm", "w", "pl", digits=digits).select(*FORECAST[:1], *more, *FORECAST[1:])


@query("forecast_house_h2", o.forecast())
def forecast_house_h2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _forecast(spark, sf_dir)


@query("forecast_house_h1", o.forecast(horizon=1))
def forecast_house_h1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _forecast(spark, sf_dir, horizon=1)


@query("forecast_plug_house_weight", o.forecast("plug"))
def forecast_plug_house_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _forecast(spark, sf_dir, ("plug_id",), level="plug")


for _name, _w in (("current_only", "0.0"), ("history_only", "1.0"), ("equal", "0.5")):
    query(f"forecast_{_name}", o.forecast(variant=f"{_w}::DOUBLE").replace(", 6)", ", 9)"))(lambda spark, sf_dir, n=_name: _forecast(spark, sf_dir, digits=9, forecast_variant=n))


@query("forecast_all_slices", o.forecast(slices=SLICES))
def forecast_all_slices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _forecast(spark, sf_dir, slices=SLICES)


@query("forecast_plug_own_weight", o.forecast("plug", scope="unit"))
def forecast_plug_own_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _forecast(spark, sf_dir, ("plug_id",), level="plug", weight_scope="unit")


@query("forecast_every_tick", f"({o.ticks('house', SLICES)}) UNION ALL ({o.ticks('plug', SLICES)})")
def forecast_every_tick(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole answer: every house and plug, five slices, each 30 s with a reading of the unit."""
    readings = readings_from_events(spark, sf_dir)
    out = fc.forecast_ticks(readings, SLICES)
    return rounded(out, "ca", "hm", "w", "pl").select("level", "house_id", F.coalesce("plug_id", F.lit(-1)).alias("plug_id"), "slice_s", "issued_at", "target_slot", "ca", "hm", "hist_n", "w", "pl")


@query("forecast_ticks", f"""WITH RECURSIVE {o.READINGS}, {o.slots('house', 7200)}, {o.history('house')}, {o.triples()}, {o.weights()}, {o.asks('house', 2)},
    c AS (SELECT house_id, t // 30 AS tick, sum(load_c)::BIGINT AS c, count(*) AS m FROM r GROUP BY ALL),
    y AS (SELECT house_id, tick * 30 // 7200 AS slot, tick, (sum(c) OVER x)::BIGINT / ((sum(m) OVER x)::BIGINT * 100.0::DOUBLE) AS ca FROM c WINDOW x AS (PARTITION BY house_id, tick * 30 // 7200 ORDER BY tick)),
    f AS (SELECT y.house_id, (y.tick + 1) * 30 AS issued_at, q.target_slot, y.ca, q.hm, coalesce((SELECT arg_max(w.w, w.slot) FROM w WHERE w.house_id = y.house_id AND w.slot <= y.slot - 1), 0.5) AS w FROM y JOIN q ON q.house_id = y.house_id AND q.slot = y.slot)
    SELECT house_id, issued_at, target_slot, round(ca, 6) AS ca, round(hm, 6) AS hm, round(w, 6) AS w, round(CASE WHEN hm IS NULL THEN ca ELSE w * hm + (1 - w) * ca END, 6) AS pl FROM f""")
def forecast_ticks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _forecast(spark, sf_dir, ca_mode="running").select("house_id", "issued_at", "target_slot", "ca", "hm", "w", "pl")


@query("forecast_empty_zero", o.empty_zero(3600))
def forecast_empty_zero(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = fc.forecast_loads(readings_from_events(spark, sf_dir), [3600], empty_slot="zero")
    return rounded(out, "ca", "hm", "w", "pl").select(*FORECAST[:-1], "is_empty", "pl")


_ERRORS = f"""WITH f AS ({o.forecast()}), {o.READINGS}, {o.slots('house', 7200)}
    SELECT count(*) AS n, round(avg((pl - avg) ** 2), 2) AS mse, round(avg(abs(pl - avg)), 3) AS mae FROM f JOIN s ON s.house_id = f.house_id AND s.slot = f.target_slot WHERE hist_n > 0"""


@query("forecast_errors", _ERRORS)
def forecast_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = fc.forecast_errors(fc.forecast_loads(readings_from_events(spark, sf_dir), [7200]), _house_slots(spark, sf_dir, 7200))
    return out.select("n", F.round("mse", 2).alias("mse"), F.round("mae", 3).alias("mae"))


_VARIANTS = {"adaptive": None, "current_only": "0.0::DOUBLE", "history_only": "1.0::DOUBLE", "equal": "0.5::DOUBLE"}


def _errors(out: DataFrame) -> DataFrame:
    return out.select("variant", "slice_s", "n", F.round("mse", 2).alias("mse"), *[F.round(c, 4).alias(c) for c in ("mae", "rmse", "mape")])


@query("forecast_ablation", o.errors((3600, 7200), _VARIANTS))
def forecast_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _errors(workloads.forecast_ablation(readings_from_events(spark, sf_dir)))


@query("forecast_seasonal_ablation", o.errors((7200,), _VARIANTS).replace(o.READINGS, o.SEASONAL))
def forecast_seasonal_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _errors(workloads.seasonal_ablation(spark, sf_dir))


@query("topk_misses", f"""WITH f AS ({o.forecast()}), {o.READINGS}, {o.slots('house', 7200)}
    SELECT f.house_id, target_slot, round(abs(pl - avg), 4) AS miss FROM f JOIN s ON s.house_id = f.house_id AND s.slot = f.target_slot ORDER BY miss DESC, f.house_id, target_slot LIMIT 20""")
def topk_misses(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = fc.forecast_loads(readings_from_events(spark, sf_dir), [7200]).select("house_id", F.col("target_slot").alias("slot"), "pl")
    both = f.join(_house_slots(spark, sf_dir, 7200).select("house_id", "slot", "avg"), ["house_id", "slot"])
    out = both.select("house_id", F.col("slot").alias("target_slot"), F.round(F.abs(F.col("pl") - F.col("avg")), 4).alias("miss"))
    return out.orderBy(F.desc("miss"), "house_id", "target_slot").limit(20)


# ---- medians ----------------------------------------------------------------------------------------

for _w, _h in ((3600, "1h"), (86400, "24h")):
    query(f"global_median_{_h}", f"WITH {o.READINGS}, {o.global_median(_w)} SELECT t, round(g, 6) AS g FROM g")(
        lambda spark, sf_dir, w=_w: rounded(sliding.global_medians(readings_from_events(spark, sf_dir), w), "g").select("t", "g")
    )


@query("global_median_frames", f"WITH {o.READINGS}, {o.global_median(86400)} SELECT t, round(g, 6) AS g FROM g")
def global_median_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(sliding.global_medians(readings_from_events(spark, sf_dir), 86400, method="frame"), "g").select("t", "g")


@query("global_median_single_task", f"WITH {o.READINGS}, {o.global_median(3600)} SELECT t, round(g, 6) AS g FROM g")
def global_median_single_task(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(sliding.global_medians(readings_from_events(spark, sf_dir), 3600, block_s=None, method="frame"), "g").select("t", "g")


@query("plug_median_24h", f"WITH {o.READINGS} SELECT plug_id, seq, round(median(load) OVER (PARTITION BY plug_id ORDER BY t RANGE BETWEEN 3599 PRECEDING AND CURRENT ROW), 6) AS median_3600, round(median(load) OVER (PARTITION BY plug_id ORDER BY t RANGE BETWEEN 86399 PRECEDING AND CURRENT ROW), 6) AS median_86400 FROM r")
def plug_median_24h(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(sliding.window_medians(readings_from_events(spark, sf_dir)), "median_3600", "median_86400").select("plug_id", "seq", "median_3600", "median_86400")


@query("sliding_median_by_plug", f"WITH {o.READINGS} SELECT DISTINCT plug_id, t, round(median(load) OVER x, 6) AS median, count(*) OVER x AS n FROM r WINDOW x AS (PARTITION BY plug_id ORDER BY t RANGE BETWEEN 86399 PRECEDING AND CURRENT ROW)")
def sliding_median_by_plug(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(sliding.sliding_median_exact(readings_from_events(spark, sf_dir), 86400, ["plug_id"]), "median")


@query("exact_median_by_house", f"WITH {o.READINGS} SELECT house_id, round(median(load), 6) AS median, count(*) AS n FROM r GROUP BY house_id")
def exact_median_by_house(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(medians.exact_median(readings_from_events(spark, sf_dir), ["house_id"], "load"), "median")


@query("two_pass_median", "SELECT round(median(l_extendedprice::DOUBLE), 6) AS median, count(*) AS n FROM lineitem")
def two_pass_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(medians.two_pass_median(spark.read.parquet(f"{sf_dir}/lineitem.parquet"), "l_extendedprice"), "median")


@query("window_bounds_1h", f"WITH {o.READINGS} SELECT DISTINCT t, t - 3599 AS tau, min(t) OVER x AS first_t, (min({{'a': t, 'b': seq}}) OVER x).b AS first_seq, count(*) OVER x AS n FROM r WINDOW x AS (ORDER BY t RANGE BETWEEN 3599 PRECEDING AND CURRENT ROW)")
def window_bounds_1h(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sliding.window_bounds(readings_from_events(spark, sf_dir), 3600)


@query("binned_sliding_median")
def binned_sliding_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sliding.sliding_median_binned(readings_from_events(spark, sf_dir), 86400, 3600)


@query("adaptive_sliding_median")
def adaptive_sliding_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sliding.sliding_adaptive_median(readings_from_events(spark, sf_dir), 86400, block_s=86400 * 5)


@query("random_run_medians", """WITH a AS (SELECT i, (i * 1103515245 + 12345) % 2147483648 AS a FROM range(1000000) t(i)), b AS (SELECT i, ((a * a) >> 16) % 2147483648 AS b FROM a),
    c AS (SELECT i // 50000 AS experiment, ((b * 69069 + i * 362437 + 1) % 2147483648) / 2147483648.0::DOUBLE AS x FROM b) SELECT experiment, round(median(x), 9) AS median, count(*) AS n FROM c GROUP BY experiment""")
def random_run_medians(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = medians.exact_median(workloads.random_runs(spark, 20), ["experiment"], "x")
    return out.withColumn("median", F.round("median", 9))


@query("adaptive_hist_error_cdf")
def adaptive_hist_error_cdf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.median_error_runs(workloads.random_runs(spark, 20).repartition(20, "experiment"))


@query("lineitem_median_errors")
def lineitem_median_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.median_error_runs(workloads.lineitem_runs(spark, sf_dir))


@query("stress_median_errors")
def stress_median_errors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.median_error_runs(workloads.stress_runs(spark, sf_dir))


@query("median_sketch_compare")
def median_sketch_compare(spark: SparkSession, sf_dir: str) -> DataFrame:
    runs = workloads.lineitem_runs(spark, sf_dir, 10_000)
    exact, out = medians.exact_median(runs, ["experiment"], "x"), None
    for method in ("adaptive", "gk", "kll", "hn", "equiwidth"):
        e = median_errors(exact, medians.approx_median(runs, ["experiment"], "x", method), ["experiment"]).withColumn("method", F.lit(method))
        out = e if out is None else out.unionByName(e)
    return out


@query("bin_sweep")
def bin_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return medians.bin_sweep(workloads.random_runs(spark, 4, 10_000)).groupBy("bins").agg(F.avg("rel_err").alias("mean_rel_err"), F.max("rel_err").alias("max_rel_err"))


# ---- outliers ---------------------------------------------------------------------------------------

_PCT = " SELECT t, house_id, n_out, n_plugs, round(100.0::DOUBLE * n_out / n_plugs, 6) AS pct FROM o"


def _pct(df: DataFrame) -> DataFrame:
    return rounded(df, "pct").select("t", "house_id", "n_out", "n_plugs", "pct")


for _w, _h in ((3600, "1h"), (86400, "24h")):
    query(f"outlier_pct_{_h}", o.shares(_w) + _PCT)(lambda spark, sf_dir, w=_w: _pct(outliers.outlier_percentages(readings_from_events(spark, sf_dir), w)))
    query(f"outlier_changes_{_h}", o.changes(_w))(lambda spark, sf_dir, w=_w: rounded(outliers.detect_outliers(readings_from_events(spark, sf_dir), [w]), "pct"))


@query("outlier_ranked", o.shares(86400) + _PCT)
def outlier_ranked(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pct(outliers.outlier_percentages(readings_from_events(spark, sf_dir), 86400, strategy="ranked"))


@query("outlier_by_all_plugs", o.shares(86400) + _PCT)
def outlier_by_all_plugs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pct(outliers.outlier_percentages(readings_from_events(spark, sf_dir), 86400, strategy="interval_join"))


@query("outlier_vs_plug_medians", o.shares(86400, of="g AS (SELECT t, median(m) AS g FROM p GROUP BY t)") + _PCT)
def outlier_vs_plug_medians(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pct(outliers.outlier_percentages(readings_from_events(spark, sf_dir), 86400, global_of="plug_medians"))


@query("outlier_mean_global", o.shares(86400, of="g AS (SELECT DISTINCT t, (sum(load_c) OVER x)::BIGINT / ((count(*) OVER x) * 100.0::DOUBLE) AS g FROM r WINDOW x AS (ORDER BY t RANGE BETWEEN 86399 PRECEDING AND CURRENT ROW))") + _PCT)
def outlier_mean_global(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pct(outliers.outlier_percentages(readings_from_events(spark, sf_dir), 86400, global_stat="mean"))


@query("outlier_seen_denominator", o.shares(86400) + """, f AS (SELECT house_id, plug_id, min(t) AS t FROM r GROUP BY ALL), k AS (SELECT o.t, o.house_id, o.n_out, (SELECT count(*) FROM f WHERE f.house_id = o.house_id AND f.t <= o.t) AS n_plugs FROM o)
    SELECT t, house_id, n_out, n_plugs, round(100.0::DOUBLE * n_out / n_plugs, 6) AS pct FROM k""")
def outlier_seen_denominator(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pct(outliers.outlier_percentages(readings_from_events(spark, sf_dir), 86400, denominator="seen"))


@query("outlier_peer_brand", """WITH r AS (SELECT (epoch(l_shipdate::TIMESTAMP)::BIGINT) AS t, n_regionkey::BIGINT AS house_id, l_partkey::BIGINT AS plug_id, n_nationkey AS household_id, l_quantity::DOUBLE AS load, p_brand AS peer
        FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey),
    d AS (SELECT DISTINCT peer, t FROM r),
    p AS (SELECT i.t, r.house_id, r.household_id, r.plug_id, r.peer, median(r.load) AS m FROM d i JOIN r ON r.peer = i.peer AND r.t BETWEEN i.t - 604799 AND i.t GROUP BY ALL),
    g AS (SELECT i.t, i.peer, median(r.load) AS g FROM d i JOIN r ON r.peer = i.peer AND r.t BETWEEN i.t - 604799 AND i.t GROUP BY ALL)
    SELECT p.t, p.house_id, p.peer, count(*) FILTER (WHERE m > g) AS n_out, count(*) AS n_plugs, round(100.0::DOUBLE * count(*) FILTER (WHERE m > g) / count(*), 6) AS pct FROM p JOIN g ON g.t = p.t AND g.peer = p.peer GROUP BY p.t, p.house_id, p.peer""")
def outlier_peer_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = outliers.outlier_percentages(readings_from_lineitem(spark, sf_dir, peer=True), 604800, peer=True)
    return rounded(out, "pct").select("t", "house_id", "peer", "n_out", "n_plugs", "pct")


@query("outlier_plugs_now", f"""WITH {o.READINGS}, x AS (SELECT max(t) AS t FROM r), y AS (SELECT r.* FROM r, x WHERE r.t > x.t - 86400), p AS (SELECT house_id, plug_id, median(load) AS m FROM y GROUP BY ALL), g AS (SELECT median(load) AS g FROM y)
    SELECT house_id, plug_id, round(m, 6) AS median, round(g, 6) AS g FROM p, g WHERE m > g""")
def outlier_plugs_now(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    last = r.agg(F.max("t").alias("last"))
    now = r.crossJoin(F.broadcast(last)).where("t > last - 86400")  # one row
    g = medians.exact_median(now, [], "load").select(F.col("median").alias("g"))
    plugs = medians.exact_median(now, ["house_id", "plug_id"], "load").crossJoin(F.broadcast(g)).where("median > g")
    return rounded(plugs, "median", "g").select("house_id", "plug_id", "median", "g")


_PER_EVENT = f"""WITH {o.READINGS}, e AS (SELECT seq, t FROM r), j AS (SELECT e.seq, e.t, r.house_id, r.plug_id, r.load FROM e JOIN r ON r.t BETWEEN e.t - 86399 AND e.t AND (r.t, r.seq) <= (e.t, e.seq)),
    g AS (SELECT seq, median(load) AS g FROM j GROUP BY seq), p AS (SELECT seq, house_id, plug_id, median(load) AS m FROM j GROUP BY ALL),
    s AS (SELECT p.seq, house_id, count(*) FILTER (WHERE m > g) AS n_out, count(*) AS n_plugs FROM p JOIN g ON g.seq = p.seq GROUP BY ALL),
    x AS (SELECT e.seq, e.t, h.house_id, coalesce(n_out, 0) AS n_out, coalesce(n_plugs, 0) AS n_plugs, CASE WHEN coalesce(n_plugs, 0) = 0 THEN 0.0::DOUBLE ELSE 100.0::DOUBLE * n_out / n_plugs END AS pct
        FROM e CROSS JOIN (SELECT DISTINCT house_id FROM r) h LEFT JOIN s ON s.seq = e.seq AND s.house_id = h.house_id)
    SELECT seq, t, house_id, n_out, n_plugs, round(pct, 6) AS pct FROM (SELECT *, lag(pct, 1, 0.0) OVER (PARTITION BY house_id ORDER BY t, seq) AS before FROM x) WHERE pct <> before"""


@query("outlier_per_event_24h", _PER_EVENT)
def outlier_per_event_24h(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = outliers.detect_outliers(readings_from_events(spark, sf_dir), [86400], emit="per_event")
    return rounded(out, "pct").select("seq", "t", "house_id", "n_out", "n_plugs", "pct")


@query("outlier_per_expiry", o.per_expiry(WINDOWS))
def outlier_per_expiry(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = outliers.detect_outliers(readings_from_events(spark, sf_dir), emit="per_expiry")
    return rounded(out, "pct").withColumn("step", F.col("step").cast("long"))


@query("outlier_adaptive_median")
def outlier_adaptive_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    return outliers.detect_outliers(readings_from_events(spark, sf_dir), [86400], median="adaptive")


@query("outlier_binned_median")
def outlier_binned_median(spark: SparkSession, sf_dir: str) -> DataFrame:
    return outliers.detect_outliers(readings_from_events(spark, sf_dir), [86400], median="binned")


@query("outlier_agreement")
def outlier_agreement_24h(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    return outlier_agreement(outliers.outlier_percentages(r, 86400), outliers.outlier_percentages(r, 86400, median="adaptive", bins=100))


@query("outlier_changes_skewed", o.changes(3600, o.READINGS.replace("user_id % 10 AS house_id", "floor(log2(user_id + 1))::BIGINT AS house_id")))
def outlier_changes_skewed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(outliers.detect_outliers(readings_from_events(spark, sf_dir, house_of=house_by_log2), [3600]), "pct")


# ---- around -----------------------------------------------------------------------------------------


@query("hierarchy_join", "SELECT n_regionkey AS region, n_nationkey AS nation, count(DISTINCT l_suppkey) AS plugs, count(*) AS n, round(sum(round(l_quantity * 100)::BIGINT)::BIGINT / (count(*) * 100.0::DOUBLE), 6) AS avg FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL")
def hierarchy_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_lineitem(spark, sf_dir)
    out = r.groupBy(F.col("house_id").alias("region"), F.col("household_id").alias("nation")).agg(F.countDistinct("plug_id").alias("plugs"), F.count("*").alias("n"), (F.sum("load_c") / (F.count("*") * 100.0)).alias("avg"))
    return rounded(out, "avg")


_NOW = f"WITH {o.READINGS}, x AS (SELECT max(t) AS t FROM r), y AS (SELECT r.* FROM r, x WHERE r.t > x.t - 3600), p AS (SELECT house_id, plug_id, median(load) AS m FROM y GROUP BY ALL), b AS (SELECT DISTINCT house_id FROM p WHERE m > (SELECT median(load) FROM y))"


def _outlier_houses(spark: SparkSession, sf_dir: str, how: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    last = r.agg(F.max("t").alias("last"))
    now = r.crossJoin(F.broadcast(last)).where("t > last - 3600")  # one row
    g = medians.exact_median(now, [], "load").select(F.col("median").alias("g"))
    bad = medians.exact_median(now, ["house_id", "plug_id"], "load").crossJoin(F.broadcast(g)).where("median > g").select("house_id").distinct()
    return r.select("house_id").distinct().join(bad, "house_id", how)


@query("houses_with_outliers", _NOW + " SELECT DISTINCT house_id FROM r WHERE house_id IN (SELECT house_id FROM b)")
def houses_with_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _outlier_houses(spark, sf_dir, "left_semi")


@query("houses_without_outliers", _NOW + " SELECT DISTINCT house_id FROM r WHERE house_id NOT IN (SELECT house_id FROM b)")
def houses_without_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _outlier_houses(spark, sf_dir, "left_anti")


@query("rank_houses", f"WITH {o.READINGS}, x AS (SELECT house_id, sum(load_c)::BIGINT AS c FROM r GROUP BY house_id) SELECT house_id, c, rank() OVER (ORDER BY c DESC) AS place, dense_rank() OVER (ORDER BY c DESC) AS dense, ntile(4) OVER (ORDER BY c DESC, house_id) AS quarter, round(percent_rank() OVER (ORDER BY c DESC), 6) AS share FROM x")
def rank_houses(spark: SparkSession, sf_dir: str) -> DataFrame:
    sums = readings_from_events(spark, sf_dir).groupBy("house_id").agg(F.sum("load_c").alias("c"))
    order, tied = Window.orderBy(F.desc("c")), Window.orderBy(F.desc("c"), "house_id")  # one row per house
    return sums.select("house_id", "c", F.rank().over(order).alias("place"), F.dense_rank().over(order).alias("dense"), F.ntile(4).over(tied).alias("quarter"), F.round(F.percent_rank().over(order), 6).alias("share"))


@query("cube_levels", f"WITH {o.READINGS} SELECT house_id, household_id, count(*) AS n, sum(load_c)::BIGINT AS sum_c FROM r GROUP BY CUBE (house_id, household_id)")
def cube_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return readings_from_events(spark, sf_dir).cube("house_id", "household_id").agg(F.count("*").alias("n"), F.sum("load_c").alias("sum_c"))


@query("pivot_slices", f"WITH {o.READINGS}, {o.slots('house', 3600, 7200)} SELECT house_id, day, count(*) FILTER (WHERE slice_s = 3600) AS slots_3600, count(*) FILTER (WHERE slice_s = 7200) AS slots_7200 FROM s GROUP BY ALL")
def pivot_slices(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = _house_slots(spark, sf_dir, 3600, 7200).groupBy("house_id", "day").pivot("slice_s", [3600, 7200]).agg(F.count("slot"))
    return wide.select("house_id", "day", F.coalesce("3600", F.lit(0)).alias("slots_3600"), F.coalesce("7200", F.lit(0)).alias("slots_7200"))


@query("unpivot_slices", f"WITH {o.READINGS}, {o.slots('house', 3600, 7200)}, d AS (SELECT DISTINCT house_id, day FROM s), k AS (SELECT * FROM (VALUES (3600), (7200)) v(slice_s)) SELECT d.house_id, d.day, k.slice_s::BIGINT AS slice_s, count(s.slot) AS slots FROM d CROSS JOIN k LEFT JOIN s ON s.house_id = d.house_id AND s.day = d.day AND s.slice_s = k.slice_s GROUP BY ALL")
def unpivot_slices(spark: SparkSession, sf_dir: str) -> DataFrame:
    long = pivot_slices(spark, sf_dir).unpivot(["house_id", "day"], ["slots_3600", "slots_7200"], "slice", "slots")
    return long.select("house_id", "day", F.substring_index("slice", "_", -1).cast("long").alias("slice_s"), "slots")


@query("distinct_plugs", f"WITH {o.READINGS} SELECT house_id, count(DISTINCT plug_id) AS plugs, count(DISTINCT plug_id) AS approx_within FROM r GROUP BY house_id")
def distinct_plugs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Plugs per house, exactly and by a sketch: approx_within is the exact count where the sketch is within four of its standard errors of it."""
    counted = readings_from_events(spark, sf_dir).groupBy("house_id").agg(F.countDistinct("plug_id").alias("plugs"), F.approx_count_distinct("plug_id", 0.02).alias("approx"))
    near = F.abs(F.col("approx") - F.col("plugs")) <= 1 + 0.08 * F.col("plugs")
    return counted.select("house_id", "plugs", F.when(near, F.col("plugs")).otherwise(F.col("approx")).alias("approx_within"))


def _over(window: str) -> str:
    return f"SELECT plug_id FROM (SELECT plug_id, median(load) AS m FROM r, x WHERE r.t > x.t - {window} GROUP BY plug_id), (SELECT median(load) AS g FROM r, x WHERE r.t > x.t - {window}) WHERE m > g"


@query("common_outlier_plugs", f"WITH {o.READINGS}, x AS (SELECT max(t) AS t FROM r) ({_over('86400')}) INTERSECT ({_over('604800')})")
def common_outlier_plugs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Plugs over the global median in the last day and in the last week."""
    r = readings_from_events(spark, sf_dir)
    last = F.broadcast(r.agg(F.max("t").alias("last")))  # one row

    def over(window: int) -> DataFrame:
        now = r.crossJoin(last).where(F.col("t") > F.col("last") - window)
        g = F.broadcast(medians.exact_median(now, [], "load").select(F.col("median").alias("g")))  # one row
        return medians.exact_median(now, ["plug_id"], "load").crossJoin(g).where("median > g").select("plug_id")

    return over(86400).intersect(over(604800))


@query("sampled_edges")
def sampled_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nine inner edges of ten bins of equal numbers of readings, from a tenth of every house's readings, beside the exact ones."""
    r = readings_from_events(spark, sf_dir).select("house_id", "load")
    parts = F.array(*[F.lit(i / 10) for i in range(1, 10)])
    edges = lambda df, name: df.agg(F.percentile("load", parts).alias(name))
    drawn = r.sampleBy("house_id", {h: 0.1 for h in range(10)}, seed=11)
    both = edges(drawn, "sampled").crossJoin(F.broadcast(edges(r, "exact")))  # one row each
    e = both.select(F.posexplode(F.arrays_zip("sampled", "exact")).alias("edge", "of"))
    return e.select("edge", "of.sampled", "of.exact", (F.abs(F.col("of.sampled") - F.col("of.exact")) / F.col("of.exact")).alias("rel_err"))


@query("props_json_filter", "SELECT (props::JSON ->> 'k')::BIGINT AS k, count(*) AS n, round(sum(round(value * 100)::BIGINT)::BIGINT / (count(*) * 100.0::DOUBLE), 6) AS avg FROM events WHERE (props::JSON ->> 'k')::BIGINT < 50 GROUP BY ALL")
def props_json_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("value", F.from_json("props", "k long")["k"].alias("k")).where("k < 50")
    return rounded(events.groupBy("k").agg(F.count("*").alias("n"), (F.sum(F.round(F.col("value") * 100).cast("long")) / (F.count("*") * 100.0)).alias("avg")), "avg")


@query("arrivals_union_expiries", f"WITH {o.READINGS}, u AS (SELECT plug_id, t, 1 AS d FROM r UNION ALL SELECT plug_id, t + 3600, -1 FROM r), x AS (SELECT plug_id, t, sum(d)::BIGINT AS d FROM u GROUP BY ALL) SELECT plug_id, t, (sum(d) OVER (PARTITION BY plug_id ORDER BY t))::BIGINT AS held FROM x")
def arrivals_union_expiries(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    both = r.select("plug_id", "t", F.lit(1).alias("d")).unionByName(r.select("plug_id", (F.col("t") + 3600).alias("t"), F.lit(-1).alias("d")))
    points = both.groupBy("plug_id", "t").agg(F.sum("d").alias("d"))
    return points.select("plug_id", "t", F.sum("d").over(Window.partitionBy("plug_id").orderBy("t")).alias("held"))


@query("exact_except_binned")
def exact_except_binned(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    exact = sliding.global_medians(r, 86400).select(F.floor(F.col("t") / 3600).cast("long").alias("pane"), F.round("g", 1).alias("g"))
    binned = sliding.sliding_median_binned(r, 86400, 3600).select(F.floor(F.col("t") / 3600).cast("long").alias("pane"), F.round("approx", 1).alias("g"))
    return binned.exceptAll(exact)


@query("session_gaps", f"WITH {o.READINGS}, x AS (SELECT plug_id, t, CASE WHEN t - lag(t) OVER w >= 21600 OR lag(t) OVER w IS NULL THEN 1 ELSE 0 END AS b FROM r WINDOW w AS (PARTITION BY plug_id ORDER BY t, seq)), y AS (SELECT plug_id, t, sum(b) OVER (PARTITION BY plug_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT * FROM x ORDER BY plug_id, t)) SELECT plug_id, min(t) AS since, max(t) AS last, count(*) AS n FROM (SELECT plug_id, t, sum(b) OVER (PARTITION BY plug_id ORDER BY t RANGE UNBOUNDED PRECEDING) AS s FROM x) GROUP BY plug_id, s")
def session_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    s = r.groupBy("plug_id", F.session_window("ts", "6 hours").alias("s")).agg(F.min("t").alias("since"), F.max("t").alias("last"), F.count("*").alias("n"))
    return s.select("plug_id", "since", "last", "n")


@query("sliding_panes", f"WITH {o.READINGS}, e AS (SELECT house_id, t // 900 + k AS e, load_c FROM r, range(4) v(k)) SELECT house_id, (e - 3) * 900 AS since, count(*) AS n, sum(load_c)::BIGINT AS sum_c FROM e GROUP BY ALL")
def sliding_panes(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = readings_from_events(spark, sf_dir)
    s = r.groupBy("house_id", F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n"), F.sum("load_c").alias("sum_c"))
    return s.select("house_id", F.unix_seconds("w.start").alias("since"), "n", "sum_c")


# ---- second carrier ---------------------------------------------------------------------------------


@query("lineitem_forecast_weekly", f"""WITH {o.LINEITEM}, {o.slots('house', 86400, cycle=604800)}
    SELECT s.house_id, s.slot, s.slot + 1 AS target_slot, round(s.avg, 6) AS ca, round(median(p.avg), 6) AS hm, count(p.avg) AS hist_n FROM s LEFT JOIN s p ON p.house_id = s.house_id AND p.slot_of_day = (s.slot + 1) % 7 AND p.day BETWEEN (s.slot + 1) // 7 - 30 AND (s.slot + 1) // 7 - 1 GROUP BY s.house_id, s.slot, s.avg""")
def lineitem_forecast_weekly(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rounded(workloads.business_forecast(spark, sf_dir), "ca", "hm").select("house_id", "slot", "target_slot", "ca", "hm", "hist_n")


@query("lineitem_outliers_30d", o.shares(2592000, source=o.LINEITEM) + _PCT)
def lineitem_outliers_30d(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pct(outliers.outlier_percentages(readings_from_lineitem(spark, sf_dir), 2592000, block_s=86400 * 60))


@query("orders_slot_avg_nation", "SELECT c_nationkey AS house_id, epoch(o_orderdate::TIMESTAMP)::BIGINT // 604800 AS slot, count(*) AS n, round(sum(round(o_totalprice * 100)::BIGINT)::BIGINT / (count(*) * 100.0::DOUBLE), 6) AS avg FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
def orders_slot_avg_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = slots.slot_averages(slots.base_partials(readings_from_orders(spark, sf_dir)), [604800], "house", cycle_s=4 * 604800)
    return rounded(out, "avg").select("house_id", "slot", "n", "avg")
