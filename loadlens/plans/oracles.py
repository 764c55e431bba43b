"""DuckDB SQL for the queries, from common parts."""

from __future__ import annotations

READINGS = """r AS (SELECT event_id AS seq, floor(epoch(ts))::BIGINT AS t, user_id % 10 AS house_id, (user_id // 10) % 3 AS household_id,
    user_id AS plug_id, value AS load, round(value * 100)::BIGINT AS load_c FROM events)"""
LINEITEM = """r AS (SELECT l_orderkey * 8 + l_linenumber AS seq, (epoch(l_shipdate::TIMESTAMP)::BIGINT) AS t, n_regionkey::BIGINT AS house_id, n_nationkey::BIGINT AS household_id,
    l_suppkey::BIGINT AS plug_id, l_quantity::DOUBLE AS load, round(l_quantity * 100)::BIGINT AS load_c
    FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)"""
#: readings with a planted shape of the day and, from day 15 on, a higher level in even houses
SEASONAL = READINGS.replace("r AS (", "plain AS (", 1) + """, c AS (SELECT *, load_c // 10 + 2000 + round(1000 * sin((t // 7200) % 12 * (2 * 3.141592653589793::DOUBLE / 12)))::BIGINT
        + CASE WHEN t >= 1704067200 + 14 * 86400 AND house_id % 2 = 0 THEN 1500 ELSE 0 END AS shaped FROM plain),
    r AS (SELECT seq, t, house_id, household_id, plug_id, shaped / 100.0::DOUBLE AS load, shaped::BIGINT AS load_c FROM c)"""
KEYS = {"house": "house_id", "household": "house_id, household_id", "plug": "house_id, household_id, plug_id"}


def slots(level: str, *slices: int, name: str = "s", cycle: int = 86400) -> str:
    values = ", ".join(f"({s})" for s in slices)
    return f"""{name} AS (SELECT *, slot * slice_s // {cycle} AS day, slot % ({cycle} // slice_s) AS slot_of_day, sum_c / (n * 100.0::DOUBLE) AS avg FROM (
        SELECT {KEYS[level]}, slice_s, t // slice_s AS slot, sum(load_c)::BIGINT AS sum_c, count(*) AS n FROM r, (VALUES {values}) v(slice_s) GROUP BY ALL))"""


def history(level: str) -> str:
    return f"""h AS (SELECT *, median(avg) OVER past AS hm, count(avg) OVER past AS hist_n FROM s
        WINDOW past AS (PARTITION BY {KEYS[level]}, slice_s, slot_of_day ORDER BY day RANGE BETWEEN 30 PRECEDING AND 1 PRECEDING))"""


def _same(a: str, b: str, keys: str) -> str:
    return " AND ".join(f"{a}.{c.strip()} = {b}.{c.strip()}" for c in keys.split(","))


def triples(horizon: int = 2, level: str = "house", name: str = "s") -> str:
    keys = KEYS[level]
    return f"""k AS (SELECT {", ".join("h." + c.strip() for c in keys.split(","))}, h.slice_s, h.slot, h.avg AS al, h.hm, c.avg AS ca, row_number() OVER (PARTITION BY {", ".join("h." + c.strip() for c in keys.split(","))}, h.slice_s ORDER BY h.slot) AS i
        FROM h JOIN {name} c ON {_same("c", "h", keys)} AND c.slice_s = h.slice_s AND c.slot = h.slot - {horizon} WHERE h.hm IS NOT NULL)"""


def weights(lam: str = "2.0::DOUBLE", sign: str = "+", source: str = "k", more: str = "", level: str = "house", clamp: bool = False) -> str:
    """A recursive walk over the slots of each key."""
    keys = KEYS[level]
    step = f"({lam} * w.w {sign} (hm - ca) * (al - ca)) / ({lam} + (hm - ca) * (hm - ca))"
    step = f"least(1.0::DOUBLE, greatest(0.0::DOUBLE, {step}))" if clamp else step
    return f"""w AS (SELECT {keys}, slice_s{more}, 0::BIGINT AS i, NULL::BIGINT AS slot, 0.5::DOUBLE AS w_old, 0.5::DOUBLE AS w FROM (SELECT DISTINCT {keys}, slice_s{more} FROM {source})
        UNION ALL SELECT {", ".join(f"{source}.{c.strip()}" for c in keys.split(","))}, {source}.slice_s{more.replace(", ", f", {source}.")}, {source}.i, {source}.slot, w.w, {step}
        FROM w JOIN {source} ON {_same(source, "w", keys)} AND {source}.slice_s = w.slice_s{"".join(f" AND {source}.{c.strip()} = w.{c.strip()}" for c in more.split(",") if c.strip())} AND {source}.i = w.i + 1)"""


def asks(level: str, horizon: int, name: str = "s", source: str | None = None) -> str:
    """History of the target slot for each slot with readings (or each of source)."""
    keys = [c.strip() for c in KEYS[level].split(",")]
    return f"""q AS (SELECT {", ".join("s." + c for c in keys)}, s.slice_s, s.slot, s.slot + {horizon} AS target_slot, s.avg AS ca, median(p.avg) AS hm, count(p.avg) AS hist_n
        FROM {source or name} s LEFT JOIN {name} p ON {" AND ".join(f"p.{c} = s.{c}" for c in keys)} AND p.slice_s = s.slice_s AND p.slot_of_day = (s.slot + {horizon}) % (86400 // s.slice_s)
            AND p.day BETWEEN (s.slot + {horizon}) * s.slice_s // 86400 - 30 AND (s.slot + {horizon}) * s.slice_s // 86400 - 1 GROUP BY ALL)"""


def known(row: str, upto: str, level: str = "house") -> str:
    """The weight that a row's key has after slot ``upto``."""
    return f"coalesce((SELECT arg_max(w.w, w.slot) FROM w WHERE {_same('w', row, KEYS[level])} AND w.slice_s = {row}.slice_s AND w.slot <= {upto}), 0.5)"


def learned(slices: tuple[int, ...], horizon: int = 2, level: str = "house") -> str:
    """s, h, k and w: the weights of houses, or of plugs on their own."""
    return f"{slots(level, *slices)}, {history(level)}, {triples(horizon, level)}, {weights(level=level)}"


def forecast(level: str = "house", horizon: int = 2, slices: tuple[int, ...] = (7200,), variant: str | None = None, scope: str = "house", rounding: bool = True) -> str:
    """Forecasts at the close of each slot; scope "unit" learns a weight for each plug."""
    plug = ", plug_id" if level == "plug" else ""
    learn = learned(slices, horizon, level if scope == "unit" else "house")
    name = "s" if level == "house" or scope == "unit" else "sp"
    own = f", {slots('plug', *slices, name='sp')}" if name == "sp" else ""
    w = variant if variant is not None else known("q", "q.slot", level if scope == "unit" else "house")
    value = (lambda c: f"round({c}, 6)") if rounding else (lambda c: c)
    return f"""WITH RECURSIVE {READINGS}, {learn}{own}, {asks(level, horizon, name)}, f AS (SELECT *, {w} AS w FROM q)
        SELECT house_id{plug}, slice_s, (slot + 1) * slice_s AS issued_at, target_slot, {value("ca")} AS ca, {value("hm")} AS hm, hist_n, {value("w")} AS w,
            {value("CASE WHEN hm IS NULL THEN ca ELSE w * hm + (1 - w) * ca END")} AS pl FROM f"""


def ticks(level: str, slices: tuple[int, ...], horizon: int = 2) -> str:
    """Forecasts of every unit at each 30 s tick with a reading of it, from the slot so far and its house's weight."""
    keys, name = KEYS[level], "s" if level == "house" else "sp"
    own = f", {slots(level, *slices, name='sp')}" if name == "sp" else ""
    values = ", ".join(f"({s})" for s in slices)
    plug = "plug_id" if level == "plug" else "-1::BIGINT AS plug_id"
    return f"""WITH RECURSIVE {READINGS}, {learned(slices, horizon)}{own}, {asks(level, horizon, name)},
        c AS (SELECT {keys}, t // 30 AS tick, sum(load_c)::BIGINT AS c, count(*) AS m FROM r GROUP BY ALL),
        x AS (SELECT {keys}, slice_s, tick * 30 // slice_s AS slot, tick, c, m FROM c, (VALUES {values}) v(slice_s)),
        y AS (SELECT {keys}, slice_s, slot, tick, (sum(c) OVER z)::BIGINT / ((sum(m) OVER z)::BIGINT * 100.0::DOUBLE) AS ca FROM x WINDOW z AS (PARTITION BY {keys}, slice_s, slot ORDER BY tick)),
        f AS (SELECT y.*, q.target_slot, q.hm, q.hist_n, {known("y", "y.slot - 1")} AS w FROM y JOIN q ON {_same("q", "y", keys)} AND q.slice_s = y.slice_s AND q.slot = y.slot)
        SELECT '{level}' AS level, house_id, {plug}, slice_s, (tick + 1) * 30 AS issued_at, target_slot, round(ca, 6) AS ca, round(hm, 6) AS hm, hist_n, round(w, 6) AS w,
            round(CASE WHEN hm IS NULL THEN ca ELSE w * hm + (1 - w) * ca END, 6) AS pl FROM f"""


def empty_zero(slice_s: int, horizon: int = 2) -> str:
    """Forecasts of houses at the close of every slot between their first and last one: 0 for those without readings."""
    return f"""WITH RECURSIVE {READINGS}, {learned((slice_s,), horizon)},
        b AS (SELECT house_id, slice_s, unnest(generate_series(min(slot), max(slot))) AS slot FROM s GROUP BY house_id, slice_s),
        a AS (SELECT b.*, coalesce(s.avg, 0) AS avg, s.n IS NULL AS is_empty FROM b LEFT JOIN s ON s.house_id = b.house_id AND s.slice_s = b.slice_s AND s.slot = b.slot),
        {asks("house", horizon, "s", "a")}, f AS (SELECT q.*, a.is_empty, {known("q", "q.slot")} AS w FROM q JOIN a ON a.house_id = q.house_id AND a.slice_s = q.slice_s AND a.slot = q.slot)
        SELECT house_id, slice_s, (slot + 1) * slice_s AS issued_at, target_slot, round(ca, 6) AS ca, round(hm, 6) AS hm, hist_n, round(w, 6) AS w, is_empty,
            round(CASE WHEN is_empty THEN 0 WHEN hm IS NULL THEN ca ELSE w * hm + (1 - w) * ca END, 6) AS pl FROM f"""


def errors(slices: tuple[int, ...], variants: dict[str, str | None]) -> str:
    """Errors of each variant and slice."""
    parts = [f"SELECT '{name}' AS variant, * FROM ({forecast('house', 2, (s,), v, rounding=False)})" for name, v in variants.items() for s in slices]
    return f"""WITH f AS ({" UNION ALL ".join(parts)}), {READINGS}, {slots("house", *slices)}, e AS (SELECT f.variant, f.slice_s, pl - avg AS miss, avg AS al FROM f JOIN s ON s.house_id = f.house_id AND s.slice_s = f.slice_s AND s.slot = f.target_slot WHERE hist_n > 0)
        SELECT variant, slice_s, count(*) AS n, round(avg(miss * miss), 2) AS mse, round(avg(abs(miss)), 4) AS mae, round(sqrt(avg(miss * miss)), 4) AS rmse, round(avg(abs(miss) / nullif(abs(al), 0)), 4) AS mape FROM e GROUP BY ALL"""


def per_expiry(windows: tuple[int, ...]) -> str:
    """A state after every single expiry that a reading causes, with the reading itself in the last one."""
    values = ", ".join(f"({w})" for w in windows)
    return f"""WITH {READINGS}, e AS (SELECT *, row_number() OVER (ORDER BY t, seq) AS pos, lag(t) OVER (ORDER BY t, seq) AS before FROM r),
        b AS (SELECT window_s, e.seq, e.t, e.pos, (SELECT count(*) FROM r x WHERE x.t <= coalesce(e.before, -1) - window_s) AS left_before, (SELECT count(*) FROM r x WHERE x.t <= e.t - window_s) AS left_now FROM e, (VALUES {values}) v(window_s)),
        d AS (SELECT *, unnest(generate_series(0, greatest(left_now - left_before, 1) - 1)) AS step FROM b),
        z AS (SELECT window_s, seq, t, pos, step, left_before + least(step + 1, left_now - left_before) AS gone, pos - CASE WHEN step = greatest(left_now - left_before, 1) - 1 THEN 0 ELSE 1 END AS upto FROM d),
        j AS (SELECT z.window_s, z.pos, z.step, e.house_id, e.plug_id, e.load FROM z JOIN e ON e.pos > z.gone AND e.pos <= z.upto),
        g AS (SELECT window_s, pos, step, median(load) AS g FROM j GROUP BY ALL), p AS (SELECT window_s, pos, step, house_id, plug_id, median(load) AS m FROM j GROUP BY ALL),
        o AS (SELECT p.window_s, p.pos, p.step, house_id, count(*) FILTER (WHERE m > g) AS n_out, count(*) AS n_plugs FROM p JOIN g ON g.window_s = p.window_s AND g.pos = p.pos AND g.step = p.step GROUP BY ALL),
        x AS (SELECT z.window_s, z.t, z.seq, z.pos, z.step, h.house_id, coalesce(n_out, 0) AS n_out, coalesce(n_plugs, 0) AS n_plugs, CASE WHEN coalesce(n_plugs, 0) = 0 THEN 0.0::DOUBLE ELSE 100.0::DOUBLE * n_out / n_plugs END AS pct
            FROM z CROSS JOIN (SELECT DISTINCT house_id FROM r) h LEFT JOIN o ON o.window_s = z.window_s AND o.pos = z.pos AND o.step = z.step AND o.house_id = h.house_id)
        SELECT window_s, t, seq, step, house_id, n_out, n_plugs, round(pct, 6) AS pct FROM (SELECT *, lag(pct, 1, 0.0) OVER (PARTITION BY window_s, house_id ORDER BY pos, step) AS before FROM x) WHERE pct <> before"""


def global_median(window: int, stat: str = "median(load)") -> str:
    return f"g AS (SELECT DISTINCT t, {stat} OVER (ORDER BY t RANGE BETWEEN {window - 1} PRECEDING AND CURRENT ROW) AS g FROM r)"


def plug_medians(window: int, more: str = "") -> str:
    """Median of each plug at each second with readings, from the plug's readings in the window."""
    return f"""p AS (SELECT i.t, r.house_id, r.plug_id{more}, median(r.load) AS m FROM (SELECT DISTINCT t FROM r) i JOIN r ON r.t BETWEEN i.t - {window - 1} AND i.t GROUP BY ALL)"""


def shares(window: int, stat: str = "median(load)", of: str | None = None, source: str = READINGS, slice_: str = "") -> str:
    g = of or global_median(window, stat)
    return f"""WITH {source}, {plug_medians(window)}, {g}, o AS (SELECT p.t, house_id, count(*) FILTER (WHERE m > g) AS n_out, count(*) AS n_plugs FROM p JOIN g ON g.t = p.t GROUP BY ALL){slice_}"""


def changes(window: int, source: str = READINGS) -> str:
    return f"""{shares(window, source=source)}, every AS (SELECT i.t, h.house_id, coalesce(n_out, 0) AS n_out, coalesce(n_plugs, 0) AS n_plugs, CASE WHEN coalesce(n_plugs, 0) = 0 THEN 0.0::DOUBLE ELSE 100.0::DOUBLE * n_out / n_plugs END AS pct
            FROM (SELECT DISTINCT t FROM r) i CROSS JOIN (SELECT DISTINCT house_id FROM r) h LEFT JOIN o ON o.t = i.t AND o.house_id = h.house_id)
        SELECT {window} AS window_s, t, house_id, n_out, n_plugs, round(pct, 6) AS pct FROM (SELECT *, lag(pct, 1, 0.0) OVER (PARTITION BY house_id ORDER BY t) AS before FROM every) WHERE pct <> before"""
