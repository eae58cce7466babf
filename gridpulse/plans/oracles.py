"""DuckDB SQL for the smart-meter queries, formulated apart from the engine.

Filters are recursions, histories self-joins, global medians joins of live
intervals, and shares full comparisons of every plug at every tick.
"""

from __future__ import annotations

from gridpulse.model import DAY, FP, HOUR, KWH, SECOND

H6 = 6 * HOUR

E = """e AS (
  SELECT event_id, epoch_us(ts) AS t_us, user_id AS plug_key, (user_id // 5)::INT AS house_id, ((user_id % 5) // 3)::INT AS household_id,
         ((user_id % 5) % 3)::INT AS plug_id, round(value * 100)::BIGINT AS v FROM events)"""

WORK = f"""hold AS (
  SELECT *, coalesce(lag(v) OVER p * (t_us - lag(t_us) OVER p), 0)::HUGEINT AS step FROM e WINDOW p AS (PARTITION BY plug_key ORDER BY t_us, event_id)),
work AS (
  SELECT event_id, t_us, plug_key, house_id, (sum(step) OVER (PARTITION BY plug_key ORDER BY t_us, event_id ROWS UNBOUNDED PRECEDING) // {KWH})::BIGINT AS work FROM hold)"""

DUP = f"""dup AS (
  SELECT event_id * 3 AS event_id, t_us, plug_key, house_id, v, event_id AS origin FROM e
  UNION ALL SELECT event_id * 3 + 1, t_us, plug_key, house_id, v, event_id FROM e WHERE event_id % 10 = 0
  UNION ALL SELECT event_id * 3 + 2, t_us - {SECOND}, plug_key, house_id, v, event_id FROM e WHERE event_id % 25 = 0)"""

LINES = """l AS (
  SELECT l_suppkey AS plug_key, s_nationkey AS house_id, epoch_us(l_shipdate) AS t_us, round(l_quantity * 100)::BIGINT AS v,
         l_orderkey, l_linenumber, l_partkey, l_extendedprice, l_quantity, l_discount, l_tax
  FROM lineitem JOIN supplier ON s_suppkey = l_suppkey)"""


def sql(*parts: str, final: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(parts) + "\n" + final


def shed(theta: str = "500", source: str = "e", name: str = "shed", op: str = ">=") -> str:
    """The readings kept, by a recursion over each plug's readings; ``theta`` may name a column."""
    return f"""{name}_n AS (SELECT *, row_number() OVER (PARTITION BY plug_key ORDER BY t_us, event_id) AS rn FROM {source}),
{name}_r AS (
  SELECT plug_key, rn, v AS ref, true AS kept FROM {name}_n WHERE rn = 1
  UNION ALL
  SELECT n.plug_key, n.rn, CASE WHEN abs(n.v - r.ref) {op} {theta} THEN n.v ELSE r.ref END, abs(n.v - r.ref) {op} {theta}
  FROM {name}_r r JOIN {name}_n n ON n.plug_key = r.plug_key AND n.rn = r.rn + 1),
{name} AS (SELECT n.* EXCLUDE (rn) FROM {name}_n n JOIN {name}_r r USING (plug_key, rn) WHERE kept)"""


LADDER = "lad AS (SELECT unnest([1, 2, 4, 8, 12])::INT AS size)"
LADDER_L = "lad AS (SELECT unnest([1, 2, 4, 7, 14])::INT AS size)"


def slices(source: str = "e", unit: int = HOUR, name: str = "s") -> str:
    return f"{name} AS (SELECT house_id, plug_key, t_us // {unit} AS slice_id, count(*) AS n_load, sum(v)::BIGINT AS sum_v, (sum(v) * 1000 // count(*))::BIGINT AS avg_fp FROM {source} GROUP BY ALL)"


def windows(level: str = "plug", source: str = "s", name: str = "w", sizes: str = "lad") -> str:
    """Windows of every size; houses add up the averages of their plugs slice by slice."""
    base = (
        f"SELECT 'plug' AS level, plug_key::BIGINT AS key, slice_id, avg_fp FROM {source}"
        if level == "plug"
        else f"SELECT 'house' AS level, house_id::BIGINT AS key, slice_id, sum(avg_fp)::BIGINT AS avg_fp FROM {source} GROUP BY ALL"
    )
    return f"""{name} AS (
  SELECT level, key, size, slice_id // size AS win_id, (sum(avg_fp) // count(*))::BIGINT AS avg_fp, count(*) AS n_slices
  FROM ({base}), {sizes} GROUP BY ALL)"""


def forecast(name: str = "f", source: str = "w", period: int = 24, mixed: str | None = None, still_open: bool = False) -> str:
    """History by a self-join of every window with all earlier days of its target's slot, itself aside if it is ``still_open``."""
    mixed = mixed or f"(2 * a.avg_fp + median2) / {4.0 * FP}"
    return f"""{name}_h AS (
  SELECT a.level, a.key, a.size, a.win_id, a.avg_fp, (2 * quantile_cont(b.avg_fp, 0.5))::BIGINT AS median2, count(b.avg_fp) AS n_hist
  FROM {source} a LEFT JOIN {source} b
    ON b.level = a.level AND b.key = a.key AND b.size = a.size
   AND b.win_id % ({period} // a.size) = (a.win_id + 2) % ({period} // a.size) AND b.win_id // ({period} // a.size) < (a.win_id + 2) // ({period} // a.size){" AND b.win_id < a.win_id" if still_open else ""}
  GROUP BY ALL),
{name} AS (
  SELECT level, key, size, win_id, win_id + 2 AS target_win_id, avg_fp AS cur_fp, median2, n_hist,
         CASE WHEN n_hist > 0 THEN {mixed} ELSE avg_fp / {float(FP)} END AS forecast
  FROM {name}_h a)"""


WINDOWS = f"win AS (SELECT * FROM (VALUES ('short', {DAY}), ('long', {7 * DAY})) t(win, w))"
WINDOWS_L = f"win AS (SELECT * FROM (VALUES ('short', {28 * DAY}), ('long', {91 * DAY})) t(win, w))"


def live(eviction: str = "event_time", source: str = "e", name: str = "live") -> str:
    leave = "x.t_us + w" if eviction == "event_time" else f"(SELECT min(y.t_us) FROM {source} y WHERE y.plug_key = x.plug_key AND y.t_us >= x.t_us + w)"
    return f"{name} AS (SELECT {'x.event_id, ' if source == 'e' else ''}x.plug_key, x.house_id, x.v, win, x.t_us AS enter_us, {leave} AS leave_us FROM {source} x, win)"


def ticks(source: str = "e", hb: int = H6) -> str:
    return f"tick AS (SELECT unnest(range((SELECT min(t_us) // {hb} FROM {source}), (SELECT max(t_us) // {hb} + 1 FROM {source})))::BIGINT AS tick)"


def at_ticks(hb: int = H6) -> str:
    """Live readings at each tick."""
    return f"lt AS (SELECT win, tick, plug_key, house_id, v FROM tick JOIN live ON enter_us <= tick * {hb} AND (leave_us IS NULL OR leave_us > tick * {hb}))"


GLOBAL = "g AS (SELECT win, tick, (2 * quantile_cont(v, 0.5))::BIGINT AS median2, count(*) AS n_live FROM lt GROUP BY ALL)"
PLUGS = "pm AS (SELECT win, tick, house_id, plug_key, (2 * quantile_cont(v, 0.5))::BIGINT AS own2 FROM lt GROUP BY ALL)"
SHARES = "sh AS (SELECT win, tick, house_id, count(*) FILTER (own2 > median2)::BIGINT AS n_above, count(*)::BIGINT AS n_plugs FROM pm JOIN g USING (win, tick) GROUP BY ALL)"

GAP = f"gap AS (SELECT * FROM e WHERE NOT (plug_key % 3 = 0 AND t_us // {DAY} - 19723 + 1 IN (6, 7, 20)))"

#: Every slice of a plug from its first to its last, with what is known of it: the dense grid that the engine never builds.
GRID = f"""cell AS (
  SELECT plug_key, slice_id, count(v) AS n_load, sum(v) AS sum_v, arg_min(work, t_us) FILTER (work IS NOT NULL) AS first_work, arg_max(work, t_us) FILTER (work IS NOT NULL) AS last_work,
         min(t_us) FILTER (work IS NOT NULL) AS first_us, max(t_us) FILTER (work IS NOT NULL) AS last_us
  FROM (SELECT plug_key, t_us // {HOUR} AS slice_id, t_us, v, NULL::BIGINT AS work FROM gap UNION ALL SELECT plug_key, t_us // {HOUR}, t_us, NULL, work FROM work) GROUP BY ALL),
ends AS (SELECT plug_key, min(slice_id) AS a, max(slice_id) AS b FROM cell GROUP BY ALL),
grid AS (
  SELECT d.plug_key, d.slice_id, coalesce(n_load, 0) AS n_load, sum_v, first_work, last_work, first_us, last_us
  FROM (SELECT plug_key, unnest(range(a, b + 1)) AS slice_id FROM ends) d LEFT JOIN cell USING (plug_key, slice_id)),
isl AS (SELECT *, count(*) FILTER (n_load > 0) OVER (PARTITION BY plug_key ORDER BY slice_id) AS grp FROM grid),
run AS (SELECT plug_key, grp, min(slice_id) AS run_start, max(slice_id) AS run_end, count(*) AS n_slices FROM isl WHERE n_load = 0 GROUP BY ALL)"""


def corrected(basis: str) -> str:
    """Corrections looked up on the dense grid."""
    f = "(SELECT min(x.slice_id) FROM isl x WHERE x.plug_key = r.plug_key AND x.slice_id BETWEEN run_start AND t - 1 AND x.first_work IS NOT NULL)" if basis == "slice_start" else "NULL"
    return f"""trig AS (
  SELECT r.*, (SELECT max(x.slice_id) FROM isl x WHERE x.plug_key = r.plug_key AND x.slice_id BETWEEN run_start + 1 AND run_end + 1 AND x.first_work IS NOT NULL) AS t FROM run r),
base AS (
  SELECT r.*, {f} AS f, (SELECT max(x.slice_id) FROM isl x WHERE x.plug_key = r.plug_key AND x.slice_id < run_start AND x.first_work IS NOT NULL) AS z FROM trig r WHERE t IS NOT NULL),
fix AS (
  SELECT b.plug_key, run_start, t - 1 AS upto, wt.first_us AS seen,
         CASE WHEN f IS NOT NULL THEN ((wt.first_work - wf.first_work)::HUGEINT * 360000000000 // ((t - f) * 3600))::BIGINT
              WHEN z IS NOT NULL THEN ((wt.first_work - wz.last_work)::HUGEINT * 360000000000 * {SECOND} // (wt.first_us - wz.last_us))::BIGINT END AS avg_fp
  FROM base b JOIN isl wt ON wt.plug_key = b.plug_key AND wt.slice_id = t
  LEFT JOIN isl wf ON wf.plug_key = b.plug_key AND wf.slice_id = f LEFT JOIN isl wz ON wz.plug_key = b.plug_key AND wz.slice_id = z),
cs AS (
  SELECT plug_key, slice_id, (sum_v * 1000 // n_load)::BIGINT AS avg_fp, false AS corrected, (slice_id + 1) * {HOUR} AS seen FROM isl WHERE n_load > 0
  UNION ALL SELECT plug_key, unnest(range(run_start, upto + 1)), avg_fp, true, seen FROM fix WHERE avg_fp IS NOT NULL)"""


FORECASTS = "SELECT level, key, size, win_id, target_win_id, cur_fp, coalesce(median2, -1) AS median2, n_hist, forecast FROM f"


def _error(level: str, theta: int) -> str:
    n = f"t{theta}"
    return ",\n".join([shed(str(theta), "d4", n), slices(n, name=f"s{n}"), windows(level, f"s{n}", f"w{n}"), forecast(f"f{n}", f"w{n}"), f"""err{n} AS (
  SELECT {theta} AS theta, size, win_id, abs((CASE WHEN a.n_hist > 0 THEN 2 * a.cur_fp + a.median2 ELSE 4 * a.cur_fp END) - (CASE WHEN b.n_hist > 0 THEN 2 * b.cur_fp + b.median2 ELSE 4 * b.cur_fp END)) AS err4
  FROM f a LEFT JOIN f{n} b USING (level, key, size, win_id))"""])


def shed_error(level: str, thetas: tuple[int, ...], final: str, days: bool = True) -> str:
    d4 = f"d4 AS (SELECT * FROM e WHERE t_us < {(19723 + 4) * DAY})" if days else "d4 AS (SELECT * FROM e)"
    parts = [E, LADDER, d4, slices("d4"), windows(level), forecast(), *[_error(level, t) for t in thetas], "err AS (" + " UNION ALL ".join(f"SELECT * FROM errt{t}" for t in thetas) + ")"]
    return sql(*parts, final=final, recursive=True)


def p(q: float) -> str:
    return f"round(1000 * quantile_cont(err4, {q}))::BIGINT AS p{int(100 * q)}"


THETAS = (0, 500, 1000, 2000, 5000)
LOST = "count(*) AS n_windows, count(*) FILTER (err4 IS NULL) AS n_lost"


def bins(level: str, days: bool = True) -> str:
    percentiles = ", ".join(f"coalesce(round(1000 * quantile_cont(err4, {q})), -1)::BIGINT AS p{int(100 * q)}" for q in (0.1, 0.5, 0.9))
    return shed_error(level, THETAS, f"SELECT theta, win_id // 6 AS bin, {percentiles}, {LOST} FROM err WHERE size = 1 GROUP BY ALL", days)


#: What arrivals leave live, and when the values in a plug's window change.
CHANGES = [
    live("arrival"),
    "d AS (SELECT plug_key, win, t, v, sum(s) AS s FROM (SELECT plug_key, win, enter_us AS t, v, 1 AS s FROM live UNION ALL SELECT plug_key, win, leave_us, v, -1 FROM live WHERE leave_us IS NOT NULL) GROUP BY ALL)",
]
AT_MOMENTS = "g AS (SELECT win, m.t_us, (2 * quantile_cont(v, 0.5))::BIGINT AS median2, count(*) AS n_live FROM m JOIN live USING (win) WHERE enter_us <= m.t_us AND (leave_us IS NULL OR leave_us > m.t_us) GROUP BY ALL)"

#: Every house at every reading of any plug, and the shares that differ from the one before.
ON_UPDATE = sql(
    E,
    WINDOWS,
    live("arrival"),
    "m AS (SELECT DISTINCT win, t_us FROM e, win)",
    AT_MOMENTS,
    "pm AS (SELECT x.plug_key, x.house_id, win, x.t_us, (2 * quantile_cont(l.v, 0.5))::BIGINT AS own2 FROM e x JOIN live l ON l.plug_key = x.plug_key AND enter_us <= x.t_us AND (leave_us IS NULL OR leave_us > x.t_us) GROUP BY ALL)",
    "ask AS (SELECT g.win, g.t_us, g.median2, plug_key FROM g, (SELECT DISTINCT plug_key FROM e))",
    "st AS (SELECT a.win, a.t_us, a.median2, p.house_id, p.own2 FROM ask a ASOF JOIN pm p ON p.plug_key = a.plug_key AND p.win = a.win AND p.t_us <= a.t_us)",
    "sh AS (SELECT win, t_us, house_id, count(*) FILTER (own2 > median2)::BIGINT AS n_above, count(*)::BIGINT AS n_plugs FROM st GROUP BY ALL)",
    final="SELECT win, t_us, house_id, n_above, n_plugs FROM sh QUALIFY n_above / n_plugs IS DISTINCT FROM lag(n_above / n_plugs) OVER (PARTITION BY win, house_id ORDER BY t_us)",
)

#: Slices of both levels, each with the moment from which it can be seen.
SEEN = "csl AS (SELECT 'plug' AS level, plug_key::BIGINT AS key, slice_id, avg_fp, seen FROM cs UNION ALL SELECT 'house', (plug_key // 5)::BIGINT, slice_id, avg_fp, seen FROM cs)"


def causal() -> str:
    """Each window at its close, and each earlier window as it looks at that moment."""
    return sql(
        E, WORK, GAP, GRID, corrected("slice_start"), LADDER, SEEN,
        f"pr AS (SELECT level, key, size, slice_id // size AS win, (slice_id // size + 1) * size * {HOUR} AS tau, (sum(avg_fp) // count(DISTINCT slice_id))::BIGINT AS cur FROM csl, lad WHERE seen <= (slice_id // size + 1) * size * {HOUR} GROUP BY ALL)",
        """hv AS (SELECT p.level, p.key, p.size, p.win, c.slice_id // p.size AS hw, (sum(c.avg_fp) // count(DISTINCT c.slice_id))::BIGINT AS x FROM pr p JOIN csl c ON c.level = p.level AND c.key = p.key AND c.seen <= p.tau
  AND (c.slice_id // p.size) % (24 // p.size) = (p.win + 2) % (24 // p.size) AND (c.slice_id // p.size) // (24 // p.size) < (p.win + 2) // (24 // p.size) GROUP BY ALL)""",
        "h AS (SELECT level, key, size, win, (2 * quantile_cont(x, 0.5))::BIGINT AS median2, count(*) AS n_hist FROM hv GROUP BY ALL)",
        final=f"""SELECT level, key, size, win AS win_id, win + 2 AS target_win_id, cur AS cur_fp, coalesce(median2, -1) AS median2, coalesce(n_hist, 0) AS n_hist,
  CASE WHEN n_hist > 0 THEN (2 * cur + median2) / {4.0 * FP} ELSE cur / {float(FP)} END AS forecast, tau AS visible_from_us FROM pr LEFT JOIN h USING (level, key, size, win)""",
    )


_FIRST_TICKS = f"""SELECT win, tick * {H6} AS tick_us"""

ORACLES: dict[str, str] = {
    "measurement_view": sql(E, final="SELECT event_id, t_us, house_id, household_id, plug_id, plug_key, v FROM e"),
    "plug_index_bijection": sql(E, final="SELECT DISTINCT plug_key, house_id, household_id, plug_id FROM e"),
    "work_counter": sql(E, WORK, final="SELECT plug_key, t_us, work FROM work"),
    "stale_removed": sql(E, DUP, final="SELECT plug_key, event_id FROM dup a WHERE NOT EXISTS (SELECT 1 FROM dup b WHERE b.plug_key = a.plug_key AND b.event_id < a.event_id AND b.t_us >= a.t_us)"),
    "same_stamp_removed": sql(LINES, final="SELECT plug_key, t_us, v FROM l QUALIFY row_number() OVER (PARTITION BY plug_key, t_us ORDER BY l_orderkey, l_linenumber, l_partkey, l_extendedprice, l_quantity, l_discount, l_tax) = 1"),
    **{f"shed_{w}w": sql(E, shed(str(100 * w)), final="SELECT event_id, plug_key, t_us, v FROM shed", recursive=True) for w in (5, 10, 20, 50)},
    "shed_5w_gt": sql(E, shed("500", op=">"), final="SELECT event_id, plug_key, t_us, v FROM shed", recursive=True),
    "shed_5w_lag": sql(E, final="SELECT event_id, plug_key, t_us, v FROM e QUALIFY coalesce(abs(v - lag(v) OVER (PARTITION BY plug_key ORDER BY t_us, event_id)), 500) >= 500"),
    "shed_per_plug_theta": sql(E, "et AS (SELECT *, 300 + 100 * (plug_key % 8) AS theta FROM e)", shed("n.theta", "et"), final="SELECT event_id, plug_key, t_us, v, theta FROM shed", recursive=True),
    "shed_ratio_by_house": sql(E, shed(), final="SELECT house_id, (SELECT count(*) FROM e WHERE e.house_id = s.house_id) AS n_in, count(*) AS n_out FROM shed s GROUP BY house_id", recursive=True),
    "work_follow": sql(E, WORK, shed(), final="SELECT event_id, plug_key, t_us, work FROM work w WHERE EXISTS (SELECT 1 FROM shed s WHERE s.plug_key = w.plug_key AND s.t_us = w.t_us)", recursive=True),
    "heartbeat_grid": sql(E, final=f"SELECT t_us // {H6} AS seq, min(t_us) AS hb_us FROM e GROUP BY 1"),
    "heartbeat_chain": sql(E, f"c AS (SELECT 0::BIGINT AS seq, min(t_us) AS hb_us FROM e UNION ALL SELECT seq + 1, (SELECT min(t_us) FROM e WHERE t_us > hb_us + {H6}) FROM c WHERE (SELECT max(t_us) FROM e) > hb_us + {H6})", final="SELECT seq, hb_us FROM c", recursive=True),
    "heartbeat_fixed": sql(
        E,
        f"c AS (SELECT -1::BIGINT AS seq, min(t_us) AS mark, min(t_us) AS hb_us FROM e UNION ALL SELECT seq + 1, mark + {H6}, (SELECT min(t_us) FROM e WHERE t_us > mark + {H6} AND t_us > hb_us) FROM c WHERE EXISTS (SELECT 1 FROM e WHERE t_us > mark + {H6} AND t_us > hb_us))",
        final="SELECT seq, hb_us FROM c WHERE seq >= 0",
        recursive=True,
    ),
    "heartbeat_by_house": sql(
        E,
        f"c AS (SELECT house_id, 0::BIGINT AS seq, min(t_us) AS hb_us FROM e GROUP BY house_id UNION ALL SELECT c.house_id, seq + 1, min(e.t_us) FROM c JOIN e ON e.house_id = c.house_id AND e.t_us > hb_us + {H6} GROUP BY c.house_id, seq)",
        final="SELECT house_id, seq, hb_us FROM c",
        recursive=True,
    ),
    "filter_pipeline": sql(
        E,
        WORK,
        DUP,
        "dw AS (SELECT d.event_id, d.t_us, d.plug_key, w.work AS v FROM dup d JOIN work w ON w.event_id = d.origin)",
        "fl AS (SELECT * FROM dup a WHERE NOT EXISTS (SELECT 1 FROM dup b WHERE b.plug_key = a.plug_key AND b.event_id < a.event_id AND b.t_us >= a.t_us))",
        "fw AS (SELECT * FROM dw a WHERE NOT EXISTS (SELECT 1 FROM dw b WHERE b.plug_key = a.plug_key AND b.event_id < a.event_id AND b.t_us >= a.t_us))",
        shed("500", "fl"),
        final="SELECT event_id, 'load' AS kind, v FROM shed UNION ALL SELECT event_id, 'work', v FROM fw WHERE EXISTS (SELECT 1 FROM shed s WHERE s.plug_key = fw.plug_key AND s.t_us = fw.t_us)",
        recursive=True,
    ),
    "filter_heartbeats": sql(
        E,
        DUP,
        "fl AS (SELECT * FROM dup a WHERE NOT EXISTS (SELECT 1 FROM dup b WHERE b.plug_key = a.plug_key AND b.event_id < a.event_id AND b.t_us >= a.t_us))",
        final=f"SELECT t_us // {H6} AS seq, min(t_us) AS hb_us FROM fl GROUP BY 1",
    ),
    "slice_stats": sql(
        E,
        WORK,
        slices(),
        f"k AS (SELECT plug_key, t_us // {HOUR} AS slice_id, arg_min(work, t_us) AS first_work, arg_max(work, t_us) AS last_work FROM work GROUP BY ALL)",
        final="SELECT plug_key, slice_id, n_load, sum_v, avg_fp, first_work, last_work FROM s JOIN k USING (plug_key, slice_id)",
    ),
    "window_ladder": sql(E, slices(), final=" UNION ALL ".join(f"SELECT plug_key, {n}::INT AS size, slice_id // {n} AS win_id, (sum(avg_fp) // count(*))::BIGINT AS avg_fp, count(*) AS n_slices FROM s GROUP BY ALL" for n in (1, 2, 4, 8, 12))),
    "window_ladder_weighted": sql(E, final=" UNION ALL ".join(f"SELECT plug_key, {n}::INT AS size, t_us // {n * HOUR} AS win_id, (sum(v) * 1000 // count(*))::BIGINT AS avg_fp, count(DISTINCT t_us // {HOUR}) AS n_slices FROM e GROUP BY ALL" for n in (1, 2, 4, 8, 12))),
    "house_slices": sql(E, slices(), final="SELECT house_id, slice_id, sum(avg_fp)::BIGINT AS load_fp, count(*) AS n_plugs FROM s GROUP BY ALL"),
    "house_slices_mean": sql(E, final=f"SELECT house_id, t_us // {HOUR} AS slice_id, (sum(v) * 1000 // count(*))::BIGINT AS load_fp, count(DISTINCT plug_key) AS n_plugs FROM e GROUP BY ALL"),
    "history_running": sql(E, LADDER, slices(), windows(), forecast(), final="SELECT key AS plug_key, size, win_id, coalesce(median2, -1) AS median2, n_hist FROM f"),
    "history_10_days": sql(
        E, LADDER, slices(), windows(),
        """h AS (SELECT a.key, a.size, a.win_id, (2 * quantile_cont(b.avg_fp, 0.5))::BIGINT AS median2, count(b.avg_fp) AS n_hist FROM w a LEFT JOIN w b ON b.key = a.key AND b.size = a.size AND b.win_id % (24 // a.size) = (a.win_id + 2) % (24 // a.size)
  AND (a.win_id + 2) // (24 // a.size) - b.win_id // (24 // a.size) BETWEEN 1 AND 10 GROUP BY ALL)""",
        final="SELECT key AS plug_key, size, win_id, coalesce(median2, -1) AS median2, n_hist FROM h",
    ),
    "forecast_no_cold_start": sql(E, LADDER, slices(), windows(), forecast(), final=FORECASTS + " WHERE n_hist > 0"),
    "history_median": sql(E, LADDER, slices(), windows(), forecast(), final="SELECT key AS plug_key, size, win_id, coalesce(median2, -1) AS median2, n_hist FROM f"),
    "history_selfjoin": sql(
        E,
        LADDER,
        slices(),
        windows(),
        """r AS (
  SELECT key, size, win_id AS probe, (win_id + 2) % (24 // size) AS slot, (win_id + 2) // (24 // size) AS day, NULL::BIGINT AS val FROM w
  UNION ALL SELECT key, size, NULL, win_id % (24 // size), win_id // (24 // size), avg_fp FROM w),
h AS (SELECT *, (2 * quantile_cont(val, 0.5) OVER q)::BIGINT AS median2, count(val) OVER q AS n_hist FROM r WINDOW q AS (PARTITION BY key, size, slot ORDER BY day RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))""",
        final="SELECT key AS plug_key, size, probe AS win_id, coalesce(median2, -1) AS median2, n_hist FROM h WHERE probe IS NOT NULL",
    ),
    "forecast_plug_1": sql(E, "lad AS (SELECT 1::INT AS size)", slices(), windows(), forecast(), final=FORECASTS),
    "forecast_plug_all": sql(E, LADDER, slices(), windows(), forecast(), final=FORECASTS),
    "sql_forecast_view": sql(E, "lad AS (SELECT 1::INT AS size)", slices(), windows(), forecast(), final=FORECASTS),
    "forecast_house_all": sql(E, LADDER, slices(), windows("house"), forecast(), final=FORECASTS),
    "forecast_persistence": sql(E, LADDER, slices(), windows(), forecast(mixed=f"a.avg_fp / {float(FP)}"), final=FORECASTS),
    "forecast_history_only": sql(E, LADDER, slices(), windows(), forecast(mixed=f"(median2 / 2.0) / {float(FP)}"), final=FORECASTS),
    "forecast_after_shed": sql(E, "lad AS (SELECT 1::INT AS size)", shed(), slices("shed"), windows(), forecast(), final=FORECASTS, recursive=True),
    "forecast_suppliers": sql(LINES, LADDER_L, slices("l", DAY), windows(), forecast(period=364), final=FORECASTS),
    "forecast_heartbeat": sql(
        E,
        LADDER,
        slices(),
        windows(),
        forecast(still_open=True),
        f"hb AS (SELECT min(t_us) AS hb FROM e GROUP BY t_us // {H6})",
        f"""o AS (
  SELECT plug_key, size, hb, hb // (size * {HOUR}) AS win_id, (sum(v) * 1000 // count(*))::BIGINT AS cur_fp
  FROM hb, lad, e WHERE t_us <= hb AND t_us >= hb // (size * {HOUR}) * (size * {HOUR}) GROUP BY ALL)""",
        final=f"""SELECT hb AS issued_us, level, key, o.size, o.win_id, o.win_id + 2 AS target_win_id, o.cur_fp, coalesce(f.median2, -1) AS median2, f.n_hist,
       CASE WHEN f.n_hist > 0 THEN (2 * o.cur_fp + f.median2) / {4.0 * FP} ELSE o.cur_fp / {float(FP)} END AS forecast
FROM o JOIN f ON f.key = o.plug_key AND f.size = o.size AND f.win_id = o.win_id""",
    ),
    "forecast_heartbeat_both": sql(
        E,
        LADDER,
        slices(),
        windows(),
        forecast(still_open=True),
        windows("house", name="wh"),
        forecast("fh", "wh", still_open=True),
        f"hb AS (SELECT min(t_us) AS hb FROM e GROUP BY t_us // {H6})",
        f"""o AS (
  SELECT plug_key, house_id, size, hb, hb // (size * {HOUR}) AS win_id, (sum(v) * 1000 // count(*))::BIGINT AS cur_fp
  FROM hb, lad, e WHERE t_us <= hb AND t_us >= hb // (size * {HOUR}) * (size * {HOUR}) GROUP BY ALL)""",
        "ob AS (SELECT 'plug' AS level, plug_key::BIGINT AS key, size, hb, win_id, cur_fp FROM o UNION ALL SELECT 'house', house_id::BIGINT, size, hb, win_id, sum(cur_fp)::BIGINT FROM o GROUP BY ALL)",
        "fb AS (SELECT * FROM f UNION ALL SELECT * FROM fh)",
        final=f"""SELECT hb AS issued_us, level, key, size, win_id, win_id + 2 AS target_win_id, ob.cur_fp, coalesce(fb.median2, -1) AS median2, fb.n_hist,
       CASE WHEN fb.n_hist > 0 THEN (2 * ob.cur_fp + fb.median2) / {4.0 * FP} ELSE ob.cur_fp / {float(FP)} END AS forecast
FROM ob JOIN fb USING (level, key, size, win_id)""",
    ),
    "correction_thresholds": sql(E, final=f"SELECT plug_key, count(*) AS n_load, greatest(1, floor(count(*)::HUGEINT * {12 * HOUR * 500} / (max(t_us) - min(t_us)) / 1000)::BIGINT) AS threshold FROM e GROUP BY plug_key HAVING max(t_us) > min(t_us)"),
    "forecast_corrected_all": sql(
        E, WORK, GAP, GRID, corrected("slice_start"), LADDER, "csh AS (SELECT *, (plug_key // 5)::INT AS house_id FROM cs)", windows(source="csh"), windows("house", "csh", "wh"), forecast(), forecast("fh", "wh"),
        final=FORECASTS + " UNION ALL " + FORECASTS.replace("FROM f", "FROM fh"),
    ),
    "forecast_causal_all": causal(),
    "short_runs": sql(E, WORK, GAP, GRID, final="SELECT plug_key, run_start, run_end, n_slices FROM run r WHERE EXISTS (SELECT 1 FROM isl x WHERE x.plug_key = r.plug_key AND x.slice_id = run_end + 1 AND x.n_load > 0)"),
    "corrected_slices": sql(E, WORK, GAP, GRID, corrected("slice_start"), final="SELECT plug_key, slice_id, avg_fp, corrected FROM cs"),
    "corrected_slices_bracket": sql(E, WORK, GAP, GRID, corrected("bracket"), final="SELECT plug_key, slice_id, avg_fp, corrected FROM cs"),
    "forecast_corrected": sql(E, WORK, GAP, GRID, corrected("slice_start"), "w AS (SELECT 'plug' AS level, plug_key AS key, 1::INT AS size, slice_id AS win_id, avg_fp FROM cs)", forecast(), final=FORECASTS),
    "forecast_causal": sql(
        E,
        WORK,
        GAP,
        GRID,
        corrected("slice_start"),
        """h AS (
  SELECT a.plug_key, a.slice_id, a.avg_fp, a.seen, (2 * quantile_cont(b.avg_fp, 0.5))::BIGINT AS median2, count(b.avg_fp) AS n_hist
  FROM cs a LEFT JOIN cs b ON b.plug_key = a.plug_key AND (a.slice_id + 2 - b.slice_id) % 24 = 0 AND b.slice_id // 24 < (a.slice_id + 2) // 24 AND b.seen <= a.seen
  WHERE NOT a.corrected GROUP BY ALL)""",
        final=f"""SELECT 'plug' AS level, plug_key AS key, 1::INT AS size, slice_id AS win_id, slice_id + 2 AS target_win_id, avg_fp AS cur_fp, coalesce(median2, -1) AS median2, n_hist,
  CASE WHEN n_hist > 0 THEN (2 * avg_fp + median2) / {4.0 * FP} ELSE avg_fp / {float(FP)} END AS forecast, seen AS visible_from_us FROM h""",
    ),
    "evict_time_event": sql(E, WINDOWS, live(), final="SELECT event_id, win, enter_us, leave_us FROM live"),
    "evict_time_arrival": sql(E, WINDOWS, live("arrival"), final="SELECT event_id, win, enter_us, coalesce(leave_us, -1) AS leave_us FROM live"),
    **{
        k: sql(E, WINDOWS, live(ev), final="SELECT x.plug_key, win, x.t_us, (2 * quantile_cont(l.v, 0.5))::BIGINT AS median2, count(*) AS n_live FROM e x JOIN live l ON l.plug_key = x.plug_key AND enter_us <= x.t_us AND (leave_us IS NULL OR leave_us > x.t_us) GROUP BY ALL")
        for k, ev in (("plug_median", "event_time"), ("plug_median_resorted", "event_time"), ("plug_median_arrival", "arrival"), ("plug_median_indexed", "event_time"), ("udaf_indexed_median", "event_time"))
    },
    "plug_updates": sql(
        E,
        WINDOWS,
        live("arrival"),
        "m AS (SELECT x.plug_key, win, x.t_us, (2 * quantile_cont(l.v, 0.5))::BIGINT AS median2 FROM e x JOIN live l ON l.plug_key = x.plug_key AND enter_us <= x.t_us AND (leave_us IS NULL OR leave_us > x.t_us) GROUP BY ALL)",
        "d AS (SELECT plug_key, win, t, v, sum(s) AS s FROM (SELECT plug_key, win, enter_us AS t, v, 1 AS s FROM live UNION ALL SELECT plug_key, win, leave_us, v, -1 FROM live WHERE leave_us IS NOT NULL) GROUP BY ALL)",
        "n AS (SELECT plug_key, win, t AS t_us, coalesce(sum(s) FILTER (s > 0), 0)::BIGINT AS n_entered, coalesce(-sum(s) FILTER (s < 0), 0)::BIGINT AS n_left FROM d GROUP BY ALL)",
        final="SELECT * FROM m JOIN n USING (plug_key, win, t_us) QUALIFY n_entered + n_left > 0 OR median2 IS DISTINCT FROM lag(median2) OVER (PARTITION BY plug_key, win ORDER BY t_us)",
    ),
    "updates_suppressed": sql(
        LINES,
        WINDOWS_L,
        "f AS (SELECT plug_key, house_id, t_us, v FROM l QUALIFY row_number() OVER (PARTITION BY plug_key, t_us ORDER BY l_orderkey, l_linenumber, l_partkey, l_extendedprice, l_quantity, l_discount, l_tax) = 1)",
        "q AS (SELECT plug_key, win, w, t_us, v, lead(t_us) OVER (PARTITION BY plug_key, win ORDER BY t_us) AS nxt, row_number() OVER (PARTITION BY plug_key, win ORDER BY t_us) AS rn FROM f, win)",
        "gone AS (SELECT a.plug_key, a.win, a.v, min(b.t_us) AS t_us FROM q a JOIN q b ON b.plug_key = a.plug_key AND b.win = a.win AND b.t_us >= a.t_us + a.w GROUP BY a.plug_key, a.win, a.v, a.t_us)",
        "d AS (SELECT plug_key, win, t_us, v, sum(s) AS s FROM (SELECT plug_key, win, t_us, v, 1 AS s FROM q UNION ALL SELECT plug_key, win, t_us, v, -1 FROM gone) GROUP BY ALL)",
        final="SELECT win, count(DISTINCT (plug_key, t_us))::BIGINT AS n_all, count(DISTINCT (plug_key, t_us)) FILTER (s <> 0)::BIGINT AS n_sent FROM d GROUP BY win",
    ),
    **{
        k: sql(E, WINDOWS, final="SELECT win, t_us, median2, n_live FROM (SELECT 'short' AS win, t_us, (2 * quantile_cont(v, 0.5) OVER s)::BIGINT AS median2, count(*) OVER s AS n_live FROM e WINDOW s AS (ORDER BY t_us RANGE BETWEEN %d PRECEDING AND CURRENT ROW)) UNION ALL SELECT 'long', t_us, (2 * quantile_cont(v, 0.5) OVER s)::BIGINT, count(*) OVER s FROM e WINDOW s AS (ORDER BY t_us RANGE BETWEEN %d PRECEDING AND CURRENT ROW)" % (DAY - 1, 7 * DAY - 1))
        for k in ("global_median_singleton", "global_median_halo")
    },
    **{
        k: sql(E, WINDOWS, live(ev), ticks(), at_ticks(), GLOBAL, final=f"SELECT win, tick * {H6} AS tick_us, median2, n_live FROM g")
        for k, ev in (("global_median_histogram", "event_time"), ("global_median_arrival", "arrival"))
    },
    "global_median_updates": sql(
        E, WINDOWS, *CHANGES, "m AS (SELECT DISTINCT win, t AS t_us FROM d WHERE s <> 0)", AT_MOMENTS,
        final="SELECT win, t_us, median2, n_live FROM g",
    ),
    "global_median_moments": sql(
        E, WINDOWS, *CHANGES, "m AS (SELECT DISTINCT win, t AS t_us FROM d WHERE s <> 0)", AT_MOMENTS,
        final="SELECT win, t_us, median2, n_live FROM g",
    ),
    "share_on_update": ON_UPDATE,
    "plug_flags": sql(E, WINDOWS, live(), ticks(), at_ticks(), GLOBAL, PLUGS, final=f"SELECT win, tick * {H6} AS tick_us, plug_key, own2 > median2 AS above FROM pm JOIN g USING (win, tick)"),
    **{
        k: sql(E, WINDOWS, live(ev), ticks(), at_ticks(), GLOBAL, PLUGS, SHARES, final=f"SELECT win, tick * {H6} AS tick_us, house_id, n_above, n_plugs FROM sh")
        for k, ev in (("house_share", "event_time"), ("house_share_full", "event_time"), ("house_share_arrival", "arrival"))
    },
    "house_share_registered": sql(E, WINDOWS, live(), ticks(), at_ticks(), GLOBAL, PLUGS, SHARES, final=f"SELECT win, tick * {H6} AS tick_us, house_id, n_above, (SELECT count(DISTINCT plug_key) FROM e WHERE e.house_id = sh.house_id) AS n_plugs FROM sh"),
    "house_share_changes": sql(
        E, WINDOWS, live(), ticks(), at_ticks(), GLOBAL, PLUGS, SHARES,
        final=f"SELECT win, tick * {H6} AS tick_us, house_id, n_above, n_plugs FROM sh QUALIFY n_above / n_plugs IS DISTINCT FROM lag(n_above / n_plugs) OVER (PARTITION BY win, house_id ORDER BY tick)",
    ),
    "recheck_counters": sql(
        E, WINDOWS, live(), ticks(), at_ticks(), GLOBAL,
        "c AS (SELECT win, tick, median2 IS DISTINCT FROM lag(median2) OVER (PARTITION BY win ORDER BY tick) AS turned FROM g)",
        f"mv AS (SELECT DISTINCT win, house_id, -(-x // {H6}) AS tick FROM (SELECT win, house_id, unnest([enter_us, leave_us]) AS x FROM live))".replace(f"-(-x // {H6})", f"(x + {H6 - 1}) // {H6}"),
        final="SELECT win, sum((SELECT count(DISTINCT house_id) FROM e))::BIGINT AS n_full, sum(CASE WHEN turned THEN (SELECT count(DISTINCT house_id) FROM e) ELSE (SELECT count(*) FROM mv WHERE mv.win = c.win AND mv.tick = c.tick) END)::BIGINT AS n_selective FROM c GROUP BY win",
    ),
    "nation_share": sql(
        LINES, WINDOWS_L, live(source="l"), ticks("l", 28 * DAY), at_ticks(28 * DAY), GLOBAL, PLUGS, SHARES,
        final=f"SELECT win, tick * {28 * DAY} AS tick_us, house_id, n_above, n_plugs FROM sh",
    ),
    "activity_profile": sql(E, f"c AS (SELECT t_us // {H6} AS bin, abs(v - lag(v) OVER (PARTITION BY plug_key ORDER BY t_us, event_id)) AS d FROM e)", final="SELECT bin, count(*) AS n FROM c WHERE d > 500 GROUP BY bin"),
    "activity_swing": sql(E, f"c AS (SELECT t_us // {H6} AS bin, abs(v - lag(v) OVER (PARTITION BY plug_key ORDER BY t_us, event_id)) AS d FROM e)", "n AS (SELECT bin, count(*) AS n FROM c WHERE d > 500 GROUP BY bin)", final="SELECT min(n) AS min_n, max(n) AS max_n, max(n)::DOUBLE / min(n) AS max_min_ratio FROM n"),
    "required_rate": sql(E, final=" UNION ALL ".join(f"SELECT {n}::INT AS n_houses, count(*) AS n_readings, count(*) * {float(SECOND)} / (max(t_us) - min(t_us)) AS rate FROM e WHERE house_id < {n}" for n in (10, 20, 40))),
    "shed_error_plug": bins("plug"),
    "shed_error_house": bins("house"),
    "shed_error_plug_all": bins("plug", False),
    "shed_error_house_all": bins("house", False),
    "shed_error_by_size": shed_error("plug", THETAS, f"SELECT size, theta, {p(0.5)}, {p(0.9)}, {LOST} FROM err GROUP BY ALL", days=False),
    "forecast_error": sql(
        E, LADDER, slices(), windows(), forecast(), windows("house", name="wh"), forecast("fh", "wh"), "u AS (SELECT * FROM f UNION ALL SELECT * FROM fh)",
        final=f"SELECT level, size, {p(0.1)}, {p(0.5)}, {p(0.9)} FROM (SELECT a.level, a.size, abs(CASE WHEN a.n_hist > 0 THEN 2 * a.cur_fp + a.median2 ELSE 4 * a.cur_fp END - 4 * b.cur_fp) AS err4 FROM u a JOIN u b ON b.level = a.level AND b.key = a.key AND b.size = a.size AND b.win_id = a.target_win_id) GROUP BY ALL",
    ),
    "state_rows": sql(E, slices(), final="SELECT 'plug' AS level, count(*) AS rows, 8 * count(*) AS bytes_est FROM s UNION ALL SELECT 'house', count(DISTINCT (house_id, slice_id)), 8 * count(DISTINCT (house_id, slice_id)) FROM s"),
}

#: Heartbeats told by plug and by house.
BY_HEARTBEAT = ORACLES["forecast_heartbeat_both"]
