"""Queries on joins, aggregations, windows, sets, scalars and functions that users of the methods need, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridpulse.functions import sqlapi, udfs
from gridpulse.model import DAY, DILATED, HOUR, Profile, cents, loads, micros
from gridpulse.operators import asof, forecast, outlier
from gridpulse.plans.oracles import E, H6, LINES, WINDOWS, live, sql, ticks
from gridpulse.sources import sinks, tables
from gridpulse.streaming import drivers

P = DILATED
_PLUG = ("house_id", "plug_key")


def scan_events(s: SparkSession, d: str) -> DataFrame:
    return tables.events(s, d).select("event_id", "user_id", "event_type", "value").where("value >= 50 and event_type = 'click'")


def scan_lineitem(s: SparkSession, d: str) -> DataFrame:
    return tables.lineitem(s, d).where("l_quantity > 45").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum(cents("l_quantity")).alias("sum_q"))


def readings_by_day(s: SparkSession, d: str) -> DataFrame:
    """Written by day, read back for one day: only that folder is opened."""
    path = drivers.place(s, "by-day")
    rows = loads(s, d).withColumn("day", F.expr(f"t_us div {DAY}"))
    sinks.parquet(rows, path, ("day",))
    return s.read.schema(rows.schema).parquet(path).where("day = 19730").select("event_id", "plug_key", "t_us", "v")


def li_by_house(s: SparkSession, d: str) -> DataFrame:
    lines = tables.lineitem(s, d).select("l_suppkey", cents("l_quantity").alias("q"))
    homes = tables.supplier(s, d).select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    per = lines.join(homes, "l_suppkey").groupBy("s_nationkey").agg(F.count("*").alias("n"), F.sum("q").alias("sum_q"))
    # 25 nations and 5 regions, whatever the scale
    named = per.join(F.broadcast(tables.nation(s, d)), F.col("n_nationkey") == F.col("s_nationkey")).join(F.broadcast(tables.region(s, d)), F.col("r_regionkey") == F.col("n_regionkey"))
    return named.select(F.col("r_name").alias("region"), F.col("n_name").alias("nation"), "n", "sum_q")


def orders_by_house(s: SparkSession, d: str) -> DataFrame:
    homes = tables.customer(s, d).select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("house_id"))
    rows = tables.orders(s, d).select("o_custkey", (micros("o_orderdate") / DAY).cast("bigint").alias("day"), cents("o_totalprice").alias("v"))
    return rows.join(homes, "o_custkey").groupBy("house_id", "day").agg(F.sum("v").alias("load"))


def silent_plugs(s: SparkSession, d: str) -> DataFrame:
    """Registered plugs without a live reading in the short window, at each tick."""
    r = loads(s, d)
    grid = r.agg(F.expr(f"min(t_us) div {H6}").alias("a"), F.expr(f"max(t_us) div {H6}").alias("b")).select(F.explode(F.sequence("a", "b")).alias("tick"))
    all_ = r.select("plug_key").distinct().crossJoin(F.broadcast(grid))  # ticks are bounded by time, not by plugs
    states = outlier.plug_states(r).where("win = 'short' and median2 is not null").select("plug_key", F.explode(F.sequence("k", F.col("until") - 1)).alias("tick"))
    return all_.join(states, ["plug_key", "tick"], "left_anti").select("plug_key", (F.col("tick") * H6).alias("tick_us"))


def plug_median_asof(s: SparkSession, d: str) -> DataFrame:
    found = outlier.medians_at_ticks(loads(s, d)).where("win = 'short'")
    return found.select((F.col("tick") * H6).alias("tick_us"), "plug_key", "median2")


def live_at_tick(s: SparkSession, d: str) -> DataFrame:
    r = loads(s, d)
    grid = r.agg(F.expr(f"min(t_us) div {H6}").alias("a"), F.expr(f"max(t_us) div {H6}").alias("b")).select(F.explode(F.sequence("a", "b")).alias("tick")).select((F.col("tick") * H6).alias("tick_us"))
    spans = outlier.live(r).where("win = 'short'").select("enter_us", "leave_us")
    return asof.in_range(grid, spans, "tick_us", "enter_us", "leave_us", DAY).groupBy("tick_us").agg(F.count("*").alias("n_live"))


def _lines(s: SparkSession, d: str) -> DataFrame:
    homes = tables.supplier(s, d).join(F.broadcast(tables.nation(s, d)), F.col("n_nationkey") == F.col("s_nationkey")).select(F.col("s_suppkey").alias("plug"), F.col("s_nationkey").alias("house"), F.col("n_regionkey").alias("region"))
    return tables.lineitem(s, d).select(F.col("l_suppkey").alias("plug"), cents("l_quantity").alias("v")).join(homes, "plug")


def _graded(kind: str):
    def query(s: SparkSession, d: str) -> DataFrame:
        rows = _lines(s, d)
        if kind == "sets":
            grouped = rows.groupingSets([[F.col("region"), F.col("house")], [F.col("plug")], []], "region", "house", "plug")
        else:
            grouped = getattr(rows, kind)("region", "house", "plug")
        found = grouped.agg(F.sum("v").alias("sum_v"), F.grouping_id().cast("long").alias("gid"))
        return found.fillna(-1, ["region", "house", "plug"])

    return query


def load_pivot(s: SparkSession, d: str) -> DataFrame:
    rows = tables.events(s, d).select(F.expr("cast(user_id div 5 as int)").alias("house_id"), "event_type", cents("value").alias("v"))
    types = ["click", "error", "purchase", "signup", "view"]
    return rows.groupBy("house_id").pivot("event_type", types).agg(F.sum("v")).fillna(0).select("house_id", *types)


def rank_plugs(s: SparkSession, d: str) -> DataFrame:
    per = loads(s, d).groupBy("house_id", "plug_key").agg(F.count("*").alias("n"), F.sum("v").alias("sum_v"))
    by, total = Window.partitionBy("house_id").orderBy("n"), Window.partitionBy("house_id").orderBy("n", "plug_key")
    return per.select("house_id", "plug_key", F.row_number().over(total).alias("rn"), F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("drk"), F.ntile(4).over(total).alias("ntile4"), F.percent_rank().over(by).alias("pr"), F.cume_dist().over(by).alias("cd"))


def top_plugs(s: SparkSession, d: str, k: int = 2) -> DataFrame:
    per = loads(s, d).groupBy("house_id", "plug_key").agg(F.sum("v").alias("sum_v"))
    first = Window.partitionBy("house_id").orderBy(F.desc("sum_v"), "plug_key")
    return per.withColumn("rn", F.row_number().over(first)).where(F.col("rn") <= k)


def top_global(s: SparkSession, d: str) -> DataFrame:
    return loads(s, d).groupBy("plug_key").agg(F.sum("v").alias("sum_v")).orderBy(F.desc("sum_v"), "plug_key").offset(5).limit(10)


def hop_windows(s: SparkSession, d: str) -> DataFrame:
    hops = F.window(F.timestamp_micros("t_us"), "4 hours", "1 hour")
    return loads(s, d).groupBy("plug_key", hops.alias("w")).agg(F.count("*").alias("n"), F.sum("v").alias("sum_v")).select(F.unix_micros("w.start").alias("start_us"), "plug_key", "n", "sum_v")


def plug_sessions(s: SparkSession, d: str) -> DataFrame:
    gap = F.session_window(F.timestamp_micros("t_us"), "6 hours")
    return loads(s, d).groupBy("plug_key", gap.alias("w")).agg(F.count("*").alias("n")).select("plug_key", F.unix_micros("w.start").alias("start_us"), F.unix_micros("w.end").alias("end_us"), "n")


def edge_values(s: SparkSession, d: str) -> DataFrame:
    """First, last, second and next values of each plug's readings."""
    by = Window.partitionBy(*_PLUG).orderBy("t_us", "event_id")
    whole = by.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    rows = loads(s, d).select("event_id", "plug_key", F.first("v").over(whole).alias("first_v"), F.last("v").over(whole).alias("last_v"), F.nth_value("v", 2).over(whole).alias("second_v"), F.lead("v", 1, -1).over(by).alias("next_v"), F.lag("v", 1, -1).over(by).alias("prev_v"))
    return rows.fillna(-1, ["second_v"])


def _hourly(s: SparkSession, d: str) -> DataFrame:
    return forecast.slices(loads(s, d))


def union_levels(s: SparkSession, d: str) -> DataFrame:
    x = _hourly(s, d)
    return x.select(F.lit("plug").alias("level"), "plug_key", "slice_id").withColumnRenamed("plug_key", "key").unionByName(x.select(F.lit("house").alias("level"), F.col("house_id").cast("bigint").alias("key"), "slice_id").distinct())


def _high(win: str, s: SparkSession, d: str) -> DataFrame:
    """Houses, ticks at which more than half of the plugs are above the global median."""
    shares = outlier.house_share(loads(s, d))
    return shares.where(F.col("win") == win).where("2 * n_above > n_plugs").select((F.col("tick") * H6).alias("tick_us"), "house_id")


def changed_houses(s: SparkSession, d: str) -> DataFrame:
    shares = outlier.house_share(loads(s, d)).where("win = 'long'")
    now = shares.select("house_id", "tick", "n_above", "n_plugs")
    return now.exceptAll(now.withColumn("tick", F.col("tick") + 1)).select("house_id", (F.col("tick") * H6).alias("tick_us"), "n_above", "n_plugs")


def load_band(s: SparkSession, d: str) -> DataFrame:
    rows = tables.events(s, d).where(F.col("value").between(10, 60) & F.col("event_type").isin("view", "click") & F.col("props").like('%"k":%') & F.col("user_id").isNotNull())
    return rows.select("event_id", "user_id", "event_type")


def null_safe_filters(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy(*_PLUG).orderBy("t_us", "event_id")
    rows = loads(s, d).withColumn("before", F.lag("v").over(by)).withColumn("after", F.lead("v").over(by))
    return rows.where(F.col("before").eqNullSafe(F.col("after")) | F.col("before").isNull()).select("event_id", F.coalesce("before", "after", F.lit(-1)).alias("seen"), F.nullif(F.col("v") % 2, F.lit(0)).isNull().alias("is_even"))


def props_key(s: SparkSession, d: str) -> DataFrame:
    parsed = F.from_json("props", "k bigint")["k"]
    return tables.events(s, d).select("event_id", parsed.alias("k"), F.get_json_object("props", "$.k").cast("bigint").alias("k2"), F.expr("try_cast(event_type AS bigint)").isNull().alias("not_number"))


def calendar_fields(s: SparkSession, d: str) -> DataFrame:
    ts = F.col("ts")
    return tables.events(s, d).select("event_id", F.hour(ts).cast("int").alias("hour"), F.dayofweek(ts).cast("int").alias("dow"), F.dayofyear(ts).cast("int").alias("doy"), F.unix_micros(F.date_trunc("day", ts.cast("timestamp"))).alias("day_us"), F.unix_micros((ts + F.make_interval(hours=F.lit(6))).cast("timestamp")).alias("later_us"))


def string_keys(s: SparkSession, d: str) -> DataFrame:
    key = F.concat_ws("-", F.lit("h"), "house_id", "household_id", "plug_id")
    rows = loads(s, d).select("event_id", key.alias("address"))
    return rows.select("event_id", "address", F.split("address", "-")[1].cast("int").alias("house_id"), F.regexp_extract("address", r"(\d+)$", 1).cast("int").alias("plug_id"), F.upper(F.lpad("address", 12, "*")).alias("padded"), F.length("address").cast("long").alias("n"))


def math_fields(s: SparkSession, d: str) -> DataFrame:
    rows = loads(s, d)
    return rows.select("event_id", F.expr("v div 700").alias("q"), F.pmod(F.col("v") - 5000, F.lit(700)).alias("r"), F.abs(F.col("v") - 3450).alias("off"), F.greatest("v", F.lit(3000)).alias("g"), F.least("v", F.lit(3000)).alias("l"), F.width_bucket(F.col("v").cast("double"), F.lit(0.0), F.lit(60_000.0), F.lit(12).cast("int")).cast("long").alias("wb"), F.signum(F.col("v") - 3450).cast("int").alias("side"))


def array_ops(s: SparkSession, d: str) -> DataFrame:
    packed = loads(s, d).groupBy("house_id").agg(F.array_sort(F.collect_list("v")).alias("vs"))
    return packed.select(
        "house_id",
        F.size("vs").cast("long").alias("n"),
        F.aggregate("vs", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"),
        F.size(F.filter("vs", lambda x: x > 5000)).cast("long").alias("n_high"),
        F.element_at(F.transform("vs", lambda x: x * 2), -1).alias("twice_max"),
        F.aggregate(F.zip_with("vs", F.slice("vs", 2, F.size("vs")), lambda a, b: F.coalesce(b - a, F.lit(0))), F.lit(0).cast("bigint"), lambda a, x: F.greatest(a, x)).alias("widest_gap"),
        F.size(F.array_distinct("vs")).cast("long").alias("n_values"),
        F.aggregate(F.sequence(F.lit(1), F.least(F.size("vs"), F.lit(5))), F.lit(0), lambda a, x: a + x).cast("long").alias("steps"),
    )


def map_ops(s: SparkSession, d: str) -> DataFrame:
    rows = tables.events(s, d).select(F.expr("cast(user_id div 5 as int)").alias("house_id"), "event_type", cents("value").alias("v"))
    per = rows.groupBy("house_id", "event_type").agg(F.count("*").alias("n"), F.sum("v").alias("sum_v"))
    maps = per.groupBy("house_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("counts"), F.map_from_entries(F.collect_list(F.struct("event_type", "sum_v"))).alias("sums"))
    means = F.map_zip_with("sums", "counts", lambda k, a, n: F.expr("0") + F.floor(a / n))
    return maps.select("house_id", F.coalesce(F.element_at("counts", F.lit("view")), F.lit(0)).alias("views"), F.coalesce(F.element_at(means, F.lit("view")), F.lit(0)).cast("long").alias("mean_view"), F.size(F.map_keys("sums")).cast("long").alias("n_types"))


def _exploded(s: SparkSession, slices: DataFrame) -> DataFrame:
    udfs.register(s)
    slices.select("plug_key", "slice_id", "avg_fp").createOrReplaceTempView("gp_runs")
    return s.sql("SELECT r.plug_key, x.slice_id, x.avg_fp FROM gp_runs r, LATERAL explode_run(r.slice_id, r.slice_id + 3, r.avg_fp) x")


def udtf_explode_run(s: SparkSession, d: str) -> DataFrame:
    """Every fiftieth slice, as its SQL has it; ``udtf_explode_all`` explodes all."""
    return _exploded(s, _hourly(s, d).where("slice_id % 50 = 0"))


def udtf_explode_all(s: SparkSession, d: str) -> DataFrame:
    return _exploded(s, _hourly(s, d))


def udaf_indexed_median(s: SparkSession, d: str) -> DataFrame:
    return loads(s, d).groupBy("house_id").agg(udfs.indexed_median("v").alias("median2"))


def sql_forecast_view(s: SparkSession, d: str) -> DataFrame:
    sqlapi.register(s, loads(s, d), Profile(ladder=(1,)), "gp_")
    out = s.sql("SELECT level, key, size, win_id, target_win_id, cur_fp, median2, n_hist, forecast FROM gp_v_forecast WHERE level = 'plug'")
    return out.fillna(-1, ["median2"])


QUERIES = {
    "scan_events": scan_events,
    "scan_lineitem": scan_lineitem,
    "readings_by_day": readings_by_day,
    "li_by_house": li_by_house,
    "orders_by_house": orders_by_house,
    "silent_plugs": silent_plugs,
    "plug_median_asof": plug_median_asof,
    "live_at_tick": live_at_tick,
    "load_rollup": _graded("rollup"),
    "load_cube": _graded("cube"),
    "load_grouping_sets": _graded("sets"),
    "load_pivot": load_pivot,
    "above_share": lambda s, d: loads(s, d).groupBy("house_id").agg(F.count_if(F.col("v") > 3450).alias("n_above"), F.count("*").alias("n")),
    "active_plugs": lambda s, d: loads(s, d).groupBy(F.expr(f"t_us div {DAY}").alias("win_id")).agg(F.count_distinct("plug_key").alias("n_plugs")),
    "active_plugs_approx": lambda s, d: loads(s, d).groupBy(F.expr(f"t_us div {DAY}").alias("win_id")).agg(F.approx_count_distinct("plug_key", 0.02).alias("n")),
    # whether the approximate ones stay within three times their stated error
    "active_plugs_within": lambda s, d: loads(s, d).groupBy(F.expr(f"t_us div {DAY}").alias("win_id")).agg((F.abs(F.approx_count_distinct("plug_key", 0.02) - F.count_distinct("plug_key")) <= 0.06 * F.count_distinct("plug_key") + 1).alias("within")),
    "approx_median_within": lambda s, d: loads(s, d).groupBy("house_id").agg(F.percentile_approx("v", 0.5, 1_000_000).alias("med"), F.sort_array(F.collect_list("v")).alias("vs")).select("house_id", (F.abs(F.size(F.filter("vs", lambda v: v <= F.col("med"))) - F.size("vs") / 2) <= F.size(F.filter("vs", lambda v: v == F.col("med"))) + 1).alias("within")),
    "disc_median": lambda s, d: loads(s, d).groupBy("house_id").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY v)").cast("bigint").alias("med")),
    "approx_median": lambda s, d: loads(s, d).groupBy("house_id").agg(F.percentile_approx("v", 0.5, 1_000_000).alias("med")),
    "rank_plugs": rank_plugs,
    "edge_values": edge_values,
    "top_plugs": top_plugs,
    "top_global": top_global,
    "hop_windows": hop_windows,
    "plug_sessions": plug_sessions,
    "union_levels": union_levels,
    "changed_houses": changed_houses,
    "both_windows_high": lambda s, d: _high("short", s, d).intersect(_high("long", s, d)),
    "only_short_high": lambda s, d: _high("short", s, d).exceptAll(_high("long", s, d)),
    "load_band": load_band,
    "null_safe_filters": null_safe_filters,
    "props_key": props_key,
    "calendar_fields": calendar_fields,
    "string_keys": string_keys,
    "math_fields": math_fields,
    "array_ops": array_ops,
    "map_ops": map_ops,
    "udf_watts": lambda s, d: loads(s, d).select("event_id", udfs.to_watts("v").alias("watts")),
    "udaf_indexed_median": udaf_indexed_median,
    "udtf_explode_run": udtf_explode_run,
    "udtf_explode_all": udtf_explode_all,
    "sql_forecast_view": sql_forecast_view,
    **drivers.QUERIES,
}

_GRADED = """g AS (SELECT n_regionkey AS region, s_nationkey AS house, l_suppkey AS plug, round(l_quantity * 100)::BIGINT AS v FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey)"""


def _grading(by: str) -> str:
    return f"WITH {_GRADED} SELECT coalesce(region, -1) AS region, coalesce(house, -1) AS house, coalesce(plug, -1) AS plug, sum(v)::BIGINT AS sum_v, grouping_id(region, house, plug)::BIGINT AS gid FROM g GROUP BY {by}"


_HIGH = [E, WINDOWS, live(), ticks(), f"lt AS (SELECT win, tick, plug_key, house_id, v FROM tick JOIN live ON enter_us <= tick * {H6} AND leave_us > tick * {H6})", "g AS (SELECT win, tick, (2 * quantile_cont(v, 0.5))::BIGINT AS median2 FROM lt GROUP BY ALL)", "pm AS (SELECT win, tick, house_id, plug_key, (2 * quantile_cont(v, 0.5))::BIGINT AS own2 FROM lt GROUP BY ALL)", "sh AS (SELECT win, tick, house_id, count(*) FILTER (own2 > median2)::BIGINT AS n_above, count(*)::BIGINT AS n_plugs FROM pm JOIN g USING (win, tick) GROUP BY ALL)", f"hi AS (SELECT win, tick * {H6} AS tick_us, house_id FROM sh WHERE 2 * n_above > n_plugs)"]

ORACLES = {
    "scan_events": "SELECT event_id, user_id, event_type, value FROM events WHERE value >= 50 AND event_type = 'click'",
    "scan_lineitem": "SELECT l_returnflag, count(*) AS n, sum(round(l_quantity * 100)::BIGINT)::BIGINT AS sum_q FROM lineitem WHERE l_quantity > 45 GROUP BY 1",
    "readings_by_day": sql(E, final=f"SELECT event_id, plug_key, t_us, v FROM e WHERE t_us // {DAY} = 19730"),
    "li_by_house": "SELECT r_name AS region, n_name AS nation, count(*) AS n, sum(round(l_quantity * 100)::BIGINT)::BIGINT AS sum_q FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL",
    "orders_by_house": f"SELECT c_nationkey AS house_id, epoch_us(o_orderdate) // {DAY} AS day, sum(round(o_totalprice * 100)::BIGINT)::BIGINT AS load FROM orders JOIN customer ON c_custkey = o_custkey GROUP BY ALL",
    "silent_plugs": sql(E, ticks(), final=f"SELECT plug_key, tick * {H6} AS tick_us FROM (SELECT DISTINCT plug_key FROM e) p, tick WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.plug_key = p.plug_key AND e.t_us <= tick * {H6} AND e.t_us > tick * {H6} - {DAY})"),
    "plug_median_asof": sql(
        E, ticks(), f"m AS (SELECT plug_key, t_us, (2 * quantile_cont(v, 0.5) OVER (PARTITION BY plug_key ORDER BY t_us RANGE BETWEEN {DAY - 1} PRECEDING AND CURRENT ROW))::BIGINT AS median2 FROM e)",
        f"a AS (SELECT DISTINCT plug_key, tick * {H6} AS tick_us FROM e, tick)", final="SELECT tick_us, a.plug_key, median2 FROM a ASOF JOIN m ON a.plug_key = m.plug_key AND m.t_us <= a.tick_us",
    ),
    "live_at_tick": sql(E, ticks(), final=f"SELECT tick * {H6} AS tick_us, count(*) AS n_live FROM tick JOIN e ON t_us <= tick * {H6} AND t_us + {DAY} > tick * {H6} GROUP BY 1"),
    "load_rollup": _grading("ROLLUP (region, house, plug)"),
    "load_cube": _grading("CUBE (region, house, plug)"),
    "load_grouping_sets": _grading("GROUPING SETS ((region, house), (plug), ())"),
    "load_pivot": "SELECT (user_id // 5)::INT AS house_id, " + ", ".join(f"coalesce(sum(round(value * 100)::BIGINT) FILTER (event_type = '{t}'), 0)::BIGINT AS \"{t}\"" for t in ("click", "error", "purchase", "signup", "view")) + " FROM events GROUP BY 1",
    "above_share": sql(E, final="SELECT house_id, count(*) FILTER (v > 3450) AS n_above, count(*) AS n FROM e GROUP BY 1"),
    "active_plugs": sql(E, final=f"SELECT t_us // {DAY} AS win_id, count(DISTINCT plug_key) AS n_plugs FROM e GROUP BY 1"),
    "active_plugs_within": sql(E, final=f"SELECT DISTINCT t_us // {DAY} AS win_id, true AS within FROM e"),
    "approx_median_within": sql(E, final="SELECT DISTINCT house_id, true AS within FROM e"),
    "disc_median": sql(E, final="SELECT house_id, quantile_disc(v, 0.5) AS med FROM e GROUP BY 1"),
    "rank_plugs": sql(
        E, "p AS (SELECT house_id, plug_key, count(*) AS n FROM e GROUP BY ALL)",
        final="SELECT house_id, plug_key, row_number() OVER t::INT AS rn, rank() OVER b::INT AS rk, dense_rank() OVER b::INT AS drk, ntile(4) OVER t::INT AS ntile4, percent_rank() OVER b AS pr, cume_dist() OVER b AS cd FROM p WINDOW b AS (PARTITION BY house_id ORDER BY n), t AS (PARTITION BY house_id ORDER BY n, plug_key)".replace("OVER t::INT", "OVER t").replace("OVER b::INT", "OVER b"),
    ),
    "edge_values": sql(
        E,
        final="""SELECT event_id, plug_key, first_value(v) OVER w AS first_v, last_value(v) OVER w AS last_v, coalesce(nth_value(v, 2) OVER w, -1) AS second_v, lead(v, 1, -1) OVER o AS next_v, lag(v, 1, -1) OVER o AS prev_v
FROM e WINDOW o AS (PARTITION BY plug_key ORDER BY t_us, event_id), w AS (PARTITION BY plug_key ORDER BY t_us, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""",
    ),
    "top_plugs": sql(E, "p AS (SELECT house_id, plug_key, sum(v)::BIGINT AS sum_v FROM e GROUP BY ALL)", final="SELECT *, row_number() OVER (PARTITION BY house_id ORDER BY sum_v DESC, plug_key) AS rn FROM p QUALIFY rn <= 2"),
    "top_global": sql(E, final="SELECT plug_key, sum(v)::BIGINT AS sum_v FROM e GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10 OFFSET 5"),
    "hop_windows": sql(E, final=f"SELECT (t_us // {HOUR} - k) * {HOUR} AS start_us, plug_key, count(*) AS n, sum(v)::BIGINT AS sum_v FROM e, (SELECT unnest(range(0, 4)) AS k) GROUP BY ALL"),
    "plug_sessions": sql(
        E, f"g AS (SELECT *, CASE WHEN t_us - lag(t_us) OVER (PARTITION BY plug_key ORDER BY t_us) < {6 * HOUR} THEN 0 ELSE 1 END AS fresh FROM e)", "i AS (SELECT *, sum(fresh) OVER (PARTITION BY plug_key ORDER BY t_us) AS grp FROM g)",
        final=f"SELECT plug_key, min(t_us) AS start_us, max(t_us) + {6 * HOUR} AS end_us, count(*) AS n FROM i GROUP BY plug_key, grp",
    ),
    "union_levels": sql(E, final=f"SELECT DISTINCT 'plug' AS level, plug_key AS key, t_us // {HOUR} AS slice_id FROM e UNION ALL SELECT DISTINCT 'house', house_id::BIGINT, t_us // {HOUR} FROM e"),
    "changed_houses": sql(*_HIGH, final=f"SELECT house_id, tick * {H6} AS tick_us, n_above, n_plugs FROM sh a WHERE win = 'long' AND NOT EXISTS (SELECT 1 FROM sh b WHERE b.win = 'long' AND b.house_id = a.house_id AND b.tick + 1 = a.tick AND b.n_above = a.n_above AND b.n_plugs = a.n_plugs)"),
    "both_windows_high": sql(*_HIGH, final="SELECT tick_us, house_id FROM hi GROUP BY ALL HAVING count(*) = 2"),
    "only_short_high": sql(*_HIGH, final="SELECT tick_us, house_id FROM hi WHERE win = 'short' AND (tick_us, house_id) NOT IN (SELECT (tick_us, house_id) FROM hi WHERE win = 'long')"),
    "load_band": """SELECT event_id, user_id, event_type FROM events WHERE value BETWEEN 10 AND 60 AND event_type IN ('view', 'click') AND props LIKE '%"k":%' AND user_id IS NOT NULL""",
    "null_safe_filters": sql(E, "b AS (SELECT *, lag(v) OVER o AS before, lead(v) OVER o AS after FROM e WINDOW o AS (PARTITION BY plug_key ORDER BY t_us, event_id))", final="SELECT event_id, coalesce(before, after, -1) AS seen, v % 2 = 0 AS is_even FROM b WHERE before IS NOT DISTINCT FROM after OR before IS NULL"),
    "props_key": "SELECT event_id, (props->>'$.k')::BIGINT AS k, (props->>'k')::BIGINT AS k2, try_cast(event_type AS BIGINT) IS NULL AS not_number FROM events",
    "calendar_fields": "SELECT event_id, hour(ts)::INT AS hour, (dayofweek(ts) + 1)::INT AS dow, dayofyear(ts)::INT AS doy, epoch_us(date_trunc('day', ts)::TIMESTAMP) AS day_us, epoch_us(ts + INTERVAL 6 HOURS) AS later_us FROM events",
    "string_keys": sql(E, "k AS (SELECT *, 'h-' || house_id || '-' || household_id || '-' || plug_id AS address FROM e)", final="SELECT event_id, address, house_id, plug_id, upper(lpad(address, 12, '*')) AS padded, length(address) AS n FROM k"),
    "math_fields": sql(E, final="SELECT event_id, v // 700 AS q, (((v - 5000) % 700) + 700) % 700 AS r, abs(v - 3450) AS off, greatest(v, 3000) AS g, least(v, 3000) AS l, CASE WHEN v >= 60000 THEN 13 ELSE v // 5000 + 1 END::BIGINT AS wb, sign(v - 3450)::INT AS side FROM e"),
    "array_ops": sql(
        E, "d AS (SELECT house_id, v, v - lag(v) OVER (PARTITION BY house_id ORDER BY v) AS gap FROM e)",
        final="SELECT house_id, count(*) AS n, sum(v)::BIGINT AS total, count(*) FILTER (v > 5000) AS n_high, 2 * max(v) AS twice_max, coalesce(max(gap), 0) AS widest_gap, count(DISTINCT v) AS n_values, (least(count(*), 5) * (least(count(*), 5) + 1) // 2)::BIGINT AS steps FROM d GROUP BY 1",
    ),
    "map_ops": "SELECT (user_id // 5)::INT AS house_id, count(*) FILTER (event_type = 'view') AS views, coalesce((sum(round(value * 100)::BIGINT) FILTER (event_type = 'view') // nullif(count(*) FILTER (event_type = 'view'), 0)), 0)::BIGINT AS mean_view, count(DISTINCT event_type) AS n_types FROM events GROUP BY 1",
    "udf_watts": sql(E, final="SELECT event_id, v / 100.0::DOUBLE AS watts FROM e"),
    "udaf_indexed_median": sql(E, final="SELECT house_id, (2 * quantile_cont(v, 0.5))::BIGINT AS median2 FROM e GROUP BY 1"),
    "udtf_explode_run": sql(E, f"s AS (SELECT plug_key, t_us // {HOUR} AS slice_id, (sum(v) * 1000 // count(*))::BIGINT AS avg_fp FROM e GROUP BY ALL)", final="SELECT plug_key, unnest(range(slice_id, slice_id + 4)) AS slice_id, avg_fp FROM s WHERE slice_id % 50 = 0"),
    "udtf_explode_all": sql(E, f"s AS (SELECT plug_key, t_us // {HOUR} AS slice_id, (sum(v) * 1000 // count(*))::BIGINT AS avg_fp FROM e GROUP BY ALL)", final="SELECT plug_key, unnest(range(slice_id, slice_id + 4)) AS slice_id, avg_fp FROM s"),
    **drivers.ORACLES,
}
