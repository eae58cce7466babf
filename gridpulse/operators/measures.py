"""What the experiments report: rates, speed-ups, latencies, errors, activity and sizes."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridpulse.model import DILATED, SECOND, Profile
from gridpulse.operators import forecast, shed


def percentiles(values: Iterable[float], ps: tuple[float, ...] = (0.1, 0.5, 0.9)) -> list[float | None]:
    """Interpolated percentiles of a few numbers on the driver."""
    xs = sorted(values)
    out = []
    for p in ps:
        at = p * (len(xs) - 1)
        low = int(at)
        out.append(None if not xs else xs[low] + (xs[min(low + 1, len(xs) - 1)] - xs[low]) * (at - low))
    return out


def throughput(progress: list[dict]) -> list[float | None]:
    """10th, 50th and 90th percentile of rows a second over a stream's batches with input."""
    return percentiles(p["processedRowsPerSecond"] for p in progress if p["numInputRows"] > 0)


def stage_totals(spark: SparkSession) -> dict[str, float]:
    """Seconds of task time, processor time, garbage collection and result serialisation, and bytes in, out and shuffled, of all stages so far."""
    context = spark.sparkContext
    store = context._jsc.sc().statusStore()
    stages = store.stageList(None, False, False, context._gateway.new_array(context._jvm.double, 0), None)
    out = dict.fromkeys(("run_s", "cpu_s", "gc_s", "read_b", "written_b", "shuffled_b", "spilled_b", "shuffle_wait_s", "shuffle_write_s"), 0.0)
    for i in range(stages.size()):
        s = stages.apply(i)
        out["run_s"] += s.executorRunTime() / 1e3
        out["cpu_s"] += s.executorCpuTime() / 1e9
        out["gc_s"] += s.jvmGcTime() / 1e3
        out["read_b"] += s.inputBytes()
        out["written_b"] += s.outputBytes()
        out["shuffled_b"] += s.shuffleWriteBytes()
        out["spilled_b"] += s.diskBytesSpilled()
        out["shuffle_wait_s"] += s.shuffleFetchWaitTime() / 1e3
        out["shuffle_write_s"] += s.shuffleWriteTime() / 1e9
    return out


def bottleneck(before: dict[str, float], after: dict[str, float], core_s: float) -> dict[str, float]:
    """Where the core time of a run went, as shares of it: the JVM's processor time, collection of garbage, waiting for and writing of shuffles, tasks that wait for something else (Python workers, files), and cores without a task (planning, skew, the end of a stage)."""
    d = {k: after[k] - before[k] for k in after}
    known = d["cpu_s"] + d["gc_s"] + d["shuffle_wait_s"] + d["shuffle_write_s"]
    parts = {"jvm_cpu": d["cpu_s"], "garbage": d["gc_s"], "shuffle": d["shuffle_wait_s"] + d["shuffle_write_s"], "python_or_io": max(d["run_s"] - known, 0.0), "idle": max(core_s - d["run_s"], 0.0)}
    return {k: v / core_s for k, v in parts.items()}


def latency(stamped: DataFrame, ingest: str = "ingest_us", emit: str = "emit_us") -> DataFrame:
    """Percentiles in milliseconds between two stamps of the same clock."""
    return stamped.agg(*[F.percentile((F.col(emit) - F.col(ingest)) / 1000, F.lit(p)).alias(f"p{int(100 * p)}") for p in (0.1, 0.5, 0.9)])


def speedup_rt(trace_s: float, wall_s: float) -> float:
    """How many times faster than real time a trace was processed."""
    return trace_s / wall_s


def relative(rates: dict[int, float]) -> dict[int, float]:
    """Throughputs over that of the smallest set-up."""
    base = rates[min(rates)]
    return {k: v / base for k, v in rates.items()}


def required_rate(readings: DataFrame, houses: tuple[int, ...] = (10, 20, 40)) -> DataFrame:
    """``n_houses, n_readings, rate``: mean readings a second of the trace's first houses."""
    prefix = F.explode(F.filter(F.array(*[F.lit(h) for h in houses]), lambda h: F.col("house_id") < h)).alias("n_houses")
    sums = readings.select(prefix, "t_us").groupBy("n_houses").agg(F.count("*").alias("n_readings"), F.min("t_us").alias("a"), F.max("t_us").alias("b"))
    return sums.select("n_houses", "n_readings", (F.col("n_readings") * F.lit(float(SECOND)) / (F.col("b") - F.col("a"))).alias("rate"))


def milli_percentiles(value: Column, ps: tuple[float, ...] = (0.1, 0.5, 0.9)) -> list[Column]:
    """Percentiles in whole thousandths."""
    return [F.round(1000 * F.percentile(value, F.lit(p))).cast("bigint").alias(f"p{int(100 * p)}") for p in ps]


def quarter_fp(found: DataFrame) -> DataFrame:
    """Forecasts as whole quarters of the fixed point, ``f4``."""
    return found.withColumn("f4", F.when(F.col("n_hist") > 0, 2 * F.col("cur_fp") + F.col("median2")).otherwise(4 * F.col("cur_fp")))


def shed_error(base: DataFrame, thinned: DataFrame) -> DataFrame:
    """``level, key, size, win_id, err4``: how far forecasts with shedding are from those without, null where shedding leaves none.

    A window all of whose readings are shed is lost, and has to be counted
    beside the percentiles, which are of those that are left.
    """
    keys = ["house_id", "level", "key", "size", "win_id"]
    a = quarter_fp(base).select(*keys, F.col("f4").alias("a"))
    b = quarter_fp(thinned).select(*keys, F.col("f4").alias("b"))
    return a.join(b, keys, "full_outer").select("level", "key", "size", "win_id", F.abs(F.col("a") - F.col("b")).alias("err4"))


def shed_errors(readings: DataFrame, thetas: tuple[int, ...], profile: Profile = DILATED, levels: str = "plug") -> DataFrame:
    """``shed_error`` for each threshold, with ``theta``."""
    base = forecast.forecasts(readings, profile, levels)
    out = None
    for theta in thetas:
        one = shed_error(base, forecast.forecasts(shed.by_variability(readings, theta), profile, levels)).withColumn("theta", F.lit(theta))
        out = one if out is None else out.unionByName(one)
    return out


def forecast_error(found: DataFrame) -> DataFrame:
    """``level, key, size, win_id, err4``: forecasts against the average that their target window turned out to have."""
    real = found.select("house_id", "level", "key", "size", F.col("win_id").alias("target_win_id"), F.col("cur_fp").alias("real_fp"))
    joined = quarter_fp(found).join(real, ["house_id", "level", "key", "size", "target_win_id"])
    return joined.select("level", "key", "size", "win_id", F.abs(F.col("f4") - 4 * F.col("real_fp")).alias("err4"))


def activity(readings: DataFrame, theta: int = 500, bin_us: int = DILATED.hb_us) -> DataFrame:
    """``bin, n``: loads that changed by more than ``theta`` against the reading before, by time."""
    before = F.lag("v").over(Window.partitionBy("house_id", "plug_key").orderBy("t_us", "event_id"))
    change = readings.withColumn("_c", F.abs(F.col("v") - before)).where(F.col("_c") > theta)
    return change.groupBy(F.expr(f"t_us div {bin_us}").alias("bin")).agg(F.count("*").alias("n"))


def counters(before: DataFrame, after: DataFrame, by: list[str]) -> DataFrame:
    """``by, n_in, n_out``: rows before and after a step."""
    a = before.groupBy(*by).agg(F.count("*").alias("n_in"))
    b = after.groupBy(*by).agg(F.count("*").alias("n_out"))
    return a.join(b, by, "left").select(*by, "n_in", F.coalesce("n_out", F.lit(0)).alias("n_out"))
