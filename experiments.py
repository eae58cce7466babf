"""The experiments on throughput, scale-out, latency and shedding; prints a line of JSON for each measured point.

``python experiments.py [NAME...]`` with names from ``EXPERIMENTS``; all without.
The dense trace has a reading a second and plug over ``EXPERIMENT_HOURS``, with
the original settings: minute slices, heartbeats of 30 s, windows of an hour and
a day.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile
import threading
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridpulse.model import DILATED, PAPER, Profile, gapped, loads, works
from gridpulse.operators import correction, forecast, measures, outlier, shed
from gridpulse.sources import replay
from gridpulse.streaming import drivers, processors

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HOURS = float(os.environ.get("EXPERIMENT_HOURS", "26"))
PLUGS_PER_HOUSE = 5
MONTH = 30 * 24 * 3600


def session() -> SparkSession:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(df: DataFrame) -> float:
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def tell(name: str, value: float, unit: str, **config) -> None:
    print(json.dumps({"name": name, "value": round(value, 3), "unit": unit, "config": config}), flush=True)


def _dense(spark: SparkSession, houses: int, seconds: int, parts: int | None = None) -> tuple[DataFrame, int]:
    plugs = houses * PLUGS_PER_HOUSE
    return replay.dense(spark, plugs, seconds, partitions=parts), plugs * seconds


def _house_medians(rows: DataFrame) -> DataFrame:
    return outlier.on_change(outlier.house_share(rows, PAPER))


#: Both queries, the second at ticks and, over a shorter trace, at every update.
BUILDS = {"forecast": lambda r: forecast.forecasts(r, PAPER, "both"), "outlier": _house_medians}


def by_houses(spark: SparkSession) -> None:
    """Throughput, speed-up over real time, time of a month, cost of an event and what a run's time goes into, by number of houses."""
    seconds = int(HOURS * 3600)
    for name, build in BUILDS.items():
        for houses in (10, 20, 40):
            rows, n = _dense(spark, houses, seconds)
            before = measures.stage_totals(spark)
            wall = timed(build(rows))
            speedup = measures.speedup_rt(seconds, wall)
            tell(f"{name}_throughput", n / wall, "events/s", houses=houses)
            tell(f"{name}_speedup_rt", speedup, "x", houses=houses)
            tell(f"{name}_month", MONTH / speedup / 60, "min", houses=houses)
            tell(f"{name}_cost", 1e6 * wall / n, "us/event", houses=houses)
            for part, value in measures.bottleneck(before, measures.stage_totals(spark), wall * int(CPUS)).items():
                tell(f"{name}_{part}", value, "share of core time", houses=houses)


def on_update(spark: SparkSession) -> None:
    """Shares told at every update, in parallel by chunks of time, and the one-instance median over all plugs that they stand for."""
    seconds = int(min(HOURS, 2) * 3600)
    one = Profile(PAPER.slice_us, PAPER.ladder, PAPER.period_us, PAPER.hb_us, PAPER.win_short_us // 4, PAPER.win_short_us)
    rows, n = _dense(spark, 10, seconds)
    for name, found in (("share_on_update", outlier.share_on_update(rows, one, one.win_short_us)), ("global_median_moments", outlier.global_median_moments(rows, one)), ("global_median_updates", outlier.global_median_updates(rows, one))):
        tell(name, n / timed(found), "events/s", houses=10, windows="15 min, 1 h")


def one_point(spark: SparkSession) -> None:
    """Both queries over 40 houses with the cores of this session."""
    seconds = int(min(HOURS, 6) * 3600)
    for name, build in BUILDS.items():
        rows, n = _dense(spark, 40, seconds)
        before = measures.stage_totals(spark)
        wall = timed(build(rows))
        tell(f"{name}_by_cores", n / wall, "events/s", cores=int(CPUS))
        for part, value in measures.bottleneck(before, measures.stage_totals(spark), wall * int(CPUS)).items():
            tell(f"{name}_{part}", value, "share of core time", cores=int(CPUS))


def by_cores(spark: SparkSession) -> None:
    """Throughput relative to that of one core, each number of cores in a session of its own."""
    spark.stop()
    rates: dict[str, dict[int, float]] = {}
    for cores in (1, 2, 4, 8):
        run = subprocess.run([sys.executable, __file__, "one_point"], env=os.environ | {"BENCH_CPUS": str(cores)}, capture_output=True, text=True, check=True)
        for line in run.stdout.splitlines():
            if line.startswith("{"):
                print(line, flush=True)
                point = json.loads(line)
                if point["name"].endswith("_by_cores"):
                    rates.setdefault(point["name"], {})[cores] = point["value"]
    for name, found in rates.items():
        for cores, ratio in measures.relative(found).items():
            tell(name.replace("_by_cores", "_relative_throughput"), ratio, "x", cores=cores)


def global_medians(spark: SparkSession) -> None:
    """The median over all plugs by one task, by chunks of time, and by histograms; on a tenth of the rows, for frames cost their window a row."""
    rows = loads(spark, os.environ.get("BENCH_SMALL_DIR", "/root/testdata/sf0.01"))
    n = rows.count()
    for name, f in (("singleton", outlier.global_median_singleton), ("skip list by updates", outlier.global_median_updates), ("halo", outlier.global_median_halo), ("moments", outlier.global_median_moments), ("histogram", outlier.global_median_ticks)):
        tell("global_median", n / timed(f(rows)), "events/s", form=name)
    dense, n = _dense(spark, 40, int(HOURS * 3600))
    tell("global_median", n / timed(outlier.global_median_ticks(dense, PAPER)), "events/s", form="histogram, dense trace", houses=40)


def sinks(spark: SparkSession) -> None:
    """One file or many for the same result."""
    rows, n = _dense(spark, 40, 2 * 3600)
    found = forecast.forecasts(rows, PAPER, "both")
    for parts in (1, int(CPUS)):
        began = time.time()
        found.coalesce(parts).write.mode("overwrite").parquet(tempfile.mkdtemp(prefix="gridpulse-"))
        tell("forecast_with_sink", n / (time.time() - began), "events/s", files=parts)


def shedding(spark: SparkSession) -> None:
    """What shedding keeps, what it costs in accuracy, and the wall time of the forecast over what it keeps."""
    rows = loads(spark, SF_DIR)
    total = rows.count()
    base = forecast.forecasts(rows, Profile(ladder=(1,)), "both").cache()
    base.count()
    for theta in (0, 500, 1000, 2000, 5000):
        thin = shed.by_variability(rows, theta).cache()
        kept = thin.count()
        tell("readings_kept", kept / total, "share", theta=theta / 100)
        tell("forecast_after_shed", timed(forecast.forecasts(thin, DILATED, "both")), "s", theta=theta / 100)
        errors = measures.shed_error(base, forecast.forecasts(thin, Profile(ladder=(1,)), "both"))
        for r in errors.groupBy("level").agg(F.avg(F.col("err4").isNull().cast("int")).alias("lost"), *[F.percentile(F.col("err4") / 400_000, F.lit(p)).alias(f"p{int(100 * p)}") for p in (0.5, 0.9)]).collect():
            tell("shed_error_median", r["p50"], "W", theta=theta / 100, level=r["level"])
            tell("shed_error_90th", r["p90"], "W", theta=theta / 100, level=r["level"])
            tell("forecasts_lost", r["lost"], "share", theta=theta / 100, level=r["level"])
        thin.unpersist()
    seconds = int(min(HOURS, 6) * 3600)
    dense, n = _dense(spark, 40, seconds)
    for theta in (0, 500, 2000, 5000):
        thin = shed.by_variability(dense, theta)
        wall = timed(forecast.forecasts(thin, PAPER, "both"))
        tell("dense_forecast_with_shedding", n / wall, "events/s", theta=theta / 100)
        tell("dense_forecast_with_shedding_speedup_rt", measures.speedup_rt(seconds, wall), "x", theta=theta / 100)
        kept = thin.cache()
        share = kept.count() / n
        tell("dense_readings_kept", share, "share", theta=theta / 100)
        tell("dense_forecast_behind_filter", n / timed(forecast.forecasts(kept, PAPER, "both")), "events/s of the trace", theta=theta / 100)
        kept.unpersist()


def latency(spark: SparkSession) -> None:
    """Times of micro-batches, from the start of a batch to its rows in the sink."""
    drivers.configure(spark)
    base = tempfile.mkdtemp(prefix="gridpulse-")
    rows = loads(spark, SF_DIR)
    rows.repartitionByRange(10, "t_us").write.parquet(f"{base}/in")
    fed = drivers.stamped(spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in"))
    forms = {
        "forecast": drivers.stateful(fed.drop("ts"), "plug_key", processors.ForecastProcessor()),
        "outlier": drivers.stateful(fed.drop("ts"), "plug_key", processors.PlugWindowProcessor()),
        "slices": drivers.slice_stream(fed),
    }
    for name, out in forms.items():
        query = drivers.start(out, f"{base}/{name}/out", f"{base}/{name}/checkpoint")
        query.awaitTermination()
        progress = [json.loads(p.json) for p in query.recentProgress]
        times = measures.percentiles(p["durationMs"]["triggerExecution"] for p in progress if p["numInputRows"] > 0)
        for p, v in zip((10, 50, 90), times):
            tell(f"{name}_batch_latency", v, "ms", percentile=p)
        rate = measures.throughput(progress)[1]
        tell(f"{name}_stream_throughput", rate, "events/s", percentile=50)


def closing_latency(spark: SparkSession) -> None:
    """From the moment a file of readings is there to that at which the rows that it closes are in the sink; files that close nothing do not count."""
    drivers.configure(spark)
    rows = loads(spark, os.environ.get("BENCH_SMALL_DIR", "/root/testdata/sf0.01"))
    base = tempfile.mkdtemp(prefix="gridpulse-")
    rows.repartitionByRange(24, "t_us").sortWithinPartitions("t_us").write.parquet(f"{base}/all")
    files = sorted(f for f in os.listdir(f"{base}/all") if f.endswith(".parquet"))
    fed = lambda name: spark.readStream.schema(rows.schema).parquet(f"{base}/{name}")
    forms = {"forecast": lambda r: drivers.stateful(r, "plug_key", processors.ForecastProcessor()), "outlier": lambda r: drivers.share_stream(r, held="buckets")}
    for name, build in forms.items():
        os.makedirs(f"{base}/{name}")
        done, told = threading.Event(), []

        def sink(df: DataFrame, batch: int, name=name, done=done, told=told) -> None:
            df.write.mode("overwrite").parquet(f"{base}/{name}-out/batch={batch}")
            told.append((spark.read.parquet(f"{base}/{name}-out/batch={batch}").count(), time.time()))
            done.set()

        query = build(fed(name)).writeStream.foreachBatch(sink).option("checkpointLocation", f"{base}/{name}-checkpoint").start()
        stamps = []
        for k, file in enumerate(files):
            done.clear()
            began = time.time()
            os.link(f"{base}/all/{file}", f"{base}/{name}/{file}")
            if not done.wait(120):
                break
            if k and told[-1][0]:  # the first batch starts the workers
                stamps.append((int(began * 1e6), int(told[-1][1] * 1e6)))
        query.stop()
        found = measures.latency(spark.createDataFrame(stamps, "ingest_us bigint, emit_us bigint")).first()
        for p in (10, 50, 90):
            tell(f"{name}_closing_latency", found[f"p{p}"], "ms", percentile=p, readings_a_file=rows.count() // len(files))


def gaps(spark: SparkSession) -> None:
    """Forecast errors against the complete trace, with loads missing, uncorrected and corrected."""
    rows = loads(spark, SF_DIR)
    one = Profile(ladder=(1,))
    truth = forecast.forecasts(rows, one)
    with_gaps = forecast.slices(gapped(rows), DILATED, works(rows))
    forms = {
        "uncorrected": forecast.forecasts(gapped(rows), one),
        "corrected": forecast.on_close(forecast.rollup(forecast.plug_level(correction.corrected(with_gaps)), (1,)), one),
    }
    for name, found in forms.items():
        e = measures.shed_error(truth, found).where("err4 is not null").agg(F.count("*").alias("n"), F.percentile(F.col("err4") / 400_000, F.lit(0.5)).alias("p50"), F.percentile(F.col("err4") / 400_000, F.lit(0.9)).alias("p90")).first()
        tell("gap_error_median", e["p50"], "W", form=name, forecasts=e["n"])
        tell("gap_error_90th", e["p90"], "W", form=name, forecasts=e["n"])


def rates(spark: SparkSession) -> None:
    for r in measures.required_rate(loads(spark, SF_DIR)).collect():
        tell("required_rate", r["rate"], "events/s", houses=r["n_houses"])


EXPERIMENTS = {f.__name__: f for f in (rates, by_houses, on_update, global_medians, sinks, shedding, latency, closing_latency, gaps, by_cores)} | {"one_point": one_point}


def main(names: list[str]) -> None:
    spark = session()
    timed(forecast.forecasts(loads(spark, SF_DIR)))  # warm
    for name in names or [n for n in EXPERIMENTS if n != "one_point"]:
        EXPERIMENTS[name](spark)


if __name__ == "__main__":
    main(sys.argv[1:])
