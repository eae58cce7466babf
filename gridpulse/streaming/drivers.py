"""Streams from files to files, and queries that run them to the end of what is there.

State lives in RocksDB with changelog checkpoints; its number of partitions is
fixed when a query first starts, so it should exceed the cores at hand.  A
restart goes on from the checkpoint, and file sinks and ``sinks.by_batch``
write each batch once.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridpulse.model import DAY, DILATED, HOUR, Profile, from_events, repeated
from gridpulse.operators import shed as shedding
from gridpulse.operators.sized import small
from gridpulse.plans.oracles import BY_HEARTBEAT, DUP, E, FORECASTS, ON_UPDATE, LADDER, forecast, shed, slices, sql, windows
from gridpulse.sources import shared, tables
from gridpulse.streaming import processors

DELAY = "1 hour"


def configure(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    spark.conf.set("spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled", "true")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(64 << 20))  # rows may pack many updates


def place(spark: SparkSession, name: str) -> str:
    return f"{shared.folder(spark)}/{name}-{uuid.uuid4().hex}"


def readings(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream of readings, with ``ts`` for watermarks."""
    raw = spark.readStream.schema(tables.SCHEMAS["events"]).option("maxFilesPerTrigger", files).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stamped(from_events(raw))


def stamped(rows: DataFrame) -> DataFrame:
    return rows.withColumn("ts", F.timestamp_micros("t_us"))


def slice_stream(rows: DataFrame, profile: Profile = DILATED, delay: str = DELAY) -> DataFrame:
    """Slices of plugs, each emitted once when the watermark has passed it; native."""
    span = F.window("ts", f"{profile.slice_us} microseconds")
    sums = rows.withWatermark("ts", delay).groupBy("house_id", "plug_key", span.alias("w")).agg(F.count("*").alias("n_load"), F.sum("v").alias("sum_v"))
    return sums.select("house_id", "plug_key", F.expr(f"unix_micros(w.start) div {profile.slice_us}").alias("slice_id"), "n_load", "sum_v", F.expr("(sum_v * 1000) div n_load").alias("avg_fp"))


def stateful(rows: DataFrame, key: str, processor, mode: str = "Append") -> DataFrame:
    return rows.groupBy(key).transformWithStateInPandas(processor, processor.OUT, mode, "none")


#: Plugs whose windows are worked on together; a group of a stream costs some 10 ms a batch, whatever is in it.
BLOCK = 64


def share_stream(rows: DataFrame, profile: Profile = DILATED, held: str = "values") -> DataFrame:
    """Shares that change, by blocks of plugs in parallel and then one operator for each window."""
    blocks = rows.select(F.expr(f"plug_key div {BLOCK}").alias("block"), "event_id", "t_us", "house_id", "plug_key", "v")
    return stateful(stateful(blocks, "block", processors.PlugWindowProcessor(profile)), "win", processors.GlobalShareProcessor(held))


def with_beats(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """Readings and, for each house, all heartbeats, as rows of one table: what the filter sends to the forecast."""
    beats = shedding.heartbeats(readings, profile.hb_us)
    loads = readings.select("event_id", "house_id", "plug_key", "t_us", "v", F.lit("load").alias("kind"))
    each = readings.select("house_id").distinct().join(small(beats))  # heartbeats are bounded by time
    return loads.unionByName(each.select(F.lit(None).cast("bigint").alias("event_id"), "house_id", F.lit(None).cast("bigint").alias("plug_key"), F.col("hb_us").alias("t_us"), F.lit(None).cast("bigint").alias("v"), F.lit("beat").alias("kind")))


#: Batches of the table of readings and heartbeats.
BATCHES = 3


def heartbeat_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Forecasts of plugs and houses at each heartbeat, from a stream of both in order of time."""
    configure(spark)
    base = place(spark, "beats")
    rows = with_beats(from_events(tables.events(spark, sf_dir)))
    ends = rows.agg(F.min("t_us").alias("a"), F.max("t_us").alias("b")).first()
    for k in range(BATCHES):  # batches follow each other in time; what is in one comes in any order
        low, high = (ends["a"] + (ends["b"] + 1 - ends["a"]) * i // BATCHES for i in (k, k + 1))
        rows.where(F.col("t_us").between(low, high - 1)).repartition(4).write.parquet(f"{base}/in/part={k}")
    out = None
    for k in range(BATCHES):
        fed = spark.readStream.schema(rows.schema).parquet(f"{base}/in/part=[0-{k}]")
        out = stateful(fed, "house_id", processors.HouseForecastProcessor())
        start(out, f"{base}/out", f"{base}/checkpoint").awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{base}/out").fillna(-1, ["median2"])


def start(out: DataFrame, path: str, checkpoint: str):
    """All that is there, in batches, to Parquet files."""
    return out.writeStream.format("parquet").outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start(path)


def run(spark: SparkSession, out: DataFrame, name: str) -> DataFrame:
    base = place(spark, name)
    start(out, f"{base}/out", f"{base}/checkpoint").awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{base}/out")


def _query(build, *columns: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        configure(spark)
        out = run(spark, build(readings(spark, sf_dir)), "stream")
        out = out.select(*columns) if columns else out
        return out.fillna(-1, ["median2"]) if "median2" in out.columns else out

    return query


def _interval_join(rows: DataFrame) -> DataFrame:
    """Each reading with those of its plug in the hour before it."""
    a = rows.select(F.col("event_id").alias("later"), "plug_key", F.col("ts").alias("ts_a")).withWatermark("ts_a", DELAY)
    b = rows.select(F.col("event_id").alias("earlier"), F.col("plug_key").alias("plug_b"), F.col("ts").alias("ts_b")).withWatermark("ts_b", DELAY)
    return a.join(b, F.expr("plug_key = plug_b AND ts_b < ts_a AND ts_b >= ts_a - INTERVAL 1 HOUR")).select("later", "earlier", "plug_key")


SPLIT_DAY = 19_737


def late_drop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Slices when the older half of the readings comes last: what the watermark of the batch before has passed is dropped."""
    configure(spark)
    base = place(spark, "late")
    rows = from_events(tables.events(spark, sf_dir))
    day = F.col("t_us") / DAY
    for part in (day.between(SPLIT_DAY, SPLIT_DAY + 8), day > SPLIT_DAY + 8, day < SPLIT_DAY):
        rows.where(part).repartition(1).write.mode("append").parquet(f"{base}/in")
    fed = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    return run(spark, slice_stream(stamped(fed), delay="1 day"), "late").select("plug_key", "slice_id", "n_load", "sum_v")


def _enriched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Readings joined with a registry of plugs that does not change: stream with table."""
    known = from_events(tables.events(spark, sf_dir)).groupBy("plug_key").agg(F.min("t_us").alias("since_us"))
    return run(spark, readings(spark, sf_dir).join(known, "plug_key").select("event_id", "plug_key", "since_us"), "enriched")


QUERIES = {
    "stream_slices": _query(slice_stream, "plug_key", "slice_id", "n_load", "sum_v", "avg_fp"),
    "stream_dedup": _query(lambda r: stamped(repeated(r.drop("ts"))).withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["plug_key", "t_us"]), "plug_key", "t_us"),
    "stream_stale": _query(lambda r: stateful(repeated(r.drop("ts")), "plug_key", processors.StaleGuard()), "plug_key", "event_id"),
    "stream_shed": _query(lambda r: stateful(r.drop("ts"), "plug_key", processors.VariabilityGate())),
    "stream_forecast": _query(lambda r: stateful(r.drop("ts"), "plug_key", processors.ForecastProcessor())),
    "stream_forecast_heartbeat": heartbeat_stream,
    "stream_share": _query(lambda r: share_stream(r.drop("ts"))),
    "stream_share_buckets": _query(lambda r: share_stream(r.drop("ts"), held="buckets")),
    "stream_interval_join": _query(_interval_join),
    "stream_static_join": _enriched,
    "stream_late_drop": late_drop,
}

ORACLES = {
    "stream_slices": sql(E, slices(), final=f"SELECT plug_key, slice_id, n_load, sum_v, avg_fp FROM s WHERE (slice_id + 1) * {HOUR} <= (SELECT max(t_us) // 1000 * 1000 FROM e) - {HOUR}"),
    "stream_dedup": sql(E, DUP, final="SELECT DISTINCT plug_key, t_us FROM dup"),
    "stream_stale": sql(E, DUP, final="SELECT plug_key, event_id FROM dup a WHERE NOT EXISTS (SELECT 1 FROM dup b WHERE b.plug_key = a.plug_key AND b.event_id < a.event_id AND b.t_us >= a.t_us)"),
    "stream_shed": sql(E, shed(), final="SELECT event_id, plug_key, t_us, v FROM shed", recursive=True),
    "stream_forecast": sql(E, LADDER, slices(), windows(), forecast(), final=FORECASTS + " QUALIFY win_id <> max(win_id) OVER (PARTITION BY key, size)"),
    "stream_forecast_heartbeat": BY_HEARTBEAT,
    "stream_share": ON_UPDATE,
    "stream_share_buckets": ON_UPDATE,
    "stream_interval_join": sql(E, final=f"SELECT a.event_id AS later, b.event_id AS earlier, a.plug_key FROM e a JOIN e b ON a.plug_key = b.plug_key AND b.t_us < a.t_us AND b.t_us >= a.t_us - {HOUR}"),
    "stream_static_join": sql(E, final="SELECT event_id, plug_key, min(t_us) OVER (PARTITION BY plug_key) AS since_us FROM e"),
    "stream_late_drop": sql(E, f"n AS (SELECT * FROM e WHERE t_us >= {SPLIT_DAY * DAY})", slices("n"), final=f"SELECT plug_key, slice_id, n_load, sum_v FROM s WHERE (slice_id + 1) * {HOUR} <= (SELECT max(t_us) // 1000 * 1000 FROM e) - {DAY}"),
}
