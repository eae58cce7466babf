"""Readings, profiles and the tables that carry them.

A reading is ``event_id, t_us, house_id, household_id, plug_id, plug_key, v``.
Loads are whole hundredths of a watt and averages whole thousandths of those,
so sums do not depend on their order; doubles appear in last projections only.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridpulse.sources import tables

SECOND = 1_000_000
HOUR = 3600 * SECOND
DAY = 24 * HOUR
#: Hundredths of a watt times microseconds in a kilowatt hour.
KWH = 360_000_000_000_000
#: A doubled fixed-point average in watts.
FP = 100_000


@dataclass(frozen=True)
class Profile:
    slice_us: int = HOUR
    ladder: tuple[int, ...] = (1, 2, 4, 8, 12)
    period_us: int = DAY
    hb_us: int = 6 * HOUR
    win_short_us: int = DAY
    win_long_us: int = 7 * DAY
    theta: int = 500
    corr_min_loads: int = 1

    def __post_init__(self) -> None:
        for size in self.ladder:
            if self.period_us % (size * self.slice_us) or self.period_us // (size * self.slice_us) < 2:
                raise ValueError(f"a window of {size} slices must divide the period at least twice")

    def slots(self, size: int) -> int:
        """Windows of a size in a period."""
        return self.period_us // (size * self.slice_us)

    @property
    def windows(self) -> dict[str, int]:
        return {"short": self.win_short_us, "long": self.win_long_us}


#: The settings of the original experiments: a reading a second, one-minute slices.
PAPER = Profile(60 * SECOND, (1, 5, 15, 60, 120), DAY, 30 * SECOND, HOUR, DAY, 500, 30)
#: The same for tables whose readings are hours apart.
DILATED = Profile()
#: For readings that are days apart.
DAILY = Profile(DAY, (1, 2, 4, 7, 14), 364 * DAY, 28 * DAY, 28 * DAY, 91 * DAY)


def micros(ts: str) -> Column:
    return F.unix_micros(F.col(ts).cast("timestamp"))


def cents(value: str) -> Column:
    return F.round(F.col(value) * 100).cast("bigint")


def keyed(df: DataFrame, key: str = "plug_key") -> DataFrame:
    """``df`` with the address that a dense plug number stands for: house, household, plug."""
    k = F.col(key)
    return df.withColumn("house_id", F.expr(f"{key} div 5").cast("int")).withColumn("household_id", F.expr(f"({key} % 5) div 3").cast("int")).withColumn("plug_id", ((k % 5) % 3).cast("int"))


ADDRESS = ["event_id", "t_us", "house_id", "household_id", "plug_id", "plug_key", "v"]


def loads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Load readings of the events table."""
    return from_events(tables.events(spark, sf_dir))


def from_events(events: DataFrame) -> DataFrame:
    rows = events.select("event_id", micros("ts").alias("t_us"), F.col("user_id").alias("plug_key"), cents("value").alias("v")).where("t_us is not null and plug_key is not null and v is not null")
    return keyed(rows).select(*ADDRESS)


def works(readings: DataFrame) -> DataFrame:
    """The counter of whole kilowatt hours that each plug's loads, held until the next reading, add up to."""
    by = Window.partitionBy("house_id", "plug_key").orderBy("t_us", "event_id")
    step = F.lag("v").over(by).cast("decimal(38,0)") * (F.col("t_us") - F.lag("t_us").over(by)).cast("decimal(19,0)")
    held = readings.withColumn("step", F.coalesce(step.cast("decimal(38,0)"), F.lit(0).cast("decimal(38,0)")))
    total = F.sum("step").over(by.rowsBetween(Window.unboundedPreceding, 0))
    return held.withColumn("total", total).select("event_id", "t_us", "house_id", "household_id", "plug_id", "plug_key", F.expr(f"total div {KWH}").cast("bigint").alias("work"))


def repeated(readings: DataFrame) -> DataFrame:
    """Loads fed with faults: every 10th once more, every 25th once more with an older stamp; ``event_id`` is the order of arrival."""
    copies = F.expr(f"""filter(array(
        struct(event_id * 3 AS event_id, t_us AS t_us),
        CASE WHEN event_id % 10 = 0 THEN struct(event_id * 3 + 1 AS event_id, t_us AS t_us) END,
        CASE WHEN event_id % 25 = 0 THEN struct(event_id * 3 + 2 AS event_id, t_us - {SECOND} AS t_us) END), x -> x IS NOT NULL)""")
    rest = [c for c in readings.columns if c not in ("event_id", "t_us")]
    return readings.select(F.explode(copies).alias("c"), *rest).select("c.event_id", "c.t_us", *rest)


#: Days, from 1 on, and plugs (one in three) whose loads are missing.
GAP_DAYS = (6, 7, 20)
FIRST_DAY = 19_723  # 2024-01-01


def gapped(readings: DataFrame) -> DataFrame:
    """Loads without those of some plugs on some days."""
    day = F.expr(f"t_us div {DAY}") - FIRST_DAY + 1
    return readings.where(~((F.col("plug_key") % 3 == 0) & day.isin(*GAP_DAYS)))


#: All of a line, so that equal stamps have a total order.
LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax"]


def line_loads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Readings of the lineitem table: a supplier is a plug, its nation a house, a quantity a load."""
    home = tables.supplier(spark, sf_dir).select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("house_id"))
    lines = tables.lineitem(spark, sf_dir).select("l_suppkey", "l_shipdate", *LINE_ORDER)
    rows = lines.join(home, "l_suppkey")
    return rows.select(F.col("l_suppkey").alias("plug_key"), "house_id", micros("l_shipdate").alias("t_us"), cents("l_quantity").alias("v"), *LINE_ORDER)
