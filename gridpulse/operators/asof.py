"""As-of and range joins without a product of both sides."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, keys: list[str], left_t: str, right_t: str, values: list[str]) -> DataFrame:
    """Each row of ``left`` with the values of the last row of ``right`` up to its time, by key.

    Both sides are put in one order and the last values carried forward; a row
    of ``right`` at the same time counts.  Null values on the right are kept
    apart from missing rows.
    """
    packed = F.struct(*values)
    own = left.select(*left.columns, F.col(left_t).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(right.select(packed.alias("p")).schema["p"].dataType).alias("_p"))
    other = right.select(*keys, F.col(right_t).alias("_t"), F.lit(0).alias("_side"), packed.alias("_p"))
    both = own.unionByName(other, allowMissingColumns=True)
    before = Window.partitionBy(*keys).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("_found", F.last("_p", ignorenulls=True).over(before)).where("_side = 1")
    return found.select(*left.columns, *[F.col(f"_found.{v}").alias(v) for v in values])


def in_range(points: DataFrame, spans: DataFrame, point: str, start: str, end: str, width: int, keys: list[str] | None = None) -> DataFrame:
    """Points joined with spans, start inclusive and end exclusive, by time buckets of ``width`` and a check on the rest.

    A span is copied to each bucket that it touches, so ``width`` should be
    about as long as spans are.
    """
    keys = keys or []
    p = points.withColumn("_b", F.expr(f"{point} div {width}"))
    s = spans.where(F.col(start) < F.col(end)).withColumn("_b", F.explode(F.sequence(F.expr(f"{start} div {width}"), F.expr(f"({end} - 1) div {width}"))))
    return p.join(s, [*keys, "_b"]).where((F.col(start) <= F.col(point)) & (F.col(point) < F.col(end))).drop("_b")


def changed(*columns: str | Column, by: Window) -> Column:
    """Whether a row differs from the one before it, or is the first."""
    now = F.struct(*columns)
    return ~F.lag(now).over(by).eqNullSafe(now)
