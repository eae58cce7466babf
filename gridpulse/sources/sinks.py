"""Sinks that write in parallel; none gathers rows anywhere."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame


def parquet(df: DataFrame, path: str, by: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    writer = df.write.mode(mode)
    (writer.partitionBy(*by) if by else writer).parquet(path)


def bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table whose joins and aggregations by ``key`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def nothing(df: DataFrame) -> None:
    """Run a plan to its end without keeping rows."""
    df.write.format("noop").mode("overwrite").save()


def by_batch(path: str) -> Callable[[DataFrame, int], None]:
    """For ``foreachBatch``: a batch that is run again overwrites what it wrote before."""

    def write(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch={batch}")

    return write
