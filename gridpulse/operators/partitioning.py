"""Partition grains of the filter: a house, a household or a plug."""

from __future__ import annotations

from pyspark.sql import DataFrame

GRAINS = {"house": ["house_id"], "household": ["house_id", "household_id"], "plug": ["house_id", "plug_key"]}


def by(df: DataFrame, grain: str = "plug", partitions: int | None = None) -> DataFrame:
    cols = GRAINS[grain]
    return df.repartition(partitions, *cols) if partitions else df.repartition(*cols)
