"""Versioned cells: (row key, family, qualifier, version) -> value, latest, as of a version, or k versions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

KEY = ["row_key", "family", "qualifier"]


def write_sorted_cells(cells: DataFrame, path: str, regions: int | None = None) -> DataFrame:
    """Files whose entries ascend by row, family, qualifier and version, one family of a table per folder."""
    order = [*KEY, "version"]
    by = cells.repartitionByRange(regions, *order) if regions else cells.repartitionByRange(*order)
    by.sortWithinPartitions(*order).write.parquet(path)
    return cells.sparkSession.read.schema(cells.schema).parquet(path)


def latest(cells: DataFrame, as_of: int | None = None) -> DataFrame:
    """The newest version of each cell (not above as_of): a partial aggregate, no sort."""
    c = cells if as_of is None else cells.where(F.col("version") <= as_of)
    return c.groupBy(*KEY).agg(F.max("version").alias("version"), F.max_by("value", "version").alias("value"))


def versions(cells: DataFrame, most: int = 1, as_of: int | None = None) -> DataFrame:
    """Up to `most` newest versions of each cell."""
    c = cells if as_of is None else cells.where(F.col("version") <= as_of)
    w = Window.partitionBy(*KEY).orderBy(F.desc("version"))
    return c.withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= most).drop("nth")
