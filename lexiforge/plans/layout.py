"""Regions: contiguous key ranges as sorted files, their bounds and the fence map over them."""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import FENCE_MAP


def region_of(key: Column | str, bounds: Sequence[str]) -> Column:
    """Number of the region that holds a key: how many bounds are at or below it."""
    col = F.col(key) if isinstance(key, str) else key
    known = F.array(*(F.lit(b) for b in bounds)) if bounds else F.array().cast("array<string>")
    return F.size(F.filter(known, lambda b: b <= col))


def region_bounds(postings: DataFrame, regions: int, key: str = "term", per_region: int = 100) -> list[str]:
    """Bounds from quantiles of a sample; about per_region keys for each region reach the driver."""
    rows = postings.count()
    sample = postings.select(key).where(F.col(key).isNotNull()).sample(min(1.0, regions * per_region / max(rows, 1)), seed=1)
    keys = sorted(r[0] for r in sample.collect())
    return sorted({keys[len(keys) * i // regions] for i in range(1, regions)}) if keys else []


def arranged(postings: DataFrame, regions: int | None = None, bounds: Sequence[str] | None = None, keys: Sequence[str] = ("term", "doc_id")) -> DataFrame:
    """Rows in region order, sorted inside regions by the keys.

    Given bounds need no sampling pass and deal by the first key alone; else Spark samples, and bounds run
    over all keys, so a term with very many documents spreads over several regions.
    """
    if bounds is not None:
        dealt = postings.repartitionById(len(bounds) + 1, region_of(keys[0], bounds))
    elif regions:
        dealt = postings.repartitionByRange(regions, *keys)
    else:
        dealt = postings.repartitionByRange(*keys)
    return dealt.sortWithinPartitions(*keys)


def fence_map(spark: SparkSession, path: str, key: str = "term") -> DataFrame:
    """First and last key of each file under a path; read from the sorted key column alone."""
    t = spark.read.parquet(path).select(F.col("_metadata.file_path").alias("file"), F.col(key).alias("k"))
    fences = t.groupBy("file").agg(F.min("k").alias("first_key"), F.max("k").alias("last_key"), F.count(F.lit(1)).alias("rows"))
    return fences.select(*FENCE_MAP.names)


class Fences:
    """The fence map of a range-partitioned, sorted table: which files may hold a key.

    Up to `most` files their fences are kept on the driver (sorted, found by bisection); beyond that the
    written table is asked, and only the files of the range come back.
    """

    def __init__(self, table: DataFrame, most: int = 100_000):
        self.table, self.most, self._held = table, most, None

    def _known(self) -> tuple[list, list, list] | None:
        if self._held is None:
            rows = sorted((r.first_key, r.last_key, r.file) for r in self.table.where("first_key is not null").limit(self.most + 1).collect())
            self._held = tuple(map(list, zip(*rows))) if 0 < len(rows) <= self.most else ([], [], []) if not rows else ()
        return self._held or None

    def between(self, lo, hi=None) -> list[str]:
        """Files that may hold keys of [lo, hi]."""
        hi = lo if hi is None else hi
        known = self._known()
        if known:
            first, last, files = known
            return files[bisect_left(last, lo) : bisect_right(first, hi)]
        return sorted(r.file for r in self.table.where((F.col("last_key") >= F.lit(lo)) & (F.col("first_key") <= F.lit(hi))).select("file").collect())

    def holding(self, keys: Iterable) -> list[str]:
        """Files that may hold any of a bounded number of keys."""
        keys = sorted(set(keys))
        if not keys:
            return []
        if self._known():
            return sorted({f for k in keys for f in self.between(k)})
        return self.between(keys[0], keys[-1])


def rebalanced(df: DataFrame, *keys: str) -> DataFrame:
    """Files of even size by the optimizer's rebalancing; each is sorted."""
    return df.hint("rebalance", *keys).sortWithinPartitions(*keys)
