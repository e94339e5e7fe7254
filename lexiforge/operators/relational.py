"""Relational pieces around text and index that Spark has no single operator for, without pair blow-up."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def last_before(rows: DataFrame, key: str, order: Sequence[str], left, right, value: str, name: str) -> DataFrame:
    """As-of join within one table: for rows where `left` holds, the value of the last row strictly before
    (by order, per key) where `right` holds. A window over the rows, no inequality join."""
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn(name, F.last(F.when(right, F.col(value)), ignorenulls=True).over(w)).where(left)


def interval_pairs(a: DataFrame, b: DataFrame, key: str, a_ts: str, b_ts: str, seconds: int) -> DataFrame:
    """Pairs of rows of a key with a_ts < b_ts <= a_ts + seconds: buckets of that length make it an equi-join."""
    bucket = lambda ts: F.floor(F.unix_micros(F.col(ts).cast("timestamp")) / (seconds * 1_000_000))
    left = a.withColumn("__bucket", F.explode(F.array(bucket(a_ts), bucket(a_ts) + 1)))
    right = b.withColumn("__bucket", bucket(b_ts))
    near = (F.col(b_ts) > F.col(a_ts)) & (F.col(b_ts) <= F.col(a_ts) + F.expr(f"interval {seconds} seconds"))
    return left.join(right, [key, "__bucket"]).where(near).drop("__bucket")


def count_in_reach(rows: DataFrame, key: str, value: str, reach) -> DataFrame:
    """(key, pairs): per key the number of pairs (x, y) with value(x) < value(y) <= reach(value(x)).

    A theta join counted without its pairs: values are counted, both ends of each reach become probes, and a
    running count over values and probes answers them. Windows run over distinct values, not rows.
    """
    counts = rows.where(F.col(value).isNotNull()).groupBy(key, value).agg(F.count(F.lit(1)).alias("n"))
    points = counts.select(key, F.col(value).cast("long").alias("v"), F.lit(0).alias("probe"), "n", F.lit(0).cast("long").alias("sign"))
    ends = counts.select(key, F.explode(F.array(F.struct(reach(F.col(value)).cast("long").alias("v"), F.lit(1).cast("long").alias("s")), F.struct(F.col(value).cast("long").alias("v"), F.lit(-1).cast("long").alias("s")))).alias("e"), F.col("n").alias("m"))
    probes = ends.select(key, F.col("e.v").alias("v"), F.lit(1).alias("probe"), F.lit(0).cast("long").alias("n"), (F.col("e.s") * F.col("m")).alias("sign"))
    w = Window.partitionBy(key).orderBy("v", "probe").rowsBetween(Window.unboundedPreceding, 0)
    running = points.unionByName(probes).withColumn("below", F.sum("n").over(w))
    return running.groupBy(key).agg(F.sum(F.col("below") * F.col("sign")).alias("pairs"))


def ranks_by_value(rows: DataFrame, group: str, value: str) -> DataFrame:
    """rows with rank, dense_rank and cume_dist of the value (descending) within its group.

    Ties share a rank, so ranks hang on the value alone: windows run over the distinct values of a group,
    and rows look theirs up.
    """
    counts = rows.groupBy(group, value).agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy(group).orderBy(F.desc(value))
    up_to = F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0))
    total = F.sum("n").over(Window.partitionBy(group))
    known = counts.select(group, value, (up_to - F.col("n") + 1).alias("rank"), F.dense_rank().over(w).alias("dense_rank"), (up_to / total).alias("cume_dist"))
    return rows.join(known, [group, value])


def top_per_group(rows: DataFrame, group: str, order: Sequence, k: int) -> DataFrame:
    """Up to k first rows of each group; Spark cuts groups before they are shuffled."""
    return rows.withColumn("__nth", F.row_number().over(Window.partitionBy(group).orderBy(*order))).where(F.col("__nth") <= k).drop("__nth")
