"""What the training-data operators share: scratch tables, row keys, skew-safe joins, ranks.

Every intermediate result that a later job needs is a Parquet table under the folder that
``spark.checkpoint.dir`` names, which driver and executors share; no job depends on blocks that only
one executor holds.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import session
from ..session import scratch, shared_root, table

#: A word is a run of anything but these ASCII blanks (space, tab to carriage return).
WORD = r"[^\x20\x09-\x0D]+"
BLANKS = " \t\n\x0b\x0c\r"
#: A group counts as hot from this share of all rows on, so that there are at most as many hot groups.
HOT_SHARE = 1024


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """While a job runs, Arrow batches of few rows (the default is 10,000): what the JVM holds of whole texts is small too.
    The session gets its own setting back."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    if not 0 < int(before) <= rows:
        spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def written(df: DataFrame, tag: str) -> DataFrame:
    """df as a written table, made in small Arrow batches."""
    with small_batches(df.sparkSession):
        return session.written(df, tag)


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", rows: int = 1000, most_bytes: int = 1 << 22) -> Iterator[pa.RecordBatch]:
    """Arrow batches cut, without a copy, to few rows and bytes of a column each (one row may be longer).

    What a task makes of texts is bounded by this, whatever the session's own batch size is.
    """
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(column))), 0).to_numpy()
        ends = np.cumsum(sizes, dtype=np.int64)
        at = 0
        while at < batch.num_rows:
            before = int(ends[at - 1]) if at else 0
            stop = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + most_bytes, "right"))))
            yield batch.slice(at, stop - at)
            at = stop


def with_row_key(docs: DataFrame, tag: str = "rows") -> DataFrame:
    """docs and ``__file``, ``__row``: a key of each row that stays the same over scans.

    It is the place of the row in its Parquet file. Rows that don't come from files are written first.
    """
    try:
        place = docs.metadataColumn("_metadata")
        return docs.select("*", F.xxhash64(place["file_path"]).alias("__file"), place["row_index"].alias("__row"))
    except AnalysisException as e:  # a plan that is no file scan has no such column
        if not (e.getCondition() or "").startswith(("UNRESOLVED_COLUMN", "METADATA_COLUMN", "FIELD_NOT_FOUND")):
            raise
    docs = written(docs, tag)
    place = docs.metadataColumn("_metadata")
    return docs.select("*", F.xxhash64(place["file_path"]).alias("__file"), place["row_index"].alias("__row"))


def held(df: DataFrame, keep: Sequence[str], **columns) -> DataFrame:
    """keep and new columns, computed once a row: a one-row generator, through which the optimizer moves no
    filter. Without it, a filter on a result would repeat these expressions inside every lambda that uses them."""
    return df.select(*keep, F.inline(F.array(F.struct(*(c.alias(k) for k, c in columns.items())))))


def attach(rows: DataFrame, groups: DataFrame, key: str, count: str, total: int | None = None) -> DataFrame:
    """Left join of rows to a *written* table of groups (one row a key), with no hot key in one task.

    ``count`` is the column of ``groups`` with the number of rows of the key. At most HOT_SHARE keys hold
    1/HOT_SHARE of all rows each: these are broadcast (a proven bound), the others joined by shuffle.
    """
    total = groups.agg(F.sum(count)).first()[0] or 0 if total is None else total
    least = max(1000, total // HOT_SHARE)
    hot = groups.where(F.col(count) >= least)
    cold = rows.join(groups.where(F.col(count) < least), key, "left")
    if not hot.take(1):
        return cold
    cold = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(groups.where(F.col(count) < least), key, "left")
    return cold.unionByName(rows.join(F.broadcast(hot), key, "inner"))


#: Most bytes of keys that are broadcast to spare a shuffle of whole texts; beyond that Spark joins by shuffle.
MOST_BROADCAST = 16 << 20


def by_key(rows: DataFrame, keyed: DataFrame, key: Sequence[str], how: str, row_bytes: int = 48) -> DataFrame:
    """Join of rows with a *written* narrow table by a unique key: broadcast if its counted size is small."""
    small = keyed.count() * row_bytes <= MOST_BROADCAST
    return rows.join(F.broadcast(keyed) if small else keyed, list(key), how)


def ranked(df: DataFrame, order: Sequence, name: str, tag: str) -> DataFrame:
    """df with the 0-based position of each row in the order, without a window over one partition.

    Range partitions are sorted and written; offsets come from the counts per partition.
    """
    cols = df.columns
    sorted_df = df.repartitionByRange(*order).sortWithinPartitions(*order)
    sorted_df = written(sorted_df.select("*", F.monotonically_increasing_id().alias("__at")), tag)
    parts = F.shiftright("__at", 33)
    local = sorted_df.withColumn("__part", parts)
    counts = local.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    # one row a partition: bounded by the number of partitions, not by the data
    starts = counts.select("__part", (F.sum("__n").over(Window.orderBy("__part")) - F.col("__n")).alias("__start"))
    first = F.col("__at") - F.shiftleft(F.col("__part"), 33)
    return local.join(F.broadcast(starts), "__part").select(*cols, (first + F.col("__start")).alias(name))


__all__ = ["attach", "by_key", "held", "ranked", "schema", "scratch", "shared_root", "slices", "table", "with_row_key", "written"]

LONG, STR, BIN, INT = T.LongType(), T.StringType(), T.BinaryType(), T.IntegerType()


def schema(**fields: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in fields.items()])
