"""Streams of events: windows, sessions, late rows, deduplication, state per key."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import LONG, STRING, schema
from ..session import scratch, written


def replay(df: DataFrame, parts: int, order: str, per_trigger: int = 1, tag: str = "replay") -> DataFrame:
    """A table as a stream: written part after part, as the file source takes files by their age."""
    spark, path = df.sparkSession, scratch(df.sparkSession, tag)
    by_range = written(df.repartitionByRange(parts, order).withColumn("__part", F.spark_partition_id()), tag)
    for part in range(parts):
        by_range.where(F.col("__part") == part).drop("__part").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def collected(stream: DataFrame, mode: str, tag: str) -> DataFrame:
    """Runs a stream over what there is, and returns what it put out as a table.

    complete: the last result; append and update: all rows, with the number of their batch.
    """
    spark = stream.sparkSession
    out, last = scratch(spark, tag), []

    def keep(batch: DataFrame, number: int) -> None:
        path = f"{out}/batch-{number:06d}"
        batch.withColumn("batch", F.lit(number).cast("bigint")).write.mode("overwrite").parquet(path)
        last.append(path)

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", scratch(spark, f"{tag}-progress")).trigger(availableNow=True).start()
    query.awaitTermination()
    if not last:
        return spark.createDataFrame([], stream.schema.add("batch", "bigint"))
    return spark.read.parquet(last[-1]) if mode == "complete" else spark.read.parquet(*dict.fromkeys(last))


def remembered(stream: DataFrame) -> DataFrame:
    """Runs a stream over what there is, and returns what it put out, held in the executors' memory for this session.

    What doesn't fit there goes to their disks, what a lost executor held is computed again; the driver holds no rows.
    """
    held: dict[int, DataFrame] = {}

    def keep(batch: DataFrame, number: int) -> None:
        held[number] = batch.persist(StorageLevel.MEMORY_AND_DISK)
        held[number].count()

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", scratch(stream.sparkSession, "view-progress")).trigger(availableNow=True).start().awaitTermination()
    out = stream.sparkSession.createDataFrame([], stream.schema)
    for number in sorted(held):
        out = out.unionByName(held[number])
    return out


def windowed(events: DataFrame, size: str, slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Events per window and type."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str, late: str = "1 day") -> DataFrame:
    """Sessions per user: events no further apart than the gap."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def latest_version(changes: DataFrame) -> DataFrame:
    """Keeps the newest change per document as state, and puts out each change that is newer than it.

    Changes that come late and are older than what is known are dropped.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        known = state.get[0] if state.exists else -1
        best = None
        for b in batches:
            row = b.loc[b["seq"].idxmax()]
            if row["seq"] > known:
                known, best = int(row["seq"]), row
        state.update((known,))
        if best is not None:
            yield pd.DataFrame({"doc_id": [key[0]], "seq": [known], "op": [best["op"]]})

    return changes.groupBy("doc_id").applyInPandasWithState(step, schema(doc_id=LONG, seq=LONG, op=STRING), schema(seq=LONG), "update", "NoTimeout")


def late_and_accepted(spark: SparkSession, events: DataFrame, files: int, late_seconds: int, arrival) -> DataFrame:
    """(batch, accepted, late): rows of an out-of-order arrival by whether they are behind the watermark.

    The watermark of a batch is the highest time of earlier batches less the allowed lateness.
    """
    stream = replay(events.withColumn("arrival", arrival), files, "arrival", tag="late")
    high: dict[int, float] = {}
    rows: list[tuple[int, int, int]] = []

    def count(batch: DataFrame, number: int) -> None:
        before = max((v for k, v in high.items() if k < number), default=None)
        at = F.unix_micros(F.col("ts").cast("timestamp"))
        behind = F.lit(False) if before is None else at < F.lit(before - late_seconds * 1_000_000)
        late, n, top = batch.agg(F.count_if(behind), F.count(F.lit(1)), F.max(at)).first()
        high[number] = max(before or 0, top or 0)
        rows.append((number, n - late, late))

    stream.writeStream.foreachBatch(count).option("checkpointLocation", scratch(spark, "late-progress")).trigger(availableNow=True).start().awaitTermination()
    return spark.createDataFrame(sorted(rows), "batch bigint, accepted bigint, late bigint")


def with_twice(events: DataFrame, files: int, key: str, late: str = "1 day") -> DataFrame:
    """A stream that delivers every event twice, deduplicated by its key within the watermark."""
    twice = events.select("*", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy"))
    return replay(twice, files, "ts", tag="twice").drop("copy").withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def enriched(stream: DataFrame, static: DataFrame, key: str, how: Callable[[DataFrame], DataFrame] = lambda d: d) -> DataFrame:
    """Stream-static join."""
    return how(stream.join(static, key, "left"))


def placed(df: DataFrame, key: str) -> DataFrame:
    """(place, key): the rows of a table numbered from 0 in the order of a key (nulls first), without a global window.

    A row's place is its number in its sorted file plus the rows of the files before; one row a file reaches the driver.
    """
    at = written(df.select(key).repartitionByRange(key).sortWithinPartitions(key), "placed").select(key, F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("nth"))
    before, offsets = 0, []
    for r in sorted(at.groupBy("file").agg(F.count(F.lit(1)).alias("rows")).collect()):
        offsets.append((r.file, before))
        before += r.rows
    known = df.sparkSession.createDataFrame(offsets, "file string, before bigint")
    return at.join(F.broadcast(known), "file").select((F.col("before") + F.col("nth")).alias("place"), key)


def rated(df: DataFrame, key: str, batches: int) -> DataFrame:
    """(batch, n, total) of a table whose rows arrive in the order of a key, at the even rate that takes so many
    micro-batches: a rate source makes the numbers of the places that arrive. total is the sum of the keys."""
    spark, rows_at = df.sparkSession, written(placed(df, key), "places")
    rows = -(-rows_at.count() // batches)
    seen: dict[int, tuple[int, int, int | None]] = {}
    if rows:
        source = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows).option("numPartitions", spark.sparkContext.defaultParallelism).load()

        def keep(batch: DataFrame, number: int) -> None:
            if number < batches:
                seen[number] = (number, *batch.agg(F.count(F.lit(1)), F.sum(key)).first())

        arrived = source.join(rows_at, F.col("value") == F.col("place")).select(key)
        query = arrived.writeStream.foreachBatch(keep).option("checkpointLocation", scratch(spark, "rate-progress")).start()
        try:
            while len(seen) < batches and query.isActive:
                query.awaitTermination(0.2)
        finally:
            query.stop()
        if len(seen) < batches:
            raise RuntimeError(f"the stream ended after {len(seen)} of {batches} batches: {query.exception()}")
    return spark.createDataFrame(sorted(r for r in seen.values() if r[1]), "batch bigint, n bigint, total bigint")


__all__ = ["collected", "enriched", "late_and_accepted", "latest_version", "placed", "rated", "remembered", "replay", "sessions", "windowed", "with_twice"]
