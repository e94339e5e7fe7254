"""Compressed web archives as input: gzip members with one record each, many files read by many tasks."""

from __future__ import annotations

import gzip
import io
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..schemas import BINARY, STRING, schema


def records(stream: io.BufferedIOBase) -> Iterator[tuple[str, bytes]]:
    """(target URI, payload) of each response record of a decompressed archive, one at a time."""
    while line := stream.readline():
        if not line.startswith(b"WARC/"):
            continue
        fields = {}
        while (line := stream.readline()).strip():
            name, _, value = line.decode("utf-8", "replace").partition(":")
            fields[name.strip().lower()] = value.strip()
        block = stream.read(int(fields.get("content-length", "0")))
        if fields.get("warc-type") == "response":
            yield fields.get("warc-target-uri", ""), block.partition(b"\r\n\r\n")[2]


def _read(batches: Iterator[pa.RecordBatch], most_bytes: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Records as they are decompressed: a few megabytes of payload are held, not a whole archive's."""
    urls, payloads, held = [], [], 0

    def table() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(urls, pa.string()), pa.array(payloads, pa.binary())], ["url", "payload"])

    for batch in batches:
        for content in batch.column("content"):
            for url, payload in records(gzip.open(pa.BufferReader(content.as_buffer()))):
                urls.append(url)
                payloads.append(payload)
                held += len(payload)
                if held >= most_bytes:
                    yield table()
                    urls, payloads, held = [], [], 0
    yield table()


def read_archives(spark: SparkSession, path: str, tasks: int | None = None) -> DataFrame:
    """(url, payload) of the archives under a path; files are dealt over the tasks. Compressed files come in Arrow
    batches of Spark's own bound of bytes (64 MB, or one larger file); records are decompressed one by one."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(path).select("path", "content")
    if tasks:
        files = files.repartition(tasks, "path")
    return files.select("content").mapInArrow(_read, schema(url=STRING, payload=BINARY))
