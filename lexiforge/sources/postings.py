"""The written index as a Spark data source: one partition per file, terms and prefixes pushed down."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition, StringStartsWith


class FilePart(InputPartition):
    def __init__(self, path: str):
        self.path = path


class TermPostings(DataSource):
    """spark.read.format('term_postings').option('path', ...): options term and prefix, or filters on term."""

    @classmethod
    def name(cls) -> str:
        return "term_postings"

    def schema(self) -> str:
        return "term string, doc_id bigint, tf bigint, version bigint"

    def reader(self, schema) -> PostingsReader:
        return PostingsReader(self.options)


class PostingsReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.term, self.prefix = options["path"], options.get("term"), options.get("prefix")

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("term",) and self.term is None:
                self.term = f.value
            elif isinstance(f, StringStartsWith) and f.attribute == ("term",) and self.prefix is None:
                self.prefix = f.value
            else:
                yield f

    def _condition(self):
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        out = None
        if self.term is not None:
            out = ds.field("term") == self.term
        if self.prefix is not None:
            head = pc.starts_with(ds.field("term"), self.prefix) & (ds.field("term") >= self.prefix)
            out = head if out is None else out & head
        return out

    def partitions(self) -> list[FilePart]:
        """Files whose footer statistics allow the term (sorted files: those of its key range)."""
        import pyarrow.dataset as ds
        import pyarrow.fs as pafs

        fs, base = pafs.FileSystem.from_uri(self.path)
        parts = ds.dataset(base, filesystem=fs, format="parquet").get_fragments(filter=None)
        condition = self._condition()
        if condition is not None:
            parts = (p for p in parts if p.subset(condition).row_groups)
        return [FilePart(p.path) for p in parts]

    def read(self, partition: FilePart) -> Iterator[pa.RecordBatch]:
        import pyarrow.dataset as ds
        import pyarrow.fs as pafs

        fs, _ = pafs.FileSystem.from_uri(self.path)
        found = ds.dataset(partition.path, filesystem=fs, format="parquet")
        yield from found.to_batches(columns=["term", "doc_id", "tf", "version"], filter=self._condition())


def register(spark: SparkSession) -> None:
    """Makes the source known, with filters pushed down to it."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(TermPostings)
