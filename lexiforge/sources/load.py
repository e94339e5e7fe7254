"""Corpus loading: a given table becomes the document store (a map-only pass)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import html_to_text
from ..session import table

#: Small pages: a fetch of few documents of a sorted file then decodes little more than these.
PAGES = {"parquet.page.size": str(64 << 10), "parquet.page.row.count.limit": "256"}


def spread(docs: DataFrame, key: str = "doc_id") -> DataFrame:
    """docs dealt over all cores if their files make fewer tasks than there are cores; else as they lie.

    Text analysis costs far more than moving a table that small; a large one is never shuffled for this.
    """
    slots = docs.sparkSession.sparkContext.defaultParallelism
    return docs if docs._jdf.queryExecution().toRdd().getNumPartitions() >= slots else docs.repartition(slots, key)


def load_documents(spark: SparkSession, sf_dir: str, source: str = "documents", version: int = 1) -> DataFrame:
    """doc_id, uri, content, lang, source, n_chars, version of a text table."""
    t = table(spark, sf_dir, source)
    none = F.lit(None).cast("string")
    if source == "documents":
        uri, content, lang, origin, key = F.concat(F.lit("doc:"), "doc_id"), F.col("text"), F.col("lang"), F.col("source"), F.col("doc_id")
    elif source == "pages":
        uri, content, lang, origin, key = F.col("url"), html_to_text("html"), none, F.lit("pages"), F.col("page_id")
    elif source == "benchmark":
        uri, content, lang, origin, key = F.concat(F.lit("item:"), "item_id"), F.col("text"), none, F.lit("benchmark"), F.col("item_id")
    elif source == "conversations":  # turns have no single key; turns below 2**20
        uri, content, lang, origin = F.concat_ws("/", F.lit("conv:"), "conv_id", "turn"), F.col("text"), none, F.col("role")
        key = F.shiftleft("conv_id", 20).bitwiseOR(F.col("turn"))
    elif source == "part":
        uri, content, lang, origin, key = F.concat(F.lit("part:"), "p_partkey"), F.col("p_name"), none, F.col("p_brand"), F.col("p_partkey")
    else:
        raise ValueError(f"source: {source}")
    docs = t.select(key.alias("doc_id"), uri.alias("uri"), content.alias("content"), lang.alias("lang"), origin.alias("source"), F.length(content).cast("bigint").alias("n_chars"), F.lit(version).cast("bigint").alias("version"))
    return spread(docs)


def write_document_store(docs: DataFrame, path: str, regions: int | None = None) -> DataFrame:
    """Sorted, range-partitioned files: documents of a key range are neighbours, so fetches touch few pages."""
    by = docs.repartitionByRange(regions, "doc_id") if regions else docs.repartitionByRange("doc_id")
    by.sortWithinPartitions("doc_id").write.options(**PAGES).parquet(path)
    return docs.sparkSession.read.schema(docs.schema).parquet(path)


def read_text_files(spark: SparkSession, path: str, form: str = "csv", **options) -> DataFrame:
    """Documents from CSV, JSON lines or plain text files (columns as in the files).

    A line of a text file is a document whose doc_id is a hash of the file and the line: the same in every scan
    and under any split, and equal for equal lines of a file.
    """
    reader = spark.read.options(**{"header": "true", "escape": '"', "multiLine": "true"} if form == "csv" else {}, **options)
    if form == "text":
        return spark.read.text(path).select(F.xxhash64("_metadata.file_path", "value").alias("doc_id"), F.col("value").alias("content"))
    return getattr(reader, form)(path)


def write_text_files(docs: DataFrame, path: str, form: str = "json") -> None:
    writer = docs.write.option("header", "true").option("escape", '"') if form == "csv" else docs.write
    getattr(writer, form)(path)
