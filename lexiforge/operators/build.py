"""Index builds: postings with counts or positions, other layouts, wide rows, value indexes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import term_histogram, term_positions
from ..plans.layout import arranged
from ..session import written


def freq_postings(docs: DataFrame, mode: str = "explode", **analyzer) -> DataFrame:
    """(term, doc_id, tf, version). The version is that of the documents, so builds are repeatable."""
    counts = term_histogram(docs, mode, **analyzer)
    return _with_version(counts, docs)


def pos_postings(docs: DataFrame, **analyzer) -> DataFrame:
    """(term, doc_id, positions, version)."""
    return _with_version(term_positions(docs, **analyzer), docs)


def _with_version(postings: DataFrame, docs: DataFrame) -> DataFrame:
    if "version" not in docs.columns:
        return postings.withColumn("version", F.lit(1).cast("bigint"))
    highest = docs.select("version").agg(F.max("version")).first()[0] or 1
    return postings.withColumn("version", F.lit(highest).cast("bigint"))


def build_freq(docs: DataFrame, path: str, regions: int | None = None, bounds: Sequence[str] | None = None, version: int = 1, mode: str = "explode") -> DataFrame:
    """The batch build: count per document, deal by key range, sort, write one sorted file per region."""
    out = term_histogram(docs, mode).withColumn("version", F.lit(version).cast("bigint"))
    arranged(out, regions, bounds).write.parquet(path)
    return docs.sparkSession.read.schema(out.schema).parquet(path)


def build_pos(docs: DataFrame, path: str, regions: int | None = None, bounds: Sequence[str] | None = None, version: int = 1) -> DataFrame:
    out = term_positions(docs).withColumn("version", F.lit(version).cast("bigint"))
    arranged(out, regions, bounds).write.parquet(path)
    return docs.sparkSession.read.schema(out.schema).parquet(path)


def freq_from_pos(pos: DataFrame) -> DataFrame:
    """Counts are the lengths of the position lists: a map over the larger table."""
    return pos.select("term", "doc_id", F.size("positions").cast("bigint").alias("tf"), "version")


def wide_rows(freq: DataFrame, chunk: int = 10_000) -> DataFrame:
    """(term, chunk, docs): all documents of a term in one map, or in several for heavy terms.

    A chunk is a stretch of `chunk` rows of a file, so no map is longer than that and no term, however frequent,
    meets in one task; in a sorted table a term is in few chunks. Postings that aren't read from files are
    written first.
    """
    if not freq.inputFiles():
        freq = written(freq.sortWithinPartitions("term", "doc_id"), "postings")
    place = F.xxhash64("_metadata.file_path", F.floor(F.col("_metadata.row_index") / chunk))
    rows = freq.select("term", "doc_id", "tf", place.alias("chunk"))
    return rows.groupBy("term", "chunk").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("doc_id", "tf")))).alias("docs"))


# ---- compared layouts: the same postings, dealt or keyed otherwise -----------------------------------


def layout_by_document(freq: DataFrame, regions: int | None = None) -> DataFrame:
    """Postings beside their documents: dealt by doc_id, so a term's lookup touches every region."""
    return arranged(freq, regions, keys=("doc_id", "term"))


def layout_combined(pos: DataFrame, regions: int | None = None) -> DataFrame:
    """One table of counts and positions: count-only queries read it by column, but rows are larger."""
    return arranged(pos.withColumn("tf", F.size("positions").cast("bigint")), regions)


def layout_shard_field_term(freq: DataFrame, shards: int = 16, field: str = "content", regions: int | None = None) -> DataFrame:
    """Key (shard, field, term), shards by document: a lookup asks every shard."""
    keyed = freq.withColumns({"shard": F.pmod(F.xxhash64("doc_id"), F.lit(shards)).cast("int"), "field": F.lit(field)})
    return arranged(keyed, regions, keys=("shard", "field", "term", "doc_id"))


def layout_hash(freq: DataFrame, regions: int) -> tuple[DataFrame, DataFrame]:
    """Unsorted main table dealt by hash, and the separate sorted term list that range scans then need."""
    return freq.repartition(regions, "term"), freq.select("term").distinct().repartitionByRange("term").sortWithinPartitions("term")


def build_multi_field(docs: DataFrame, fields: Sequence[str], **analyzer) -> DataFrame:
    """Postings of several text fields: (field, term, doc_id, tf)."""
    out = None
    for f in fields:
        one = term_histogram(docs, text_col=f, **analyzer).withColumn("field", F.lit(f))
        out = one if out is None else out.unionByName(one)
    return out.select("field", "term", "doc_id", "tf")


def value_index(df: DataFrame, columns: Sequence[str], key: str) -> DataFrame:
    """Exact-value index of non-text fields: (column, value, key)."""
    pairs = F.array(*(F.struct(F.lit(c).alias("column"), F.col(c).cast("string").alias("value")) for c in columns))
    return df.select(F.explode(pairs).alias("x"), F.col(key).alias("key")).select("x.column", "x.value", "key").where(F.col("value").isNotNull())
