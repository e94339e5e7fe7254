"""Compared ways of keeping an index, and the whole workflow in its order."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from ..functions.text import term_histogram
from ..operators import build, mining, stats
from ..session import scratch, written
from ..sources.load import load_documents, write_document_store
from ..streaming.windows import remembered
from .mining import PUBLISHED, both_orders_sql, pairs_sql
from .registry import freq_sql, query, stats_sql
from .updates import BATCH, batch_store

FREQ = f"select term, doc_id, tf from {freq_sql()}"
SEEN = freq_sql(f"(select * from documents where {BATCH})")


@query(f"select term, doc_id, tf from {SEEN}")
def rebuild_only_stale(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A batch-only index between two builds: documents have come, the index does not know them."""
    store, docs = batch_store(spark, sf_dir), load_documents(spark, sf_dir)
    store.attach({"docs": store.stage(docs.where(f"not ({BATCH})"), "docs", f"plain-{uuid.uuid4().hex}")})
    return store.table("freq").select("term", "doc_id", "tf")


@query(FREQ)
def rebuild_only_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same after its next build, which reads every document again: the update baseline."""
    store, docs = batch_store(spark, sf_dir), load_documents(spark, sf_dir)
    store.attach({"docs": store.stage(docs.where(f"not ({BATCH})"), "docs", f"plain-{uuid.uuid4().hex}")})
    return build.build_freq(store.table("docs"), scratch(spark, "rebuilt")).select("term", "doc_id", "tf")


@query(FREQ)
def in_memory_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-real-time search by a view in memory beside the stored index: visible at once, gone with its session.

    Spark's memory sink would keep all its rows on the driver; here they are in the executors' memory.
    """
    store = batch_store(spark, sf_dir)
    late = written(load_documents(spark, sf_dir).where(f"not ({BATCH})").select("doc_id", "content"), "late")
    path, name = late.inputFiles()[0].rsplit("/", 1)[0], f"view_{uuid.uuid4().hex}"
    remembered(term_histogram(spark.readStream.schema(late.schema).parquet(path), "arrow")).createOrReplaceTempView(name)
    return store.table("freq").select("term", "doc_id", "tf").unionByName(spark.table(name))


WORKFLOW = [
    "select 1 as nth, 'load' as step, count(*) as n from documents",
    f"select 2, 'frequency index', count(*) from {freq_sql()}",
    f"select 3, 'position index', count(*) from {freq_sql()}",
    f"select 4, 'statistics', count(*) from {stats_sql()}",
    f"select 5, 'pairs', count(*) from {both_orders_sql()}",
    f"select 6, 'synonyms', count(*) from (select * from {both_orders_sql()} join {stats_sql()} x on x.term = lo join {stats_sql()} y on y.term = hi where least(fwd, rev) / (x.hits::double * y.hits::double) >= {PUBLISHED})",
]


@query(f"select nth::int as nth, step, n::bigint as n from ({' union all '.join(WORKFLOW)}) as t (nth, step, n)")
def workflow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Load, build, measure, mine: each step starts from what the one before has written. (nth, step, rows written)."""
    root = scratch(spark, "workflow")
    docs = write_document_store(load_documents(spark, sf_dir), f"{root}/docs")
    freq = build.build_freq(docs, f"{root}/freq")
    pos = build.build_pos(docs, f"{root}/pos")
    terms = written(stats.term_stats(freq), "workflow-terms")
    pairs = written(mining.bidirectional_pairs(docs), "workflow-pairs")
    totals = terms.where("hits > 1").select("term", "hits")
    found = written(mining.scored(pairs, totals, PUBLISHED), "workflow-synonyms")
    steps = [("load", docs), ("frequency index", freq), ("position index", pos), ("statistics", terms), ("pairs", pairs), ("synonyms", found)]
    return spark.createDataFrame([(k, name, df.count()) for k, (name, df) in enumerate(steps, 1)], "nth int, step string, n bigint")


BY_LINE = "(select unnest(string_split_regex(text, '\\r\\n|[\\n\\r]')) as line from documents)"


@query(f"select w1, w2, hits from {pairs_sql(BY_LINE, 'line')}")
def pair_counts_by_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours within a line: the line-bounded analyzer."""
    return mining.pair_counts(load_documents(spark, sf_dir), by_line=True)
