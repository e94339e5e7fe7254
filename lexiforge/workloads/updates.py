"""Real-time updates: inserts after a batch load, a change log, a stream of changes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import IndexStore
from ..session import scratch, table
from ..sources.load import load_documents
from ..streaming.updates import Updater, final_changes, numbered_changes, run_updates
from .registry import freq_sql, query, tok

#: The last seven of a hundred documents come by updates, as in the experiment; results are over all.
BATCH = "doc_id % 100 < 93"
FREQ = f"select term, doc_id, tf from {freq_sql()}"
FINAL = """n as (select count(*) as n from documents),
  c as (select event_id % (select n from n) as doc_id, event_type, ts, event_id from events),
  l as (select * from c qualify row_number() over (partition by doc_id order by ts desc, event_id desc) = 1),
  f as (select d.doc_id, case when l.doc_id is null or l.event_type = 'signup' then d.text else u.text end as text
    from documents d left join l using (doc_id) left join documents u on u.doc_id = (d.doc_id + 1) % (select n from n)
    where l.event_type is null or l.event_type <> 'error')"""


def batch_store(spark: SparkSession, sf_dir: str, where: str | None = BATCH, indexes=("freq",)) -> IndexStore:
    """A store with a batch build of part of the documents."""
    store = IndexStore(spark, scratch(spark, "store"))
    docs = load_documents(spark, sf_dir)
    Updater(store, indexes).insert(docs.where(where) if where else docs)
    return store


@query(FREQ)
def incremental_insert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Batch build of 93 %, the rest inserted: the same as the index of all."""
    store = batch_store(spark, sf_dir)
    Updater(store).insert(load_documents(spark, sf_dir).where(f"not ({BATCH})"))
    return store.table("freq").select("term", "doc_id", "tf")


@query(FREQ)
def incremental_insert_eventual(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with documents visible before their postings are."""
    store = batch_store(spark, sf_dir)
    Updater(store, visibility="eventual").insert(load_documents(spark, sf_dir).where(f"not ({BATCH})"))
    return store.table("freq").select("term", "doc_id", "tf")


@query(FREQ)
def compacted_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = batch_store(spark, sf_dir)
    Updater(store).upsert(load_documents(spark, sf_dir).where(f"not ({BATCH})"))
    store.compact()
    return store.table("freq").select("term", "doc_id", "tf")


def changed_store(spark: SparkSession, sf_dir: str, indexes=("freq",)) -> IndexStore:
    docs = load_documents(spark, sf_dir)
    store = batch_store(spark, sf_dir, None, indexes)
    changes = final_changes(numbered_changes(table(spark, sf_dir, "events"), docs.select("doc_id", "content")))
    Updater(store, indexes).apply(changes.withColumn("seq", F.col("event_id")))
    return store


@query(f"with {FINAL} select doc_id, md5(text) as content_md5 from f")
def changelog_final_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    return changed_store(spark, sf_dir, ()).table("docs").select("doc_id", F.md5("content").alias("content_md5"))


@query(f"with {FINAL} select term, doc_id, count(*)::bigint as tf from (select doc_id, unnest({tok()}) as term from f) group by all")
def changelog_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return changed_store(spark, sf_dir).table("freq").select("term", "doc_id", "tf")


@query(f"with {FINAL} select coalesce(d.doc_id, f.doc_id) as doc_id, case when f.doc_id is null then 'removed' when d.doc_id is null then 'added' else 'changed' end as status from documents d full join f on d.doc_id = f.doc_id where d.text is distinct from f.text")
def join_full_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Full outer difference of the store before and after the change log."""
    store = changed_store(spark, sf_dir, ())
    before = store.table("docs", as_of=1).select("doc_id", F.md5("content").alias("a"))
    after = store.table("docs").select("doc_id", F.md5("content").alias("b"))
    status = F.when(F.col("b").isNull(), "removed").when(F.col("a").isNull(), "added").otherwise("changed")
    return before.join(after, "doc_id", "full").where(~F.col("a").eqNullSafe(F.col("b"))).select("doc_id", status.alias("status"))


@query(f"with {FINAL} select term, count(*)::bigint as df, sum(tf)::bigint as hits from (select term, doc_id, count(*) as tf from (select doc_id, unnest({tok()}) as term from f) group by all) group by term")
def stats_after_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Statistics carried over a change log from the postings that came and went."""
    from ..operators import stats

    store = changed_store(spark, sf_dir)
    old, new = store.table("freq", as_of=1), store.table("freq")
    touched = spark.read.parquet(store.segments()[-1].paths["superseded"]).select("doc_id")
    gone, came = (t.join(touched, "doc_id", "left_semi") for t in (old, new))
    return stats.apply_delta(stats.term_stats(old), came, gone)


@query(FREQ)
def stream_insert_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The held-out documents as a stream of clients (one per source), applied in micro-batches."""
    store = batch_store(spark, sf_dir)
    docs = load_documents(spark, sf_dir).where(f"not ({BATCH})")
    path = scratch(spark, "clients")
    changes = docs.select(F.lit("insert").alias("op"), "doc_id", "content", F.col("doc_id").alias("seq"), "source")
    changes.repartition(4, "source").write.parquet(path)
    stream = spark.readStream.schema(changes.schema).option("maxFilesPerTrigger", 2).parquet(path)
    run_updates(stream.drop("source"), store, "clients", scratch(spark, "progress")).awaitTermination()
    return store.table("freq").select("term", "doc_id", "tf")
