"""Streaming queries over events and the change log; SQL gives the batch result they must reach."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table
from ..sources.load import load_documents
from ..streaming import windows
from ..streaming.updates import numbered_changes
from .registry import query
from .updates import FINAL

FILES = 4


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _bounds(df: DataFrame) -> DataFrame:
    at = lambda c: F.unix_micros(F.col(f"w.{c}"))
    return df.withColumns({"from_us": at("start"), "to_us": at("end")}).drop("w", "batch")


HOUR = 3_600_000_000
TUMBLING = f"select (epoch_us(ts) // {HOUR}) * {HOUR} as from_us, (epoch_us(ts) // {HOUR} + 1) * {HOUR} as to_us, event_type, count(*)::bigint as n from events group by all"


@query(TUMBLING)
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = windows.replay(_events(spark, sf_dir), FILES, "ts")
    return _bounds(windows.collected(windows.windowed(s, "1 hour"), "complete", "tumbling")).select("from_us", "to_us", "event_type", "n")


@query(TUMBLING)
def stream_tumbling_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Update mode: each window as often as it changed; its last state counts."""
    s = windows.replay(_events(spark, sf_dir), FILES, "ts")
    rows = windows.collected(windows.windowed(s, "1 hour"), "update", "tumbling-update")
    last = rows.groupBy("w", "event_type").agg(F.max_by("n", "batch").alias("n"))
    return _bounds(last).select("from_us", "to_us", "event_type", "n")


@query(f"select s * {HOUR // 4} as from_us, s * {HOUR // 4} + {HOUR} as to_us, event_type, count(*)::bigint as n from (select event_type, unnest(range(epoch_us(ts) // {HOUR // 4} - 3, epoch_us(ts) // {HOUR // 4} + 1)) as s from events) group by all")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = windows.replay(_events(spark, sf_dir), FILES, "ts")
    return _bounds(windows.collected(windows.windowed(s, "1 hour", "15 minutes"), "complete", "sliding")).select("from_us", "to_us", "event_type", "n")


@query("with g as (select user_id, ts, case when ts - lag(ts) over w < interval 30 minute then 0 else 1 end as fresh from events window w as (partition by user_id order by ts)), k as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as nth from g) select user_id, epoch_us(min(ts)) as from_us, epoch_us(max(ts)) + 1800000000 as to_us, count(*)::bigint as n from k group by user_id, nth")
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = windows.replay(_events(spark, sf_dir), FILES, "ts")
    return _bounds(windows.collected(windows.sessions(s, "30 minutes"), "complete", "sessions")).select("user_id", "from_us", "to_us", "n")


def _changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_documents(spark, sf_dir).select("doc_id", "content")
    return numbered_changes(table(spark, sf_dir, "events"), docs).select("op", "doc_id", F.col("event_id").alias("seq"))


@query(f"with {FINAL} select doc_id, event_id as seq, case when event_type = 'error' then 'delete' when event_type = 'signup' then 'insert' else 'update' end as op from l")
def stream_latest_version(spark: SparkSession, sf_dir: str) -> DataFrame:
    """State per document; batches arrive out of order (by digest), the newest change wins all the same."""
    changes = _changes(spark, sf_dir).withColumn("arrival", F.md5(F.col("seq").cast("string")))
    s = windows.replay(changes, FILES, "arrival").select("op", "doc_id", "seq")
    rows = windows.collected(windows.latest_version(s), "update", "latest")
    return rows.groupBy("doc_id").agg(F.max("seq").alias("seq"), F.max_by("op", "seq").alias("op"))


@query("select count(*)::bigint as n, sum(event_id)::bigint as ids from events")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = windows.collected(windows.with_twice(_events(spark, sf_dir), FILES, "event_id"), "append", "dedup")
    return rows.agg(F.count(F.lit(1)).alias("n"), F.sum("event_id").alias("ids"))


@query()
def stream_late_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows behind the watermark per batch of a shuffled arrival; accepted and late are all (tested)."""
    # arrival is off by up to two days, the same in every run
    shift = F.pmod(F.xxhash64("event_id"), F.lit(172_800)) * 1_000_000
    return windows.late_and_accepted(spark, _events(spark, sf_dir), FILES, 3600, F.unix_micros("ts") + shift)


@query("select event_type, lang, count(*)::bigint as n from events e left join documents d on d.doc_id = e.event_id % (select count(*) from documents) group by all")
def stream_enrich(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang")
    n = docs.count()
    s = windows.replay(_events(spark, sf_dir), FILES, "ts").withColumn("doc_id", F.pmod("event_id", F.lit(n)))
    rows = windows.collected(windows.enriched(s, docs, "doc_id"), "append", "enrich")
    return rows.groupBy("event_type", "lang").agg(F.count(F.lit(1)).alias("n"))


@query("select c.event_id as click_id, p.event_id as purchase_id from events c join events p on c.user_id = p.user_id and p.ts > c.ts and p.ts <= c.ts + interval 1 day where c.event_type = 'click' and p.event_type = 'purchase'")
def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams joined within a day: watermarks on both bound the state that is kept for late partners."""
    e = _events(spark, sf_dir)
    clicks = windows.replay(e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts")), FILES, "click_ts", tag="clicks")
    bought = windows.replay(e.where("event_type = 'purchase'").select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts")), FILES, "purchase_ts", tag="bought")
    joined = clicks.withWatermark("click_ts", "2 days").join(bought.withWatermark("purchase_ts", "2 days"), F.expr("user_id = buyer and purchase_ts > click_ts and purchase_ts <= click_ts + interval 1 day"))
    return windows.collected(joined.select("click_id", "purchase_id"), "append", "interval").select("click_id", "purchase_id")


@query("select ((nth - 1) // rows)::bigint as batch, count(*)::bigint as n, sum(event_id)::bigint as total from (select event_id, row_number() over (order by event_id nulls first) as nth, ceil(count(*) over () / 3.0)::bigint as rows from events) group by 1")
def stream_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events at an even rate: a rate source lets a third of them arrive in each of three micro-batches."""
    return windows.rated(table(spark, sf_dir, "events"), "event_id", batches=3)
