"""Searches by the six workload terms, expressions, phrases, ranks, facets."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import access, build, search
from ..plans.choose import PointProfile, pick
from ..session import table, written
from ..sources.load import load_documents
from .registry import bands_sql, freq_sql, index_of, query, tok, workload_terms

SEARCH = f"with {bands_sql()}, f as {freq_sql()} select band::int as band, term, doc_id from w join f using (term)"


def _each_band(spark: SparkSession, sf_dir: str, run) -> DataFrame:
    index = index_of(spark, sf_dir)
    parts = [run(index, term).select(F.lit(band).alias("band"), F.lit(term).alias("term"), "doc_id") for band, term, _ in workload_terms(index)]
    return reduce(DataFrame.unionByName, parts)


@query(SEARCH)
def search_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _each_band(spark, sf_dir, search.scan)


@query(SEARCH)
def search_sequential(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Id batches in one task; a read per document (fetch_batch=1) is timed by the bench."""
    return _each_band(spark, sf_dir, lambda i, t: search.sequential(i, t, fetch_batch=256))


@query(SEARCH)
def search_parallel(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _each_band(spark, sf_dir, search.parallel)


@query(SEARCH)
def search_auto(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _each_band(spark, sf_dir, search.auto)


@query(f"with {bands_sql()} select band::int as band, term, doc_id from w join documents on contains(lower(text), term)")
def search_scan_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _each_band(spark, sf_dir, lambda i, t: search.scan(i, t, "substring"))


@query()
def strategy_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The choice by the published profile, for the published document counts of the same shares."""
    index = index_of(spark, sf_dir)
    rows, published = [], PointProfile(n_docs=index.n_docs())
    for band, term, df in workload_terms(index):
        c = pick(df, published)
        rows.append((band, term, df, c.strategy, *(float(c.seconds[s]) for s in ("scan", "sequential", "parallel"))))
    return spark.createDataFrame(rows, "band int, term string, df bigint, strategy string, scan_s double, sequential_s double, parallel_s double")


@query(f"select term, doc_id, tf from {freq_sql()} where starts_with(term, 'the')")
def wildcard_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return access.wildcard(index_of(spark, sf_dir), "the*").select("term", "doc_id", "tf")


@query(f"select term, doc_id, tf from {freq_sql()} where term like 'th%e_'")
def wildcard_general(spark: SparkSession, sf_dir: str) -> DataFrame:
    return access.wildcard(index_of(spark, sf_dir), "th*e?").select("term", "doc_id", "tf")


@query(f"select term, doc_id, tf from {freq_sql()} where term between 'th' and 'ti'")
def term_range_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return access.term_range(index_of(spark, sf_dir), "th", "ti").select("term", "doc_id", "tf")


@query(f"select doc_id from {freq_sql()} where term = 'in' intersect select doc_id from {freq_sql()} where term = 'the'")
def bool_and(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.boolean(index_of(spark, sf_dir), "and", "in", "the")


@query(f"select distinct doc_id from {freq_sql()} where term in ('in', 'the')")
def bool_or(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.boolean(index_of(spark, sf_dir), "or", "in", "the")


@query(f"select doc_id from {freq_sql()} where term = 'in' except select doc_id from {freq_sql()} where term = 'the'")
def bool_not(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.boolean(index_of(spark, sf_dir), "not", "in", "the")


@query(f"with f as materialized {freq_sql()} select doc_id from f where term = 'in' intersect select doc_id from f where term = 'the' or starts_with(term, 'der') except select doc_id from f where term = 'of'")
def bool_expression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.parse(index_of(spark, sf_dir), "in AND (the OR der*) AND NOT of")


PLACES = "select doc_id, unnest(list_filter(range(len(t)), lambda i: {})) as start from (select doc_id, {} as t from documents)"


@query(f"select doc_id, start::int as start from ({PLACES.format("t[i + 1] = 'of' and t[i + 2] = 'the'", tok())})")
def phrase_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.phrase(index_of(spark, sf_dir), ["of", "the"])


@query(f"select doc_id, start::int as start from ({PLACES.format("t[i + 1] = 'of' and (t[i + 2] = 'the' or t[i + 3] = 'the' or t[i + 4] = 'the' or (i > 0 and t[i] = 'the') or (i > 1 and t[i - 1] = 'the') or (i > 2 and t[i - 2] = 'the'))", tok())})")
def proximity_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.proximity(index_of(spark, sf_dir), "of", "the", 3)


@query(f"with f as materialized {freq_sql()}, s as (select term, count(*) as df from f group by term) select doc_id, round(sum(tf * ln((select count(*) from documents)::double / df)), 6) as score from f join s using (term) where term in ('the', 'que') group by doc_id order by score desc, doc_id limit 10")
def ranked_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.ranked(index_of(spark, sf_dir), ["the", "que"])


@query(f"with f as materialized {freq_sql()}, s as (select term, count(*) as df from f group by term), z as (select doc_id, sum(tf) as size from f group by doc_id), n as (select count(*)::double as n from documents), m as (select sum(tf)::double / (select n from n) as m from f) select doc_id, round(sum(ln(1 + ((select n from n) - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * size / (select m from m)))), 6) as score from f join s using (term) join z using (doc_id) where term in ('the', 'que') group by doc_id order by score desc, doc_id limit 10")
def ranked_search_bm25(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.ranked(index_of(spark, sf_dir), ["the", "que"], model="bm25")


@query(f"select lang, quality, count(*)::bigint as docs from {freq_sql()} join documents using (doc_id) left join labels using (doc_id) where term = 'in' group by all")
def facet_by_lang_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = index_of(spark, sf_dir)
    attributes = index.docs.select("doc_id", "lang").join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id", "left")
    return search.facets(search.parallel(index, "in"), attributes, ["lang", "quality"])


@query(f"select date_trunc('day', ts) as day, event_type, count(*)::bigint as docs from {freq_sql()} join events on event_id = doc_id where term = 'in' and ts >= (select max(ts) from events) - interval 30 day group by all")
def facet_time_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that mention a term, by day and type of their event, in the last thirty days."""
    events = table(spark, sf_dir, "events")
    last = events.agg(F.max("ts")).first()[0]
    attributes = events.select(F.col("event_id").alias("doc_id"), "ts", "event_type", F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"))
    found = search.parallel(index_of(spark, sf_dir), "in")
    return search.facets(found, attributes, ["day", "event_type"], F.col("ts") >= F.lit(last) - F.expr("interval 30 days"))


@query(f"select date_trunc('month', o_orderdate) as month, sum(cast(round(l_extendedprice * 100) as bigint))::bigint as cents from {freq_sql('part', 'p_partkey', 'p_name')} join lineitem on l_partkey = doc_id join orders on o_orderkey = l_orderkey where term = 'red' group by 1")
def field_search_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Revenue by month of the parts whose name has a term."""
    parts = build.freq_postings(load_documents(spark, sf_dir, "part")).where("term = 'red'").select(F.col("doc_id").alias("l_partkey"))
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice").join(parts, "l_partkey", "left_semi")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderdate")
    cents = F.sum(F.round(F.col("l_extendedprice") * 100).cast("bigint")).alias("cents")
    return items.join(orders, "l_orderkey").groupBy(F.date_trunc("month", "o_orderdate").cast("timestamp_ntz").alias("month")).agg(cents)


@query(f"with b as (select item_id, ' ' || array_to_string({tok()}, ' ') || ' ' as p from benchmark), d as (select doc_id, ' ' || array_to_string({tok()}, ' ') || ' ' as c from documents) select item_id, doc_id from b join d on contains(c, p)")
def benchmark_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark passage: found by its rarest term, then verified in place."""
    index = index_of(spark, sf_dir)
    items = load_documents(spark, sf_dir, "benchmark").select(F.col("doc_id").alias("item_id"), tokens("content").alias("t")).where(F.size("t") > 0)
    places = items.select("item_id", F.posexplode("t").alias("at", "term")).join(index.terms.select("term", "df"), "term", "left")
    # an item with a term that no document has is nowhere
    best = places.groupBy("item_id").agg(F.min(F.struct(F.coalesce("df", F.lit(0)).alias("df"), "at", "term")).alias("x")).where("x.df > 0")
    anchors = best.select("item_id", "x.at", "x.term").join(index.pos.select("term", "doc_id", "positions"), "term")
    anchors = anchors.select("item_id", "doc_id", F.explode("positions").alias("p"), "at").select("item_id", "doc_id", (F.col("p") - F.col("at")).alias("start")).where("start >= 0")
    starts = written(anchors.groupBy("doc_id", "item_id").agg(F.collect_set("start").alias("starts")), "anchors")
    docs = index.docs.join(starts.select("doc_id").distinct(), "doc_id", "left_semi").select("doc_id", tokens("content").alias("c"))
    both = starts.join(docs, "doc_id").join(items, "item_id")
    return both.where(F.exists("starts", lambda s: F.slice("c", s + 1, F.size("t")) == F.col("t"))).select("item_id", "doc_id")
