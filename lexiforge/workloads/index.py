"""Loading, index builds, layouts, cells and statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import html_to_text
from ..operators import access, build, stats
from ..plans import cells, layout
from ..session import scratch, table
from ..sources.load import load_documents
from .registry import bands_sql, freq_sql, index_of, query, stats_sql, tok, workload_terms

HTML = r"regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]+>', ' ', 'g')"
FREQ = f"select term, doc_id, tf from {freq_sql()}"
POS = f"select term, doc_id, string_agg(pos, ',' order by pos) as positions from (select doc_id, unnest(t) as term, unnest(range(len(t))) as pos from (select doc_id, {tok()} as t from documents)) group by term, doc_id"
CELLS = "(select user_id::varchar as row_key, 'log' as family, event_type as qualifier, event_id as version, props as value from events)"


@query("select doc_id, 'doc:' || doc_id as uri, md5(text) as content_md5, lang, source, length(text)::bigint as n_chars, 1::bigint as version from documents", name="load_documents")
def load_documents_(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load_documents(spark, sf_dir)
    return d.select("doc_id", "uri", F.md5("content").alias("content_md5"), "lang", "source", "n_chars", "version")


@query(f"select page_id as doc_id, url as uri, md5({HTML}) as content_md5 from pages")
def load_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load_documents(spark, sf_dir, "pages")
    return d.select("doc_id", "uri", F.md5("content").alias("content_md5"))


@query(f"select page_id, length(replace(replace(replace(replace(replace(replace(replace(replace({HTML}, '&lt;', '<'), '&gt;', '>'), '&quot;', chr(34)), '&#39;', chr(39)), '&nbsp;', ' '), '&middot;', '·'), '&copy;', '©'), '&amp;', '&'))::bigint as n_chars from pages")
def pages_decoded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select("page_id", F.length(html_to_text("html", "decode")).cast("bigint").alias("n_chars"))


@query(FREQ)
def freq_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The batch build: counted, dealt by key range, sorted and written; the written table is read."""
    docs = load_documents(spark, sf_dir)
    return build.build_freq(docs, scratch(spark, "freq")).select("term", "doc_id", "tf")


@query(FREQ)
def freq_index_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The build with counts per task and given bounds: a single exchange."""
    docs = load_documents(spark, sf_dir)
    bounds = layout.region_bounds(index_of(spark, sf_dir).terms, 8)
    return build.build_freq(docs, scratch(spark, "freq"), bounds=bounds, mode="arrow").select("term", "doc_id", "tf")


@query(POS)
def pos_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    pos = build.build_pos(load_documents(spark, sf_dir), scratch(spark, "pos"))
    return pos.select("term", "doc_id", F.array_join(F.col("positions").cast("array<string>"), ",").alias("positions"))


@query(FREQ)
def freq_from_pos(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.freq_from_pos(index_of(spark, sf_dir).pos).select("term", "doc_id", "tf")


@query(f"select term, doc_id, tf from {freq_sql('(select page_id, ' + HTML + ' as c from pages)', 'page_id', 'c')}")
def pages_freq_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index_of(spark, sf_dir, "pages").freq.select("term", "doc_id", "tf")


@query(f"select term, doc_id, tf from {freq_sql('conversations', '(conv_id << 20) | turn')}")
def conversations_freq_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.freq_postings(load_documents(spark, sf_dir, "conversations")).select("term", "doc_id", "tf")


@query(f"select term, doc_id, tf from {freq_sql('part', 'p_partkey', 'p_name')}")
def part_name_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.freq_postings(load_documents(spark, sf_dir, "part")).select("term", "doc_id", "tf")


@query("select field, term, doc_id, tf from (select 'content' as field, * from " + freq_sql() + " union all select 'lang' as field, * from " + freq_sql("documents", "doc_id", "lang") + ")")
def multi_field_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.build_multi_field(load_documents(spark, sf_dir), ["content", "lang"])


@query()
def region_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fences of the written frequency table: file names differ by run, so there is no SQL for it."""
    return index_of(spark, sf_dir).fences.select("first_key", "last_key", "rows")


@query(f"select term, count(*)::bigint as docs, sum(tf)::bigint as hits from {freq_sql()} group by term")
def wide_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents of a term in one row (or some), summed up again."""
    rows = build.wide_rows(index_of(spark, sf_dir).freq)
    one = rows.select("term", F.size("docs").alias("n"), F.aggregate(F.map_values("docs"), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("h"))
    return one.groupBy("term").agg(F.sum("n").cast("bigint").alias("docs"), F.sum("h").alias("hits"))


# ---- layouts ----------------------------------------------------------------------------------------


def _rewritten(df: DataFrame, tag: str) -> DataFrame:
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@query(FREQ)
def layout_by_document(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rewritten(build.layout_by_document(index_of(spark, sf_dir).freq), "by-document").select("term", "doc_id", "tf")


@query(FREQ)
def layout_combined(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rewritten(build.layout_combined(index_of(spark, sf_dir).pos), "combined").select("term", "doc_id", "tf")


@query(FREQ)
def layout_shard_field_term(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rewritten(build.layout_shard_field_term(index_of(spark, sf_dir).freq), "shards").select("term", "doc_id", "tf")


@query(f"select term, doc_id, tf from {freq_sql()} where term between 'th' and 'ti'")
def layout_hash_range_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A range scan of the unsorted layout: through its separate term list."""
    main, terms = build.layout_hash(index_of(spark, sf_dir).freq, 8)
    return main.join(terms.where(F.col("term").between("th", "ti")), "term", "left_semi").select("term", "doc_id", "tf")


@query(FREQ)
def rebalanced_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rewritten(layout.rebalanced(index_of(spark, sf_dir).freq, "term", "doc_id"), "rebalanced").select("term", "doc_id", "tf")


@query("select o_orderkey as key from orders where o_orderpriority = '1-URGENT' union all select p_partkey from part where p_brand = 'Brand#2'")
def value_index_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = build.value_index(table(spark, sf_dir, "orders"), ["o_orderpriority", "o_orderstatus"], "o_orderkey")
    part = build.value_index(table(spark, sf_dir, "part"), ["p_brand", "p_type"], "p_partkey")
    return access.value_lookup(orders, "o_orderpriority", "1-URGENT").unionByName(access.value_lookup(part, "p_brand", "Brand#2"))


# ---- cells ------------------------------------------------------------------------------------------


def _cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    c = e.select(F.col("user_id").cast("string").alias("row_key"), F.lit("log").alias("family"), F.col("event_type").alias("qualifier"), F.col("event_id").alias("version"), F.col("props").alias("value"))
    return cells.write_sorted_cells(c, scratch(spark, "cells"))


@query(f"select row_key, family, qualifier, max(version) as version, arg_max(value, version) as value from {CELLS} group by all")
def sorted_cells_latest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cells.latest(_cells(spark, sf_dir))


@query(f"select row_key, family, qualifier, max(version) as version, arg_max(value, version) as value from {CELLS} where version <= 5000 group by row_key, family, qualifier")
def cells_as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cells.latest(_cells(spark, sf_dir), as_of=5000)


@query(f"select * from {CELLS} qualify row_number() over (partition by row_key, family, qualifier order by version desc) <= 3")
def cells_k_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cells.versions(_cells(spark, sf_dir), 3)


# ---- statistics -------------------------------------------------------------------------------------


@query(f"select term, df, hits from {stats_sql()}")
def term_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.term_stats(index_of(spark, sf_dir).freq)


@query(f"select (length(df::varchar) - 1)::int as bucket, count(*)::bigint as terms from {stats_sql()} group by 1")
def df_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.df_histogram(index_of(spark, sf_dir).terms)


@query(f"select term, df, hits from {stats_sql()} where df > 100")
def frequent_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.frequent_terms(index_of(spark, sf_dir).terms, 100)


@query(f"select count(*)::bigint as terms, count(*) filter (df = 1)::bigint as in_one_doc, count(*) filter (df = 1) / count(*) as share_in_one_doc, count(*) filter (df > 100)::bigint as above_cut, count(*) filter (df > 100) / count(*) as share_above_cut from {stats_sql()}")
def index_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.index_summary(index_of(spark, sf_dir).terms, 100)


@query(f"select count(*)::bigint as words, count(*) filter (hits = 1)::bigint as single, count(*) filter (hits = 1) / count(*) as share from {stats_sql()}")
def singleton_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stats.singleton_share(index_of(spark, sf_dir).terms)


@query(f"with {bands_sql()} select band::int as band, term, df from w", name="workload_terms")
def workload_terms_(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(workload_terms(index_of(spark, sf_dir)), "band int, term string, df bigint")


@query(f"with t as (select term from {stats_sql()} order by md5('0/r/' || term), term limit 60000) select term, doc_id, tf from {freq_sql()} where term in (select term from t)")
def random_index_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The random-read workload of one client (its 60,000 rows are the experiment's size)."""
    return access.random_read(index_of(spark, sf_dir)).select("term", "doc_id", "tf")

