"""Surrounding operators on the given tables: projections, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..functions.udfs import arrow_tokens, register
from ..operators import access, mining, relational, stats
from ..plans.layout import region_of
from ..session import table
from ..sources.load import load_documents
from ..sources.postings import register as register_source
from .index import HTML
from .mining import both_orders_sql, pairs_sql
from .registry import bands_sql, freq_sql, index_of, query, stats_sql, tok, workload_terms

LIST = ("in", "the", "der", "que", "les")
VOWELS = ("a", "e", "i", "o", "u")


@query("select doc_id as id, upper(lang) as lang_code, n_chars::int as chars, strlen(text)::bigint as bytes from documents")
def proj_typed_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"), F.upper("lang").alias("lang_code"), F.col("n_chars").cast("int").alias("chars"), F.octet_length("text").cast("bigint").alias("bytes"))


@query(f"select term, doc_id, tf from {freq_sql()} where term in {LIST}")
def filter_terms_in(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index_of(spark, sf_dir).freq.where(F.col("term").isin(*LIST)).select("term", "doc_id", "tf")


@query("select doc_id, regexp_extract(text, '[0-9]{4,}') as digits from documents where regexp_matches(text, '[0-9]{4,}')")
def filter_regex(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").where(F.col("text").rlike("[0-9]{4,}")).select("doc_id", F.regexp_extract("text", "[0-9]{4,}", 0).alias("digits"))


def _joined(hint: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Postings of the second workload term with their documents; the join as the hint has it."""
        index = index_of(spark, sf_dir)
        term = workload_terms(index)[1][1]
        postings = access.lookup(index, term).select("term", "doc_id", "tf").hint(hint)
        return index.docs.select("doc_id", "lang", "n_chars").join(postings, "doc_id").select("term", "doc_id", "tf", "lang", "n_chars")

    return run


JOINED = f"with {bands_sql()} select term, doc_id, tf, lang, n_chars from {freq_sql()} join documents using (doc_id) where term = (select term from w where band = 2)"
for _name, _hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("merge", "merge")):
    query(JOINED, f"join_postings_docs_{_name}")(_joined(_hint))


@query(f"with {bands_sql()} select doc_id from {freq_sql()} semi join labels using (doc_id) where term = (select term from w where band = 2)")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = index_of(spark, sf_dir)
    return access.lookup(index, workload_terms(index)[1][1]).select("doc_id").join(table(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_semi")


@query(f"with {bands_sql()} select doc_id from {freq_sql()} anti join labels using (doc_id) where term = (select term from w where band = 2)")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = index_of(spark, sf_dir)
    return access.lookup(index, workload_terms(index)[1][1]).select("doc_id").join(table(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_anti")


@query(f"with h as materialized {stats_sql()} select lo, hi, x.hits as h1, y.hits as h2 from {both_orders_sql()} join h x on x.term = lo join h y on y.term = hi")
def join_left_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs with both totals; what the table of totals lacks has one."""
    totals = mining.word_totals(index_of(spark, sf_dir).freq)
    p = mining.bidirectional_pairs(load_documents(spark, sf_dir)).select("lo", "hi")
    for word, hits in (("lo", "h1"), ("hi", "h2")):
        p = p.join(totals.select(F.col("term").alias(word), F.col("hits").alias(hits)), word, "left").withColumn(hits, F.coalesce(hits, F.lit(1)).cast("bigint"))
    return p


@query("with d as (select source, n_chars from documents semi join labels using (doc_id)) select a.source, sum(case when b.n_chars > a.n_chars and b.n_chars * 10 <= a.n_chars * 11 then 1 else 0 end)::bigint as pairs from d a join d b on a.source = b.source group by a.source")
def join_theta_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labelled documents of a source of which one is up to a tenth longer: counted without the pairs."""
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id"), "doc_id", "left_semi").select("source", "n_chars")
    return relational.count_in_reach(d, "source", "n_chars", lambda v: F.floor(v * 11 / 10))


@query(f"with {bands_sql()} select term, (term >= 'a')::int + (term >= 'e')::int + (term >= 'i')::int + (term >= 'o')::int + (term >= 'u')::int as region from w")
def range_join_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    terms = spark.createDataFrame(workload_terms(index_of(spark, sf_dir)), "band int, term string, df bigint")
    return terms.select("term", region_of("term", VOWELS).alias("region"))


@query("select event_id, view_id from (select event_id, event_type, last_value(case when event_type = 'view' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as view_id from events) where event_type = 'purchase'")
def asof_event_before(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    kind = F.col("event_type")
    return relational.last_before(e, "user_id", ["ts", "event_id"], kind == "purchase", kind == "view", "event_id", "view_id").select("event_id", "view_id")


@query("select c.event_id as click_id, p.event_id as purchase_id from events c join events p on c.user_id = p.user_id and p.ts > c.ts and p.ts <= c.ts + interval 1 day where c.event_type = 'click' and p.event_type = 'purchase'")
def interval_join_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    clicks = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts"))
    bought = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts"))
    return relational.interval_pairs(clicks, bought, "user_id", "click_ts", "purchase_ts", 86_400).select("click_id", "purchase_id")


@query(f"with {bands_sql()}, f as materialized {freq_sql()} select doc_id, term, tf from f where doc_id in (select doc_id from f where term = (select term from w where band = 3)) qualify row_number() over (partition by doc_id order by tf desc, term) <= 3")
def lateral_top_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each document of the third workload term its three most frequent terms: a lateral join."""
    index = index_of(spark, sf_dir)
    docs = access.lookup(index, workload_terms(index)[2][1]).select(F.col("doc_id").alias("d")).alias("o")
    inner = index.freq.select("doc_id", "term", "tf").where(F.col("doc_id") == F.col("o.d").outer()).orderBy(F.desc("tf"), "term").limit(3)
    return docs.lateralJoin(inner).select("doc_id", "term", "tf")


@query(f"select lang, count(distinct term)::bigint as terms from (select lang, unnest({tok()}) as term from documents) group by lang")
def agg_distinct_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir)
    return i.freq.select("term", "doc_id").join(i.docs.select("doc_id", "lang"), "doc_id").groupBy("lang").agg(F.count_distinct("term").alias("terms"))


@query()
def agg_approx_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sketch's estimate: no SQL gives the same number; a test bounds its error."""
    i = index_of(spark, sf_dir)
    return i.freq.select("term", "doc_id").join(i.docs.select("doc_id", "lang"), "doc_id").groupBy("lang").agg(F.approx_count_distinct("term", 0.02).alias("terms"))


def _labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").select("doc_id", "quality")
    return table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(labels, "doc_id", "left")


LABELLED = "documents left join labels using (doc_id)"


@query(f"select lang, source, grouping_id(lang, source)::bigint as gid, count(*)::bigint as docs, sum(n_chars)::bigint as chars from {LABELLED} group by rollup (lang, source)")
def agg_rollup_lang_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _labelled(spark, sf_dir).rollup("lang", "source").agg(F.grouping_id().cast("bigint").alias("gid"), F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"))


@query(f"select lang, quality, grouping_id(lang, quality)::bigint as gid, count(*)::bigint as docs, sum(n_chars)::bigint as chars from {LABELLED} group by cube (lang, quality)")
def agg_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _labelled(spark, sf_dir).cube("lang", "quality").agg(F.grouping_id().cast("bigint").alias("gid"), F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars"))


@query(f"select lang, source, quality, grouping_id(lang, source, quality)::bigint as gid, count(*)::bigint as docs from {LABELLED} group by grouping sets ((lang, quality), (source), ())")
def agg_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = _labelled(spark, sf_dir)
    sets = [[F.col("lang"), F.col("quality")], [F.col("source")], []]
    return d.groupingSets(sets, "lang", "source", "quality").agg(F.grouping_id().cast("bigint").alias("gid"), F.count(F.lit(1)).alias("docs"))


@query(f"select lang, round(quantile_cont(df, 0.5), 6) as p50, round(quantile_cont(df, 0.9), 6) as p90, round(quantile_cont(df, 0.99), 6) as p99 from (select lang, term, count(*) as df from {freq_sql()} join documents using (doc_id) group by lang, term) group by lang")
def agg_percentiles_df(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir)
    df = i.freq.select("term", "doc_id").join(i.docs.select("doc_id", "lang"), "doc_id").groupBy("lang", "term").agg(F.count(F.lit(1)).alias("df"))
    p = lambda q: F.round(F.percentile("df", q), 6)  # noqa: E731  (a partial aggregate over counts of values)
    return df.groupBy("lang").agg(p(0.5).alias("p50"), p(0.9).alias("p90"), p(0.99).alias("p99"))


@query(f"select term, hits from {stats_sql()} order by hits desc, term limit 20")
def agg_top_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index_of(spark, sf_dir).terms.select("term", "hits").orderBy(F.desc("hits"), "term").limit(20)


@query("select user_id, count(*) filter (event_type = 'view')::bigint as view, count(*) filter (event_type = 'click')::bigint as click, count(*) filter (event_type = 'purchase')::bigint as purchase from events group by user_id")
def agg_pivot_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["view", "click", "purchase"]).agg(F.count(F.lit(1)))
    return p.na.fill(0)


@query("select user_id, event_type, arg_max(props, event_id) as props from events group by all")
def agg_max_by_version(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.max_by("props", "event_id").alias("props"))


@query(f"select lang, term, df, rank() over w as rank, dense_rank() over w as dense_rank, round(cume_dist() over w, 9) as cume_dist from (select lang, term, count(*)::bigint as df from {freq_sql()} join documents using (doc_id) group by lang, term) window w as (partition by lang order by df desc)")
def win_rank_terms_per_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir)
    df = i.freq.select("term", "doc_id").join(i.docs.select("doc_id", "lang"), "doc_id").groupBy("lang", "term").agg(F.count(F.lit(1)).alias("df"))
    r = relational.ranks_by_value(df, "lang", "df")
    return r.select("lang", "term", "df", F.col("rank").cast("bigint").alias("rank"), F.col("dense_rank").cast("bigint").alias("dense_rank"), F.round("cume_dist", 9).alias("cume_dist"))


@query("select event_id, ntile(4) over w as quarter, row_number() over w as nth, round(percent_rank() over w, 9) as share, first_value(event_id) over w as first_id, nth_value(event_id, 2) over (w rows between unbounded preceding and unbounded following) as second_id from events window w as (partition by user_id order by value, event_id)")
def win_events_per_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("value", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    e = table(spark, sf_dir, "events")
    return e.select("event_id", F.ntile(4).over(w).cast("bigint").alias("quarter"), F.row_number().over(w).cast("bigint").alias("nth"), F.round(F.percent_rank().over(w), 9).alias("share"), F.first("event_id").over(w).alias("first_id"), F.nth_value("event_id", 2).over(whole).alias("second_id"))


@query(f"select w1, w2, hits from {pairs_sql()}")
def win_lead_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Adjacency by lead() over positions: the same counts as pair_counts, one window per document."""
    at = load_documents(spark, sf_dir).select("doc_id", F.posexplode_outer(tokens("content")).alias("pos", "w1")).where(F.col("w1").isNotNull())
    pairs = at.withColumn("w2", F.lead("w1").over(Window.partitionBy("doc_id").orderBy("pos"))).where(F.col("w2").isNotNull())
    return pairs.groupBy("w1", "w2").agg(F.count(F.lit(1)).alias("hits"))


@query(f"select df, count(*)::bigint as terms, sum(sum(df)) over (order by df desc)::bigint as postings from {stats_sql()} group by df")
def win_cumulative_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings of the terms down to each document count: a window over distinct counts, of which there are
    at most the square root of twice the postings."""
    by = index_of(spark, sf_dir).terms.groupBy("df").agg(F.count(F.lit(1)).alias("terms"), F.sum("df").alias("n"))
    w = Window.orderBy(F.desc("df")).rowsBetween(Window.unboundedPreceding, 0)
    return by.select("df", "terms", F.sum("n").over(w).alias("postings"))


@query("select event_id, sum(cast(round(value * 100) as bigint)) over (partition by user_id order by ts range between interval 1 day preceding and current row)::bigint as cents from events")
def win_range_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-86_400_000_000, 0)
    return e.select("event_id", F.sum(F.round(F.col("value") * 100).cast("bigint")).over(w).alias("cents"))


@query(f"select term, df from {stats_sql()} order by df desc, term limit 25")
def topk_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index_of(spark, sf_dir).terms.select("term", "df").orderBy(F.desc("df"), "term").limit(25)


@query(f"select lang, term, df from (select lang, term, count(*)::bigint as df from {freq_sql()} join documents using (doc_id) group by lang, term) qualify row_number() over (partition by lang order by df desc, term) <= 5")
def topk_per_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    i = index_of(spark, sf_dir)
    df = i.freq.select("term", "doc_id").join(i.docs.select("doc_id", "lang"), "doc_id").groupBy("lang", "term").agg(F.count(F.lit(1)).alias("df"))
    return relational.top_per_group(df, "lang", [F.desc("df"), "term"], 5)


VOCABULARIES = {
    "docs": f"select distinct term from {freq_sql()}",
    "pages": f"select distinct term from {freq_sql('(select page_id, ' + HTML + ' as c from pages)', 'page_id', 'c')}",
    "items": f"select distinct term from {freq_sql('benchmark', 'item_id')}",
}


def _vocabularies(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    items = load_documents(spark, sf_dir, "benchmark").select(F.explode(tokens("content")).alias("term")).distinct()
    return index_of(spark, sf_dir).terms.select("term"), index_of(spark, sf_dir, "pages").terms.select("term"), items


@query(f"({VOCABULARIES['docs']}) union ({VOCABULARIES['pages']}) union ({VOCABULARIES['items']})")
def set_union_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b, c = _vocabularies(spark, sf_dir)
    return a.unionByName(b).unionByName(c).distinct()


@query(f"({VOCABULARIES['docs']}) intersect ({VOCABULARIES['pages']}) intersect ({VOCABULARIES['items']})")
def set_intersect_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b, c = _vocabularies(spark, sf_dir)
    return a.intersect(b).intersect(c)


@query(f"({VOCABULARIES['pages']}) except ({VOCABULARIES['docs']})")
def set_except_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b, _ = _vocabularies(spark, sf_dir)
    return b.subtract(a)


@query("select event_type, min((props->>'$.k')::bigint)::bigint as lowest, max((props->>'$.k')::bigint)::bigint as highest, sum((props->>'$.k')::bigint)::bigint as total from events group by 1")
def json_props_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = F.from_json("props", "k bigint")["k"]
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.min(k).alias("lowest"), F.max(k).alias("highest"), F.sum(k).alias("total"))


@query("select doc_id, lower(substring(text, 1, 20)) as head, length(text)::bigint as chars, strlen(text)::bigint as bytes, md5(text) as digest, translate(lang, 'aeiou', '12345') as code, replace(source, 'src', 'source ') as origin, regexp_replace(substring(text, 1, 40), '[0-9]+', '#', 'g') as plain from documents")
def str_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select("doc_id", F.lower(F.substring("text", 1, 20)).alias("head"), F.length("text").cast("bigint").alias("chars"), F.octet_length("text").cast("bigint").alias("bytes"), F.md5("text").alias("digest"), F.translate("lang", "aeiou", "12345").alias("code"), F.replace("source", F.lit("src"), F.lit("source ")).alias("origin"), F.regexp_replace(F.substring("text", 1, 40), "[0-9]+", "#").alias("plain"))


@query("select o_orderkey, date_trunc('month', o_orderdate) as month, year(o_orderdate)::int as year, quarter(o_orderdate)::int as quarter, date_diff('day', date '1992-01-01', o_orderdate::date)::int as days, o_orderdate + interval 10 day as later from orders")
def date_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.date_trunc("month", d).cast("timestamp_ntz").alias("month"), F.year(d).alias("year"), F.quarter(d).alias("quarter"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), (d + F.expr("interval 10 days")).cast("timestamp_ntz").alias("later"))


@query(f"select doc_id, len(t)::bigint as n, array_to_string(t[1:3], ' ') as head, list_contains(t, 'the') as has_the, len(list_distinct(t))::bigint as distinct_terms, array_to_string(list_sort(list_distinct(list_filter(t, lambda x: length(x) > 12))), ' ') as long_terms, list_sum(list_transform(t, lambda x: length(x)))::bigint as letters from (select doc_id, {tok()} as t from documents)")
def array_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = load_documents(spark, sf_dir).select("doc_id", tokens("content").alias("t"))
    letters = F.aggregate("t", F.lit(0).cast("bigint"), lambda a, x: a + F.length(x))
    return t.select("doc_id", F.size("t").cast("bigint").alias("n"), F.array_join(F.slice("t", 1, 3), " ").alias("head"), F.array_contains("t", "the").alias("has_the"), F.size(F.array_distinct("t")).cast("bigint").alias("distinct_terms"), F.array_join(F.sort_array(F.array_distinct(F.filter("t", lambda x: F.length(x) > 12))), " ").alias("long_terms"), letters.alias("letters"))


@query(f"select term, count(*)::bigint as n, string_agg(doc_id, ',' order by doc_id) as docs, max(tf)::bigint as most, sum(tf * 2)::bigint as doubled from {freq_sql()} where term in {LIST} group by term")
def map_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Wide rows of a few terms as maps (document -> count), taken apart again."""
    rows = index_of(spark, sf_dir).freq.where(F.col("term").isin(*LIST)).groupBy("term").agg(F.map_from_entries(F.collect_list(F.struct("doc_id", "tf"))).alias("m"))
    doubled = F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0).cast("bigint"), lambda a, x: a + x)
    return rows.select("term", F.size("m").cast("bigint").alias("n"), F.array_join(F.transform(F.sort_array(F.map_keys("m")), lambda x: x.cast("string")), ",").alias("docs"), F.array_max(F.map_values("m")).alias("most"), doubled.alias("doubled"))


@query(f"select doc_id, array_to_string({tok()}, ' ') as terms from documents")
def udf_arrow_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The default analyzer as a plug-in in Arrow batches."""
    return load_documents(spark, sf_dir).select("doc_id", F.array_join(arrow_tokens("content"), " ").alias("terms"))


@query(f"select doc_id, tf from {freq_sql()} where term = 'the'")
def udtf_term_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    register(spark)
    return spark.sql(f"select * from term_search('{index_of(spark, sf_dir).root}/freq', 'the')")


@query(f"select doc_id, tf from {freq_sql()} where term = 'the'")
def source_term_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The index as a data source of its own, with the term as a pushed-down filter."""
    register_source(spark)
    return spark.read.format("term_postings").option("path", f"{index_of(spark, sf_dir).root}/freq").load().where("term = 'the'").select("doc_id", "tf")


@query(f"select s.term, s.df, s.hits, count(*)::bigint as docs_en, sum(tf)::bigint as hits_en from {stats_sql()} s join {freq_sql()} f using (term) join documents d using (doc_id) where d.lang = 'en' and s.df >= 50 group by all")
def sql_text_and_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Analysis in SQL over text and index tables as views."""
    i = index_of(spark, sf_dir)
    views = {"document_store": i.docs, "freq_postings": i.freq, "pos_postings": i.pos, "term_stats": i.terms, "word_totals": mining.word_totals(i.freq)}
    for name, df in views.items():
        df.createOrReplaceTempView(name)
    return spark.sql("select s.term, s.df, s.hits, count(*) as docs_en, sum(tf) as hits_en from term_stats s join freq_postings f using (term) join document_store d using (doc_id) where d.lang = 'en' and s.df >= 50 group by all")


@query("select lang, source from (select lang, source, row_number() over (partition by lang order by count(*) desc, source) as nth from documents group by lang, source) where nth = 1")
def agg_mode_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The most frequent source of each language; ties go to the smallest."""
    return table(spark, sf_dir, "documents").groupBy("lang").agg(F.mode("source", True).alias("source"))


@query("select user_id, string_agg(distinct event_type, ',' order by event_type) as kinds from events group by user_id")
def agg_listagg_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    table(spark, sf_dir, "events").createOrReplaceTempView("events_of_users")
    return spark.sql("select user_id, listagg(distinct event_type, ',') within group (order by event_type) as kinds from events_of_users group by user_id")


@query("select event_type, count(*)::bigint as n from events group by event_type")
def agg_approx_top_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A frequent-items sketch: with fewer distinct items than it holds, its counts are exact."""
    top = table(spark, sf_dir, "events").agg(F.expr("approx_top_k(event_type, 50)").alias("top"))
    return top.select(F.explode("top").alias("t")).select(F.col("t.item").alias("event_type"), F.col("t.count").cast("bigint").alias("n"))


FENCES = "(values ('', 'e'), ('e', 'm'), ('m', 't'), ('t', 'zzzzzzzz'))"


@query(f"select lo, count(*)::bigint as terms, sum(df)::bigint as postings from {stats_sql()} join {FENCES} as f (lo, hi) on term >= lo and term < hi group by lo")
def range_join_fences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Terms with the fence that holds them: bisection of the fences' first keys makes the range join an equi-join."""
    fences = [("", "e"), ("e", "m"), ("m", "t"), ("t", "zzzzzzzz")]
    known = spark.createDataFrame([(k, *f) for k, f in enumerate(fences)], "region int, lo string, hi string")
    terms = index_of(spark, sf_dir).terms.withColumn("region", region_of("term", [f[0] for f in fences[1:]]))
    return terms.join(known, "region").where("term >= lo and term < hi").groupBy("lo").agg(F.count(F.lit(1)).alias("terms"), F.sum("df").alias("postings"))
