"""Synonym mining: the steps, both algorithms, ablations and variants."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators import bloom, build, mining
from ..sources.load import load_documents
from .index import HTML
from .registry import freq_sql, index_of, postings_of, query, tok

#: A threshold with a non-empty answer at every size of the given tables; the experiment's own is 0.1.
LOW, PUBLISHED = 0.001, 0.1


def pairs_sql(source: str = "documents", col: str = "text", case: str = "lower") -> str:
    return f"(select w1, w2, count(*)::bigint as hits from (select unnest(t[1:len(t)-1]) as w1, unnest(t[2:len(t)]) as w2 from (select {tok(col, case)} as t from {source}) where len(t) >= 2) group by all)"


def both_orders_sql(source: str = "documents", col: str = "text", case: str = "lower") -> str:
    """(lo, hi, fwd, rev): both orders of a pair folded in one aggregate, no join of the pairs with themselves."""
    return f"(select least(w1, w2) as lo, greatest(w1, w2) as hi, coalesce(sum(hits) filter (w1 < w2), 0)::bigint as fwd, coalesce(sum(hits) filter (w1 > w2), 0)::bigint as rev from {pairs_sql(source, col, case)} where w1 <> w2 group by 1, 2 having count(*) = 2)"


def synonyms_sql(threshold: float, source: str = "documents", col: str = "text", case: str = "lower") -> str:
    hits = f"(select term, count(*)::bigint as hits from (select unnest({tok(col, case)}) as term from {source}) group by term)"
    return f"""with h as materialized {hits},
      s as (select lo as w1, hi as w2, fwd as c12, rev as c21, x.hits as h1, y.hits as h2 from {both_orders_sql(source, col, case)} join h x on x.term = lo join h y on y.term = hi)
      select *, least(c12, c21) / (h1::double * h2::double) as score from s where least(c12, c21) / (h1::double * h2::double) >= {threshold}"""


@query(f"select w1, w2, hits from {pairs_sql()}")
def pair_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mining.pair_counts(load_documents(spark, sf_dir))


@query(f"select lo, hi, fwd, rev from {both_orders_sql()}")
def bidirectional_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mining.bidirectional_pairs(load_documents(spark, sf_dir))


@query(f"select term, sum(tf)::bigint as hits from {freq_sql()} group by term having sum(tf) > 1")
def word_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mining.word_totals(index_of(spark, sf_dir).freq)


@query(f"select term, sum(tf)::bigint as hits from {freq_sql()} group by term")
def word_hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mining.word_hits(index_of(spark, sf_dir).freq)


def _mine(how, threshold: float = LOW, **options):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return how(load_documents(spark, sf_dir), postings_of(spark, sf_dir), threshold, **options)

    return run


VARIANTS = {
    "synonyms_simple": _mine(mining.simple),
    "synonyms_optimized": _mine(mining.optimized),
    "synonyms_bloom": _mine(mining.optimized, use_bloom=True),
    "synonyms_cached_totals": _mine(mining.optimized, buffer="cache"),
    "synonyms_unbuffered": _mine(mining.optimized, buffer="none"),
    "synonyms_all_totals": _mine(mining.optimized, drop_singletons=False),
    "synonyms_one_direction": _mine(mining.optimized, bidirectional=False),
    "synonyms_pruned": _mine(mining.optimized, prune="frequency_bound"),
}
for _name, _run in VARIANTS.items():
    query(synonyms_sql(LOW), _name)(_run)
query(synonyms_sql(PUBLISHED), "synonyms_published_threshold")(_mine(mining.optimized, PUBLISHED))


@query(synonyms_sql(LOW, case="preserve"))
def synonyms_case_preserved(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load_documents(spark, sf_dir)
    return mining.optimized(docs, build.freq_postings(docs, case="preserve"), LOW, case="preserve")


@query(synonyms_sql(LOW, f"(select {HTML} as c from pages)", "c"))
def synonyms_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mining.optimized(load_documents(spark, sf_dir, "pages"), index_of(spark, sf_dir, "pages").freq, LOW)


@query(f"select term, hits from (select term, sum(tf)::bigint as hits from {freq_sql()} group by term) where hits > 1")
def bloom_lookup_equivalence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All words, those that the filter rules out dropped first, then looked up: the totals, whatever the filter lets through."""
    index = index_of(spark, sf_dir)
    totals = mining.word_totals(index.freq)
    probed = bloom.might_contain(index.terms.select("term"), "term", bloom.build(totals, "term"), "known")
    return probed.where("known").select("term").join(totals, "term")
