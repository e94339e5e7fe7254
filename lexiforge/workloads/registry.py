"""Registry of queries, and what they share: the built index of a table directory and SQL fragments."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import term_histogram
from ..operators.access import TermIndex
from ..session import written
from ..sources.load import load_documents

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_INDEXES: dict[tuple[str, str, str], TermIndex] = {}
_POSTINGS: dict[tuple[str, str, str], DataFrame] = {}

#: Shares of documents that the workload terms should have; the last term is a rarest one.
SHARES = (0.6531, 0.0998, 0.0108, 0.0016, 0.0001)


def query(sql: str | None = None, name: str | None = None):
    """Registers a function (spark, sf_dir) -> DataFrame, and the SQL of the same result."""

    def register(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return register


def index_of(spark: SparkSession, sf_dir: str, source: str = "documents") -> TermIndex:
    """The index of a corpus, built once per application as written tables."""
    key = (spark.sparkContext.applicationId, sf_dir, source)
    if key not in _INDEXES:
        _INDEXES[key] = TermIndex.build(load_documents(spark, sf_dir, source))
    return _INDEXES[key]


def postings_of(spark: SparkSession, sf_dir: str, source: str = "documents") -> DataFrame:
    """Postings to be summed: of the index if there is one, else counted in one pass without an exchange and written
    once. Mining needs no order, positions or statistics, so it does not build the whole index for them."""
    key = (spark.sparkContext.applicationId, sf_dir, source)
    if key in _INDEXES:
        return _INDEXES[key].freq
    if key not in _POSTINGS:
        _POSTINGS[key] = written(term_histogram(load_documents(spark, sf_dir, source), "arrow"), "postings")
    return _POSTINGS[key]


def workload_terms(index: TermIndex) -> list[tuple[int, str, int]]:
    """(band, term, df): per share the unused term whose share is nearest (ties: by term), then a rarest one.

    A band needs no more candidates than there are bands, so a few rows reach the driver.
    """
    n, bands = index.n_docs(), len(SHARES) + 1
    used: list[tuple[int, str, int]] = []
    orders = [F.abs(F.col("df") / F.lit(n) - F.lit(s)) for s in SHARES] + [F.col("df").cast("double")]
    for band, order in enumerate(orders, 1):
        for r in index.terms.orderBy(order, "term").limit(bands).collect():
            if r.term not in {u[1] for u in used}:
                used.append((band, r.term, r.df))
                break
    return used


# ---- SQL fragments ---------------------------------------------------------------------------------


def tok(col: str = "text", case: str = "lower") -> str:
    return f"list_filter(string_split_regex({f'lower({col})' if case == 'lower' else col}, '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '')"


def freq_sql(table: str = "documents", key: str = "doc_id", col: str = "text") -> str:
    return f"(select term, doc_id, count(*)::bigint as tf from (select {key} as doc_id, unnest({tok(col)}) as term from {table}) group by all)"


def stats_sql() -> str:
    return f"(select term, count(*)::bigint as df, sum(tf)::bigint as hits from {freq_sql()} group by term)"


def bands_sql() -> str:
    """CTEs s (statistics), n (documents) and w (band, term, df): the workload terms, one after another."""
    parts, seen = [f"s as materialized {stats_sql()}", "n as (select count(*)::double as n from documents)"], []
    for band, order in enumerate([f"abs(df / (select n from n) - {s})" for s in SHARES] + ["df::double"], 1):
        unused = "".join(f" and term not in (select term from b{k})" for k in seen)
        parts.append(f"b{band} as materialized (select {band} as band, term, df from s where true{unused} order by {order}, term limit 1)")
        seen.append(band)
    parts.append("w as materialized (" + " union all ".join(f"select * from b{k}" for k in seen) + ")")
    return ", ".join(parts)
