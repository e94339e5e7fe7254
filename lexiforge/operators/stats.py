"""Term statistics, the distribution of document counts, and their upkeep under updates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def term_stats(freq: DataFrame) -> DataFrame:
    """(term, df, hits): documents and occurrences of each term."""
    return freq.groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("tf").alias("hits"))


def bucket_of(df: str = "df", base: int = 10):
    """floor(log_base(df)) by comparison with powers: exact at the bounds."""
    powers = [base**k for k in range(1, 64) if base**k < 2**63]
    return sum((F.when(F.col(df) >= p, 1).otherwise(0) for p in powers), F.lit(0))


def df_histogram(stats: DataFrame, base: int = 10, below: int | None = None) -> DataFrame:
    """(bucket, terms): terms whose document count is in [base^bucket, base^(bucket+1))."""
    s = stats if below is None else stats.where(F.col("df") < below)
    return s.groupBy(bucket_of("df", base).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("terms"))


def frequent_terms(stats: DataFrame, above: int) -> DataFrame:
    return stats.where(F.col("df") > above)


def index_summary(stats: DataFrame, above: int) -> DataFrame:
    """One row: terms, terms of one document, terms above a cut, and their shares."""
    one, many, n = F.count_if(F.col("df") == 1), F.count_if(F.col("df") > above), F.count(F.lit(1))
    return stats.agg(n.alias("terms"), one.alias("in_one_doc"), (one / n).alias("share_in_one_doc"), many.alias("above_cut"), (many / n).alias("share_above_cut"))


def singleton_share(stats: DataFrame) -> DataFrame:
    """Share of words with a single occurrence, which a totals table can leave out."""
    one, n = F.count_if(F.col("hits") == 1), F.count(F.lit(1))
    return stats.agg(n.alias("words"), one.alias("single"), (one / n).alias("share"))


def apply_delta(stats: DataFrame, added: DataFrame, removed: DataFrame) -> DataFrame:
    """Statistics after postings came and went, from the deltas alone (signed sums)."""
    plus = term_stats(added)
    minus = term_stats(removed).select("term", (-F.col("df")).alias("df"), (-F.col("hits")).alias("hits"))
    summed = stats.unionByName(plus).unionByName(minus).groupBy("term").agg(F.sum("df").alias("df"), F.sum("hits").alias("hits"))
    return summed.where("df > 0")
