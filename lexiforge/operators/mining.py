"""Synonym mining from neighbouring words.

The score of a pair is the smaller of its two ordered counts over the product of both words' totals. The
simple way counts ordered pairs, joins the table with itself for the other order, and sums postings anew for
each side. The optimized way folds both orders of a pair into one row while counting (the
partial aggregate is the combiner), keeps pairs seen in both orders, and scores with a table of totals that
leaves out words of one occurrence (a Bloom filter tells which these are). Both give the same result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import adjacent_pairs
from ..session import written
from . import bloom as bloom_filter

COLUMNS = ("w1", "w2", "c12", "c21", "h1", "h2", "score")


def pair_counts(docs: DataFrame, **analyzer) -> DataFrame:
    """(w1, w2, hits): how often w1 stands right before w2."""
    return _counted(adjacent_pairs(docs, **analyzer))


def _counted(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("w1", "w2").agg(F.count(F.lit(1)).alias("hits"))


def _turned(pairs: DataFrame) -> DataFrame:
    rest = [c for c in pairs.columns if c not in ("w1", "w2")]
    return pairs.select(F.col("w2").alias("w1"), F.col("w1").alias("w2"), *rest)


def word_hits(freq: DataFrame) -> DataFrame:
    """(term, hits): total occurrences, from the postings."""
    return freq.groupBy("term").agg(F.sum("tf").alias("hits"))


def word_totals(freq: DataFrame, min_hits: int = 2) -> DataFrame:
    """Totals without the words of fewer occurrences; what is missing has one."""
    return word_hits(freq).where(F.col("hits") >= min_hits)


def score(c12, c21, h1, h2):
    # the product in floating point: that of two large totals overflows whole numbers
    return F.least(c12, c21) / (h1.cast("double") * h2.cast("double"))


def simple(docs: DataFrame, freq: DataFrame, threshold: float = 0.1, include_self: bool = False, **analyzer) -> DataFrame:
    """The plain algorithm: ordered pairs, then simple_scores. The other order is turned before it is counted, so that
    both counts lie by the same key and their join moves neither again."""
    pairs = adjacent_pairs(docs, **analyzer)
    return simple_scores(_counted(pairs), freq, threshold, include_self, _counted(_turned(pairs)))


def simple_scores(ordered: DataFrame, freq: DataFrame, threshold: float = 0.1, include_self: bool = False, turned: DataFrame | None = None) -> DataFrame:
    """Scores of (w1, w2, hits); totals of all words are summed from the postings for each side.

    They are summed before the join: a pair would else meet every posting of both its words, rows that grow with
    the pairs of a word times its documents.
    """
    kept = "w1 <= w2" if include_self else "w1 < w2"
    back = (_turned(ordered) if turned is None else turned).withColumnRenamed("hits", "c21")
    both = ordered.withColumnRenamed("hits", "c12").where(kept).join(back.where(kept), ["w1", "w2"])
    for word, hits in (("w1", "h1"), ("w2", "h2")):
        both = both.join(word_hits(freq).select(F.col("term").alias(word), F.col("hits").alias(hits)), word)
    scored = both.withColumn("score", score(*(F.col(c) for c in ("c12", "c21", "h1", "h2"))))
    return scored.where(F.col("score") >= threshold).select(*COLUMNS)


def bidirectional_pairs(docs: DataFrame, pairs: DataFrame | None = None, include_self: bool = False, **analyzer) -> DataFrame:
    """(lo, hi, fwd, rev) of pairs seen in both orders: one shuffle, no self-join.

    The filter is on counts of all documents: a pair may stand forward in one and backward in another.
    """
    p = adjacent_pairs(docs, **analyzer) if pairs is None else pairs
    if not include_self:
        p = p.where("w1 <> w2")
    forward = F.count_if(F.col("w1") <= F.col("w2"))
    backward = F.count_if(F.col("w1") >= F.col("w2"))
    folded = p.groupBy(F.least("w1", "w2").alias("lo"), F.greatest("w1", "w2").alias("hi")).agg(forward.alias("fwd"), backward.alias("rev"))
    return folded.where("fwd > 0 and rev > 0")


def scored(pairs: DataFrame, totals: DataFrame, threshold: float, use_bloom: bool = False, buffer: str = "auto") -> DataFrame:
    """Scores of (lo, hi, fwd, rev) with totals that may lack words of one occurrence.

    buffer: 'auto' lets Spark broadcast the totals if they are small, 'cache' writes them once for both lookups,
    'none' forces a shuffle join.
    """
    if buffer == "cache":
        totals = written(totals, "totals")
    elif buffer == "none":
        totals = totals.hint("shuffle_hash")
    elif buffer != "auto":
        raise ValueError(f"buffer: {buffer}")
    p = pairs
    if use_bloom:
        # each step below reads what is written here: a union's branches would else count the pairs anew, the filter
        # sum the totals anew, and plans with an exchange show the filter's constant in every update
        totals, p = written(totals, "totals"), written(pairs, "pairs")
        filter_ = bloom_filter.build(totals, "term")
        for word in ("lo", "hi"):
            p = bloom_filter.might_contain(p, word, filter_, f"known_{word}")
        p = written(p, "probed")
    for word, hits in (("lo", "h1"), ("hi", "h2")):
        side = totals.select(F.col("term").alias(word), F.col("hits").alias(hits))
        if not use_bloom:
            p = p.join(side, word, "left")
            continue
        looked_up = p.where(f"known_{word}").join(side, word, "left")
        p = looked_up.unionByName(p.where(f"not known_{word}").withColumn(hits, F.lit(None).cast("bigint")))
    p = p.select(F.col("lo").alias("w1"), F.col("hi").alias("w2"), F.col("fwd").alias("c12"), F.col("rev").alias("c21"), F.coalesce("h1", F.lit(1)).cast("bigint").alias("h1"), F.coalesce("h2", F.lit(1)).cast("bigint").alias("h2"))
    return p.withColumn("score", score(*(F.col(c) for c in ("c12", "c21", "h1", "h2")))).where(F.col("score") >= threshold).select(*COLUMNS)


#: Most words of the table that pruning looks frequent words up in: a proven bound of its broadcast.
MOST_FREQUENT = 100_000


def rare_pairs(docs: DataFrame, totals: DataFrame, threshold: float, **analyzer) -> DataFrame:
    """Pairs that can reach the threshold at all, dropped before they are shuffled.

    Each ordered count is at most the smaller total, so a score is at most one over the larger total: both
    words must have at most 1/threshold occurrences. The MOST_FREQUENT most frequent of the words above that,
    which hold nearly all occurrences, are dropped by a broadcast table in the task that reads a document; what
    is left of the others meets its totals when it is scored.
    """
    most = int(1 / threshold + 1e-9)
    frequent = written(totals.where(F.col("hits") > most).orderBy(F.desc("hits"), "term").limit(MOST_FREQUENT).select("term"), "frequent")
    p = adjacent_pairs(docs, **analyzer).where("w1 <> w2")
    for word in ("w1", "w2"):
        p = p.join(F.broadcast(frequent.withColumnRenamed("term", word)), word, "left_anti")
    return p


def optimized(docs: DataFrame, freq: DataFrame, threshold: float = 0.1, *, use_bloom: bool = False, buffer: str = "auto", drop_singletons: bool = True, bidirectional: bool = True, prune: str | None = None, include_self: bool = False, **analyzer) -> DataFrame:
    """The optimized algorithm; each switch is an ablation that leaves the result as it is."""
    totals = word_totals(freq, 2 if drop_singletons else 1)
    pairs = None
    if prune == "frequency_bound":
        pairs = rare_pairs(docs, totals, threshold, **analyzer)
    elif prune is not None:
        raise ValueError(f"prune: {prune}")
    if bidirectional:
        both = bidirectional_pairs(docs, pairs, include_self, **analyzer)
    else:
        ordered = pair_counts(docs, **analyzer) if pairs is None else pairs.groupBy("w1", "w2").agg(F.count(F.lit(1)).alias("hits"))
        back = ordered.select(F.col("w1").alias("hi"), F.col("w2").alias("lo"), F.col("hits").alias("rev"))
        both = ordered.select(F.col("w1").alias("lo"), F.col("w2").alias("hi"), F.col("hits").alias("fwd")).join(back, ["lo", "hi"]).where("lo <= hi" if include_self else "lo < hi")
    return scored(both, totals, threshold, use_bloom, buffer)
