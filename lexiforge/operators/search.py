"""Search: three strategies for a term, their choice, and term expressions, phrases, ranks and facets.

Every strategy returns (doc_id) and reads the content of what it returns, as a search that shows its
documents does. All give the same set.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import islice

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..plans.choose import pick
from ..session import scratch
from .access import TermIndex, fetch, lookup, positions, wildcard


def touched(docs: DataFrame) -> DataFrame:
    """doc_id of rows whose content was read: the filter needs it, so it cannot be pruned away."""
    return docs.where(F.length("content") >= 0).select("doc_id")


def scan(index: TermIndex, term: str, match: str = "token") -> DataFrame:
    """Reads every document. match: 'token' (as the index sees it) or 'substring' of the lower-cased content."""
    if match == "token":
        return index.docs.where(F.array_contains(tokens("content"), term)).select("doc_id")
    if match == "substring":
        return index.docs.where(F.contains(F.lower("content"), F.lit(term))).select("doc_id")
    raise ValueError(f"match: {match}")


def sequential(index: TermIndex, term: str, fetch_batch: int = 1, flush: int = 100_000, most: int | None = None) -> DataFrame:
    """Looks the term up, then fetches documents one batch after another from the driver.

    With fetch_batch=1 each document is a read of its own, as a client with a cursor does it. The driver holds
    one batch of ids and up to `flush` found ones, which it then writes: any number of documents will do.
    """
    ids = lookup(index, term).select("doc_id").orderBy("doc_id")
    rows = (r.doc_id for r in (ids if most is None else ids.limit(most)).toLocalIterator())
    found: list[int] = []
    path = scratch(index.spark, "sequential")
    frame = lambda: index.spark.createDataFrame([(x,) for x in found], "doc_id bigint")
    flushed = False
    while batch := list(islice(rows, fetch_batch)):
        found += [r.doc_id for r in touched(fetch(index, batch)).collect()]
        if len(found) >= flush:
            frame().coalesce(1).write.mode("append").parquet(path)
            found, flushed = [], True
    return frame().unionByName(index.spark.read.schema("doc_id bigint").parquet(path)) if flushed else frame()


def parallel(index: TermIndex, term: str, splits: int | None = None, most_ids: int = 20_000) -> DataFrame:
    """Looks the term up and fetches its documents from the files, and there the pages, that hold them.

    Up to `most_ids` ids (so many reach the driver) are pushed down to the scan of those files. A term of more
    documents is in nearly all pages anyway: its ids and the documents are joined.
    """
    ids = lookup(index, term).select("doc_id")
    known = None if splits else [r.doc_id for r in ids.limit(most_ids + 1).collect()]
    if known is not None and len(known) <= most_ids:
        return touched(fetch(index, known))
    return touched(index.docs.join(ids.repartition(splits, "doc_id") if splits else ids, "doc_id", "left_semi"))


def auto(index: TermIndex, term: str, profile=None, fetch_batch: int = 256) -> DataFrame:
    """The strategy that the profile (by default the index's own, timed on it) favours for the term's document count."""
    choice = pick(index.df_of(term), profile or index.profile()).strategy
    if choice == "scan":
        return scan(index, term)
    return sequential(index, term, fetch_batch) if choice == "sequential" else parallel(index, term)


def _ids(index: TermIndex, part) -> DataFrame:
    if isinstance(part, DataFrame):
        return part
    if any(c in part for c in "*?"):
        return wildcard(index, part).select("doc_id").distinct()
    return lookup(index, part).select("doc_id")  # a term has a document once


def boolean(index: TermIndex, op: str, *parts) -> DataFrame:
    """'and', 'or', 'not' (first without the others) over terms, patterns and results; AND starts with the rarest."""
    if op == "and":
        terms = sorted((p for p in parts if isinstance(p, str)), key=lambda t: index.df_of(t) if not set(t) & {"*", "?"} else 2**62)
        out = None
        for p in [*(p for p in parts if not isinstance(p, str)), *terms]:
            out = _ids(index, p) if out is None else out.join(_ids(index, p), "doc_id", "left_semi")
        return out
    out = _ids(index, parts[0])
    for p in parts[1:]:
        out = out.unionByName(_ids(index, p)) if op == "or" else out.join(_ids(index, p), "doc_id", "left_anti")
    if op not in ("or", "not"):
        raise ValueError(f"op: {op}")
    return out.distinct() if op == "or" else out


def parse(index: TermIndex, expression: str) -> DataFrame:
    """'a AND (b OR c*) AND NOT "d e"': phrases in quotes, NOT only after AND."""
    import re

    words = re.findall(r'"[^"]*"|\(|\)|[^\s()]+', expression)

    def atom() -> DataFrame:
        w = words.pop(0)
        if w == "(":
            out = either()
            words.pop(0)
            return out
        if w[0] == '"':
            return phrase(index, w.strip('"').lower().split()).select("doc_id").distinct()
        return _ids(index, w.lower())

    def both() -> DataFrame:
        out = atom()
        while words and words[0].upper() == "AND":
            words.pop(0)
            if words[0].upper() == "NOT":
                words.pop(0)
                out = boolean(index, "not", out, atom())
            else:
                out = boolean(index, "and", out, atom())
        return out

    def either() -> DataFrame:
        out = both()
        while words and words[0].upper() == "OR":
            words.pop(0)
            out = boolean(index, "or", out, both())
        return out

    return either()


def phrase(index: TermIndex, terms: Sequence[str]) -> DataFrame:
    """(doc_id, start) of consecutive terms: position lists, moved back by their place, are intersected; the rarest
    term comes first, so what the others meet is short."""
    out = None
    for k in sorted(range(len(terms)), key=lambda k: index.df_of(terms[k])):
        moved = positions(index, terms[k]).select("doc_id", F.transform("positions", lambda p: p - k).alias(f"p{k}"))  # noqa: B023
        if out is None:
            out = moved.select("doc_id", F.filter(f"p{k}", lambda p: p >= 0).alias("starts"))
        else:
            out = out.join(moved, "doc_id").select("doc_id", F.array_intersect("starts", f"p{k}").alias("starts"))
        out = out.where(F.size("starts") > 0)
    return out.select("doc_id", F.explode("starts").alias("start"))


def proximity(index: TermIndex, a: str, b: str, within: int) -> DataFrame:
    """(doc_id, start): places of a that have b at most `within` terms after or before."""
    joined = positions(index, a).withColumnRenamed("positions", "pa").join(positions(index, b).withColumnRenamed("positions", "pb"), "doc_id")
    near = F.filter("pa", lambda x: F.exists("pb", lambda y: (F.abs(x - y) <= within) & (x != y)))
    return joined.select("doc_id", F.explode(near).alias("start"))


def ranked(index: TermIndex, terms: Sequence[str], k: int = 10, model: str = "tfidf") -> DataFrame:
    """Top k documents (doc_id, score) for a few terms."""
    n = index.n_docs()
    files = sorted({f for t in terms for f in index.by_term.between(t)})
    hits = index.part(index.by_term, files, index.freq).where(F.col("term").isin(*terms)).join(F.broadcast(index.terms.where(F.col("term").isin(*terms)).select("term", "df")), "term")
    if model == "tfidf":
        score = F.col("tf") * F.log(F.lit(float(n)) / F.col("df"))
    elif model == "bm25":
        mean = index.sizes().agg(F.sum("size")).first()[0] / n
        hits = hits.join(index.sizes(), "doc_id")
        idf = F.log(1 + (n - F.col("df") + 0.5) / (F.col("df") + 0.5))
        score = idf * F.col("tf") * 2.2 / (F.col("tf") + 1.2 * (0.25 + 0.75 * F.col("size") / mean))
    else:
        raise ValueError(f"model: {model}")
    return hits.groupBy("doc_id").agg(F.round(F.sum(score), 6).alias("score")).orderBy(F.desc("score"), "doc_id").limit(k)


def facets(found: DataFrame, attributes: DataFrame, by: Sequence[str], where: Column | None = None) -> DataFrame:
    """Counts of found documents by attributes (left join: documents without attributes count as null)."""
    rows = found.join(attributes, "doc_id", "left")
    return (rows if where is None else rows.where(where)).groupBy(*by).agg(F.count(F.lit(1)).alias("docs"))
