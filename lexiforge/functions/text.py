"""Text analysis as column expressions: HTML to text, text to terms, terms to counts and positions."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..schemas import INT, LONG, STRING, schema

#: Terms are runs of Unicode letters and digits.
SEPARATORS = r"[^\p{L}\p{N}]+"
# Named character references that are decoded, in this order (the ampersand last).
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&middot;", "·"), ("&copy;", "©"), ("&amp;", "&"))
# Patterns that leave the text of a page, in order: script and style blocks, comments, tags.
MARKUP = (r"(?is)<(script|style)[^>]*>.*?</(script|style)>", r"(?s)<!--.*?-->", r"<[^>]+>")


def html_to_text(col: Column | str, entities: str = "keep") -> Column:
    """Text of a page. entities: 'keep' leaves character references as they are, 'decode' replaces the known ones."""
    out = F.col(col) if isinstance(col, str) else col
    for pattern in MARKUP:
        out = F.regexp_replace(out, pattern, " ")
    if entities == "decode":
        for name, char in ENTITIES:
            out = F.replace(out, F.lit(name), F.lit(char))
    elif entities != "keep":
        raise ValueError(f"entities: {entities}")
    return out


def tokens(col: Column | str, case: str = "lower", pattern: str = SEPARATORS, min_len: int = 1, stopwords: Sequence[str] | None = None) -> Column:
    """Terms of a text in order; null for a null text."""
    text = F.col(col) if isinstance(col, str) else col
    if case == "lower":
        text = F.lower(text)
    elif case != "preserve":
        raise ValueError(f"case: {case}")
    keep = lambda t: F.length(t) >= max(1, min_len)
    if stopwords:
        keep = lambda t: (F.length(t) >= max(1, min_len)) & ~t.isin(*stopwords)
    return F.filter(F.split(text, pattern), keep)


def line_tokens(col: Column | str, **analyzer) -> Column:
    """Terms by line: an array of the terms of each line (what is next to each other never spans two lines)."""
    text = F.col(col) if isinstance(col, str) else col
    return F.transform(F.split(text, r"\r\n|[\n\r]", -1), lambda line: tokens(line, **analyzer))


def exploded(df: DataFrame, array: Column, name: str, *keep: str) -> DataFrame:
    """One row per element. The outer form keeps the optimizer from computing the array a second time
    to ask whether it is empty."""
    return df.select(*keep, F.explode_outer(array).alias(name)).where(F.col(name).isNotNull())


def _runs(batch: pa.RecordBatch) -> tuple[pa.Array, pa.Array, np.ndarray, np.ndarray, pa.Array]:
    """(code of the term, doc_id) of each distinct term of each document, the ends of their runs, positions in run
    order, and the terms by code."""
    import pyarrow.compute as pc

    terms = batch.column("terms")
    parent, coded = pc.list_parent_indices(terms).to_numpy(), pc.list_flatten(terms).dictionary_encode()
    key = parent.astype(np.int64) * max(1, len(coded.dictionary)) + coded.indices.to_numpy()
    order = np.argsort(key, kind="stable")  # positions of a run stay in order
    ends = np.append(np.flatnonzero(np.diff(key[order])) + 1, len(order)) if len(order) else np.zeros(0, np.int64)
    heads = order[np.concatenate(([0], ends[:-1]))] if len(order) else order
    starts = pc.subtract(terms.offsets, terms.offsets[0]).to_numpy()
    return coded.indices.take(pa.array(heads)), batch.column("doc_id").take(pa.array(parent[heads])), ends, order - starts[parent[order]], coded.dictionary


def _count_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        code, doc, ends, _, words = _runs(batch)
        yield pa.RecordBatch.from_arrays([words.take(code), doc, pa.array(np.diff(ends, prepend=0), pa.int64())], ["term", "doc_id", "tf"])


def _position_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        code, doc, ends, at, words = _runs(batch)
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], ends)), pa.int32()), pa.array(at, pa.int32()))
        yield pa.RecordBatch.from_arrays([words.take(code), doc, lists], ["term", "doc_id", "positions"])


def _with_terms(docs: DataFrame, text_col: str, **analyzer) -> DataFrame:
    return docs.select("doc_id", F.coalesce(tokens(text_col, **analyzer), F.array().cast("array<string>")).alias("terms"))


def term_histogram(docs: DataFrame, mode: str = "explode", text_col: str = "content", **analyzer) -> DataFrame:
    """(term, doc_id, tf) of each document.

    'explode' counts with a partial aggregate; 'arrow' counts in the task that reads a document and needs
    no exchange, as a document is never in two tasks.
    """
    terms = tokens(text_col, **analyzer)
    if mode == "explode":
        return exploded(docs, terms, "term", "doc_id").groupBy("term", "doc_id").agg(F.count(F.lit(1)).alias("tf"))
    if mode == "arrow":
        return _with_terms(docs, text_col, **analyzer).mapInArrow(_count_task, schema(term=STRING, doc_id=LONG, tf=LONG))
    raise ValueError(f"mode: {mode}")


def term_positions(docs: DataFrame, mode: str = "arrow", text_col: str = "content", **analyzer) -> DataFrame:
    """(term, doc_id, positions): 0-based places of each term, ascending.

    'arrow' collects them in the task that reads a document, so nothing is exchanged; 'explode' by an aggregate.
    """
    if mode == "arrow":
        return _with_terms(docs, text_col, **analyzer).mapInArrow(_position_task, schema(term=STRING, doc_id=LONG, positions=T.ArrayType(INT)))
    if mode != "explode":
        raise ValueError(f"mode: {mode}")
    at = docs.select("doc_id", F.posexplode_outer(tokens(text_col, **analyzer)).alias("pos", "term")).where(F.col("term").isNotNull())
    return at.groupBy("term", "doc_id").agg(F.sort_array(F.collect_list("pos")).alias("positions"))


def adjacent_pairs(docs: DataFrame, text_col: str = "content", by_line: bool = False, **analyzer) -> DataFrame:
    """(w1, w2) for every two neighbouring terms of a document, or of a line of it."""
    if by_line:
        t = docs.select(F.explode_outer(line_tokens(text_col, **analyzer)).alias("t")).where(F.size("t") >= 2)
    else:
        t = docs.select(tokens(text_col, **analyzer).alias("t")).where(F.size("t") >= 2)
    n = F.size("t") - 1
    zipped = F.arrays_zip(F.slice("t", F.lit(1), n).alias("w1"), F.slice("t", F.lit(2), n).alias("w2"))
    return t.select(F.explode_outer(zipped).alias("p")).select("p.w1", "p.w2")
