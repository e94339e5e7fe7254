"""User-function surface: plug-in analyzers as Arrow functions, table functions for SQL, a demo aggregate."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def letters_and_digits(text: str) -> list[str]:
    """The default analyzer in Python: the Unicode letters and digits of a text, lower-cased."""
    import regex

    return [t for t in regex.split(r"[^\p{L}\p{N}]+", text.lower()) if t]


def arrow_tokens(col: Column | str, analyzer: Callable[[str], list[str]] = letters_and_digits) -> Column:
    """Terms by any Python analyzer, in Arrow batches."""

    @F.arrow_udf(T.ArrayType(T.StringType()))
    def run(texts: pa.Array) -> pa.Array:
        return pa.array([None if t is None else analyzer(t) for t in texts.to_pylist()], pa.list_(pa.string()))

    return run(col)


@F.pandas_udf(T.DoubleType())
def similarity_agg(c12: pd.Series, c21: pd.Series, h1: pd.Series, h2: pd.Series) -> float:
    """Greatest pair score of a group, as a grouped aggregate (the engine itself uses built-in functions)."""
    return float((pd.concat([c12, c21], axis=1).min(axis=1) / (h1.astype(float) * h2.astype(float))).max())


@F.udtf(returnType="pos: int, term: string")
class Tokenize:
    """SQL: select * from tokenize('some text')."""

    def eval(self, text: str):
        yield from enumerate(letters_and_digits(text) if text else [])


@F.udtf(returnType="doc_id: bigint, tf: bigint")
class TermSearch:
    """SQL: select * from term_search('/path/of/freq/index', 'term'); reads only row groups whose statistics allow the term,
    which in a sorted index are those of its key range; rows come batch by batch."""

    def eval(self, path: str, term: str):
        import pyarrow.dataset as ds
        import pyarrow.fs as pafs

        fs, base = pafs.FileSystem.from_uri(path)
        for found in ds.dataset(base, filesystem=fs, format="parquet").to_batches(columns=["doc_id", "tf"], filter=ds.field("term") == term):
            yield from zip(found["doc_id"].to_pylist(), found["tf"].to_pylist())


def register(spark: SparkSession) -> None:
    """Registers the table functions for SQL."""
    spark.udtf.register("tokenize", Tokenize)
    spark.udtf.register("term_search", TermSearch)
