"""Reads of the index: point lookups, ranges, prefixes, random rows, documents by id."""

from __future__ import annotations

import json
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..plans.choose import LinearProfile, calibrate
from ..plans.layout import Fences, fence_map
from ..session import read_text, scratch, write_text, written
from . import build, stats


@dataclass
class TermIndex:
    """Written tables of one corpus: documents sorted by id, postings sorted by term, statistics, fences."""

    spark: SparkSession
    root: str
    docs: DataFrame
    freq: DataFrame
    pos: DataFrame
    terms: DataFrame
    fences: DataFrame
    by_term: Fences = field(init=False)
    by_id: Fences = field(init=False)

    def __post_init__(self):
        self.by_term = Fences(self.fences)
        self.by_id = Fences(fence_map(self.spark, f"{self.root}/docs", "doc_id"))
        self.by_term_pos = Fences(fence_map(self.spark, f"{self.root}/pos"))
        self.by_term_stats = Fences(fence_map(self.spark, f"{self.root}/terms"))
        self._sizes, self._n, self._profile = None, None, None

    @classmethod
    def build(cls, docs: DataFrame, root: str | None = None, regions: int | None = None) -> TermIndex:
        from ..sources.load import write_document_store

        spark = docs.sparkSession
        root = root or scratch(spark, "index")
        docs = write_document_store(docs, f"{root}/docs", regions)
        freq = build.build_freq(docs, f"{root}/freq", regions)
        pos = build.build_pos(docs, f"{root}/pos", regions)
        terms = stats.term_stats(freq)
        terms.repartitionByRange("term").sortWithinPartitions("term").write.parquet(f"{root}/terms")
        return cls(spark, root, docs, freq, pos, spark.read.schema(terms.schema).parquet(f"{root}/terms"), written(fence_map(spark, f"{root}/freq"), "fences"))

    def n_docs(self) -> int:
        if self._n is None:
            self._n = self.docs.count()
        return self._n

    def part(self, fences: Fences, files: Iterable[str], of: DataFrame) -> DataFrame:
        """The rows of some files of a table."""
        files = list(files)
        return self.spark.read.schema(of.schema).parquet(*files) if files else of.limit(0)

    def df_of(self, term: str) -> int:
        own = self.part(self.by_term_stats, self.by_term_stats.between(term), self.terms)
        row = own.where(F.col("term") == term).select("df").first()
        return row.df if row else 0

    def sizes(self) -> DataFrame:
        """(doc_id, size): terms of each document, counted once and written beside the index."""
        if self._sizes is None:
            d = self.docs.select("doc_id", F.size(F.coalesce(tokens("content"), F.array().cast("array<string>"))).cast("bigint").alias("size"))
            self._sizes = written(d, "doc-sizes")
        return self._sizes

    def profile(self) -> LinearProfile:
        """Costs of the search strategies on this index and cluster: timed at first use, stored beside the index."""
        if self._profile is None:
            path = f"{self.root}/profile.json"
            known = read_text(self.spark, path)
            self._profile = LinearProfile(**json.loads(known)) if known else calibrate(self)
            if not known:
                write_text(self.spark, path, json.dumps(self._profile.__dict__))
        return self._profile


def lookup(index: TermIndex, term: str, fence: bool = True) -> DataFrame:
    """Postings of a term. With the fence map only files whose key range holds it are even listed."""
    rows = index.part(index.by_term, index.by_term.between(term), index.freq) if fence else index.freq
    return rows.where(F.col("term") == term)


def positions(index: TermIndex, term: str) -> DataFrame:
    """(doc_id, positions) of a term."""
    rows = index.part(index.by_term_pos, index.by_term_pos.between(term), index.pos)
    return rows.where(F.col("term") == term).select("doc_id", "positions")


def fetch(index: TermIndex, ids: Iterable[int]) -> DataFrame:
    """Documents of a bounded list of ids: only the files that hold them, in those only the pages that do."""
    ids = sorted(set(ids))
    rows = index.part(index.by_id, index.by_id.holding(ids), index.docs)
    # one parsed expression: a literal at a time would cost a call into the JVM each
    return rows.where(F.expr(f"doc_id in ({', '.join(map(str, ids))})")) if ids else rows


def term_range(index: TermIndex, lo: str, hi: str) -> DataFrame:
    """Postings of the terms in [lo, hi]: a contiguous run of sorted files."""
    return index.part(index.by_term, index.by_term.between(lo, hi), index.freq).where(F.col("term").between(lo, hi))


def wildcard(index: TermIndex, pattern: str) -> DataFrame:
    """Postings of the terms that match a pattern with * and ?; its literal head is pushed down as a prefix."""
    head = pattern[: min((pattern.index(c) for c in "*?" if c in pattern), default=len(pattern))]
    rows = index.freq
    if head:
        rows = index.part(index.by_term, index.by_term.between(head, head + "\U0010ffff"), index.freq).where(F.col("term").startswith(head))
    if pattern == head + "*":
        return rows
    escaped = pattern.replace("\\", "\\\\").replace("%", "\\%").replace("_", "\\_").replace("*", "%").replace("?", "_")
    return rows.where(F.col("term").like(escaped))


def random_read(index: TermIndex, client: int = 0, rows: int = 60_000, seed: str = "r", pushed: int = 2000) -> DataFrame:
    """Postings of a random set of terms, the same in every run: the terms with the smallest digests of
    (client, seed, term). The set has at most `rows` terms, so its broadcast is bounded; up to `pushed` terms are
    read from the files that hold them, as a filter that skips pages."""
    digest = F.md5(F.concat(F.lit(f"{client}/{seed}/"), "term"))
    chosen = index.terms.select("term", digest.alias("d")).orderBy("d", "term").limit(rows).select("term")
    if rows > pushed:
        return index.freq.join(F.broadcast(chosen), "term", "left_semi")
    terms = [r.term for r in chosen.collect()]
    return index.part(index.by_term, index.by_term.holding(terms), index.freq).where(F.col("term").isin(terms))


def value_lookup(values: DataFrame, column: str, value: str) -> DataFrame:
    """Keys of an exact value."""
    return values.where((F.col("column") == column) & (F.col("value") == value)).select("key")
