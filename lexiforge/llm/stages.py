"""The stages of the corpus pipeline: decisions of the operators applied to rows.

Decisions are made on narrow rows that carry the place of their document (file and row), so that repeated
rows and null ids are told apart; whole rows meet them in one join by that key, which is unique. Few decisions
(by their counted size) are broadcast, so that the texts stay where they are; else both sides are shuffled.
"""

from __future__ import annotations

import functools
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C
from . import mixing, near, packing, recipes, simhash, toxicity

KEY = ["__file", "__row"]
Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def with_own_names(stage: Stage) -> Stage:
    """The stage for documents whose columns may have names that stages use inside (those begin with an underscore)."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        odd = {c: f"own{i}{c}" for i, c in enumerate(docs.columns) if c.startswith("_")}
        if not odd:
            return stage(spark, docs, sf_dir)
        return stage(spark, docs.withColumnsRenamed(odd), sf_dir).withColumnsRenamed({v: k for k, v in odd.items()})

    return run


@with_own_names
def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the chain does not reject; it is trained on the labelled ones among its input."""
    model, _, _ = toxicity.train_chain(docs, C.table(spark, sf_dir, "labels"))
    return toxicity.without_toxic(C.with_row_key(docs), model, KEY).select(*docs.columns)


@with_own_names
def exact_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts."""
    keyed = C.with_row_key(docs)
    dropped = C.written(recipes.exact_groups(keyed, carry=KEY).where("not kept").select(*KEY), "exact-dropped")
    return C.by_key(keyed, dropped, KEY, "left_anti").select(*docs.columns)


def first_of_each(keyed: DataFrame, rows: DataFrame, group: str) -> DataFrame:
    """keyed without the rows that share their group with a row of smaller doc_id; rows: doc_id, the key, the group."""
    best = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", *KEY)).alias("best")
    groups = C.written(rows.groupBy(group).agg(best, F.count(F.lit(1)).alias("n")).where("n > 1"), "near-groups")
    member = C.attach(rows, groups, group, "n").where(F.col("best").isNotNull())
    dropped = member.where((F.col("best.__file") != F.col("__file")) | (F.col("best.__row") != F.col("__row"))).select(*KEY)
    return C.by_key(keyed, C.written(dropped, "near-dropped"), KEY, "left_anti")


@with_own_names
def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of op4's contract (SimHash of four words, 4 bits): the one with the smallest doc_id."""
    keyed = C.with_row_key(docs)
    rows = C.written(simhash.near_duplicates(keyed, carry=KEY), "near")
    return first_of_each(keyed, rows, "root").select(*docs.columns)


@with_own_names
def near_copies_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near copies (five-word Jaccard of 0.8 or more): the one with the smallest doc_id."""
    keyed = C.with_row_key(docs)
    found = near.near_copies(keyed.select("doc_id", *KEY, "text"), KEY, carry=["doc_id"])
    return first_of_each(keyed, C.written(found, "near"), "near").select(*docs.columns)


@with_own_names
def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it: not at all, once or twice."""
    keyed = C.with_row_key(docs)
    taken = C.written(mixing.mixed(keyed, carry=KEY).where("copies > 0").select(*KEY, F.col("copies").cast("int").alias("__copies")), "mix")
    several = C.by_key(keyed, taken, KEY, "inner")
    return several.select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col("__copies"))).alias("__copy")).select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.packed(docs)


def chained(spark: SparkSession, sf_dir: str, stages: Sequence[tuple[str, Stage]]) -> DataFrame:
    """The result of the last stage; each earlier one is written and read again."""
    docs = C.table(spark, sf_dir, "documents")
    for name, stage in stages[:-1]:
        docs = C.written(stage(spark, docs, sf_dir), f"stage-{name}")
    return stages[-1][1](spark, docs, sf_dir)
