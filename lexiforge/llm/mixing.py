"""Mixing sources to target weights by cube-method balanced sampling.

Sources get targets by weight, capped at a multiple of their size (the excess is shared anew among the
others). A document is then taken floor(r) or floor(r) + 1 times, r being its source's target over its
size. Which documents get the additional copy is decided by the cube method: inclusion probabilities move
along directions of the null space of the balance equations (here: number of documents and number of
words), so both totals stay what they were expected to be, until all but a few are 0 or 1.

A source is dealt into blocks of bounded size; a block leaves at most two undecided documents (one per
equation), and what blocks leave is dealt into fewer blocks, until a source has one block. Its last few and
its shortest documents are the landing problem: of their outcomes the one nearest to the expected words and
documents is taken. In a block, long documents are decided first, so that what is left to land is short.

Nulls: a null text has size 0, a null source is a source of its own (last in the order). Documents without
words are decided like others, for copies, but take no words. Repeated rows are decided each for itself.
All random draws derive from the seed and doc_id (and from the place of a row in its table, if ids are null or
repeated): reruns agree. Extra columns are ignored; of very long texts only the size is kept.
"""

from __future__ import annotations

import itertools
import random
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

EPS = 1e-9
EQUATIONS = 2  # documents and words


def source_targets(sources: DataFrame, weights: Sequence[float], share: float, cap: float) -> DataFrame:
    """sources (skey, source, n, source_size) with ``target``; only sums go to the driver."""
    s = C.ranked(sources, [F.col("source").asc_nulls_last()], "rank", "sources")
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.col("rank") % len(weights) + 1).cast("int"))
    s = C.written(s.withColumn("weight", weight), "weighted-sources")
    goal = share * (s.agg(F.sum("source_size")).first()[0] or 0)
    level = 0.0
    while True:
        full = F.col("weight") * level > cap * F.col("source_size")
        size, rest, n = s.agg(F.sum(F.when(full, F.col("source_size"))), F.sum(F.when(~full, F.col("weight"))), F.count_if(full)).first()
        new = (goal - cap * (size or 0)) / rest if rest else level
        if new <= level or not rest:
            break
        level = new
    return s.withColumn("target", F.least(cap * F.col("source_size").cast("double"), F.col("weight") * level))


def flight(sizes: Sequence[float], p: list[float], rng: random.Random) -> list[int]:
    """Moves p in place until at most EQUATIONS of its entries are undecided; returns their indices."""
    open_, queue = [], iter(range(len(p)))
    while True:
        while len(open_) <= EQUATIONS and (i := next(queue, None)) is not None:
            if EPS < p[i] < 1 - EPS:
                open_.append(i)
            else:
                p[i] = round(p[i])
        if len(open_) <= EQUATIONS:
            return open_
        a, b, c = (sizes[i] for i in open_)
        u = (c - b, a - c, b - a)  # orthogonal to (1, 1, 1) and to the sizes
        if not any(u):
            u = (1, -1, 0)
        move(open_, u, p, rng)
        open_ = settle(open_, p)


def move(units: Sequence[int], u: Sequence[float], p: list[float], rng: random.Random) -> None:
    """One step along u or -u, as far as the unit cube allows, with the odds that keep p's expectation."""
    ahead = min((1 - p[i]) / x if x > 0 else p[i] / -x for i, x in zip(units, u) if x)
    back = min(p[i] / x if x > 0 else (1 - p[i]) / -x for i, x in zip(units, u) if x)
    step = ahead if rng.random() * (ahead + back) < back else -back
    for i, x in zip(units, u):
        p[i] = min(1.0, max(0.0, p[i] + step * x))


def settle(units: Sequence[int], p: list[float]) -> list[int]:
    left = []
    for i in units:
        if EPS < p[i] < 1 - EPS:
            left.append(i)
        else:
            p[i] = float(round(p[i]))
    return left


def land(units: Sequence[int], sizes: Sequence[float], p: list[float]) -> None:
    """Of all outcomes of the last units, the one nearest to the expected words and documents.

    Differences count in documents (words over the mean size of the units), and those of words weigh more.
    """
    if not units:
        return
    size, chance = np.array([sizes[i] for i in units], float), np.array([p[i] for i in units])
    outcomes = np.arange(1 << len(units))[:, None] >> np.arange(len(units)) & 1
    cost = ((outcomes @ size - size @ chance) / max(size.mean(), 1.0)) ** 2 + (outcomes.sum(1) - chance.sum()) ** 2 / 400
    for i, v in zip(units, outcomes[np.argmin(np.round(cost, 9))].tolist()):
        p[i] = float(v)


def decide(sizes: Sequence[float], p: list[float], rng: random.Random, last: bool, landing: int = 12) -> None:
    """Decides a block in place, sizes descending. The last block of a source keeps its shortest documents
    for the landing problem, so that their sizes can make up for what is left open."""
    cut = max(0, len(p) - landing) if last else len(p)
    head = p[:cut]
    left = flight(sizes[:cut], head, rng)
    p[:cut] = head
    if last:
        land([*left, *(i for i in range(cut, len(p)) if EPS < p[i] < 1 - EPS)], sizes, p)
        p[:] = [float(round(x)) for x in p]


def block_task(names: list[str], seed: int):
    """Over rows sorted by (rank, block): decides each block; rows come back with their new p."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []

        def decided() -> pa.RecordBatch:
            table = pa.concat_batches(held)
            sizes, p, blocks = (table.column(c).to_pylist() for c in ("size", "p", "blocks"))
            decide(sizes, p, random.Random(f"{seed}/{key}"), blocks[0] <= 1)
            return table.set_column(table.schema.get_field_index("p"), "p", pa.array(p, pa.float64()))

        for batch in batches:
            keys = list(zip(batch.column("rank").to_pylist(), batch.column("block").to_pylist(), batch.column("blocks").to_pylist()))
            at = 0
            for k, group in itertools.groupby(keys):
                n = len(list(group))
                if k != key and held:
                    yield decided()
                    held = []
                key = k
                held.append(batch.slice(at, n))
                at += n
        if held:
            yield decided()

    return run


def block_hash(rows: DataFrame, seed: int) -> Column:
    """What deals rows to blocks: a hash of doc_id. If ids are null or repeated, of the row's place in the written
    table as well, as rows of one id would all be in one block, and so in one task."""
    n, ids = rows.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
    if n == ids:
        return F.xxhash64(F.lit(seed), "doc_id")
    part = F.regexp_extract("_metadata.file_name", r"part-(\d+)", 1)  # the same in each run, unlike the folder's name
    return F.xxhash64(F.lit(seed), "doc_id", part, "_metadata.row_index")


def mixed(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", carry: Sequence[str] = (), weights: Sequence[float] = (5, 2, 1), share: float = 1.5, cap: float = 2.0, block_rows: int = 512, seed: int = 7) -> DataFrame:
    """Per row: doc_id, size, source_size, target, taken (words) and copies, with carry."""
    size = F.coalesce(F.regexp_count(F.col(text_col), F.lit(C.WORD)), F.lit(0)).cast("long")
    key = F.coalesce(F.concat(F.lit("="), F.col(source_col)), F.lit("null"))
    d = docs.select(F.col(id_col).alias("doc_id"), *carry, F.col(source_col).alias("source"), key.alias("skey"), size.alias("size"))
    d = C.written(d, "sizes")
    d = d.withColumn("h", block_hash(d, seed))
    sources = d.groupBy("skey").agg(F.first("source").alias("source"), F.count(F.lit(1)).alias("n"), F.sum("size").alias("source_size"))
    targets = C.written(source_targets(C.written(sources, "sources"), weights, share, cap).drop("source", "weight"), "targets")
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    rows = C.attach(d.drop("source"), targets, "skey", "n").withColumn("ratio", ratio)
    rows = rows.withColumns({"base": F.floor("ratio").cast("long"), "p": F.col("ratio") - F.floor("ratio"), "blocks": F.ceil(F.col("n") / block_rows).cast("long")})
    rows = rows.drop("ratio", "skey", "n")
    done = None
    while True:
        rows = rows.withColumn("block", F.pmod("h", "blocks"))
        level = rows.repartition("rank", "block").sortWithinPartitions("rank", "block", F.desc("size"), "h", "doc_id")
        level = C.written(level.mapInArrow(block_task(level.columns, seed), level.schema), "flight")
        settled = level.where("p = 0 or p = 1")
        done = settled if done is None else done.unionByName(settled)
        rows = level.where("p <> 0 and p <> 1").withColumn("blocks", F.ceil(F.col("blocks") * EQUATIONS / block_rows).cast("long"))
        if not rows.take(1):
            break
    copies = (F.col("base") + F.col("p").cast("long")).alias("copies")
    return done.select("doc_id", *carry, "size", "source_size", "target", (F.col("size") * (F.col("base") + F.col("p").cast("long"))).alias("taken"), copies)
