"""SimHash fingerprints and near duplicates within a Hamming radius, compared bit-sliced.

Fingerprints: words of the text (A-Z lower-cased) form shingles of a few words; a bit is set where over
half of the shingles' XXH64 have it. Distinct fingerprints are then dealt into blocks by the pigeonhole
rule: of `bands` bit bands, radius differing bits leave `bands - radius` alike, so each choice of that many
bands is a key under which no link is lost. Inside a block the fingerprints lie as bit planes, one integer
per bit with one lane per fingerprint. A query fingerprint meets all lanes at once: differing planes are
added by carry-save adders, and the block is abandoned for it once every lane left exceeds the radius.
Linked lanes leave the block and become the next queries, so a cluster costs one pass, not all its pairs,
and gives a star of links, not all pairs. Blocks above `most_lanes` are cut into parts; parts meet only where
their rows are not linked yet (see linked), so a large cluster is compared part by part and no link is lost.

Texts: null and blank texts have fingerprint zero, linked like any other. Rows with a null doc_id take part
in linking; a component of such rows alone has a null component_id. Repeated rows are kept.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C
from .components import components

BITS = 64


def shingle_hashes(text: bytes, size: int, seed: int) -> list[int]:
    words = text.lower().split()
    if not words:
        return []
    line = b" ".join(words)
    if len(words) <= size:
        return [xxhash.xxh64_intdigest(line, seed)]
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate(([0], ends[:-1]))[: len(words) - size + 1].tolist()
    digest = xxhash.xxh64_intdigest
    return [digest(line[a:b], seed) for a, b in zip(starts, (ends[size - 1 :] - 1).tolist())]


def fingerprints(groups: list[list[int]]) -> np.ndarray:
    """Bitwise majority of each list of hashes (0 for an empty one)."""
    out = np.zeros(len(groups), np.uint64)
    weights = np.uint64(1) << np.arange(BITS, dtype=np.uint64)
    for i, h in enumerate(groups):
        set_ = np.zeros(BITS, np.int64)
        for k in range(0, len(h), 1 << 16):  # a long text's hashes a piece at a time
            bits = np.unpackbits(np.array(h[k : k + (1 << 16)], np.uint64).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            set_ += bits.sum(0, dtype=np.int64)
        out[i] = weights[set_ * 2 > len(h)].sum(dtype=np.uint64)
    return out


def print_task(carry: list[str], size: int, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            texts = batch.column("text").cast(pa.binary()).to_pylist()
            prints = fingerprints([shingle_hashes(t or b"", size, seed) for t in texts])
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in carry] + [pa.array(prints.view(np.int64))], [*carry, "fp"])

    return run


def with_fingerprint(docs: DataFrame, carry: Sequence[str], *, text_col: str = "text", size: int = 4, seed: int = 42) -> DataFrame:
    """carry and ``fp``, the fingerprint as a signed 64-bit number."""
    d = docs.select(*carry, F.col(text_col).alias("text"))
    out = T.StructType([*(d.schema[c] for c in carry), T.StructField("fp", C.LONG)])
    return d.mapInArrow(print_task(list(carry), size, seed), out)


# ---- bit-sliced comparison ------------------------------------------------------------------------


def planes_of(prints: Sequence[int], width: int = BITS) -> list[int]:
    """Bit planes: lane i of plane b is bit b of print i."""
    lanes = np.frombuffer(b"".join(p.to_bytes(width // 8, "little") for p in prints), np.uint8).reshape(-1, width // 8)
    bits = np.unpackbits(lanes, axis=1, bitorder="little")
    return [int.from_bytes(np.packbits(bits[:, b], bitorder="little").tobytes(), "little") for b in range(width)]


def within(planes: Sequence[int], full: int, query: int, alive: int, radius: int) -> int:
    """Lanes of `alive` that differ from the query in at most `radius` bits."""
    counters = [0] * (radius + 1).bit_length()  # vertical counters, one integer per binary digit
    live, width = alive, len(planes)
    for b in range(0, width, 3):
        # a carry-save adder turns three planes into a sum and a carry plane
        x, y, z = (p ^ full if query >> i & 1 else p for i, p in ((i, planes[i]) if i < width else (width, 0) for i in range(b, b + 3)))
        u = x ^ y
        digits = (u ^ z, (x & y) | (u & z))
        over = 0
        for place, carry in enumerate(digits):
            for k in range(place, len(counters)):
                counters[k], carry = counters[k] ^ carry, counters[k] & carry
                if not carry:
                    break
            over |= carry  # beyond what the counters hold, hence beyond the radius
        live &= ~over
        if b >= 9:
            live &= ~exceeding(counters, radius)
            if not live:
                return 0
    return live & ~exceeding(counters, radius)


def exceeding(counters: Sequence[int], radius: int) -> int:
    """Lanes whose counter is above radius: compared from the highest digit down."""
    above, same = 0, -1
    for k in reversed(range(len(counters))):
        if radius >> k & 1:
            same &= counters[k]
        else:
            above |= same & counters[k]
            same &= ~counters[k]
    return above


def lanes_in(mask: int) -> Iterator[int]:
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def stars(prints: Sequence[int], radius: int) -> list[tuple[int, int]]:
    """Links (member, root) of the components of a block. Prints are distinct, as unsigned numbers."""
    return [(prints[i], prints[root]) for i, root in lane_stars(planes_of(prints), prints, radius)]


def lane_stars(planes: Sequence[int], prints: Sequence[int], radius: int) -> list[tuple[int, int]]:
    """The same links between lanes."""
    full = (1 << len(prints)) - 1
    alive, out = full, []
    while alive:
        root = (alive & -alive).bit_length() - 1
        alive &= alive - 1
        front = [root]
        while front and alive:
            found = within(planes, full, prints[front.pop()], alive, radius)
            alive &= ~found
            for i in lanes_in(found):
                out.append((i, root))
                front.append(i)
    return out


def schemes(n: int, radius: int, lanes: int) -> list[tuple[int, int]]:
    """Masks over the bits, one per choice of alike bands, with about `lanes` random prints a key.

    More bands give longer keys but more of them; the fewest bands whose keys are long enough are taken.
    """
    for bands in range(radius + 1, 2 * radius + 1):
        edges = [BITS * i // bands for i in range(bands + 1)]
        alike = bands - radius
        short = min(b - a for a, b in zip(edges, edges[1:]))
        if n <= lanes << (short * alike) or bands == 2 * radius:
            break
    need = max(1, (max(n, 1) // lanes).bit_length())  # bits of a key that are used
    masks = []
    for choice in itertools.combinations(range(bands), alike):
        bits = [i for c in choice for i in range(edges[c], edges[c + 1])]
        masks.append(sum(1 << i for i in bits[:need]))
    return list(enumerate(masks))


def link_task(radius: int):
    """Over rows sorted by (mask, block, unit): the rows of a unit are compared."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def table(links: list[tuple[int, int]]) -> pa.RecordBatch:
            pairs = np.array(links, np.uint64).reshape(-1, 2).view(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])

        key, held = None, []
        for batch in batches:
            keys = list(zip(batch.column("mask").to_pylist(), batch.column("block").to_pylist(), batch.column("unit").to_pylist()))
            prints = batch.column("fp").to_numpy(zero_copy_only=False).view(np.uint64).tolist()
            links = []
            for k, rows in itertools.groupby(range(len(keys)), keys.__getitem__):
                if k != key:
                    links += stars(held, radius) if len(held) > 1 else []
                    key, held = k, []
                held += [prints[i] for i in rows]
            if links:
                yield table(links)
        if len(held) > 1 and (links := stars(held, radius)):
            yield table(links)

    return run


def dealt(rows: DataFrame, by: list[str]) -> DataFrame:
    return rows.repartition(*by, "unit").sortWithinPartitions(*by, "unit")


def linked(keyed: DataFrame, by: list[str], name: str, most: int, task, out: T.StructType, weight: Column | None = None) -> DataFrame:
    """Links (a, b) that task finds in blocks of rows, whose components are those of all near pairs of a block.

    Blocks of a weight above `most` are cut into parts, twice. First every part is compared by itself, with one
    row of the block in all of them: what is near that row is one component after this, and costs one
    comparison a row. Then only pairs that are not linked yet are left: the rows outside the block's largest
    component meet its parts, and each other. So a block that is one cluster costs no more than its rows,
    however many they are; no pair of different components goes uncompared.
    """
    size = F.lit(1) if weight is None else weight
    sizes = keyed.groupBy(*by).agg(F.sum(size).alias("count"), F.min(name).alias("pivot")).where(F.col("count") > most)
    # at most (keys a row) * rows / most blocks are that large; Spark broadcasts them if they are few
    large = C.written(sizes.select(*by, F.ceil(2 * F.col("count") / most).cast("int").alias("parts"), "pivot"), "large-blocks")
    if not large.take(1):
        return dealt(keyed.withColumn("unit", F.lit(0)), by).mapInArrow(task, out)
    cut = keyed.join(large, by).withColumn("own", F.pmod(F.xxhash64(name), F.col("parts")).cast("int"))
    units = F.when(F.col(name) == F.col("pivot"), F.sequence(F.lit(0), F.col("parts") - 1)).otherwise(F.array("own"))
    rows = keyed.join(large, by, "left_anti").withColumn("unit", F.lit(0)).unionByName(cut.select(*keyed.columns, F.explode(units).alias("unit")))
    first = C.written(dealt(rows, by).mapInArrow(task, out), "links-in-parts")

    known = components(first).select(F.col("node").alias(name), F.col("root").alias("label"))
    cut = C.written(cut.join(known, name, "left").withColumn("label", F.coalesce("label", F.col(name))), "cut-blocks")
    groups = cut.groupBy(*by, "label").agg(F.sum(size).alias("n"))
    top = groups.groupBy(*by).agg(F.max_by("label", F.struct("n", "label")).alias("top"), (F.sum("n") - F.max("n")).alias("others")).where("others > 0")
    top = C.written(top.select(*by, "top", F.ceil(2 * F.col("others") / most).cast("int").alias("chunks")), "largest-labels")
    if not top.take(1):
        return first
    left = cut.join(top, by).withColumn("chunk", F.pmod(F.xxhash64(F.lit(1), name), F.col("chunks")).cast("int"))
    every = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    resident = F.transform(every("chunks"), lambda c: F.col("own") * F.col("chunks") + c)
    among = F.transform(every("chunks"), lambda c: -1 - (F.least("chunk", c) * F.col("chunks") + F.greatest("chunk", c)))
    other = F.concat(F.transform(every("parts"), lambda i: i * F.col("chunks") + F.col("chunk")), among)
    rest = left.select(*keyed.columns, F.explode(F.when(F.col("label") == F.col("top"), resident).otherwise(other)).alias("unit"))
    return first.unionByName(dealt(rest, by).mapInArrow(task, out))


def near_links(prints: DataFrame, *, radius: int = 4, lanes: int = 1024, most_lanes: int = 8192) -> DataFrame:
    """Links (a, b) whose components are those of all pairs within the radius; prints: distinct ``fp``."""
    masks = schemes(prints.count(), radius, lanes)
    signed = [(k, m - (1 << 64) if m >> 63 else m) for k, m in masks]
    keyed = prints.select("fp", F.explode(F.array(*(F.struct(F.lit(k).alias("mask"), F.col("fp").bitwiseAND(F.lit(m)).alias("block")) for k, m in signed))).alias("k")).select("fp", "k.mask", "k.block")
    return linked(keyed, ["mask", "block"], "fp", most_lanes, link_task(radius), C.schema(a=C.LONG, b=C.LONG))


def near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", carry: Sequence[str] = (), size: int = 4, seed: int = 42, radius: int = 4) -> DataFrame:
    """Per row: doc_id, fingerprint, component_id, and ``root`` (the class as a number), with carry."""
    d = docs.select(F.col(id_col).alias("doc_id"), *carry, F.col(text_col).alias("text"))
    rows = C.written(with_fingerprint(d, ["doc_id", *carry], size=size, seed=seed), "prints")
    prints = C.written(rows.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")), "distinct-prints")
    nodes = components(near_links(prints.select("fp"), radius=radius))
    classes = prints.join(nodes.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    classes = C.written(classes, "print-classes")
    smallest = classes.groupBy("root").agg(F.min("first").alias("component_id"), F.sum("n").alias("n_class"), F.count(F.lit(1)).alias("n_prints"))
    smallest = C.written(smallest.where("n_prints > 1"), "class-heads")
    classes = C.attach(classes, smallest, "root", "n_prints").select("fp", "root", "n", F.when(F.col("n_class").isNull(), F.col("first")).otherwise(F.col("component_id")).alias("component_id"))
    classes = C.written(classes, "print-components")
    out = C.attach(rows, classes, "fp", "n")
    return out.select("doc_id", *carry, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id", "root")
