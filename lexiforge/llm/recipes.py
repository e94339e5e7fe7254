"""Exact deduplication by content-defined chunk recipes.

A text without its blanks is cut into chunks where a hash of the last eight bytes has its top bits zero,
so equal texts are cut alike. Chunks are deduplicated to verified identifiers: the 64-bit key of a chunk
stands for it once every SHA-256 seen under that key is the same; keys that stand for several chunks get
the number of the chunk's SHA-256 beside them. A document is then the ordered list of its identifiers,
and only these lists are compared: by a SHA-256 of the list, under which documents are grouped and joined, so
neither texts nor the lists of long documents move.

Nulls count as empty texts, and all empty texts are equal. A null doc_id stays only if its group has no
other; of repeated rows with equal doc_id and text exactly one is kept. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

#: Odd multiplier of the boundary hash (any fixed odd 64-bit number with mixed bits does).
MIX = np.uint64(0x9E3779B97F4A7C15)
WINDOW = 8


def cuts(data: np.ndarray, mean_bits: int, piece: int = 1 << 17) -> np.ndarray:
    """Ends of windows of eight bytes whose hash starts with mean_bits zero bits; a piece of data at a time."""
    found = [np.empty(0, np.int64)]
    for start in range(0, data.size - WINDOW + 1, piece):
        x = data[start : start + piece + WINDOW - 1].astype(np.uint64)
        for shift in (1, 2, 4):
            x = x[:-shift] | (x[shift:] << np.uint64(8 * shift))
        found.append(np.flatnonzero((x * MIX) >> np.uint64(64 - mean_bits) == 0) + WINDOW + start)
    return np.concatenate(found)


def chunk_ends(ends: Sequence[int], size: int, least: int, most: int) -> list[int]:
    """Chunk ends in a text of size bytes: a cut counts from `least` bytes on, and `most` forces one."""
    out, start = [], 0
    for end in ends:
        while end - start > most:
            start += most
            out.append(start)
        if end - start >= least:
            out.append(end)
            start = end
    while size - start > most:
        start += most
        out.append(start)
    if size > start or not out:
        out.append(size)
    return out


def lists_of(values: pa.Array, counts: Sequence[int]) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *counts]), pa.int32()), values)


def recipe_task(carry: list[str], mean_bits: int, least: int, most: int, key_bits: int):
    mask = (1 << key_bits) - 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            plain = [(t or b"").translate(None, b" \t\n\x0b\x0c\r") for t in batch.column("text").cast(pa.binary()).to_pylist()]
            bounds = np.cumsum([0] + [len(t) for t in plain])
            found = cuts(np.frombuffer(b"".join(plain), np.uint8), mean_bits)
            where = np.searchsorted(found, bounds)
            counts, keys, shas, whole = [], [], [], []
            for i, t in enumerate(plain):
                local = (found[where[i] : where[i + 1] + 1] - bounds[i]).tolist()
                # a window may not reach back over the start of its own text
                ends = chunk_ends([e for e in local if WINDOW <= e < len(t)], len(t), least, most)
                for a, b in zip([0, *ends], ends):
                    keys.append(xxhash.xxh64_intdigest(t[a:b], 42) & mask)
                    shas.append(hashlib.sha256(t[a:b]).digest())
                counts.append(len(ends))
                whole.append(hashlib.sha256(t).hexdigest())
            cols = [batch.column(c) for c in carry] + [batch.column("n_points"), pa.array(whole)]
            numbers = pa.array(np.array(keys, np.uint64).view(np.int64))
            yield pa.RecordBatch.from_arrays([*cols, lists_of(numbers, counts), lists_of(pa.array(shas, pa.binary()), counts)], [*carry, "n_points", "text_sha256", "keys", "shas"])

    return run


def build_recipes(docs: DataFrame, carry: Sequence[str], *, text_col: str = "text", mean_bits: int = 10, least: int = 256, most: int = 8192, key_bits: int = 64) -> DataFrame:
    """carry, uid, n_points, text_sha256 and ``recipe``, the ordered identifiers of the chunks."""
    d = docs.select(*carry, F.col(text_col).alias("text"), F.coalesce(F.length(text_col), F.lit(0)).cast("long").alias("n_points"))
    out = T.StructType([*(d.schema[c] for c in carry), *C.schema(n_points=C.LONG, text_sha256=C.STR, keys=T.ArrayType(C.LONG), shas=T.ArrayType(C.BIN))])
    raw = C.written(d.mapInArrow(recipe_task(list(carry), mean_bits, least, most, key_bits), out).withColumn("uid", F.monotonically_increasing_id()), "chunks")
    chunks = raw.select(F.explode(F.arrays_zip("keys", "shas")).alias("c")).select(F.col("c.keys").alias("key"), F.col("c.shas").alias("sha"))
    twofold = chunks.groupBy("key").agg(F.min("sha").alias("lo"), F.max("sha").alias("hi")).where("lo <> hi").select("key")
    twofold = C.written(twofold, "chunk-collisions")
    if not twofold.take(1):  # verified: every key stands for one chunk
        return raw.select(*carry, "uid", "n_points", "text_sha256", F.transform("keys", lambda k: F.struct(k.alias("key"), F.lit(0).alias("nth"))).alias("recipe"))
    numbers = chunks.join(twofold, "key", "left_semi").distinct().groupBy("key").agg(F.sort_array(F.collect_list("sha")).alias("known"))
    rows = raw.select("uid", F.posexplode(F.arrays_zip("keys", "shas")).alias("at", "c")).select("uid", "at", F.col("c.keys").alias("key"), F.col("c.shas").alias("sha"))
    rows = rows.join(numbers, "key", "left").withColumn("nth", F.coalesce(F.array_position("known", F.col("sha")).cast("int"), F.lit(0)))
    recipe = rows.groupBy("uid").agg(F.sort_array(F.collect_list(F.struct("at", "key", "nth"))).alias("r"))
    recipe = recipe.select("uid", F.transform("r", lambda x: F.struct(x.key.alias("key"), x.nth.alias("nth"))).alias("recipe"))
    return C.written(raw.drop("keys", "shas").join(recipe, "uid"), "recipes")


def recipe_digest(recipe: str = "recipe") -> Column:
    """SHA-256 of the ordered list of identifiers: lists of any length meet and join under 32 bytes."""
    parts = F.transform(recipe, lambda x: F.concat(F.hex(x["key"]), F.lit("."), x["nth"].cast("string")))
    return F.unhex(F.sha2(F.array_join(parts, ","), 256))


def exact_groups(docs: DataFrame, *, id_col: str = "doc_id", carry: Sequence[str] = (), **chunking) -> DataFrame:
    """Per row: doc_id, keep_id, group_size, kept, text_sha256 (and what is carried).

    Of equal texts the one with most code points stays, then the smallest doc_id.
    """
    d = docs.select(F.col(id_col).alias("doc_id"), *(F.col(c) for c in carry), F.col("text"))
    r = build_recipes(d, ["doc_id", *carry], **chunking).withColumn("list", recipe_digest()).drop("recipe")
    best = F.min(F.struct((-F.col("n_points")).alias("n"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "uid")).alias("best")
    groups = r.groupBy("list").agg(best, F.count(F.lit(1)).alias("group_size")).where("group_size > 1")
    groups = C.written(groups.select("list", F.col("best.doc_id").alias("first"), F.col("best.uid").alias("first_uid"), "group_size"), "recipe-groups")
    rows = C.attach(r, groups, "list", "group_size")
    alone = F.col("group_size").isNull()
    return rows.select("doc_id", *carry, F.when(alone, F.col("doc_id")).otherwise(F.col("first")).alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"), (alone | (F.col("uid") == F.col("first_uid"))).alias("kept"), "text_sha256")
