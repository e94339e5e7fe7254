"""Near copies: all pairs of texts whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Candidates come from wide fingerprints compared bit-sliced, as in simhash.py, but made for this measure: 256
min-hashes of the shingle set give one bit each, and triples of the first 120 of them are 40 block keys.
A bit of two sets differs with probability (1 - J) / 2, a key is alike with probability J^3: a pair at J = 0.8
shares no key with probability 4e-13, and differs in more than RADIUS bits with 1e-10, both less for
closer pairs. Candidates only say which texts meet: the shingle sets of a candidate component are compared
in full, in whole numbers. Shingles are compared by 64-bit hashes, equal sets are found by a 128-bit digest.

Components whose sets together hold over `most_shingles` shingles are cut into parts, which meet where they are not
linked yet (simhash.linked). Blank and null texts have no shingles and are alike.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C
from . import simhash
from .components import components

BITS, BANDS, ROWS, RADIUS = 256, 40, 3, 60
SIZE = 5
#: The least similarity as a fraction.
LEAST = (4, 5)
_rng = np.random.default_rng(5)
FLIP = _rng.integers(0, 1 << 32, (BITS, 1), np.uint32)
TIMES = _rng.integers(0, 1 << 32, (BITS, 1), np.uint32) | np.uint32(1)


def shingle_set(text: bytes, size: int = SIZE, seed: int = 42) -> np.ndarray:
    return np.unique(np.array(simhash.shingle_hashes(text, size, seed), np.uint64))


def minima(shingles: np.ndarray) -> np.ndarray:
    """The least value of the shingles under each of BITS orders."""
    x = (shingles ^ (shingles >> np.uint64(32))).astype(np.uint32)
    best = np.full(BITS, (1 << 32) - 1, np.uint32)
    for k in range(0, len(x), 1024):
        best = np.minimum(best, ((x[None, k : k + 1024] ^ FLIP) * TIMES).min(1))
    return best


def sketch(shingles: np.ndarray) -> tuple[int, bytes, list[int]]:
    """(number of the sketch, fingerprint, block keys)."""
    if not len(shingles):
        return 0, bytes(BITS // 8), []
    least = minima(shingles)
    bands = least[: BANDS * ROWS].reshape(BANDS, ROWS)
    keys = [xxhash.xxh64_intdigest(b.tobytes(), k) for k, b in enumerate(bands)]
    bits = np.packbits(least >> np.uint32(8) & np.uint32(1), bitorder="little")
    return xxhash.xxh64_intdigest(least.tobytes()), bits.tobytes(), keys


def signed(numbers: Sequence[int]) -> np.ndarray:
    return np.array(numbers, np.uint64).view(np.int64)


def sketch_task(key: list[str], size: int, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            made = [sketch(shingle_set(t or b"", size, seed)) for t in batch.column("text").cast(pa.binary()).to_pylist()]
            columns = [pa.array(signed([m[0] for m in made])), pa.array([m[1] for m in made], pa.binary()), pa.array([signed(m[2]) for m in made], pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in key] + columns, [*key, "node", "fp", "keys"])

    return run


def set_task(keep: list[str], size: int, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            sets = [shingle_set(t or b"", size, seed) for t in batch.column("text").cast(pa.binary()).to_pylist()]
            columns = [pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets], pa.binary()), pa.array([len(s) + 1 for s in sets], pa.int64()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in keep] + columns, [*keep, "digest", "weight", "shingles"])

    return run


def groups_of(batches: Iterator[pa.RecordBatch], by: str, name: str, value: str, read) -> Iterator[tuple[list, list]]:
    """(names, values) of each group of two or more rows; batches are sorted by `by` and unit."""
    at, names, values = None, [], []
    for batch in batches:
        k, unit = batch.column(by).to_numpy(zero_copy_only=False), batch.column("unit").to_numpy(zero_copy_only=False)
        edges = [0, *(np.flatnonzero((k[1:] != k[:-1]) | (unit[1:] != unit[:-1])) + 1).tolist(), len(k)]
        for j, (a, b) in enumerate(zip(edges, edges[1:])):
            if b - a < 2 and 0 < j < len(edges) - 2:
                continue  # alone, and neither begun before nor going on in the next batch
            if at != (k[a], unit[a]):
                if len(names) > 1:
                    yield names, values
                at, names, values = (k[a], unit[a]), [], []
            names += batch.column(name).slice(a, b - a).to_pylist()
            values += read(batch.column(value).slice(a, b - a))
    if len(names) > 1:
        yield names, values


def near_lanes(prints: Sequence[int], radius: int) -> list[tuple[int, int]]:
    """Links (member, root) between places, whose components are those of all pairs within the radius."""
    if len(prints) > 32:
        return simhash.lane_stars(simhash.planes_of(prints, BITS), prints, radius)
    alive, out = list(range(len(prints))), []
    while alive:
        root, *alive = alive
        front = [root]
        while front and alive:
            q = prints[front.pop()]
            found = [i for i in alive if (prints[i] ^ q).bit_count() <= radius]
            if found:
                alive = [i for i in alive if (prints[i] ^ q).bit_count() > radius]
                out += [(i, root) for i in found]
                front += found
    return out


def link_task(radius: int):
    def numbers(column: pa.Array) -> list[int]:
        return [int.from_bytes(x, "little") for x in column.to_pylist()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        links = set()

        def table() -> pa.RecordBatch:
            pairs = np.array(list(links), np.int64).reshape(-1, 2)
            links.clear()
            return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["a", "b"])

        for nodes, prints in groups_of(batches, "block", "node", "fp", numbers):
            links.update((nodes[i], nodes[j]) for i, j in near_lanes(prints, radius))
            if len(links) > 50_000:
                yield table()
        yield table()

    return run


def alike(sets: Sequence[np.ndarray], least: tuple[int, int] = LEAST) -> list[tuple[int, int]]:
    """Links (member, root) whose components are those of all pairs at least so similar."""
    size = np.array([len(s) for s in sets], np.int64)
    words, flat = np.unique(np.concatenate(sets), return_inverse=True)
    ends = np.cumsum(size)
    starts = ends - size
    of = [flat[a:b] for a, b in zip(starts.tolist(), ends.tolist())]
    alive, held, marked, out = np.arange(len(sets)), len(sets), np.zeros(len(words), bool), []
    while len(alive):
        root, alive = int(alive[0]), alive[1:]
        front = [root]
        while front and len(alive):
            if len(alive) * 2 < held:  # what left is no longer read
                flat, held = np.concatenate([of[i] for i in alive]), len(alive)
                ends[alive] = np.cumsum(size[alive])
                starts[alive] = ends[alive] - size[alive]
            q = front.pop()
            marked[of[q]] = True
            sums = np.concatenate(([0], np.cumsum(marked[flat], dtype=np.int64)))
            marked[of[q]] = False
            both = sums[ends[alive]] - sums[starts[alive]]
            near = least[1] * both >= least[0] * (size[q] + size[alive] - both)
            found, alive = alive[near].tolist(), alive[~near]
            out += [(i, root) for i in found]
            front += found
    return out


def verify_task(least: tuple[int, int]):
    def arrays(column: pa.Array) -> list[np.ndarray]:
        return [x.values.to_numpy() for x in column]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for digests, sets in groups_of(batches, "root", "digest", "shingles", arrays):
            links = alike(sets, least)
            yield pa.RecordBatch.from_arrays([pa.array([digests[i] for i, _ in links], pa.binary()), pa.array([digests[j] for _, j in links], pa.binary())], ["a", "b"])

    return run


def candidate_classes(rows: DataFrame, *, radius: int = RADIUS, most_lanes: int = 8192) -> DataFrame:
    """(node, root, n) of the sketches that are in a component of two rows or more; rows: node, fp, keys."""
    prints = C.written(rows.groupBy("node").agg(F.first("fp").alias("fp"), F.first("keys").alias("keys"), F.count(F.lit(1)).alias("n")), "sketches")
    keyed = prints.select("node", "fp", F.explode("keys").alias("block"))
    nodes = components(simhash.linked(keyed, ["block"], "node", most_lanes, link_task(radius), C.schema(a=C.LONG, b=C.LONG)))
    classes = prints.select("node", "n").join(nodes, "node", "left").withColumn("root", F.coalesce("root", "node"))
    classes = C.written(classes, "sketch-classes")
    heads = C.written(classes.groupBy("root").agg(F.sum("n").alias("n_rows"), F.count(F.lit(1)).alias("n_nodes")).where("n_rows > 1"), "sketch-heads")
    return C.written(C.attach(classes, heads, "root", "n_nodes").where("n_rows is not null").select("node", "root", "n"), "candidates")


def near_copies(docs: DataFrame, key: Sequence[str], *, carry: Sequence[str] = (), text_col: str = "text", size: int = SIZE, seed: int = 42, least: tuple[int, int] = LEAST, most_shingles: int = 4_000_000, most_lanes: int = 8192) -> DataFrame:
    """key, carry and ``near`` of the rows that met others: rows of equal ``near`` are of one component. key is unique."""
    key = list(key)
    d = docs.select(*key, *carry, F.col(text_col).alias("text"))
    fields = [d.schema[c] for c in key]
    out = T.StructType([*fields, T.StructField("node", C.LONG), T.StructField("fp", C.BIN), T.StructField("keys", T.ArrayType(C.LONG))])
    rows = C.written(d.select(*key, "text").mapInArrow(sketch_task(key, size, seed), out), "near-rows")
    classes = candidate_classes(rows, most_lanes=most_lanes)
    members = C.attach(rows.select(*key, "node"), classes, "node", "n").where("root is not null").select(*key, "root")
    keep = [*key, *carry, "root"]
    out = T.StructType([*(d.schema[c] for c in keep[:-1]), T.StructField("root", C.LONG), T.StructField("digest", C.BIN), T.StructField("weight", C.LONG), T.StructField("shingles", T.ArrayType(C.LONG))])
    sets = C.written(C.by_key(d, C.written(members, "near-members"), key, "inner").select(*keep, "text").mapInArrow(set_task(keep, size, seed), out), "near-sets")
    distinct = C.written(sets.groupBy("digest").agg(F.first("root").alias("root"), F.first("weight").alias("weight"), F.first("shingles").alias("shingles"), F.count(F.lit(1)).alias("n")), "distinct-sets")
    sets_of = distinct.select("digest", "root", "weight", "shingles")
    found = components(simhash.linked(sets_of, ["root"], "digest", most_shingles, verify_task(least), C.schema(a=C.BIN, b=C.BIN), F.col("weight")))
    near = distinct.select("digest", "n").join(found.select(F.col("node").alias("digest"), F.col("root").alias("near")), "digest", "left")
    near = C.written(near.select("digest", "n", F.coalesce("near", "digest").alias("near")), "near-classes")
    return C.attach(sets.select(*key, *carry, "digest"), near, "digest", "n").select(*key, *carry, "near")
