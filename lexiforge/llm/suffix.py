"""Removal of repeated byte strings with an enhanced suffix array and its common-prefix intervals.

Every string of `least` bytes contains an anchor: the k-gram with the smallest hash in it. Equal strings
have equal anchors at equal places, so all repeats meet under the k-gram of their anchor, and anchors are
few. Of each anchor the context is what such strings can reach: up to least-k bytes before it, least after.

1. One scan finds the anchors. They are dealt by k-gram and sorted by a hash of the whole context (64 bits of three
   polynomials, two of them modulo primes). All but
   the first with a context are repeats as far as the context reaches, and drop out with that; k-grams
   with one context have no repeat. What is left are anchors near the edge of a repeat.
2. Only for these are contexts cut from the texts. Per k-gram their right contexts form a (sparse) suffix
   array with common-prefix lengths, whose stack scan gives the intervals: groups of occurrences that share
   a prefix, all of them, not just neighbours. For each group the left extensions are compared: if they are
   not diverse, the group repeats as far to the left as the context goes; if they are, each occurrence has
   its longest left extension shared with an earlier occurrence. Left and right together, at least `least`
   bytes, are a repeat.
3. The repeats of a document are merged and cut out.

The text is shuffled once (both its uses share the exchange). Large k-grams: above `most_group` contexts a
k-gram is not gathered in a task; its windows are compared one by one by their digests, as aggregates.

Order: a string is removed where an equal one starts earlier, in a smaller doc_id or before in the same
document. Null texts are empty. Where doc_id is null or repeated, rows are documents of their own, ordered
by doc_id (nulls last), then by the text's SHA-256. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

LEAST, GRAM = 100, 24
PIECE = 1 << 21  # bytes of text that are hashed at once
PLACE_BITS = 23  # a place in such a buffer (with margins) fits

_RNG = np.random.default_rng(20240229)
BYTE_KEYS = _RNG.integers(0, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
BASE = np.uint64(0xD1342543DE82EF95)
BASE_INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))


def mixed(x: np.ndarray) -> np.ndarray:
    """Finaliser: spreads differences over all bits."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


class Powers:
    """Powers of the base and of its inverse, as far as they were needed."""

    up = np.ones(1, np.uint64)
    down = np.ones(1, np.uint64)

    @classmethod
    def to(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = 1 << max(16, (n - 1).bit_length())
            cls.up = np.concatenate((np.ones(1, np.uint64), np.cumprod(np.full(size - 1, BASE), dtype=np.uint64)))
            cls.down = np.concatenate((np.ones(1, np.uint64), np.cumprod(np.full(size - 1, BASE_INVERSE), dtype=np.uint64)))
        return cls.up[:n], cls.down[:n]


class Residues:
    """A polynomial hash modulo a prime: two different contexts of at most 176 bytes agree for at most 176 of the
    2**31 bases, whatever their structure is (which 64-bit arithmetic alone does not promise)."""

    def __init__(self, prime: int, base: int):
        self.prime, self.base, self.inverse = prime, base, pow(base, -1, prime)
        self.up = self.down = np.ones(1, np.int64)

    def powers(self, n: int) -> None:
        while len(self.up) < n:
            k = len(self.up)
            self.up = np.concatenate((self.up, self.up * pow(self.base, k, self.prime) % self.prime))
            self.down = np.concatenate((self.down, self.down * pow(self.inverse, k, self.prime) % self.prime))

    def sums(self, data: np.ndarray) -> np.ndarray:
        self.powers(len(data) + 1)
        out = np.zeros(len(data) + 1, np.int64)
        np.multiply(self.up[: len(data)], data, out=out[1:])
        out[1:] += self.up[: len(data)]  # byte + 1 times the power: below 2**39, so 2**23 of them fit
        np.cumsum(out, out=out)
        return out

    def between(self, sums: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return ((sums[b] - sums[a]) % self.prime * self.down[a] % self.prime).astype(np.uint64)


# primes below 2**31 and bases drawn once
RESIDUES = (Residues(2147483647, 1170746341), Residues(2147483629, 836582137))


def segments(texts: Sequence[bytes], least: int, gram: int) -> Iterator[list[tuple[int, int, int, bytes]]]:
    """Buffers of (text, place of the piece in it, first own window, piece): long texts come in pieces.

    A piece has margins, so that each of its windows is seen with the whole context of its anchor.
    """
    buffer, held = [], 0
    for i, t in enumerate(texts):
        for start in range(0, max(len(t) - least + 1, 0), PIECE):
            a, b = max(0, start - least), min(len(t), start + PIECE + 2 * least)
            buffer.append((i, a, start, t[a:b]))
            held += b - a
            if held >= PIECE:
                yield buffer
                buffer, held = [], 0
    if buffer:
        yield buffer


def anchors(texts: Sequence[bytes], least: int = LEAST, gram: int = GRAM) -> Iterator[tuple[np.ndarray, ...]]:
    """(text, place, hash of the k-gram, hash of the context) of all anchors, a buffer at a time."""
    sizes = np.array([len(t) for t in texts], np.int64)
    span = least - gram + 1  # k-grams in a window
    for buffer in segments(texts, least, gram):
        data = np.frombuffer(b"".join(x[3] for x in buffer), np.uint8)
        n = data.size
        up, down = Powers.to(n + 1)
        sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(BYTE_KEYS[data] * up[:n], dtype=np.uint64)))
        grams = (sums[gram:] - sums[:-gram]) * down[: n - gram + 1]
        low = np.uint64((1 << PLACE_BITS) - 1)
        v = (mixed(grams) & ~low) | np.arange(len(grams), dtype=np.uint64)
        width = 1
        while 2 * width <= span:
            v = np.minimum(v[:-width], v[width:])
            width *= 2
        if width < span:
            v = np.minimum(v[: len(v) - (span - width)], v[span - width :])
        starts = np.cumsum([0] + [len(x[3]) for x in buffer])
        own = np.zeros(len(v) + 1, np.int32)
        for (i, a, first, piece), at in zip(buffer, starts.tolist()):
            last = min(first + PIECE, int(sizes[i]) - least + 1)
            own[at + first - a] += 1
            own[at + last - a] -= 1
        v = v[np.cumsum(own[:-1]) > 0]
        place = (v & low).astype(np.int64)
        place = place[np.concatenate(([True], place[1:] != place[:-1]))] if len(place) else place
        piece = np.searchsorted(starts, place, "right") - 1
        text = np.array([x[0] for x in buffer])[piece]
        pos = place - starts[piece] + np.array([x[1] for x in buffer])[piece]
        left, right = np.minimum(least - gram, pos), np.minimum(least, sizes[text] - pos)
        context = (sums[place + right] - sums[place - left]) * down[place - left]
        context = mixed(context + left.astype(np.uint64) * np.uint64(0x9E6C63D0876A9A47) + right.astype(np.uint64) * np.uint64(0xB5026F5AA96619E9))
        for r in RESIDUES:
            context = mixed(context + r.between(r.sums(data), place - left, place + right) * np.uint64(0xC2B2AE3D27D4EB4F))
        yield text, pos, mixed(grams[place] + np.uint64(1)), context


def anchor_task(least: int, gram: int):
    """Anchors of a task's documents; of equal contexts in a batch all but the first are covered already."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            ids = batch.column("ord").to_numpy(zero_copy_only=False)
            texts = [t or b"" for t in batch.column("text").cast(pa.binary()).to_pylist()]
            for text, pos, k, c in anchors(texts, least, gram):
                if not len(pos):
                    continue
                doc = ids[text]
                order = np.lexsort((pos, doc, c, k))
                doc, pos, k, c = doc[order], pos[order], k[order], c[order]
                again = np.concatenate(([False], (k[1:] == k[:-1]) & (c[1:] == c[:-1])))
                # covered rows need no meeting: any partition will do
                k = np.where(again, mixed(k + pos.astype(np.uint64) + doc.astype(np.uint64)), k)
                yield pa.RecordBatch.from_arrays([pa.array(k.view(np.int64)), pa.array(c.view(np.int64)), pa.array(doc), pa.array(pos), pa.array(again)], ["k", "c", "ord", "pos", "covered"])

    return run


def mark_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Over rows sorted by (k, c, ord, pos): covered anchors, and the edges (first of each of several contexts).

    Holds one row from batch to batch, however many share a k-gram.
    """
    last_k = last_c = None
    pending = None  # the first context of the current k-gram, until another shows up

    def out(doc, pos, k, edge) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(pos, pa.int64()), pa.array(k, pa.int64()), pa.array(edge, pa.bool_())], ["ord", "pos", "k", "edge"])

    for batch in batches:
        done = batch.column("covered").to_numpy(zero_copy_only=False)
        cols = {n: batch.column(n).to_numpy(zero_copy_only=False) for n in ("k", "c", "ord", "pos")}
        if done.any():
            yield out(cols["ord"][done], cols["pos"][done], cols["k"][done], np.zeros(done.sum(), bool))
            cols = {n: v[~done] for n, v in cols.items()}
        k, c, doc, pos = (cols[n] for n in ("k", "c", "ord", "pos"))
        if not len(k):
            continue
        new_k = np.concatenate(([last_k is None or k[0] != last_k], k[1:] != k[:-1]))
        new_c = new_k | np.concatenate(([last_c is None or c[0] != last_c], c[1:] != c[:-1]))
        last_k, last_c = k[-1], c[-1]
        again = ~new_c
        if again.any():
            yield out(doc[again], pos[again], k[again], np.zeros(again.sum(), bool))
        head = np.flatnonzero(new_c)
        if not len(head):
            continue
        first = new_k[head]
        if pending is not None and not first[0]:
            yield out(*([x] for x in pending), [True])
        edge = ~first
        edge[:-1] |= ~first[1:]
        pending = (doc[head[-1]], pos[head[-1]], k[head[-1]]) if first[-1] else None
        edge[-1] = not first[-1]
        head = head[edge]
        if len(head):
            yield out(doc[head], pos[head], k[head], np.ones(len(head), bool))


def context_task(least: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            rows: list[tuple] = []
            for doc, text, edges in zip(batch.column("ord").to_pylist(), batch.column("text").cast(pa.binary()).to_pylist(), batch.column("edges").to_pylist()):
                for e in edges:
                    pos = e["pos"]
                    rows.append((e["k"], doc, pos, text[max(0, pos - (least - gram)) : pos][::-1], text[pos : pos + least]))
            for i in range(0, len(rows), 20_000):
                cols = zip(*rows[i : i + 20_000])
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()))], ["k", "ord", "pos", "left", "right"])

    return run


# ---- enhanced suffix array ---------------------------------------------------------------------------


def matrix(parts: Sequence[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    sizes = np.fromiter(map(len, parts), np.int64, len(parts))
    return np.frombuffer(b"".join(p.ljust(width, b"\0") for p in parts), np.uint8).reshape(-1, width), sizes


def common(m: np.ndarray, sizes: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Lengths of the common prefixes of rows i and j."""
    differ = m[i] != m[j]
    first = np.where(differ.any(1), differ.argmax(1), m.shape[1])
    return np.minimum(first, np.minimum(sizes[i], sizes[j]))


def prefix_intervals(lcp: Sequence[int], least: int) -> Iterator[tuple[int, int, int]]:
    """Stack scan: (prefix length, first, last) of every interval of the suffix array whose entries share
    at least `least` bytes and which no longer interval equals. lcp[i]: of entries i and i + 1."""
    stack: list[list[int]] = []  # [length, first]
    for i, length in enumerate([*lcp, 0]):
        first = i
        while stack and stack[-1][0] > length:
            known, first = stack.pop()
            yield known, first, i
        if length >= least and (not stack or stack[-1][0] < length):
            stack.append([length, first])


def left_extensions(m: np.ndarray, sizes: np.ndarray, group: np.ndarray) -> np.ndarray:
    """For each of a group in order of occurrence: longest left extension shared with an earlier one (-1: none)."""
    n = len(group)
    with_first = common(m, sizes, group[1:], np.repeat(group[:1], n - 1))
    out = np.concatenate(([-1], with_first))
    if (with_first == sizes[group[1:]]).all():
        return out  # not diverse: alike as far as they go
    if n <= 48:
        i, j = np.tril_indices(n, -1)
        np.maximum.at(out, i, common(m, sizes, group[i], group[j]))
        return out
    # sorted by left context the best partner is the nearest earlier occurrence on either side
    rank = np.argsort(np.ascontiguousarray(m[group]).view(f"S{m.shape[1]}").ravel(), kind="stable")
    near = common(m, sizes, group[rank[1:]], group[rank[:-1]]).tolist()
    for order, gaps in ((rank.tolist(), near), (rank[::-1].tolist(), near[::-1])):
        stack: list[tuple[int, int]] = []  # occurrences, and the extension shared down to the next one
        for at, x in enumerate(order):
            shared = gaps[at - 1] if at else -1
            while stack and stack[-1][0] > x:
                shared = min(shared, stack.pop()[1])
            if stack and shared > out[x]:
                out[x] = shared
            stack.append((x, shared))
    return out


def repeats(left: Sequence[bytes], right: Sequence[bytes], order: Sequence[tuple], least: int = LEAST, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, bytes before, bytes after its anchor) of what repeats an earlier occurrence."""
    r, r_sizes = matrix(right, least)
    m, m_sizes = matrix(left, least - gram)
    array = np.argsort(np.ascontiguousarray(r).view(f"S{least}").ravel(), kind="stable")
    lcp = common(r, r_sizes, array[1:], array[:-1])
    earlier = np.empty(len(order), np.int64)
    earlier[sorted(range(len(order)), key=order.__getitem__)] = np.arange(len(order))
    found, pairs = [], []
    for length, a, b in prefix_intervals(lcp.tolist(), gram):
        if b - a == 1:
            pairs.append((length, a, b))
            continue
        group = array[a : b + 1]
        group = group[np.argsort(earlier[group])]
        before = left_extensions(m, m_sizes, group)
        hit = before + length >= least
        if hit.any():
            found.append((group[hit], before[hit], np.full(hit.sum(), length)))
    if pairs:
        length, a, b = np.array(pairs).T
        i, j = array[a], array[b]
        before, later = common(m, m_sizes, i, j), np.where(earlier[i] > earlier[j], i, j)
        hit = before + length >= least
        found.append((later[hit], before[hit], length[hit]))
    if not found:
        return (np.empty(0, np.int64),) * 3
    return tuple(np.concatenate(x) for x in zip(*found))


def interval_task(least: int, gram: int, block: int = 1 << 15):
    """Over contexts sorted by k-gram: repeats as (ord, start, end)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def solve(table: pa.Table) -> pa.RecordBatch:
            doc, pos = (table.column(c).to_numpy() for c in ("ord", "pos"))
            row, before, after = repeats(table.column("left").to_pylist(), table.column("right").to_pylist(), list(zip(doc.tolist(), pos.tolist())), least, gram)
            return pa.RecordBatch.from_arrays([pa.array(doc[row]), pa.array(pos[row] - before), pa.array(pos[row] + after)], ["ord", "start", "stop"])

        for batch in batches:
            if not batch.num_rows:
                continue
            k = batch.column("k").to_numpy()
            if held and sum(b.num_rows for b in held) >= block and k[0] != held[-1].column("k")[-1].as_py():
                yield solve(pa.Table.from_batches(held))
                held = []
            cut = int(np.searchsorted(k, k[-1])) if (k[1:] >= k[:-1]).all() else 0
            if sum(b.num_rows for b in held) + cut >= block and cut:
                yield solve(pa.Table.from_batches([*held, batch.slice(0, cut)]))
                held, batch = [], batch.slice(cut)
            held.append(batch)
        if held:
            yield solve(pa.Table.from_batches(held))

    return run


def window_task(least: int, gram: int):
    """All windows of contexts, by their digests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc, pos, left, right in zip(*(batch.column(c).to_pylist() for c in ("ord", "pos", "left", "right"))):
                text = left[::-1] + right
                rows += [(hashlib.blake2b(text[s : s + least], digest_size=16).digest(), doc, pos - len(left) + s) for s in range(0, min(len(left), len(text) - least) + 1)]
            for i in range(0, len(rows), 50_000):
                cols = zip(*rows[i : i + 50_000])
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.binary(), pa.int64(), pa.int64()))], ["w", "ord", "start"])

    return run


def window_repeats(contexts: DataFrame, least: int, gram: int) -> DataFrame:
    """The same as interval_task for k-grams of any size, by aggregates over windows."""
    windows = C.written(contexts.mapInArrow(window_task(least, gram), C.schema(w=C.BIN, ord=C.LONG, start=C.LONG)), "windows")
    firsts = windows.groupBy("w").agg(F.min(F.struct("ord", "start")).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1")
    later = C.attach(windows, C.written(firsts, "first-windows"), "w", "n").where(F.struct("ord", "start") > F.col("first"))
    return later.select("ord", "start", (F.col("start") + least).alias("stop"))


def cut_task(carry: list[str], least: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            out: list[tuple] = []
            for text, covered, spans in zip(batch.column("text").cast(pa.binary()).to_pylist(), batch.column("covered").to_pylist(), batch.column("spans").to_pylist()):
                text = text or b""
                n = len(text)
                places = [(max(0, p - (least - gram)), min(n, p + least)) for p in covered or ()] + [(s["start"], s["stop"]) for s in spans or ()]
                runs: list[list[int]] = []
                for a, b in sorted(places):
                    if runs and a <= runs[-1][1]:
                        runs[-1][1] = max(runs[-1][1], b)
                    else:
                        runs.append([a, b])
                kept, at = hashlib.sha256(), 0
                for a, b in runs:
                    kept.update(text[at:a])
                    at = b
                kept.update(text[at:])
                out.append((n, sum(b - a for a, b in runs), len(runs), kept.hexdigest(), [{"start": a, "stop": b} for a, b in runs]))
            types = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in carry] + [pa.array(c, t) for c, t in zip(zip(*out), types)], [*carry, "n_bytes", "n_removed", "n_spans", "kept_sha256", "removed"])

    return run


def in_order(docs: DataFrame, carry: Sequence[str]) -> DataFrame:
    """docs with ``ord``, their order as unique numbers: doc_id itself where it can be."""
    rows, ids = docs.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
    if rows == ids:
        return docs.withColumn("ord", F.col("doc_id").cast("long"))
    keyed = docs.withColumn("sha", F.sha2(F.coalesce("text", F.lit("")), 256))
    return C.ranked(keyed, [F.col("doc_id").asc_nulls_last(), F.col("sha")], "ord", "ordered").drop("sha")


def without_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", carry: Sequence[str] = (), least: int = LEAST, gram: int = GRAM, most_group: int = 250_000) -> DataFrame:
    """Per row: doc_id, n_bytes, n_removed, n_spans, kept_sha256 and ``removed``, the spans in bytes."""
    spark = docs.sparkSession
    names = ["doc_id", *carry]
    docs = in_order(docs.select(F.col(id_col).alias("doc_id"), *carry, F.col(text_col).alias("text")), carry)
    found = docs.select("ord", "text").mapInArrow(anchor_task(least, gram), T.StructType([*C.schema(k=C.LONG, c=C.LONG, ord=C.LONG, pos=C.LONG), T.StructField("covered", T.BooleanType())]))
    found = found.repartition("k").sortWithinPartitions("k", "c", "ord", "pos")
    marks = C.written(found.mapInArrow(mark_task, T.StructType([*C.schema(ord=C.LONG, pos=C.LONG, k=C.LONG), T.StructField("edge", T.BooleanType())])), "marks")

    # both uses of the texts share one exchange
    texts = docs.select("ord", *names, "text").repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "ord")
    edges = marks.where("edge").groupBy("ord").agg(F.collect_list(F.struct("pos", "k")).alias("edges"))
    contexts = texts.join(edges, "ord").select("ord", "text", "edges").mapInArrow(context_task(least, gram), C.schema(k=C.LONG, ord=C.LONG, pos=C.LONG, left=C.BIN, right=C.BIN))
    spans = C.schema(ord=C.LONG, start=C.LONG, stop=C.LONG)
    large = C.written(marks.where("edge").groupBy("k").count().where(F.col("count") > most_group).select("k"), "large-grams")
    small = contexts
    if large.take(1):  # at most edges / most_group k-grams; Spark broadcasts them if they are few
        small = contexts.join(large, "k", "left_anti")
    repeated = small.repartition("k").sortWithinPartitions("k").mapInArrow(interval_task(least, gram), spans)
    if large.take(1):
        repeated = repeated.unionByName(window_repeats(contexts.join(large, "k", "left_semi"), least, gram))
    spans_of = repeated.groupBy("ord").agg(F.collect_list(F.struct("start", "stop")).alias("spans"))
    covered = marks.where("not edge").groupBy("ord").agg(F.collect_list("pos").alias("covered"))
    rows = texts.join(covered, "ord", "left").join(spans_of, "ord", "left")
    span = T.ArrayType(C.schema(start=C.LONG, stop=C.LONG))
    out = T.StructType([*(docs.schema[c] for c in names), *C.schema(n_bytes=C.LONG, n_removed=C.LONG, n_spans=C.LONG, kept_sha256=C.STR, removed=span)])
    return C.written(rows.mapInArrow(cut_task(names, least, gram), out), "cut")
