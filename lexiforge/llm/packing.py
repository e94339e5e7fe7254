"""Packing token sequences into windows by multiway differencing.

Each document becomes token ids (and an end id). Full windows are cut off as they are; what is left of the
documents of a batch is partitioned by Karmarkar-Karp differencing: every piece starts as a partial
partition of its own, the two with the largest spread are merged again and again, the fullest windows of
one on the emptiest of the other, until one partition is left whose windows are near-equal. If a window
exceeds the capacity, the number of windows rises by one and the batch is partitioned anew. The last piece
of a batch is cut where the windows are nearly full, and the rest goes to the next batch. What is left of
a document is cut into pieces of `most_piece` ids, as small pieces are what lets the spread vanish. Tiny
documents are first laid end to end in bundles of up to BUNDLE ids, which are then partitioned as one piece
each, so a batch is a bounded number of pieces, however short the documents are.

A piece is in one window and each id in one piece. A task handles the documents of its own partition, a
bounded batch at a time, and nothing is shuffled. A null text is an empty one: it has the end id alone.
Repeated rows are packed each for itself. Extra columns are ignored.

Pre-tokens of this kind of tokenizer never span blanks, so words are encoded once per task and looked up
after that, in lower case; the cache is emptied when it has grown beyond a bound (by a slice of texts at most).
"""

from __future__ import annotations

import heapq
import os
import re
import zlib
from array import array
from collections.abc import Callable, Iterable, Iterator, Sequence
from itertools import count

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C

PIECES = C.schema(doc_id=C.LONG, start=C.LONG, length=C.LONG, ids_crc32=C.LONG, doc_tokens=C.LONG, sequence_id=C.LONG, offset=C.LONG)


#: Letters (lower case, Latin-1), single digits, and runs of other ASCII signs are pre-tokens of their own.
PARTS = re.compile("[a-zß-öø-ÿ]+|[0-9]|[!-&(-/:-@[-`{-~]+")
BUNDLE = 64  # ids
SIGNS = b".,;:!?%&*#$"  # signs that often end a word; a run of signs is one pre-token


class WordEncoder:
    """Ids of a text by way of its words; equal to encoding the whole text if no pre-token spans blanks.

    A new word that consists of plain letters, digits and signs is put together from its pre-tokens, which
    go to the tokenizer's model directly, in the characters that stand for their bytes there.
    """

    def __init__(self, path: str, most_words: int = 300_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        self.tokenizer, self.known, self.most = Tokenizer.from_file(path), {b"": b""}, most_words
        self.model, shown = self.tokenizer.model, ByteLevel(add_prefix_space=False, use_regex=False)
        self.chars: dict[int, str] = {}  # of the bytes of ASCII signs and letters and of Latin-1
        for c in map(chr, [*range(0x21, 0x7F), *range(0xA1, 0x100)]):
            self.chars.update(zip(c.encode(), shown.pre_tokenize_str(c)[0][0]))

    def learn_parts(self, parts: Iterable[bytes]) -> None:
        known, tokenize, chars = self.known, self.model.tokenize, self.chars
        for part in parts:
            text = part.decode() if part.isascii() else part.decode("latin-1").translate(chars)
            known[part] = array("I", [t.id for t in tokenize(text)]).tobytes()

    def learn(self, words: Iterable[bytes]) -> None:
        known, pairs, parts_of, whole, needed = self.known, [], [], [], set()
        for w in words:
            if w.isalpha() and w.islower():  # ASCII letters
                needed.add(w)
                continue
            body = w.rstrip(SIGNS)
            if body.isalpha() and body.islower():
                pairs.append((w, body, w[len(body) :]))
                continue
            text = w.decode().lower()
            found = PARTS.findall(text)
            if "<|" in text or sum(map(len, found)) != len(text):
                whole.append(w)
                continue
            parts = [x.encode() for x in found]
            needed.update(parts)
            if parts != [w]:
                parts_of.append((w, parts))
        for _, body, signs in pairs:
            needed.add(body)
            needed.add(signs)
        self.learn_parts([x for x in needed if x not in known])
        for w, body, signs in pairs:
            known[w] = known[body] + known[signs]
        for w, parts in parts_of:
            known[w] = b"".join(map(known.__getitem__, parts))
        for w in whole:
            known[w] = array("I", self.tokenizer.encode(w.decode(), add_special_tokens=False).ids).tobytes()

    def encode(self, texts: pa.Array, end_id: int) -> Iterator[np.ndarray]:
        """Ids of each text and the end id. Distinct words of the texts are looked up, their ids are gathered."""
        # the tokenizer lower-cases all but its special tokens; blanks are the ASCII ones
        plain = pc.if_else(pc.match_substring(texts, "<|"), texts, pc.ascii_lower(texts))
        split = pc.ascii_split_whitespace(plain)
        coded = split.values.dictionary_encode()
        words, get = coded.dictionary.cast(pa.binary()).to_pylist(), self.known.get
        if len(self.known) > self.most:
            self.known.clear()
            self.known[b""] = b""
        ids = list(map(get, words))
        if None in ids:
            self.learn(w for w, i in zip(words, ids) if i is None)
            ids = list(map(get, words))
        flat = np.frombuffer(b"".join(ids), np.uint32)
        sizes = np.fromiter(map(len, ids), np.int32, len(ids)) // 4
        at, codes = np.cumsum(sizes, dtype=np.int32) - sizes, coded.indices.to_numpy()
        n = sizes[codes]
        ends = np.cumsum(n, dtype=np.int32)  # of a slice of texts: far below 2**31
        places = np.repeat(at[codes] - (ends - n), n)
        places += np.arange(len(places), dtype=np.int32)
        tokens = flat[places]
        cuts = np.concatenate(([0], ends))[split.offsets.to_numpy()].tolist()
        for a, b in zip(cuts, cuts[1:]):
            yield np.append(tokens[a:b], np.uint32(end_id))


_ENCODERS: dict[str, WordEncoder] = {}  # one a worker process: a cache, never a result


def encoder(path: str) -> WordEncoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def tokenizer_path(name: str) -> str:
    from lexiforge import _tokenizer_assets

    return _tokenizer_assets.path(name)


def differenced(sizes: Sequence[int], windows: int) -> list[list[int]]:
    """Karmarkar-Karp: indices of the pieces of each window."""
    tick = count()
    heap = []
    for i, s in enumerate(sizes):
        loads = np.zeros(windows, np.int64)
        loads[-1] = s
        heap.append((-s, next(tick), loads, [None] * (windows - 1) + [i]))  # loads ascend
    heapq.heapify(heap)
    while len(heap) > 1:
        _, _, a, in_a = heapq.heappop(heap)
        _, _, b, in_b = heapq.heappop(heap)
        loads = a + b[::-1]
        joined = [x if y is None else y if x is None else (x, y) for x, y in zip(in_a, reversed(in_b))]
        order = np.argsort(loads, kind="stable")
        loads = loads[order]
        heapq.heappush(heap, (-int(loads[-1] - loads[0]), next(tick), loads, [joined[k] for k in order]))

    def leaves(x) -> list[int]:
        out, stack = [], [x]
        while stack:
            y = stack.pop()
            if isinstance(y, tuple):
                stack += y
            elif y is not None:
                out.append(y)
        return out

    return [leaves(x) for x in heap[0][3]] if heap else []


def windows_for(sizes: Sequence[int], capacity: int) -> list[list[int]]:
    """The fewest differenced windows, from the sum's bound upwards, that all keep to the capacity."""
    windows = max(1, -(-sum(sizes) // capacity))
    while True:
        parts = [p for p in differenced(sizes, windows) if p]
        if all(sum(sizes[i] for i in p) <= capacity for p in parts):
            return parts
        windows += 1


class Packer:
    """Collects pieces of documents and gives out rows of closed windows."""

    def __init__(self, first_id: int, capacity: int, windows: int, most_piece: int):
        self.next_id, self.capacity, self.most_piece = first_id, capacity, most_piece
        self.goal = windows * capacity - windows
        self.units: list[list[tuple]] = []  # of pieces (doc_id, start, ids, doc_tokens)
        self.sizes: list[int] = []
        self.held, self.open = 0, -1  # ids held; the unit that still takes tiny pieces

    def row(self, piece: tuple, sequence: int, offset: int) -> tuple:
        doc, start, ids, total = piece
        return doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, sequence, offset

    def add(self, doc, ids: np.ndarray) -> Iterator[tuple]:
        total, at = len(ids), 0
        while total - at >= self.capacity:
            yield self.row((doc, at, ids[at : at + self.capacity], total), self.next_id, 0)
            self.next_id += 1
            at += self.capacity
        while at < total:
            length = min(total - at, self.most_piece, self.goal - self.held)
            piece = (doc, at, ids[at : at + length], total)
            if length <= BUNDLE // 2 and self.open >= 0 and self.sizes[self.open] + length <= BUNDLE:
                self.units[self.open].append(piece)
                self.sizes[self.open] += length
            else:
                if length <= BUNDLE // 2:
                    self.open = len(self.units)
                self.units.append([piece])
                self.sizes.append(length)
            at, self.held = at + length, self.held + length
            if self.held >= self.goal:
                yield from self.flush()

    def flush(self) -> Iterator[tuple]:
        for part in windows_for(self.sizes, self.capacity):
            offset = 0
            for i in sorted(part):
                for piece in self.units[i]:
                    yield self.row(piece, self.next_id, offset)
                    offset += len(piece[2])
            self.next_id += 1
        self.units, self.sizes, self.held, self.open = [], [], 0, -1


def pack_task(path: str, end_id: int, capacity: int, windows: int, most_piece: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = encoder(path)
        packer = Packer(TaskContext.get().partitionId() << 33, capacity, windows, most_piece)
        out: list[tuple] = []

        def table() -> pa.RecordBatch:
            cols = [pa.array(c, pa.int64()) for c in (zip(*out) if out else [[]] * len(PIECES))]
            out.clear()
            return pa.RecordBatch.from_arrays(cols, PIECES.names)

        for batch in C.slices(batches):
            for doc, ids in zip(batch.column("doc_id").to_pylist(), known.encode(pc.fill_null(batch.column("text"), ""), end_id)):
                out.extend(packer.add(doc, ids))
            if len(out) >= rows:
                yield table()
        out.extend(packer.flush())
        if out:
            yield table()

    return run


def packed(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "word_bpe_49k.json", path: Callable[[str], str] = tokenizer_path, end_id: int = 1, capacity: int = 2048, windows: int = 96, most_piece: int = 512) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    ``windows`` is how many windows a batch fills; a window shorter than the capacity is to be padded. The (narrow)
    result is written, so it stays as it is.
    """
    d = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return C.written(d.mapInArrow(pack_task(path(tokenizer), end_id, capacity, windows, most_piece, 20_000), PIECES), "packed")
