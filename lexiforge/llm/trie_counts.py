"""Token counts of a unigram tokenizer by dynamic programming shared over a trie.

The best segmentation of a pre-token is found by forward scores over its characters. Pre-tokens that start
alike share these: the distinct new pre-tokens of a batch form a trie, which is walked depth first (that is
their sorted order, so only the path to the current node is held), and each node's forward score is computed
once from the pieces that end there. Pieces are followed in a trie of their own, one step per character for
every piece still open. Terminals store the number of tokens and the score; a document sums its terminals.

Scores are whole micro-nats, so sums are exact. The vocabulary file has ranks, no probabilities: a piece's
score is the Zipf-Mandelbrot log frequency of its rank (a rule, nothing is trained). A character that no
piece ends with costs its UTF-8 bytes, each as one byte token. Of equal scores fewer tokens win.

A null or blank text has no tokens. Repeated rows are counted alike; extra columns are ignored. Terminals
are kept from batch to batch in a task, up to a bound, then dropped and computed anew.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator, Sequence
from itertools import takewhile

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C
from .packing import tokenizer_path

BLANK_MARK = "▁"  # stands for the blank before a word
DEPTH = 256  # characters of a path that are held for the next pre-token; longer ones share no more
SHIFT = 40  # terminals hold (cost << SHIFT) + tokens, so that one sum adds both


def zipf_scores(pieces: Sequence[str], offset: float = 2.7, unit: float = 1e6) -> dict[str, int]:
    """Score of each piece by its rank."""
    total = math.log(sum(1 / (r + offset) for r in range(1, len(pieces) + 1)))
    return {p: -round(unit * (math.log(r + offset) + total)) for r, p in enumerate(pieces, 1)}


def model_pieces(path: str) -> list[str]:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    return [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]


class UnigramTrie:
    """Terminals of the pre-tokens seen so far."""

    def __init__(self, scores: dict[str, int], byte_score: int | None = None, most_words: int = 600_000):
        self.byte_score = byte_score if byte_score is not None else min(scores.values(), default=-1) - 1
        self.root: dict = {}  # character -> [children, score or None]
        for piece, score in scores.items():
            node = self.root
            for c in piece[:-1]:
                node = node.setdefault(c, [{}, None])[0]
            node.setdefault(piece[-1], [{}, None])[1] = score
        self.known: dict[str, int] = {}
        self.most, self.nodes = most_words, 0

    def learn(self, words: Iterable[str]) -> None:
        """Computes the terminals of new pre-tokens; `nodes` counts the trie nodes that were computed."""
        path = [(0, 0, ())]  # per depth: best score, its tokens, open pieces (their node, score and tokens before them)
        before, root, byte_score = "", self.root, self.byte_score
        for word in sorted(words):
            text = BLANK_MARK + word
            shared = sum(1 for _ in takewhile(lambda x: x[0] == x[1], zip(before, text)))
            del path[shared + 1 :]
            state = path[-1]
            for c in text[shared:]:
                base, tokens, open_ = state
                best, count, going = None, 0, []
                for node, score, n in (*open_, (root, base, tokens)):
                    if found := node.get(c):
                        child, piece = found
                        if child:
                            going.append((child, score, n))
                        if piece is not None and (best is None or (score + piece, -n - 1) > (best, -count)):
                            best, count = score + piece, n + 1
                width = len(c.encode("utf-8", "surrogatepass"))
                if best is None or (base + byte_score * width, -tokens - width) > (best, -count):
                    best, count = base + byte_score * width, tokens + width
                state = (best, count, going)
                if len(path) <= DEPTH:
                    path.append(state)
            self.nodes += len(text) - shared
            before = text[: len(path) - 1]
            self.known[word] = (-state[0] << SHIFT) + state[1]

    def totals(self, texts: Sequence[bytes]) -> Iterator[tuple[int, int, int]]:
        """(pre-tokens, tokens, score) of each text."""
        split = [t.decode("utf-8", "replace").split(" ") for t in (b" ".join(t.split()) for t in texts)]
        split = [[] if own == [""] else own for own in split]
        words = set().union(*split)
        missing = words.difference(self.known)
        if len(self.known) + len(missing) > self.most:
            self.known.clear()
            missing = words
        self.learn(missing)
        for own in split:
            total = sum(map(self.known.__getitem__, own))
            yield len(own), total & ((1 << SHIFT) - 1), -(total >> SHIFT)


_TRIES: dict[tuple, UnigramTrie] = {}  # one a worker process: a cache, never a result


def count_task(carry: list[str], path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if path not in _TRIES:
            _TRIES[path] = UnigramTrie(zipf_scores(model_pieces(path)))
        for batch in C.slices(batches):
            rows = list(_TRIES[path].totals([t or b"" for t in batch.column("text").cast(pa.binary()).to_pylist()]))
            cols = [batch.column(c) for c in carry] + [pa.array([r[k] for r in rows], pa.int64()) for k in range(3)]
            yield pa.RecordBatch.from_arrays(cols, [*carry, "n_pretokens", "n_tokens", "score_micronats"])

    return run


def token_counts(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", carry: Sequence[str] = (), tokenizer: str = "piece_bpe_32k.model", path: Callable[[str], str] = tokenizer_path) -> DataFrame:
    """Per row: doc_id, n_pretokens, n_tokens, score_micronats; written. Nothing is shuffled."""
    names = ["doc_id", *carry]
    d = docs.select(F.col(id_col).alias("doc_id"), *carry, F.col(text_col).alias("text"))
    out = T.StructType([*(d.schema[c] for c in names), *C.schema(n_pretokens=C.LONG, n_tokens=C.LONG, score_micronats=C.LONG)])
    return C.written(d.mapInArrow(count_task(names, path(tokenizer)), out), "token-counts")


def terminal_counts(docs: DataFrame, *, text_col: str = "text", tokenizer: str = "piece_bpe_32k.model", path: Callable[[str], str] = tokenizer_path) -> DataFrame:
    """Per distinct pre-token of the corpus: occurrences and tokens of one occurrence (a partial aggregate)."""
    words = docs.select(F.explode(F.regexp_extract_all(text_col, F.lit(C.WORD), F.lit(0))).alias("pretoken"))
    counts = words.groupBy("pretoken").agg(F.count(F.lit(1)).alias("occurrences"))
    one = token_counts(counts, id_col="pretoken", text_col="pretoken", carry=["occurrences"], tokenizer=tokenizer, path=path)
    return one.select(F.col("doc_id").alias("pretoken"), "occurrences", "n_tokens")
