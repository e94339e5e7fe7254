"""Toxicity by a classifier chain of linear models.

Categories are predicted one after the other; each later model sees the earlier probabilities beside the
words. While training, those earlier probabilities are out-of-fold predictions (each fold scored by a model
that has not seen it), so a later model learns how far it can trust them. Models are logistic regressions
over the presence of selected words and a few measures of style.

Training takes a bounded sample of the labelled rows (``most_rows``, the rows with the smallest hashes of
their ids, so it is the same each time) and a bounded vocabulary (``most_words``): both are documented
parameters, and what reaches the driver is bounded by their product. Folds are dealt by a hash of a text's
words, so copies of a text share one, and each fold's models choose their words without it: out-of-fold
probabilities, and the threshold that is set by them, know nothing of the rows they are about. Scoring is a
map over all documents with the small model shipped to each task; words are looked up, others ignored.

If several documents have a labelled id, the smallest of their texts is trained on. A null or empty text has no words and gets the probability of the intercept; rows without labels train
nothing; a category with one class only predicts that class. Repeated rows score alike, extra columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common as C

#: Signs that end a word without being part of it.
EDGES = b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
STYLE = ("capital_share", "symbol_share", "digit_share", "words_per_line", "log_words", "distinct_share")
#: Labels by chain order; a label of a row counts as the category if it equals the value.
CHAIN = (("low_quality", "quality", 0), ("toxic", "toxic", 1))


def words_of(text: bytes) -> list[bytes]:
    return [w for w in (x.strip(EDGES) for x in text.lower().split()) if w]


def style_of(text: bytes, words: Sequence[bytes], distinct: int) -> list[float]:
    """A few scale-free measures of how a text looks."""
    n = max(1, len(text))
    capitals = n - len(text.translate(None, b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
    symbols = n - len(text.translate(None, b"#*$%&|<>!_=+{}[]\\/~^@"))
    digits = n - len(text.translate(None, b"0123456789"))
    lines = text.count(b"\n") + 1
    return [capitals / n, symbols / n, digits / n, min(len(words) / lines, 200.0) / 200.0, np.log1p(len(words)) / 12.0, distinct / max(1, len(words))]


@dataclass
class Linear:
    """Logistic regression: weights over words, style and earlier categories."""

    weights: np.ndarray
    bias: float

    def logits(self, x: np.ndarray) -> np.ndarray:
        return x @ self.weights + self.bias


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3, steps: int = 150) -> Linear:
    """Accelerated gradient descent on the mean log loss with a ridge; y: 0 or 1."""
    n, d = x.shape
    if n == 0 or y.min() == y.max():
        return Linear(np.zeros(d, np.float32), 30.0 if n and y[0] else -30.0)
    scale = max(float(np.einsum("ij,ij->", x, x)) / n, 1.0)
    w = np.zeros(d, np.float32)
    rate = 4.0 / scale * 8
    v, momentum, bias, bias_v = np.zeros(d, np.float32), 0.9, float(np.log(y.mean() / (1 - y.mean()))), 0.0
    # classes weigh alike, so that a rare category is not drowned
    weight = np.where(y > 0, 0.5 / y.mean(), 0.5 / (1 - y.mean())).astype(np.float32)
    for _ in range(steps):
        error = (sigmoid(x @ w + bias) - y) * weight
        v = momentum * v - rate * (1 - momentum) * (x.T @ error.astype(np.float32) / n + ridge * w)
        bias_v = momentum * bias_v - 4 * (1 - momentum) * float(error.mean())
        w, bias = w + v, bias + bias_v
    return Linear(w, bias)


@dataclass
class Chain:
    """Models in chain order, over one vocabulary."""

    categories: tuple[str, ...]
    vocabulary: dict[bytes, int]
    models: list[Linear] = field(default_factory=list)
    thresholds: tuple[float, ...] = ()

    def features(self, texts: Sequence[bytes]) -> np.ndarray:
        x = np.zeros((len(texts), len(self.vocabulary) + len(STYLE)), np.float32)
        get = self.vocabulary.get
        for row, text in zip(x, texts):
            words = words_of(text)
            seen = set(words)
            found = [i for i in map(get, seen) if i is not None]
            row[found] = 1.0
            row[len(self.vocabulary) :] = style_of(text, words, len(seen))
        return x

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        out = np.zeros((len(x), len(self.models)), np.float32)
        for k, m in enumerate(self.models):
            out[:, k] = sigmoid(m.logits(np.hstack([x, out[:, :k]])))
        return out

    def train(self, x, y: np.ndarray, fold: np.ndarray | None = None, folds: int = 4) -> np.ndarray:
        """Fits the chain; returns the out-of-fold probabilities (an honest estimate of its accuracy).

        x: the features, or a function of (rows, fold left out or None) that makes them.
        """
        make = x if callable(x) else lambda rows, left_out: x[rows]
        fold = np.arange(len(y)) % folds if fold is None else fold
        held_out = np.zeros_like(y, np.float32)
        for k in range(y.shape[1]):
            for f in range(folds):
                rest, own = np.flatnonzero(fold != f), np.flatnonzero(fold == f)
                m = fit(np.hstack([make(rest, f), held_out[rest, :k]]).astype(np.float32, copy=False), y[rest, k])
                held_out[own, k] = sigmoid(m.logits(np.hstack([make(own, f), held_out[own, :k]])))
            every = np.arange(len(y))
            self.models.append(fit(np.hstack([make(every, None), held_out[:, :k]]).astype(np.float32, copy=False), y[:, k]))
        return held_out


def lowest_threshold(p: np.ndarray, y: np.ndarray, most_wrong: float = 0.0005) -> float:
    """The lowest threshold (0.2 to 0.5) at which at most so many rows outside the category are flagged,
    judged by out-of-fold probabilities; 0.5 if none is that clean or too few rows could tell."""
    rest = p[y == 0]
    if len(rest) < 1000:
        return 0.5
    return next((t for t in np.arange(20, 50) / 100 if (rest >= t).mean() <= most_wrong), 0.5)


def sample_labelled(docs: DataFrame, labels: DataFrame, chain: Sequence[tuple[str, str, int]], most_rows: int) -> DataFrame:
    """(doc_id, text, y) of the labelled rows with the smallest hashes; written."""
    y = F.array(*(F.coalesce((F.col(label) == value).cast("int"), F.lit(0)) for _, label, value in chain)).alias("y")
    ids = labels.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(*(F.max(label).alias(label) for label in dict.fromkeys(c[1] for c in chain)))
    ids = ids.select("doc_id", y).orderBy(F.xxhash64(F.lit(1), "doc_id"), "doc_id").limit(most_rows)
    # at most most_rows ids: a bounded broadcast; one row an id, however often it occurs
    found = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(C.written(ids, "label-sample")), "doc_id")
    return C.written(found.groupBy("doc_id").agg(F.min("text").alias("text"), F.first("y").alias("y")), "labelled")


def fold_of(words: Sequence[bytes], folds: int) -> int:
    """Copies of a text, also in other case or punctuation, are of one fold."""
    return xxhash.xxh64_intdigest(b" ".join(words), 3) % folds


def presence_task(folds: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            words = [words_of(t) for t in batch.column("text").cast(pa.binary()).to_pylist()]
            fold = pa.array([fold_of(w, folds) for w in words], pa.int32())
            seen = [sorted({x.decode("utf-8", "ignore") for x in w}) for w in words]
            yield pa.RecordBatch.from_arrays([pa.array(seen, pa.list_(pa.string())), batch.column("y"), fold], ["words", "y", "fold"])

    return run


def select_words(labelled: DataFrame, categories: int, most_words: int, least_docs: int, folds: int) -> list[list[bytes]]:
    """The words that tell most about a category: greatest |log odds ratio| * sqrt(documents), per category.

    One list for each fold, chosen without it, and last the list chosen from all rows.
    """
    out = T.StructType([T.StructField("words", T.ArrayType(C.STR)), T.StructField("y", T.ArrayType(C.INT)), T.StructField("fold", C.INT)])
    seen = labelled.select("text", "y").mapInArrow(presence_task(folds), out)
    views = range(folds + 1)  # a view leaves out the fold of its number; the last one leaves out none
    sums = []
    for v in views:
        inside = F.col("fold") != v
        sums += [F.count_if(inside).alias(f"n{v}"), *(F.sum(F.when(inside, F.get("y", F.lit(k))).otherwise(0)).alias(f"h{v}_{k}") for k in range(categories))]
    with C.small_batches(labelled.sparkSession):
        total = seen.agg(*sums).first()
    counts = seen.select(F.explode("words").alias("word"), "y", "fold").groupBy("word").agg(*sums).where(F.col(f"n{folds}") >= least_docs)

    def tells(v: int, k: int):
        n, h, rows, hits = F.col(f"n{v}"), F.col(f"h{v}_{k}"), total[f"n{v}"] or 0, total[f"h{v}_{k}"] or 0
        odds = F.log((h + 0.5) / F.lit(hits + 1.0)) - F.log((n - h + 0.5) / F.lit(rows - hits + 1.0))
        return F.struct(F.lit(v).alias("v"), F.lit(k).alias("k"), F.when(n >= least_docs, F.abs(odds) * F.sqrt(n)).alias("s"))

    rated = counts.select("word", F.explode(F.array(*(tells(v, k) for v in views for k in range(categories)))).alias("t")).select("word", "t.v", "t.k", "t.s").where("s is not null")
    nth = F.row_number().over(Window.partitionBy("v", "k").orderBy(F.desc("s"), "word"))
    best = rated.withColumn("nth", nth).where(F.col("nth") <= most_words // categories).select("v", "word").distinct()
    chosen: list[list[bytes]] = [[] for _ in views]
    with C.small_batches(labelled.sparkSession):
        for r in best.orderBy("word").collect():  # bounded by most_words for each view
            chosen[r.v].append(r.word.encode())
    return chosen


def train_chain(docs: DataFrame, labels: DataFrame, *, chain: Sequence[tuple[str, str, int]] = CHAIN, most_rows: int = 16_000, most_words: int = 1024, least_docs: int = 4, folds: int = 4) -> tuple[Chain, np.ndarray, np.ndarray]:
    """(model, labels of its sample, their out-of-fold probabilities)."""
    labelled = sample_labelled(docs, labels, chain, most_rows)
    chosen = select_words(labelled, len(chain), most_words, least_docs, folds)
    model = Chain(tuple(c[0] for c in chain), {w: i for i, w in enumerate(chosen[-1])}, thresholds=(0.5,) * len(chain))
    place = {w: i for i, w in enumerate(dict.fromkeys(w for own in reversed(chosen) for w in own))}
    every = Chain((), place)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            texts = [t or b"" for t in batch.column("text").cast(pa.binary()).to_pylist()]
            packed = [np.packbits(r[: len(place)] > 0).tobytes() + r[len(place) :].tobytes() for r in every.features(texts)]
            fold = [fold_of(words_of(t), folds) for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(packed, pa.binary()), batch.column("y"), pa.array(fold, pa.int32())], ["doc_id", "x", "y", "fold"])

    shape = T.StructType([labelled.schema["doc_id"], T.StructField("x", C.BIN), T.StructField("y", T.ArrayType(C.INT)), T.StructField("fold", C.INT)])
    with C.small_batches(docs.sparkSession):  # most_rows at most, of a few hundred bytes
        rows = labelled.mapInArrow(encode, shape).orderBy(F.xxhash64(F.lit(2), "doc_id"), "doc_id").collect()
    bits = -(-len(place) // 8)
    words = np.zeros((len(rows), len(place)), np.uint8)
    style = np.zeros((len(rows), len(STYLE)), np.float32)
    for i, r in enumerate(rows):
        words[i] = np.unpackbits(np.frombuffer(r.x[:bits], np.uint8))[: len(place)]
        style[i] = np.frombuffer(r.x[bits:], np.float32)
    columns = [np.array([place[w] for w in own], np.int64) for own in chosen]

    def features(at: np.ndarray, left_out: int | None) -> np.ndarray:
        own = columns[-1 if left_out is None else left_out]
        return np.hstack([words[np.ix_(at, own)].astype(np.float32), style[at]])

    y = np.array([r.y for r in rows], np.float32).reshape(len(rows), len(chain))
    held_out = model.train(features, y, np.array([r.fold for r in rows], np.int64), folds)
    model.thresholds = tuple(lowest_threshold(held_out[:, k], y[:, k]) for k in range(len(chain)))
    return model, y, held_out


def score_task(model: Chain, names: Sequence[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in C.slices(batches):
            p = model.probabilities(model.features([t or b"" for t in batch.column("text").cast(pa.binary()).to_pylist()]))
            flag = p[:, -1] >= model.thresholds[-1]
            cols = [batch.column(c) for c in names] + [pa.array(p[:, k].astype(np.float64)) for k in range(p.shape[1])]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(flag)], [*names, *(f"p_{c}" for c in model.categories), model.categories[-1]])

    return run


def scored(docs: DataFrame, model: Chain, *, id_col: str = "doc_id", text_col: str = "text", carry: Sequence[str] = ()) -> DataFrame:
    """Per row: doc_id, a probability per category, and the verdict on the last one; written."""
    d = docs.select(F.col(id_col).alias("doc_id"), *carry, F.col(text_col).alias("text"))
    names = ["doc_id", *carry]
    out = T.StructType([*(d.schema[c] for c in names), *(T.StructField(f"p_{c}", T.DoubleType()) for c in model.categories), T.StructField(model.categories[-1], T.BooleanType())])
    return C.written(d.mapInArrow(score_task(model, names), out), "scores")


def without_toxic(docs: DataFrame, model: Chain, key: Sequence[str], text_col: str = "text") -> DataFrame:
    """docs without the documents that the chain rejects; key: unique columns of docs. Texts are not shuffled for few rejections."""
    verdicts = scored(docs, model, id_col=key[0], text_col=text_col, carry=key)
    dropped = C.written(verdicts.where(F.col(model.categories[-1])).select(*key), "rejected")
    return C.by_key(docs, dropped, key, "left_anti")
