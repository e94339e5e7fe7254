"""Insert, update and delete of documents with their postings, one by one, in batches, or from a stream."""

from __future__ import annotations

import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import term_histogram, term_positions
from ..plans.store import IndexStore
from ..schemas import DOCUMENT_STORE


def as_documents(df: DataFrame) -> DataFrame:
    """Missing columns of the document store as nulls; n_chars from the content."""
    have = set(df.columns)
    cols = {f.name: F.col(f.name) if f.name in have else F.lit(None) for f in DOCUMENT_STORE.fields}
    cols["n_chars"] = F.length("content")
    cols["version"] = F.col("version") if "version" in have else F.lit(1)
    return df.select(*(cols[f.name].cast(f.dataType).alias(f.name) for f in DOCUMENT_STORE.fields))


class Updater:
    """Writes of one client. indexes: which postings tables follow the documents."""

    def __init__(self, store: IndexStore, indexes: Sequence[str] = ("freq",), visibility: str = "snapshot"):
        self.store, self.indexes, self.visibility = store, indexes, visibility

    def _write(self, docs: DataFrame | None, gone: DataFrame | None, batch: tuple[str, int] | None = None) -> int:
        tag = f"delta-{uuid.uuid4().hex}" if batch is None else f"delta-{batch[0]}-{batch[1]}"
        paths: dict[str, str] = {}
        if docs is not None:
            docs = as_documents(docs)
            paths["docs"] = self.store.stage(docs, "docs", tag)
            staged = self.store.spark.read.schema(DOCUMENT_STORE).parquet(paths["docs"])
            if self.visibility == "eventual":
                # documents first: for a short while they can be read but not found (an upsert hides old versions then)
                if gone is not None:
                    paths["superseded"] = self.store.stage(gone.select("doc_id", F.lit(0).alias("version")), "superseded", tag)
                # under a number of their own, so that a replayed batch adds them once
                self.store.attach({k: paths.pop(k) for k in ("docs", "superseded") if k in paths}, batch and (f"{batch[0]}/docs", batch[1]))
            if "freq" in self.indexes:
                paths["freq"] = self.store.stage(term_histogram(staged).withColumn("version", F.lit(1)), "freq", tag)
            if "pos" in self.indexes:
                paths["pos"] = self.store.stage(term_positions(staged).withColumn("version", F.lit(1)), "pos", tag)
        if gone is not None and (docs is None or self.visibility != "eventual"):
            paths["superseded"] = self.store.stage(gone.select("doc_id", F.lit(0).alias("version")), "superseded", tag)
        return self.store.attach(paths, batch)

    def insert(self, docs: DataFrame, batch: tuple[str, int] | None = None) -> int:
        """New documents and their postings as one segment."""
        return self._write(docs, None, batch)

    def upsert(self, docs: DataFrame, batch: tuple[str, int] | None = None) -> int:
        """New versions of documents; the postings of older versions are hidden."""
        return self._write(docs, docs.select("doc_id").distinct(), batch)

    def delete(self, ids: DataFrame, batch: tuple[str, int] | None = None) -> int:
        return self._write(None, ids.select("doc_id").distinct(), batch)

    def apply(self, changes: DataFrame, batch: tuple[str, int] | None = None) -> int:
        """A batch of changes (op, doc_id, content, seq, ...): the last one of each document counts."""
        last = last_changes(changes)
        return self._write(last.where("op <> 'delete'"), last.select("doc_id"), batch)


def last_changes(changes: DataFrame) -> DataFrame:
    """The change with the highest seq of each document."""
    rest = [c for c in changes.columns if c != "doc_id"]
    best = changes.groupBy("doc_id").agg(F.max_by(F.struct(*rest), "seq").alias("x"))
    return best.select("doc_id", *(F.col(f"x.{c}").alias(c) for c in rest))


def run_updates(stream: DataFrame, store: IndexStore, name: str, checkpoint: str, indexes: Sequence[str] = ("freq",), trigger: dict | None = None):
    """Applies a stream of changes batch by batch. A batch that is replayed after a failure is applied once:
    its number is part of the manifest."""
    updater = Updater(store, indexes)

    def apply(batch: DataFrame, number: int) -> None:
        if store.seen(name) >= number:
            return
        updater.apply(batch, (name, number))

    return stream.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def numbered_changes(events: DataFrame, docs: DataFrame) -> DataFrame:
    """The events table as a change log over documents (op, doc_id, content, seq).

    The document of an event is event_id mod N. `error` deletes it, `signup` inserts its own text, any other
    event updates it with the text of the next document; order is that of (ts, event_id).
    """
    n = docs.count()
    e = events.select("event_id", "ts", "event_type", F.pmod("event_id", F.lit(n)).alias("doc_id"))
    op = F.when(F.col("event_type") == "error", "delete").when(F.col("event_type") == "signup", "insert").otherwise("update")
    source = F.when(F.col("event_type") == "signup", F.col("doc_id")).otherwise(F.pmod(F.col("doc_id") + 1, F.lit(n)))
    e = e.select(op.alias("op"), "doc_id", source.alias("text_of"), "ts", "event_id")
    return e.join(docs.select(F.col("doc_id").alias("text_of"), "content"), "text_of").select("op", "doc_id", "content", "ts", "event_id")


def final_changes(changes: DataFrame) -> DataFrame:
    """Last change per document by (ts, event_id), without the content until it is needed."""
    w = Window.partitionBy("doc_id").orderBy(F.desc("ts"), F.desc("event_id"))
    return changes.withColumn("n", F.row_number().over(w)).where("n = 1").drop("n")
