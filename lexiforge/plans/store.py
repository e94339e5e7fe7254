"""The index store: segments of sorted files under numbered manifests.

A write stages its files first and then commits them by creating the next manifest, which is atomic and
fails if another writer was faster (it then reads the new state and tries again). Readers see a manifest
as a whole. A segment holds documents and postings of one version and the ids whose older versions it
supersedes (updates and deletions); reading merges segments, compaction rewrites them as one.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import DOCUMENT_STORE, FREQ_POSTINGS, LONG, POS_POSTINGS, schema
from .layout import arranged

KINDS = {"docs": (DOCUMENT_STORE, ("doc_id",)), "freq": (FREQ_POSTINGS, ("term", "doc_id")), "pos": (POS_POSTINGS, ("term", "doc_id")), "superseded": (schema(doc_id=LONG, version=LONG), ("doc_id",))}


@dataclass
class Segment:
    version: int
    paths: dict[str, str] = field(default_factory=dict)


class ManifestLog:
    """Numbered JSON files in one folder, through Spark's own file systems."""

    def __init__(self, spark: SparkSession, root: str):
        self.jvm = spark._jvm
        self.folder = self.jvm.org.apache.hadoop.fs.Path(f"{root}/manifests")
        self.fs = self.folder.getFileSystem(spark._jsc.hadoopConfiguration())
        self.fs.mkdirs(self.folder)

    def _path(self, number: int):
        return self.jvm.org.apache.hadoop.fs.Path(self.folder, f"{number:012d}.json")

    def numbers(self) -> list[int]:
        return sorted(int(s.getPath().getName()[:-5]) for s in self.fs.listStatus(self.folder) if s.getPath().getName().endswith(".json"))

    def read(self, number: int) -> dict:
        stream = self.fs.open(self._path(number))
        try:
            return json.loads(self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def create(self, number: int, state: dict) -> bool:
        """Writes aside, then renames to the number; False if the number was taken."""
        if self.fs.exists(self._path(number)):
            return False
        import uuid

        aside = self.jvm.org.apache.hadoop.fs.Path(self.folder, f".{uuid.uuid4().hex}.tmp")
        out = self.fs.create(aside, False)
        out.write(bytearray(json.dumps(state).encode()))
        out.hsync()
        out.close()
        # a rename does not overwrite here; where a file system lacks that, use one with conditional puts
        if self.fs.exists(self._path(number)) or not self.fs.rename(aside, self._path(number)):
            self.fs.delete(aside, False)
            return False
        return True


class IndexStore:
    """Documents, postings and their segments under one root."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root, self.log = spark, root.rstrip("/"), ManifestLog(spark, root)

    # ---- state ------------------------------------------------------------------------------------

    def version(self) -> int:
        return max(self.log.numbers(), default=0)

    def state(self, as_of: int | None = None) -> dict:
        numbers = [n for n in self.log.numbers() if as_of is None or n <= as_of]
        return self.log.read(numbers[-1]) if numbers else {"segments": [], "batches": {}}

    def segments(self, as_of: int | None = None) -> list[Segment]:
        return [Segment(**s) for s in self.state(as_of)["segments"]]

    # ---- writing ----------------------------------------------------------------------------------

    def stage(self, df: DataFrame, kind: str, tag: str, regions: int | None = None) -> str:
        """Writes sorted files of a table aside; they are invisible until committed."""
        declared, keys = KINDS[kind]
        path = f"{self.root}/{kind}/{tag}"
        arranged(df.select(*declared.names), regions, keys=keys).write.mode("overwrite").parquet(path)
        return path

    def commit(self, change, batch: tuple[str, int] | None = None, tries: int = 20) -> int:
        """Applies change(segments, version) -> segments as the next manifest; once per (stream, batch)."""
        for _ in range(tries):
            number, state = self.version() + 1, self.state()
            if batch and state["batches"].get(batch[0], -1) >= batch[1]:
                return number - 1
            segments = change([Segment(**s) for s in state["segments"]], number)
            batches = state["batches"] | ({batch[0]: batch[1]} if batch else {})
            if self.log.create(number, {"segments": [asdict(s) for s in segments], "batches": batches}):
                return number
        raise RuntimeError("too many concurrent commits")

    def attach(self, paths: dict[str, str], batch: tuple[str, int] | None = None) -> int:
        """Makes staged files visible as one segment."""
        return self.commit(lambda segments, number: [*segments, Segment(number, paths)], batch)

    def seen(self, stream: str) -> int:
        return self.state()["batches"].get(stream, -1)

    # ---- reading ----------------------------------------------------------------------------------

    def _read(self, segment: Segment, kind: str) -> DataFrame:
        return self.spark.read.schema(KINDS[kind][0]).parquet(segment.paths[kind])

    def table(self, kind: str, as_of: int | None = None) -> DataFrame:
        """Live rows of a table: rows whose document no later segment supersedes."""
        segments = self.segments(as_of)
        parts = [self._read(s, kind).withColumn("segment", F.lit(s.version).cast("bigint")) for s in segments if kind in s.paths]
        if not parts:
            return self.spark.createDataFrame([], KINDS[kind][0])
        rows = parts[0]
        for p in parts[1:]:
            rows = rows.unionByName(p)
        gone = [self._read(s, "superseded").select("doc_id", F.lit(s.version).cast("bigint").alias("by")) for s in segments if "superseded" in s.paths]
        if gone:
            dead = gone[0]
            for g in gone[1:]:
                dead = dead.unionByName(g)
            # one row per touched document; Spark broadcasts it while compaction keeps it small
            dead = dead.groupBy("doc_id").agg(F.max("by").alias("by"))
            rows = rows.join(dead, "doc_id", "left").where(F.col("by").isNull() | (F.col("segment") >= F.col("by")))
        return rows.select(*KINDS[kind][0].names)

    def compact(self, regions: int | None = None, tag: str | None = None) -> int:
        """Rewrites all segments as one; later commits are kept."""
        import uuid

        tag, seen = tag or f"compact-{uuid.uuid4().hex}", self.segments()
        if len(seen) <= 1:
            return self.version()
        last = seen[-1].version
        kinds = [k for k in ("docs", "freq", "pos") if any(k in s.paths for s in seen)]
        paths = {k: self.stage(self.table(k, last), k, tag, regions) for k in kinds}
        return self.commit(lambda segments, number: [Segment(last, paths), *(s for s in segments if s.version > last)])
