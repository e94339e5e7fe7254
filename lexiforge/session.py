"""Session helpers: the shared folder, written intermediate tables, and the given tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession


def session(app: str = "lexiforge", **conf: str) -> SparkSession:
    """A session with this library's defaults; an active one is used as it is."""
    defaults = {"spark.sql.session.timeZone": "UTC", "spark.sql.adaptive.enabled": "true"}
    builder = SparkSession.builder.appName(app)
    for k, v in (defaults | {k.replace("__", "."): v for k, v in conf.items()}).items():
        builder = builder.config(k, v)
    return builder.getOrCreate()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_OWN_ROOTS: dict[str, str] = {}  # by application, where the session names no folder
_MARKED: set[str] = set()  # scratch folders that are deleted at exit


def shared_root(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; one of our own only where none is set and Spark is in one process."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN_ROOTS:
            _OWN_ROOTS[app] = f"file://{tempfile.mkdtemp(prefix='lexiforge-')}"
        root = _OWN_ROOTS[app]
    return root.rstrip("/")


def scratch(spark: SparkSession, tag: str) -> str:
    """A new folder of this application under the shared one. All of them go when the driver's JVM ends."""
    own = _scratch_root(spark)
    if own not in _MARKED:
        path, fs = _path(spark, own)
        fs.mkdirs(path)
        fs.deleteOnExit(path)
        _MARKED.add(own)
    return f"{own}/{tag}-{uuid.uuid4().hex}"


def _scratch_root(spark: SparkSession) -> str:
    return f"{shared_root(spark)}/lexiforge/{spark.sparkContext.applicationId}"


def _path(spark: SparkSession, uri: str):
    path = spark._jvm.org.apache.hadoop.fs.Path(uri)
    return path, path.getFileSystem(spark._jsc.hadoopConfiguration())


def clear_scratch(spark: SparkSession) -> None:
    """Deletes this application's intermediate tables now. Results are lazy: call it once they are written."""
    path, fs = _path(spark, _scratch_root(spark))
    fs.delete(path, True)
    _MARKED.discard(_scratch_root(spark))


def read_text(spark: SparkSession, uri: str) -> str | None:
    """A small text file through Spark's file systems; None if there is none."""
    path, fs = _path(spark, uri)
    if not fs.exists(path):
        return None
    stream = fs.open(path)
    try:
        return spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
    finally:
        stream.close()


def write_text(spark: SparkSession, uri: str, text: str) -> None:
    path, fs = _path(spark, uri)
    out = fs.create(path, True)
    out.write(bytearray(text.encode()))
    out.close()


def stored_bytes(spark: SparkSession, uri: str) -> int:
    """Size of the files under a path."""
    path, fs = _path(spark, uri)
    return fs.getContentSummary(path).getLength()


def column_bytes(uri: str, columns: Sequence[str]) -> int:
    """Compressed bytes of some top-level columns of the Parquet files under a path, from their footers."""
    import pyarrow.dataset as ds
    import pyarrow.fs as pafs

    fs, base = pafs.FileSystem.from_uri(uri)
    total = 0
    for part in ds.dataset(base, filesystem=fs, format="parquet").get_fragments():
        for g in range(part.metadata.num_row_groups):
            group = part.metadata.row_group(g)
            total += sum(c.total_compressed_size for c in map(group.column, range(group.num_columns)) if c.path_in_schema.split(".")[0] in columns)
    return total


def written(df: DataFrame, tag: str) -> DataFrame:
    """df as a written table: later jobs read it, and no lineage or lost executor matters any more."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
