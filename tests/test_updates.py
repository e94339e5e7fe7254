import pytest
from pyspark.sql import functions as F

from lexiforge.operators import build
from lexiforge.plans.store import IndexStore
from lexiforge.session import scratch
from lexiforge.streaming.updates import Updater, run_updates
from lexiforge.workloads import QUERIES

from .conftest import SF


def frame(spark, *rows):
    return spark.createDataFrame(list(rows), "doc_id bigint, content string")


@pytest.fixture
def store(spark):
    s = IndexStore(spark, scratch(spark, "store"))
    Updater(s, ("freq", "pos")).insert(frame(spark, (1, "a b a"), (2, "b")))
    return s


def postings(store, as_of=None):
    return {(r.term, r.doc_id): r.tf for r in store.table("freq", as_of).collect()}


def positions(store):
    return {(r.term, r.doc_id): len(r.positions) for r in store.table("pos").collect()}


BASE = {("a", 1): 2, ("b", 1): 1, ("b", 2): 1}


def test_insert_and_as_of(spark, store):
    u = Updater(store, ("freq", "pos"))
    u.insert(frame(spark, (3, "c")))
    assert postings(store) == BASE | {("c", 3): 1} == positions(store)
    assert postings(store, as_of=1) == BASE


def test_upsert_twice_is_once(spark, store):
    u = Updater(store, ("freq", "pos"))
    for _ in range(2):
        u.upsert(frame(spark, (1, "z")))
    assert postings(store) == {("z", 1): 1, ("b", 2): 1} == positions(store)
    assert store.table("docs").count() == 2


def test_delete_then_insert(spark, store):
    u = Updater(store, ("freq", "pos"))
    u.delete(frame(spark, (1, "")))
    assert postings(store) == {("b", 2): 1}
    u.insert(frame(spark, (1, "a b a")))
    assert postings(store) == BASE


def test_compaction_changes_nothing(spark, store):
    u = Updater(store, ("freq", "pos"))
    u.upsert(frame(spark, (2, "c c")))
    u.delete(frame(spark, (1, "")))
    before = postings(store)
    store.compact()
    assert postings(store) == before == {("c", 2): 2} and len(store.segments()) == 1
    u.insert(frame(spark, (9, "q")))
    assert postings(store) == before | {("q", 9): 1}


def test_replayed_batch_is_ignored(spark, store):
    u = Updater(store)
    for _ in range(2):
        u.insert(frame(spark, (5, "k")), batch=("s", 0))
    assert store.table("docs").where("doc_id = 5").count() == 1


def test_concurrent_commits_all_count(spark, store):
    from concurrent.futures import ThreadPoolExecutor

    with ThreadPoolExecutor(4) as pool:
        list(pool.map(lambda k: Updater(store).insert(frame(spark, (100 + k, "t"))), range(4)))
    assert store.table("docs").where("doc_id >= 100").count() == 4 and store.version() == 5


def test_eventual_visibility(spark, store):
    seen = []
    attach = store.attach

    def watched(paths, batch=None):
        out = attach(paths, batch)
        seen.append((store.table("docs").where("doc_id = 7").count(), store.table("freq").where("doc_id = 7").count()))
        return out

    store.attach = watched
    Updater(store, visibility="eventual").insert(frame(spark, (7, "w")))
    assert seen == [(1, 0), (1, 1)]  # readable, not yet found; never the other way round


@pytest.mark.parametrize("files", [1, 3])
def test_stream_ends_in_the_same_state(spark, store, files):
    changes = spark.createDataFrame([("insert", 3, "c", 1), ("update", 1, "z", 2), ("delete", 2, None, 3)], "op string, doc_id bigint, content string, seq bigint")
    path = scratch(spark, "changes")
    for k in range(files):
        changes.where(F.col("seq") % files == k).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(changes.schema).option("maxFilesPerTrigger", 1).parquet(path)
    progress = scratch(spark, "progress")
    for _ in range(2):  # the second run finds nothing new
        run_updates(stream, store, "s", progress).awaitTermination()
    assert postings(store) == {("z", 1): 1, ("c", 3): 1}


def test_late_rows_are_counted(spark):
    rows = QUERIES["stream_late_counts"](spark, SF).collect()
    assert sum(r.accepted + r.late for r in rows) == 1000 and sum(r.late for r in rows) > 0


def test_rebuild_baseline(spark, store):
    Updater(store).insert(frame(spark, (3, "c")))
    rebuilt = build.freq_postings(store.table("docs"))
    assert {(r.term, r.doc_id): r.tf for r in rebuilt.collect()} == postings(store)


def test_scratch_is_cleared_at_exit(tmp_path):
    """In a session of its own: tables are there while it runs, and gone after it."""
    import os
    import subprocess
    import sys

    code = f"""
from pyspark.sql import SparkSession
from lexiforge.session import clear_scratch, stored_bytes, written
s = SparkSession.builder.master("local[1]").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", "file://{tmp_path}").getOrCreate()
path = written(s.range(10), "gone").inputFiles()[0].rsplit("/", 1)[0]
assert stored_bytes(s, path) > 0 and s.sparkContext.applicationId in path
clear_scratch(s)
again = written(s.range(10), "left").inputFiles()[0]
print("kept", os.path.exists(again.removeprefix("file:").replace("///", "/")))
"""
    said = subprocess.run([sys.executable, "-c", "import os\n" + code], env=os.environ | {"PYTHONPATH": os.getcwd()}, capture_output=True, text=True, timeout=200)
    assert "kept True" in said.stdout, said.stderr[-2000:]
    assert not [f for _, _, names in os.walk(tmp_path) for f in names if f.endswith(".parquet")]


def test_replayed_eventual_batch_is_ignored(spark, store):
    for _ in range(2):
        Updater(store, visibility="eventual").insert(frame(spark, (5, "k")), batch=("s", 0))
    assert store.table("docs").where("doc_id = 5").count() == 1 == store.table("freq").where("doc_id = 5").count()


def test_eventual_upsert_hides_what_it_replaces(spark, store):
    seen = []
    attach = store.attach

    def watched(paths, batch=None):
        out = attach(paths, batch)
        seen.append((store.table("docs").where("doc_id = 1 and content = 'z'").count(), store.table("freq").where("doc_id = 1").count()))
        return out

    store.attach = watched
    Updater(store, visibility="eventual").upsert(frame(spark, (1, "z")))
    assert seen == [(1, 0), (1, 1)] and postings(store) == {("z", 1): 1, ("b", 2): 1}


def test_in_memory_view_is_no_store(spark, store):
    """The near-real-time baseline: visible at once, gone with its query; the store keeps what it has."""
    path = scratch(spark, "memory")
    frame(spark, (3, "c")).write.parquet(path)
    stream = spark.readStream.schema("doc_id bigint, content string").parquet(path)
    query = stream.writeStream.format("memory").queryName("view").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("view").count() == 1
    spark.catalog.dropTempView("view")
    assert postings(IndexStore(spark, store.root)) == BASE


def test_in_memory_view_is_in_the_executors(spark):
    """Its rows are cached where they were counted; the memory sink's plan held them on the driver as local rows."""
    df = QUERIES["in_memory_view"](spark, SF)
    plan = df._jdf.queryExecution().withCachedData().toString()
    assert "InMemoryRelation" in plan and "MemoryPlan" not in plan
    late = df.where("doc_id % 100 >= 93")
    assert late.count() > 0 and late.select("term", "doc_id").distinct().count() == late.count()


def test_rated_rows_are_those_of_the_table(spark):
    """Any number of rows, repeated and null keys: each row arrives once."""
    from lexiforge.streaming import windows

    def got(*keys):
        df = spark.createDataFrame([(k,) for k in keys], "id bigint").repartition(3)
        return sorted(tuple(r) for r in windows.rated(df, "id", 3).collect())

    assert got(9, 5, 5, None, 700, 6, 8) == [(0, 3, 10), (1, 3, 23), (2, 1, 700)]
    assert got(4) == [(0, 1, 4)] and got() == []
    q = QUERIES["stream_rate"](spark, SF).collect()
    e = spark.read.parquet(f"{SF}/events.parquet")
    assert sum(r.n for r in q) == e.count() and sum(r.total for r in q) == e.agg(F.sum("event_id")).first()[0]
