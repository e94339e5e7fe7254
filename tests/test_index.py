import pytest
from pyspark.sql import functions as F

from lexiforge.operators import access, build, stats
from lexiforge.plans import cells, layout
from lexiforge.session import scratch
from lexiforge.sources.archive import read_archives
from lexiforge.sources.load import load_documents, read_text_files, write_text_files
from lexiforge.workloads.registry import index_of

from .conftest import SF


def tiny(spark):
    return spark.createDataFrame([(1, "cloud index cloud", 1), (2, "index", 1), (3, "cloud", 1)], "doc_id bigint, content string, version bigint")


def test_worked_example(spark):
    got = {(r.term, r.doc_id): r.tf for r in build.freq_postings(tiny(spark)).collect()}
    assert got == {("cloud", 1): 2, ("index", 1): 1, ("index", 2): 1, ("cloud", 3): 1}
    wide = {r.term: r.docs for r in build.wide_rows(build.freq_postings(tiny(spark))).collect()}
    assert wide["cloud"] == {1: 2, 3: 1}


def test_wide_rows_are_bounded(spark):
    """A term in every document falls into chunks, none longer than asked for."""
    d = spark.createDataFrame([(k, "same") for k in range(250)], "doc_id bigint, content string").coalesce(1)
    rows = build.wide_rows(build.freq_postings(d), chunk=40).collect()
    assert max(len(r.docs) for r in rows) <= 40 and sorted(x for r in rows for x in r.docs) == list(range(250))


def test_positions_by_both_ways(spark):
    from lexiforge.functions.text import term_positions

    d = spark.createDataFrame([(1, "a b a c"), (2, ""), (3, None), (4, "é é b")], "doc_id bigint, content string")
    a, b = ({(r.term, r.doc_id): r.positions for r in term_positions(d, mode).collect()} for mode in ("arrow", "explode"))
    assert a == b == {("a", 1): [0, 2], ("b", 1): [1], ("c", 1): [3], ("é", 4): [0, 1], ("b", 4): [2]}


def test_fences_of_many_files(spark):
    """With fences on the driver, or asked for in the table: the same files."""
    i = access.TermIndex.build(load_documents(spark, SF), regions=6)
    few = layout.Fences(i.fences, most=2)
    for lo, hi in (("a", "b"), ("the", "the"), ("zzz", "zzzz"), ("", "~")):
        assert sorted(i.by_term.between(lo, hi)) == few.between(lo, hi)
    assert set(i.by_id.holding([3, 150])) <= set(i.by_id.between(0, 10**6)) and access.fetch(i, [3, 150, 10**9]).count() == 2


def test_counts_add_up(spark):
    i = index_of(spark, SF)
    assert i.freq.count() == 50_243 and i.freq.agg(F.sum("tf")).first()[0] == 78_403 and i.terms.count() == 22_689
    assert i.pos.where(F.size("positions") < 1).count() == 0


@pytest.mark.parametrize("regions", [1, 3, 7])
def test_regions_do_not_change_the_index(spark, regions):
    path = scratch(spark, "t")
    got = build.build_freq(load_documents(spark, SF), path, regions)
    assert got.exceptAll(index_of(spark, SF).freq).count() == 0 and got.count() == 50_243
    fences = sorted(layout.fence_map(spark, path).collect(), key=lambda r: r.first_key)
    assert all(a.last_key <= b.first_key for a, b in zip(fences, fences[1:]))  # a heavy term may span files
    assert sum(r.rows for r in fences) == 50_243


def test_files_are_sorted(spark):
    path = scratch(spark, "t")
    build.build_freq(load_documents(spark, SF), path, bounds=["f", "m", "t"])
    rows = spark.read.parquet(path).select("term", "doc_id", F.col("_metadata.file_path").alias("f"), F.col("_metadata.row_index").alias("i")).collect()
    by = {}
    for r in rows:
        by.setdefault(r.f, []).append((r.i, r.term.encode(), r.doc_id))
    assert len(by) == 4
    for v in by.values():
        keys = [x[1:] for x in sorted(v)]
        assert keys == sorted(keys)


def test_heavy_term_spans_files_and_is_found_whole(spark):
    d = spark.createDataFrame([(i, "same") for i in range(2000)], "doc_id bigint, content string")
    i = access.TermIndex.build(d, regions=4)
    assert i.fences.count() > 1 and access.lookup(i, "same").count() == 2000


def test_lookup_reads_one_key_range(spark):
    i = index_of(spark, SF)
    plan = access.lookup(i, "the")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(term,the)" in plan
    assert access.lookup(i, "no such term").count() == 0
    assert "StringStartsWith(term,the)" in access.wildcard(i, "the*")._jdf.queryExecution().executedPlan().toString()


def test_stats_of_equal_layouts(spark):
    i = index_of(spark, SF)
    main, terms = build.layout_hash(i.freq, 4)
    assert terms.count() == 22_689 and stats.term_stats(main).exceptAll(i.terms).count() == 0


def test_df_buckets_are_exact_at_powers(spark):
    d = spark.createDataFrame([(x,) for x in (1, 9, 10, 99, 100, 999, 1000)], "df bigint")
    assert [r[0] for r in d.select(stats.bucket_of()).collect()] == [0, 0, 1, 1, 2, 2, 3]


def test_versioned_cells(spark):
    rows = [("r1", "f", "a", 1, "x"), ("r1", "f", "a", 3, "y"), ("r1", "g", "b", 2, "z"), ("r2", "f", "c", 5, "w")]
    c = spark.createDataFrame(rows, "row_key string, family string, qualifier string, version bigint, value string")
    latest = {(r.row_key, r.qualifier): r.value for r in cells.latest(c).collect()}
    assert latest == {("r1", "a"): "y", ("r1", "b"): "z", ("r2", "c"): "w"}
    assert {(r.row_key, r.qualifier): r.value for r in cells.latest(c, as_of=2).collect()} == {("r1", "a"): "x", ("r1", "b"): "z"}
    assert cells.versions(c, 2).count() == 4


@pytest.mark.parametrize("form", ["csv", "json", "text"])
def test_text_formats(spark, form):
    path = scratch(spark, form)
    d = spark.createDataFrame([(1, 'a "b", c'), (2, "d")], "doc_id bigint, content string")
    write_text_files(d if form != "text" else d.select("content"), path, form)
    back = read_text_files(spark, path, form)
    assert sorted(r.content for r in back.collect()) == ['a "b", c', "d"]


def test_archive_reader(spark, tmp_path):
    import gzip

    def record(kind, uri, body):
        block = b"HTTP/1.1 200 OK\r\n\r\n" + body
        head = f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Target-URI: {uri}\r\nContent-Length: {len(block)}\r\n\r\n".encode()
        return gzip.compress(head + block + b"\r\n\r\n")

    (tmp_path / "a.warc.gz").write_bytes(record("warcinfo", "x", b"i") + record("response", "http://a/", b"<p>one</p>") + record("response", "http://b/", b""))
    got = {r.url: bytes(r.payload) for r in read_archives(spark, f"file://{tmp_path}").collect()}
    assert got == {"http://a/": b"<p>one</p>", "http://b/": b""}


def test_value_index(spark):
    d = spark.createDataFrame([(1, "x", 2), (2, "y", 2), (3, None, 1)], "k bigint, a string, b int")
    v = build.value_index(d, ["a", "b"], "k")
    assert v.count() == 5 and {r.key for r in access.value_lookup(v, "b", "2").collect()} == {1, 2}
