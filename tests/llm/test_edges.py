"""Nulls in any column, empty and very long texts, ties, repeated rows, empty tables, clashing column names."""

import itertools
import random
from collections import defaultdict

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

import corpus_pipeline
from lexiforge.llm import common as C
from lexiforge.llm import mixing, near, packing, quality, recipes, secrets, simhash, stages, suffix, toxicity, trie_counts, warc
from tests.conftest import SF

from . import brute

#: Names that operators use inside, as columns of the input.
CLASHING = ("n", "size", "kept", "root", "fp", "ord", "p", "h", "block", "rank", "recipe", "uid", "words", "lines", "edges", "covered", "digest", "payload", "best", "copies", "count", "target", "list", "near", "node", "hashes", "label", "unit", "__file", "__row", "__copy", "__copies", "_metadata")
LONG = ("lorem ipsum dolor sit amet " * 40 + "x" * 3000 + " ") * 30
ROWS = [
    (1, "one two three four five six seven", "en", "a", 1),
    (2, None, None, None, None),
    (3, "", "en", "a", 0),
    (4, LONG, "en", "b", len(LONG)),
    (5, LONG, "de", "b", len(LONG)),
    (6, " \t\n", "en", None, 3),
    (7, "one two three four five six seven", "en", "a", 1),
    (7, "one two three four five six seven", "en", "a", 1),
    (None, "a text without an id, " * 8, "en", "c", 5),
    (None, "a text without an id, " * 8, "en", "c", 5),
    (9, "é漢 \U0001f600 ß", "fr", "c", 7),
]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"

OPERATORS = {
    "recipes": recipes.exact_groups,
    "trie": trie_counts.token_counts,
    "simhash": simhash.near_duplicates,
    "secrets": secrets.scanned,
    "mixing": mixing.mixed,
    "quality": quality.judged,
    "suffix": suffix.without_repeats,
    "packing": packing.packed,
}


def clashing(df):
    return df.withColumns({c: F.lit("x") for c in CLASHING})


@pytest.fixture(scope="module")
def odd(spark):
    return C.written(clashing(spark.createDataFrame(ROWS, SCHEMA)), "odd")


@pytest.fixture(scope="module")
def empty(spark):
    return C.written(clashing(spark.createDataFrame([], SCHEMA)), "empty")


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_table(empty, name):
    assert OPERATORS[name](empty).count() == 0


@pytest.mark.parametrize("name", [k for k in OPERATORS if k != "packing"])
def test_one_row_out_for_each_row_in(odd, name):
    got = [r.doc_id for r in OPERATORS[name](odd).collect()]
    assert sorted(got, key=str) == sorted((r[0] for r in ROWS), key=str)


def test_recipes_of_odd_rows(odd):
    got = recipes.exact_groups(odd).collect()
    by = {}
    for r in got:
        by.setdefault(r.text_sha256, []).append(r)
    assert all(sum(r.kept for r in g) == 1 and {r.group_size for r in g} == {len(g)} and len({r.keep_id for r in g}) == 1 for g in by.values())
    empties = next(g for g in by.values() if any(r.doc_id == 2 for r in g))
    assert {r.doc_id for r in empties} == {2, 3, 6} and empties[0].keep_id == 6  # the one with most code points
    assert next(r for r in got if r.doc_id == 5).keep_id == 4


def test_null_id_stays_only_alone(spark):
    d = spark.createDataFrame([(None, "x"), (3, "x")], "doc_id bigint, text string")
    assert {(r.doc_id, r.kept) for r in recipes.exact_groups(d).collect()} == {(None, False), (3, True)}


def test_simhash_of_odd_rows(odd):
    got = simhash.near_duplicates(odd).collect()
    assert {r.fingerprint for r in got if r.doc_id in (2, 3, 6)} == {"0" * 16}
    assert {r.component_id for r in got if r.doc_id in (2, 3, 6)} == {2}
    assert {r.component_id for r in got if r.doc_id is None} == {None}
    assert {r.component_id for r in got if r.doc_id in (4, 5)} == {4} and {r.component_id for r in got if r.doc_id == 7} == {1}


def test_suffix_of_odd_rows(odd):
    got = suffix.without_repeats(odd).collect()
    # rows of an unknown or repeated id are documents of their own, in order
    want = brute.suffix(list(enumerate(r[1] for r in sorted(ROWS, key=lambda r: (r[0] is None, r[0] or 0)))))
    key = lambda r: str(r)
    assert sorted((tuple(r)[1:5] for r in got), key=key) == sorted(want.values(), key=key)


def test_mixing_of_odd_rows(odd):
    for r in mixing.mixed(odd).collect():
        assert 0 <= r.taken <= 2 * r.size and 0 <= r.copies <= 2


def test_packing_of_odd_rows(odd):
    got = packing.packed(odd).collect()
    assert sum(r.length for r in got if r.doc_id == 2) == 1 and all(r.doc_tokens == 1 for r in got if r.doc_id in (2, 3, 6))
    assert sum(r.start == 0 for r in got) == len(ROWS)


def test_quality_of_odd_rows(odd):
    got = {r.doc_id: r for r in quality.judged(odd).collect()}
    assert got[2].n_words == 0 and got[2].base_failed and not got[2].kept
    assert tuple(got[4])[1:6] == brute.quality(LONG)


def test_toxicity_of_odd_rows(spark, odd, empty):
    labels = spark.createDataFrame([(1, 1, 0), (None, 1, 1), (4, None, None), (9, 0, 1), (9, 0, 1)], "doc_id bigint, quality int, toxic int")
    for docs in (odd, empty):
        model, _, _ = toxicity.train_chain(docs, labels)
        assert toxicity.scored(docs, model).count() == docs.count()
        assert stages.toxicity_stage(spark, docs, SF).columns == docs.columns
    model, _, _ = toxicity.train_chain(odd, labels.limit(0))
    assert toxicity.scored(odd, model).where("toxic").count() == 0  # nothing is known to be toxic


PAGES = [(3, "u", "<p>" + "x" * 200), (1, "u", "<p>" + "x" * 200), (1, "u", "<p>" + "x" * 200), (2, None, None), (4, "u\r\nv", ""), (None, "u", "<p>" + "x" * 200), (None, "n", "y" * 150), (5, "u", "short"), (6, "u", "short")]


def test_archive_of_odd_rows(spark):
    pages = clashing(spark.createDataFrame(PAGES, "page_id bigint, url string, html string"))
    got = sorted(((r.page_id, r.record_type, r.refers_to, r.payload_bytes) for r in warc.read_archives(*warc.write_archives(pages)).collect()), key=str)
    assert got == sorted([(3, "revisit", 1, 203), (1, "response", None, 203), (1, "response", None, 203), (2, "response", None, 0), (4, "response", None, 0), (None, "revisit", 1, 203), (None, "response", None, 150), (5, "response", None, 5), (6, "response", None, 5)], key=str)
    assert warc.read_archives(*warc.write_archives(pages.limit(0))).count() == 0


def test_very_long_payload(spark):
    long = "<p>" + "z" * 3_000_000
    pages = spark.createDataFrame([(1, "u", long), (2, "u", long)], "page_id bigint, url string, html string")
    got = {r.page_id: (r.record_type, r.refers_to, r.payload_bytes) for r in warc.read_archives(*warc.write_archives(pages)).collect()}
    assert got == {1: ("response", None, 3_000_003), 2: ("revisit", 1, 3_000_003)}


@pytest.mark.parametrize("row", [(None, None, None, None, None), (None, "", "en", "a", 0), (5, "same words in every row of this table", "en", "a", 9)])
def test_tables_of_one_row_many_times(spark, row):
    """Only null ids, only empty texts, only copies: one row out for each row in, and nothing in a single block or batch."""
    docs = C.written(spark.createDataFrame([row] * 1500, SCHEMA), "same")
    for name, operator in OPERATORS.items():
        got = operator(docs)
        assert (got.where("start = 0") if name == "packing" else got).count() == 1500, name
    hashes = C.written(docs.select("doc_id"), "ids")
    assert hashes.select(mixing.block_hash(hashes, 7).alias("x")).distinct().count() > 1000
    assert recipes.exact_groups(docs).where("kept").count() == 1
    assert stages.exact_dedup_stage(spark, docs, SF).count() == 1 == stages.near_copies_stage(spark, docs, SF).count()


def test_batches_are_cut_to_rows_and_bytes():
    import pyarrow as pa

    batch = pa.RecordBatch.from_arrays([pa.array(["a" * 10, None, "b" * 50, "", "c"]), pa.array(range(5))], ["text", "i"])
    parts = list(C.slices(iter([batch, batch.slice(0, 0)]), rows=2, most_bytes=12))
    assert [p.column("i").to_pylist() for p in parts] == [[0, 1], [2], [3, 4]]


def test_sessions_keep_their_batch_size(spark):
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    C.written(spark.range(3), "any")
    assert spark.conf.get(key) == before


def test_tiny_pieces_are_bundled():
    import numpy as np

    p = packing.Packer(0, 2048, 96, 512)
    rows = [r for d in range(50_000) for r in p.add(d, np.ones(1, np.uint32))]
    assert len(p.units) <= 50_000 // 32
    rows += p.flush()
    assert len(rows) == 50_000 and len({r[5] for r in rows}) <= 25 + 1


# ---- the pipeline --------------------------------------------------------------------------------------


def test_stages_of_odd_and_empty_tables(spark, odd, empty):
    for docs in (odd, empty):
        for _, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, docs, SF)
            assert out.columns == docs.columns
            docs = C.written(out, "stage")
        assert corpus_pipeline.STAGES[-1][1](spark, docs, SF).count() >= docs.count()


def test_stages_against_plain_versions(spark):
    docs = C.table(spark, SF, "documents")
    schema = docs.schema
    # toxicity: only documents that the model rejects go, and what stays is as it was
    kept = C.written(stages.toxicity_stage(spark, docs, SF), "s1")
    assert kept.exceptAll(docs).count() == 0 and kept.count() > 0.8 * docs.count()
    rows = {r.doc_id: r.text for r in kept.collect()}
    unique = C.written(stages.exact_dedup_stage(spark, kept, SF), "s2")
    assert {r.doc_id for r in unique.collect()} == {g[0] for g in brute.exact(list(rows.items())).values()}
    rows = {r.doc_id: r.text for r in unique.collect()}
    apart = C.written(stages.near_dedup_stage(spark, unique, SF), "s3")
    assert {r.doc_id for r in apart.collect()} == set(brute.classes({d: brute.simhash(t) for d, t in rows.items()}).values())
    mixed = C.written(stages.mixing_stage(spark, apart, SF), "s4")
    copies = {r.doc_id: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    taken = {r.doc_id: r.copies for r in mixing.mixed(apart).collect() if r.copies}
    assert copies == taken and mixed.schema == schema
    packed = stages.packing_stage(spark, mixed, SF)
    assert packed.where("start = 0").groupBy("doc_id").count().exceptAll(mixed.groupBy("doc_id").count()).count() == 0


def test_rows_that_are_no_files_get_keys_too(spark):
    d = spark.createDataFrame([(1, "a"), (1, "a")], "doc_id bigint, text string")
    keyed = C.with_row_key(d)
    assert isinstance(keyed.schema["__row"].dataType, T.LongType) and keyed.select("__file", "__row").distinct().count() == 2
    assert stages.exact_dedup_stage(spark, d, SF).count() == 1


def test_run_gives_packed_pieces(spark):
    got = corpus_pipeline.run(spark, SF)
    assert got.columns == packing.PIECES.names and got.count() > 0


def test_attach_with_hot_groups(spark):
    rows = spark.range(6000).select(F.col("id"), F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("k"), F.col("id") % 1500)).alias("key"))
    groups = C.written(rows.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("first")), "g")
    assert groups.where("n >= 1000").count() == 1
    got = C.attach(rows, groups, "key", "n").select("id", "key", "first")
    assert got.exceptAll(rows.join(groups, "key").select("id", "key", "first")).count() == 0 and got.count() == 6000


def test_ranks_are_dense(spark):
    d = spark.createDataFrame([(x,) for x in ("b", None, "a", "é", "Z", "a")], "s string")
    got = sorted((r.at, r.s) for r in C.ranked(d, [F.col("s").asc_nulls_last()], "at", "r").collect())
    assert [g[0] for g in got] == list(range(6)) and [g[1] for g in got] == ["Z", "a", "a", "b", "é", None]


# ---- near copies by Jaccard ----------------------------------------------------------------------------


def near_texts():
    """Random texts, copies of some with so many words exchanged that pairs lie on both sides of 0.8, blanks, one group of many."""
    rng = random.Random(8)
    vocabulary = [f"w{i}" for i in range(3000)]
    out = []
    for _ in range(60):
        words = [rng.choice(vocabulary) for _ in range(rng.randint(30, 400))]
        out.append(" ".join(words))
        for _ in range(rng.randint(0, 3)):
            copy = list(words)
            for _ in range(rng.randint(1, max(1, len(words) // 35))):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            out.append("  ".join(copy).upper() if rng.random() < 0.2 else " ".join(copy))
    words = [rng.choice(vocabulary) for _ in range(120)]
    for _ in range(50):
        out.append(" ".join([*words[: rng.randint(105, 120)], rng.choice(vocabulary)]))
    out += ["", " \n", None, "a b", "A  b", "a b c"]
    rng.shuffle(out)
    return [(i if i % 17 else None, t) for i, t in enumerate(out)]


@pytest.mark.parametrize("sizes", [{}, {"most_shingles": 900, "most_lanes": 8}])
def test_near_copies_against_all_pairs(spark, sizes):
    """Small sizes cut blocks and components into parts."""
    data = list(enumerate(t for _, t in near_texts()))
    got = near.near_copies(spark.createDataFrame(data, "at bigint, text string"), ["at"], **sizes).collect()
    groups, want = defaultdict(set), brute.near_classes(dict(data))
    for r in got:
        groups[bytes(r.near)].add(r.at)
    assert len(got) == len({r.at for r in got})
    expected = defaultdict(set)
    for d, root in want.items():
        expected[root].add(d)
    assert sorted(map(sorted, (g for g in groups.values() if len(g) > 1))) == sorted(map(sorted, (g for g in expected.values() if len(g) > 1)))


def test_wide_prints_bit_sliced():
    rng = random.Random(1)
    prints = [rng.getrandbits(256) for _ in range(20)]
    for p in list(prints):
        for n in (20, 60, 61, 90):
            prints.append(p ^ sum(1 << b for b in rng.sample(range(256), n)))
    root = brute.classes(dict(enumerate(prints)), near.RADIUS)
    for some in (prints, prints[:25] + prints[25:30]):
        links = near.near_lanes(some, near.RADIUS)
        assert all(root[i] == root[j] for i, j in links) and len(links) == len(some) - len(set(brute.classes(dict(enumerate(some)), near.RADIUS).values()))


def test_pipeline_drops_near_copies_by_jaccard(spark):
    """The stage that the pipeline runs, on whole rows; SimHash within 4 bits loses most of these pairs."""
    data = [(d, t, "en", "s", 1) for d, t in near_texts()]
    docs = C.written(spark.createDataFrame(data, SCHEMA), "near-texts")
    stage = dict(corpus_pipeline.STAGES)["near_dedup"]
    want = brute.near_classes({i: t for i, (_, t, *_) in enumerate(data)})
    best = {}
    for i, root in want.items():
        best.setdefault(root, []).append((data[i][0] is None, data[i][0] or 0, data[i][1]))
    kept = stage(spark, docs, SF)
    assert kept.columns == docs.columns and kept.exceptAll(docs).count() == 0 and kept.count() == len(best)
    assert sorted(r.doc_id for r in kept.where("doc_id is not null").collect()) == sorted(min(g)[1] for g in best.values() if not min(g)[0])


def test_recall_at_four_fifths(duck):
    """Every pair of the tables that brute force finds is a candidate."""
    texts = {d: t for d, t in duck.sql("select doc_id, text from '/root/testdata/sf0.01/documents.parquet'").fetchall()}
    shingles = {d: brute.shingles(t) for d, t in texts.items()}
    where = defaultdict(list)
    for d, s in shingles.items():
        for x in s:
            where[x].append(d)
    pairs = {p for ds in where.values() if 1 < len(ds) < 100 for p in itertools.combinations(ds, 2)}
    pairs = [(a, b) for a, b in pairs if 5 * len(shingles[a] & shingles[b]) >= 4 * len(shingles[a] | shingles[b])]
    made = {d: near.sketch(near.shingle_set((texts[d] or "").encode())) for p in pairs for d in p}
    assert len(pairs) > 10
    for a, b in pairs:
        assert set(made[a][2]) & set(made[b][2])
        assert (int.from_bytes(made[a][1], "little") ^ int.from_bytes(made[b][1], "little")).bit_count() <= near.RADIUS
