import itertools

import pytest
from pyspark.sql import functions as F

from lexiforge.operators import bloom, build, mining
from lexiforge.session import written
from lexiforge.workloads.registry import index_of

from .conftest import SF


def corpus(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, content string")


def mined(spark, texts, threshold, **options):
    d = corpus(spark, *texts)
    f = build.freq_postings(d)
    a, b = ({tuple(r) for r in how(d, f, threshold, **options).collect()} for how in (mining.simple, mining.optimized))
    assert a == b
    return {(r[0], r[1]): r[6] for r in a}


def test_scores(spark):
    assert mined(spark, ["x y x"], 0.1) == {("x", "y"): 0.5}
    assert mined(spark, ["x y x z y y"], 0.1)["x", "y"] == pytest.approx(1 / 6)
    assert mined(spark, ["x y x z y z y z x"], 0.1)["x", "y"] == pytest.approx(1 / 9)


def test_threshold_is_kept_at_equality(spark):
    assert mined(spark, ["x y x"], 0.5) == {("x", "y"): 0.5} and mined(spark, ["x y x"], 0.51) == {}


def test_orders_may_be_in_different_documents(spark):
    assert mined(spark, ["x y", "y x"], 0.1) == {("x", "y"): 0.25}


def test_pairs_of_a_word_with_itself(spark):
    assert mined(spark, ["a a a"], 0.1) == {}
    assert mined(spark, ["a a a"], 0.1, include_self=True) == {("a", "a"): pytest.approx(2 / 9)}


def test_degenerate_documents(spark):
    d = spark.createDataFrame([(1, None), (2, ""), (3, "one"), (4, "...")], "doc_id bigint, content string")
    assert mining.optimized(d, build.freq_postings(d), 0.1).count() == 0 == mining.pair_counts(d).count()


def test_pair_counts_add_up(spark):
    assert mining.pair_counts(index_of(spark, SF).docs).agg(F.sum("hits")).first()[0] == 78_203


@pytest.fixture(scope="module")
def small(spark):
    d = written(corpus(spark, "x y x z y y", "y z x", "a b a", "b a c a", "q").coalesce(1), "small")
    f = written(build.freq_postings(d).coalesce(1), "small")
    return d, f, {t: {tuple(r) for r in mining.simple(d, f, t).collect()} for t in (0.1, 0.01)}


@pytest.mark.parametrize("flags", list(itertools.product([False, True], [("auto", False), ("cache", False), ("none", False), ("auto", True)], [False, True], [None, "frequency_bound"])))
def test_every_ablation_gives_the_same(small, flags):
    drop, (buffer, use_bloom), both, prune = flags
    d, f, want = small
    threshold = 0.01 if both else 0.1
    got = mining.optimized(d, f, threshold, use_bloom=use_bloom, buffer=buffer, drop_singletons=drop, bidirectional=both, prune=prune)
    assert {tuple(r) for r in got.collect()} == want[threshold] != set()


def test_bound(spark):
    i = index_of(spark, SF)
    scored = mining.optimized(i.docs, i.freq, 0.0001)
    assert scored.where("score > 1.0 / greatest(h1, h2) or score > 0.5").count() == 0


def joined_rows(df):
    """Rows that the joins of a finished query put out."""

    def walk(node):
        inner = "executedPlan" if node.nodeName().startswith("AdaptiveSparkPlan") else "plan" if node.nodeName().endswith("QueryStage") else None
        below = [getattr(node, inner)()] if inner else [node.children().apply(k) for k in range(node.children().size())]
        own = [node.metrics().get("numOutputRows").get().value()] if node.nodeName().endswith("Join") else []
        return own + [n for b in below for n in walk(b)]

    df.collect()
    return walk(df._jdf.queryExecution().executedPlan())


def test_simple_scores_meet_totals_not_postings(spark):
    """A word of 500 documents and 40 pairs: its postings once met each of its pairs."""
    d = written(corpus(spark, *[" ".join(f"w{k} the w{k}" for k in range(40))] * 500), "hot")
    ordered, freq = written(mining.pair_counts(d), "hot-pairs"), written(build.freq_postings(d), "hot-freq")
    got = mining.simple_scores(ordered, freq, 0.0)
    rows = joined_rows(got)
    assert len(rows) == 3 and 0 < max(rows) <= ordered.count()
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in mining.optimized(d, freq, 0.0).collect()}


def test_bloom_counts_pairs_once(spark):
    """The branches of its unions read written pairs, and no plan with an exchange holds the filter."""
    d = written(corpus(spark, "x y x z y y", "y z x", "a b a"), "bloom")
    plan = mining.optimized(d, build.freq_postings(d), 0.01, use_bloom=True)._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "xxhash64" not in plan


def test_mining_builds_no_index(spark):
    from lexiforge.workloads import QUERIES, registry

    at = SF + "/."  # a path no index was built for
    assert QUERIES["synonyms_simple"](spark, at).count() == QUERIES["synonyms_optimized"](spark, SF).count() > 0
    assert (spark.sparkContext.applicationId, at, "documents") not in registry._INDEXES


def test_bloom_ways_agree(spark, monkeypatch):
    t = index_of(spark, SF).terms
    f = bloom.build(t.where("hits > 1").select("term"), "term", 0.05)
    constant = {(r.term, r.hit) for r in bloom.might_contain(t.select("term"), "term", f, "hit").collect()}
    plan = bloom.might_contain(t.select("term"), "term", f, "hit")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Join" not in plan
    monkeypatch.setattr(bloom, "MOST_CONSTANT", 0)
    assert constant == {(r.term, r.hit) for r in bloom.might_contain(t.select("term"), "term", f, "hit").collect()}


def test_frequent_words_are_dropped_in_the_document_pass(spark):
    i = index_of(spark, SF)
    plan = mining.rare_pairs(i.docs, mining.word_totals(i.freq), 0.1)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "Exchange hashpartitioning" not in plan


def test_bloom(spark):
    t = index_of(spark, SF).terms
    known, other = t.where("hits > 1").select("term"), t.where("hits = 1").select("term")
    f = bloom.build(known, "term", 0.01)
    assert bloom.might_contain(known, "term", f, "hit").where("not hit").count() == 0
    wrong = bloom.might_contain(other, "term", f, "hit").where("hit").count()
    assert wrong <= 0.02 * other.count()
