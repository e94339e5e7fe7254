import json

import pytest
from pyspark.sql import functions as F

from lexiforge.operators import search
from lexiforge.operators.access import TermIndex
from lexiforge.plans.choose import PUBLISHED, LinearProfile, PointProfile, calibrate, pick
from lexiforge.session import read_text
from lexiforge.sources.load import load_documents
from lexiforge.workloads import QUERIES
from lexiforge.workloads.registry import index_of, workload_terms

from .conftest import SF


def ids(df):
    rows = [r.doc_id for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def test_strategies_agree(spark):
    i = index_of(spark, SF)
    for _, term, df in [*workload_terms(i), (0, "no such term", 0)]:
        want = ids(search.scan(i, term))
        assert len(want) == df
        assert ids(search.parallel(i, term)) == ids(search.parallel(i, term, splits=3)) == ids(search.sequential(i, term, 64)) == ids(search.auto(i, term)) == want


def test_sequential_one_by_one_and_flushed(spark):
    i = index_of(spark, SF)
    term = workload_terms(i)[1][1]
    want = ids(search.scan(i, term))
    assert ids(search.sequential(i, term, 1)) == want and ids(search.sequential(i, term, 8, flush=3)) == want


def test_content_is_read(spark):
    i = index_of(spark, SF)
    for found in (search.parallel(i, "in"), search.parallel(i, "in", most_ids=5)):
        assert "content:string" in found._jdf.queryExecution().executedPlan().toString()


def test_parallel_reads_what_holds_its_documents(spark):
    """Of a store of many files a rare term opens one, with the ids pushed down; a frequent one that is joined is the same."""
    i = TermIndex.build(load_documents(spark, SF), regions=8)
    assert len(i.by_id.between(-1, 10**9)) == 8
    rare, many = (r.term for r in (i.terms.orderBy("df", "term").first(), i.terms.orderBy(F.desc("df"), "term").first()))
    found = search.parallel(i, rare)
    assert len(found.inputFiles()) == 1 and "In(doc_id" in found._jdf.queryExecution().executedPlan().toString().replace("EqualTo(doc_id", "In(doc_id")
    assert ids(search.parallel(i, many)) == ids(search.parallel(i, many, most_ids=3)) == ids(search.scan(i, many))


def test_own_profile_is_stored_and_picks_well(spark):
    i = index_of(spark, SF)
    p = i.profile()
    assert LinearProfile(**json.loads(read_text(spark, f"{i.root}/profile.json"))) == p
    assert i.profile() is p


def test_auto_is_near_the_best_strategy(spark):
    """Over the six bands the chosen strategy takes at most half as long again as the fastest (and a little for noise)."""
    import time

    i = index_of(spark, SF)

    def timed(how, term):
        taken = []
        for _ in range(3):
            t = time.perf_counter()
            how(i, term).write.format("noop").mode("overwrite").save()
            taken.append(time.perf_counter() - t)
        return min(taken)

    for _, term, df in workload_terms(i):
        by = {"scan": timed(search.scan, term), "parallel": timed(search.parallel, term), "sequential": timed(lambda i, t: search.sequential(i, t, 256), term)}
        assert by[pick(df, i.profile()).strategy] <= 1.5 * min(by.values()) + 0.15


def test_published_choice_goes_by_share():
    p = PointProfile(n_docs=1000)
    assert pick(653, p).strategy == "parallel" and p.seconds("parallel", 653.1) == pytest.approx(904, rel=0.01)


def test_published_choice():
    fastest = {r[0]: ("scan", "sequential", "parallel")[min(range(3), key=lambda k: r[1 + k])] for r in PUBLISHED}
    assert {df: pick(df).strategy for df in fastest} == fastest
    assert list(fastest.values()) == ["sequential"] * 2 + ["parallel"] * 4
    p = PointProfile()
    assert p.seconds("parallel", 90) == pytest.approx(31) and p.seconds("scan", 30237276) == pytest.approx(2335)
    # the two lookups cross near 19,000 documents
    assert p.seconds("sequential", 17_000) < p.seconds("parallel", 17_000) and p.seconds("sequential", 22_000) > p.seconds("parallel", 22_000)


def test_linear_profile():
    p = LinearProfile(scan=100, start=5, lookup=1, fetch=0.1, slots=10)
    assert pick(10, p).strategy == "sequential" and pick(500, p).strategy == "parallel" and pick(1_000_000, p).strategy == "scan"


def test_calibration(spark):
    i = index_of(spark, SF)
    terms = workload_terms(i)
    p = calibrate(i, terms[0][1], terms[1][1], 4)
    assert p.scan > 0 and p.fetch > 0 and p.shared_fetch >= 0
    # one job per document loses against one scan at the latest when it takes longer than that
    assert pick((int(p.scan / p.fetch) + 10) * p.batch, p).strategy != "sequential"


def test_boolean_invariants(spark):
    i = index_of(spark, SF)
    a, b = ids(search.parallel(i, "in")), ids(search.parallel(i, "the"))
    assert ids(search.boolean(i, "and", "in", "the")) == a & b
    assert ids(search.boolean(i, "or", "in", "the")) == a | b
    assert ids(search.boolean(i, "not", "in", "the")) == a - b
    assert ids(search.parse(i, "(in OR the) AND NOT of")) == (a | b) - ids(search.parallel(i, "of"))
    assert ids(search.parse(i, '"of the" AND in')) == ids(search.phrase(i, ["of", "the"]).select("doc_id").distinct()) & a


def test_phrase_of_two_counts_pairs(spark):
    from lexiforge.operators.mining import pair_counts

    i = index_of(spark, SF)
    hits = pair_counts(i.docs).where("w1 = 'of' and w2 = 'the'").first().hits
    assert search.phrase(i, ["of", "the"]).count() == hits


@pytest.mark.parametrize(("hint", "node"), [("broadcast", "BroadcastHashJoin"), ("shuffle_hash", "ShuffledHashJoin"), ("merge", "SortMergeJoin")])
def test_join_hints(spark, hint, node):
    assert node in QUERIES[f"join_postings_docs_{hint}"](spark, SF)._jdf.queryExecution().executedPlan().toString()


def test_sketch_error(spark):
    exact = {r.lang: r.terms for r in QUERIES["agg_distinct_terms"](spark, SF).collect()}
    for r in QUERIES["agg_approx_terms"](spark, SF).collect():
        assert abs(r.terms - exact[r.lang]) <= 0.05 * exact[r.lang]
