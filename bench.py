"""Headline queries, timed, and the shapes of the experiments: prints one JSON line.

Environment: BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 8), BENCH_SHORT=1 for the headline
queries alone. `shapes` holds behaviour by parameter (seconds by strategy and band, rates by number of clients,
step times, speed-up by cores, bytes by layout) and does not count in the sum.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def start(cpus: str = CPUS):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", os.environ.get("BENCH_PARTITIONS", "8"))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def seconds(run) -> float:
    t = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - t, 3)


def at_once(clients: int, run) -> tuple[float, list]:
    """Seconds until all clients are done, and what they returned."""
    from concurrent.futures import ThreadPoolExecutor

    t = time.perf_counter()
    with ThreadPoolExecutor(clients) as pool:
        out = list(pool.map(run, range(clients)))
    return time.perf_counter() - t, out


def strategies(index, terms) -> dict:
    from lexiforge.operators import search
    from lexiforge.plans.choose import pick

    out, profile = {}, index.profile()
    for band, term, df in terms:
        by = {how.__name__: min(seconds(lambda h=how, t=term: h(index, t)) for _ in range(2)) for how in (search.scan, search.parallel)}
        by["sequential_256"] = seconds(lambda t=term: search.sequential(index, t, 256))
        if df <= 20:
            by["sequential_1"] = seconds(lambda t=term: search.sequential(index, t, 1))
        out[band] = {"df": df} | by | {"chosen": pick(df, profile).strategy, "over_best": round({"scan": by["scan"], "parallel": by["parallel"], "sequential": by["sequential_256"]}[pick(df, profile).strategy] / min(by.values()), 2)}
    return out


def random_reads(index, rows: int = 60_000) -> dict:
    """Index rows a second, in all and for each client, of clients that read random terms."""
    from lexiforge.operators import access

    out = {}
    for clients in (1, 2, 4, 8):
        s, n = at_once(clients, lambda c: access.random_read(index, c, rows).count())
        out[clients] = {"rows_per_s": round(sum(n) / s), "rows_per_s_client": round(sum(n) / s / clients), "terms_a_client": rows}
    return out


def updates(spark, docs) -> dict:
    """Documents and KB a second, in all and for each client, of clients that insert and index batches of their own."""
    from pyspark.sql import functions as F

    from lexiforge.plans.store import IndexStore
    from lexiforge.session import scratch, written
    from lexiforge.streaming.updates import Updater

    late = written(docs.where("doc_id % 100 >= 93").withColumn("client", F.pmod(F.xxhash64("doc_id"), F.lit(32))), "late")
    bytes_of = {r.client: (r.n, r.b) for r in late.groupBy("client").agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("content")).alias("b")).collect()}
    out = {}
    for clients in (1, 2, 4, 8, 16, 32):
        store = IndexStore(spark, scratch(spark, "bench"))
        s, _ = at_once(clients, lambda c, store=store: Updater(store).insert(late.where(f"client = {c}").drop("client")))
        n, b = (sum(bytes_of.get(c, (0, 0))[k] for c in range(clients)) for k in (0, 1))  # noqa: B023
        out[clients] = {"docs_per_s": round(n / s, 1), "docs_per_s_client": round(n / s / clients, 1), "kb_per_s": round(b / 1000 / s, 1)}
    one = docs.where("doc_id = 95")
    store, times = IndexStore(spark, scratch(spark, "bench")), []
    for _ in range(5):
        t = time.perf_counter()
        Updater(store).insert(one)
        times.append(time.perf_counter() - t)
    out["one_document_s"] = round(sorted(times)[2], 3)
    # documents are visible before their postings by so much
    store, at = IndexStore(spark, scratch(spark, "bench")), []
    attach = store.attach
    store.attach = lambda *a: (attach(*a), at.append(time.perf_counter()))[0]
    Updater(store, visibility="eventual").insert(one)
    out["inconsistency_s"] = round(at[1] - at[0], 3)
    return out


def mining_steps(docs, freq) -> dict:
    """Seconds of counting pairs and of scoring them, both algorithms, on a sample and on all documents."""
    from lexiforge.operators import mining
    from lexiforge.session import written

    out = {}
    for name, d in (("tenth", written(docs.where("doc_id % 10 = 0"), "sample")), ("all", docs)):
        f = freq if name == "all" else freq.where("doc_id % 10 = 0")
        t = time.perf_counter()
        ordered = written(mining.pair_counts(d), "pairs")
        simple_1 = time.perf_counter() - t
        t = time.perf_counter()
        both = written(mining.bidirectional_pairs(d), "both")
        optimized_1 = time.perf_counter() - t
        totals = written(mining.word_totals(f), "totals")
        simple_2 = seconds(lambda: mining.simple_scores(ordered, f, 0.1))  # noqa: B023
        optimized_2 = seconds(lambda: mining.scored(both, totals, 0.1))  # noqa: B023
        out[name] = {"simple": [round(simple_1, 2), simple_2], "optimized": [round(optimized_1, 2), optimized_2]}
    return out


def layout_bytes(spark, index) -> dict:
    """Bytes of the columns that a count-only query reads (term, document, count), by layout, from file footers."""
    from lexiforge.operators import bloom, build, mining
    from lexiforge.session import column_bytes, scratch, stored_bytes

    combined = scratch(spark, "combined")
    build.layout_combined(index.pos).write.parquet(combined)
    counts = ("term", "doc_id", "tf")
    out = {"stored": {k: stored_bytes(spark, f"{index.root}/{k}") for k in ("docs", "freq", "pos", "terms")} | {"combined": stored_bytes(spark, combined)}}
    out["read_for_counts"] = {"freq": column_bytes(f"{index.root}/freq", counts), "combined": column_bytes(combined, counts), "pos": column_bytes(f"{index.root}/pos", ("term", "doc_id", "positions"))}
    single = index.terms.where("hits = 1").select("term")
    hits = bloom.might_contain(single, "term", bloom.build(mining.word_totals(index.freq).select("term"), "term"), "known").where("known").count()
    out["bloom_false_positives"] = round(hits / max(1, single.count()), 4)
    return out


def speed_up() -> dict:
    """Build seconds by cores, each in a session of its own: a stand-in for numbers of machines."""
    code = "import bench, json; print(json.dumps(bench.build_seconds()))"
    here = os.path.dirname(os.path.abspath(__file__))
    out = {}
    for cpus in (1, 2, 4, 8):
        if cpus > int(CPUS):
            break
        said = subprocess.run([sys.executable, "-c", code], cwd=here, env=os.environ | {"BENCH_CPUS": str(cpus)}, capture_output=True, text=True, timeout=300)
        lines = said.stdout.strip().splitlines()
        out[cpus] = json.loads(lines[-1]) if lines else None
    return out


def build_seconds() -> float:
    from lexiforge.operators import build
    from lexiforge.session import scratch
    from lexiforge.sources.load import load_documents

    spark = start(os.environ["BENCH_CPUS"])
    docs = load_documents(spark, SF_DIR)
    run = lambda: build.build_freq(docs, scratch(spark, "bench"))
    seconds(run)
    return seconds(run)


def main() -> None:
    spark = start()
    from lexiforge.operators import build, mining, search
    from lexiforge.session import clear_scratch, scratch
    from lexiforge.sources.load import load_documents, write_document_store
    from lexiforge.workloads import QUERIES
    from lexiforge.workloads.registry import index_of, workload_terms

    docs = load_documents(spark, SF_DIR)
    docs.count()
    q: dict[str, float] = {}
    q["load_documents"] = seconds(lambda: write_document_store(docs, scratch(spark, "bench")))
    seconds(lambda: build.build_freq(docs, scratch(spark, "bench")))  # warm-up
    q["freq_build"] = seconds(lambda: build.build_freq(docs, scratch(spark, "bench")))
    q["freq_build_8_regions"] = seconds(lambda: build.build_freq(docs, scratch(spark, "bench"), regions=8))
    q["pos_build"] = seconds(lambda: build.build_pos(docs, scratch(spark, "bench")))
    index = index_of(spark, SF_DIR)
    terms = workload_terms(index)
    for band, term, _ in terms:
        for how in (search.scan, search.parallel):
            q[f"{how.__name__}_band{band}"] = seconds(lambda h=how, t=term: h(index, t))
    q["sequential_band2"] = seconds(lambda: search.sequential(index, terms[1][1], 256))
    for name in ("random_index_read", "wildcard_prefix", "term_range_scan", "phrase_search", "ranked_search", "pair_counts", "bidirectional_pairs", "synonyms_optimized", "synonyms_pruned", "synonyms_simple", "incremental_insert"):
        q[name] = seconds(lambda n=name: QUERIES[n](spark, SF_DIR))
    for name, prune in (("synonyms_threshold_0.1", None), ("synonyms_pruned_0.1", "frequency_bound")):
        q[name] = seconds(lambda p=prune: mining.optimized(docs, index.freq, 0.1, prune=p))
    line = {"metric": "headline query seconds, sum", "value": round(sum(q.values()), 3), "unit": "sec", "queries": q, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1]}
    if not os.environ.get("BENCH_SHORT"):
        shapes = {}
        for name, run in (("search", lambda: strategies(index, terms)), ("random_reads", lambda: random_reads(index)), ("updates", lambda: updates(spark, docs)), ("mining_steps", lambda: mining_steps(docs, index.freq)), ("bytes", lambda: layout_bytes(spark, index)), ("build_seconds_by_cores", speed_up)):
            try:
                shapes[name] = run()
            except Exception as e:  # a shape that can't be measured leaves the others as they are
                shapes[name] = f"not measured: {e}"[:300]
        line["shapes"] = shapes
    clear_scratch(spark)
    print(json.dumps(line))


if __name__ == "__main__":
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    main()
