"""Connected components of an edge table by alternating star contractions.

Each round lets every node point its larger neighbours, then its smaller ones, at the smallest it knows.
Rounds are written tables; the number of rounds grows with the logarithm of the longest chain. A node with
very many edges is never in one task: minima are partial aggregates, and its edges join by a bounded
broadcast (common.attach).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common as C


def _star(edges: DataFrame, tag: str) -> DataFrame:
    """For each u: its neighbours v (other end of the row) now point at the smallest of u and them."""
    mins = C.written(edges.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")), tag)
    return C.attach(edges, mins, "u", "n").withColumn("m", F.least("m", "u"))


def components(pairs: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60) -> DataFrame:
    """(node, root) of every node in an edge; root is the smallest node that it reaches."""
    e = pairs.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct()
    e = C.written(e, "edges")
    before = None
    for _ in range(most_rounds):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _star(both, "large").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = C.written(large.where("u <> v").distinct(), "edges")
        small = _star(large, "small")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v")))
        e = C.written(small.where("u <> v").distinct(), "edges")
        now = tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")), F.count_distinct("u")).first())
        if now == before:
            return e.groupBy("u").agg(F.min("v").alias("v")).select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
        before = now
    raise RuntimeError(f"components did not settle within {most_rounds} rounds")
