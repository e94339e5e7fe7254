"""Bloom filters as rows of bitmaps, built and probed with built-in functions only."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def shape(n: int, fpp: float = 0.01) -> tuple[int, int]:
    """(bits, hashes) for n keys and a false-positive rate."""
    bits = max(64, math.ceil(-n * math.log(fpp) / math.log(2) ** 2))
    return bits, max(1, round(bits / max(n, 1) * math.log(2)))


def places(key: Column, bits: int, hashes: int) -> Column:
    """The bits of a key (numbers from 1 on), from seeded hashes."""
    return F.transform(F.sequence(F.lit(0), F.lit(hashes - 1)), lambda i: F.pmod(F.xxhash64(i, key), F.lit(bits)) + 1)


def build(keys: DataFrame, key: str, fpp: float = 0.01) -> tuple[DataFrame, int, int]:
    """((bucket, bits) rows of set bits, number of bits, number of hashes): one partial aggregate."""
    bits, hashes = shape(keys.count(), fpp)
    at = keys.select(F.explode(places(F.col(key), bits, hashes)).alias("at"))
    rows = at.groupBy(F.bitmap_bucket_number("at").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("bits"))
    return rows, bits, hashes


#: A filter of up to so many bytes goes to every task as a constant; larger ones are probed by a join of its rows.
MOST_CONSTANT = 4 << 20
ROW = 4096  # bytes of one row of bits


def _is_set(bits: Column, at: Column) -> Column:
    byte = F.conv(F.hex(F.substring(bits, F.shiftright(at, 3).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return F.getbit(byte, (at % 8).cast("int")) == 1


def might_contain(df: DataFrame, key: str, bloom: tuple[DataFrame, int, int], name: str) -> DataFrame:
    """df with a boolean column: false only for keys that are certainly not in the filter.

    A filter of a few megabytes, by the known number of its bits, is a constant of the scan: probing shuffles
    nothing. Beyond that distinct keys are dealt by bitmap row (4 KB each), so it is never whole in one place.
    """
    rows, bits, hashes = bloom
    if bits // 8 <= MOST_CONSTANT:
        held = bytearray((bits // (8 * ROW) + 1) * ROW)
        for r in rows.collect():  # MOST_CONSTANT bytes at most
            at = (r.bucket - 1) * ROW
            held[at : at + len(r.bits)] = r.bits
        constant = F.lit(bytes(held))
        return df.withColumn(name, F.col(key).isNotNull() & F.forall(places(F.col(key), bits, hashes), lambda at: _is_set(constant, at - 1)))
    distinct = df.select(key).where(F.col(key).isNotNull()).distinct()
    at = distinct.select(key, F.explode(places(F.col(key), bits, hashes)).alias("at"))
    at = at.select(key, F.bitmap_bucket_number("at").alias("bucket"), F.bitmap_bit_position("at").alias("pos"))
    probed = at.join(rows, "bucket", "left").groupBy(key).agg(F.min((F.col("bits").isNotNull() & _is_set(F.col("bits"), F.col("pos"))).cast("int")).alias("__hit"))
    return df.join(probed, key, "left").withColumn(name, F.coalesce(F.col("__hit") == 1, F.lit(False))).drop("__hit")
