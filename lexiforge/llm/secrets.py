r"""Secret scan with built-in expressions only: fixed patterns, and entropy of sliding windows.

Base kinds are leftmost, non-overlapping pattern matches. Their places come from the gaps between them:
splitting at the pattern gives the text between matches, so starts are running sums of lengths.

The entropy kinds look at candidate strings, long runs of the characters that keys are made of. A window
slides over each candidate; the counts of its characters change by one in and one out per step, and with
them the sum of c*log2(c), in millionths, from which the Shannon entropy follows. A candidate is of the
narrowest character class that holds it (hex or base64), and each class has a threshold of its own. Its
span is from the first to the end of the last window above the threshold. Windows that touch a match of the
allow list (placeholders, alphabets) are suppressed: a candidate falls into the parts between its matches, each
judged for itself, so a key beside the word "example" is still found. Parts without a digit beside letters
(words of a language) are left alone.

Positions are code points, ends exclusive. A null text is an empty one. Repeated rows give repeated results,
extra columns are ignored, texts and candidates may be of any length.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed patterns of the base kinds.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
LEAST_SECRET = 6

ALPHABET = "0123456789abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ+/=_-"
WINDOW = 20
CANDIDATE = rf"[0-9A-Za-z+/=_-]{{{WINDOW},}}"
# Fixed allow list: placeholders and running alphabets, in either case.
ALLOWED = r"(?i)example|sample|dummy|placeholder|changeme|redacted|xxxx|abcdefgh|01234567|12345678|00000000"


class EntropyClass(NamedTuple):
    kind: str
    pattern: str
    least_bits: float


# Narrowest first.
CLASSES = (EntropyClass("entropy_hex", "^[0-9a-fA-F]+$", 2.9), EntropyClass("entropy_base64", "^[0-9A-Za-z+/=_-]+$", 3.6))
KINDS = ("assign", "access", "hex", *(c.kind for c in CLASSES))


def millionths(c: int) -> int:
    """c * log2(c), of which the entropy of a window is made."""
    return round(c * math.log2(c) * 1e6) if c > 1 else 0


def most_concentration(bits: float, window: int = WINDOW) -> int:
    """Greatest sum of c*log2(c) of a window with at least so many bits of entropy."""
    return math.floor(window * (math.log2(window) - bits) * 1e6)


def pattern_spans(text: Column, pattern: str, kind: str, group: int = 0) -> Column:
    """Spans of all matches: (start, nth kind, end, value of the group), in code points."""
    gaps = F.split(text, pattern, -1)
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    part = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else whole
    steps = F.arrays_zip(gaps.alias("gap"), whole.alias("match"), part.alias("part"))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,nth:int,end:int,part:string>>").alias("spans"))

    def step(s: Column, x: Column) -> Column:
        start = s["at"] + F.length(x["gap"])
        end = start + F.coalesce(F.length(x["match"]), F.lit(0))
        span = F.struct(start.alias("start"), F.lit(KINDS.index(kind)).alias("nth"), end.alias("end"), x["part"].alias("part"))
        return F.struct(end.alias("at"), F.when(x["match"].isNull(), s["spans"]).otherwise(F.concat(s["spans"], F.array(span))).alias("spans"))

    found = F.aggregate(steps, zero, step, lambda s: s["spans"])
    none = F.array().cast("array<struct<start:int,nth:int,end:int,part:string>>")
    return F.when(text.rlike(pattern), found).otherwise(none)


def parts_between(value: Column, pattern: str) -> Column:
    """(at, part) of what lies between the matches of a pattern, the whole if there is none."""
    steps = F.arrays_zip(F.split(value, pattern, -1).alias("gap"), F.regexp_extract_all(value, F.lit(pattern), F.lit(0)).alias("match"))
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<at:int,part:string>>").alias("parts"))

    def step(s: Column, x: Column) -> Column:
        part = F.struct(s["at"].alias("at"), x["gap"].alias("part"))
        return F.struct((s["at"] + F.length(x["gap"]) + F.coalesce(F.length(x["match"]), F.lit(0))).alias("at"), F.concat(s["parts"], F.array(part)).alias("parts"))

    return F.when(value.rlike(pattern), F.aggregate(steps, zero, step, lambda s: s["parts"])).otherwise(F.array(F.struct(F.lit(0).alias("at"), value.alias("part"))))


def counted(counts: Column, code: Column, by: int) -> Column:
    """The counts with that of one character changed."""
    return F.concat(F.slice(counts, 1, code), F.array(F.get(counts, code) + by), F.slice(counts, code + 2, len(ALPHABET)))


def entropy_bounds(value: Column, most: Column) -> Column:
    """(first, last) start of the windows of a candidate with at most so much concentration, or nulls."""
    codes = F.transform(F.split(value, ""), lambda c: F.instr(F.lit(ALPHABET), c) - 1)
    # beside each character that comes, the one that goes; steps past the end have nothing to come
    steps = F.arrays_zip(codes.alias("come"), F.concat(F.array_repeat(F.lit(-1), WINDOW), codes).alias("go"))
    table = F.array(*(F.lit(millionths(c)) for c in range(WINDOW + 2)))
    zero = F.struct(F.array_repeat(F.lit(0), len(ALPHABET)).alias("counts"), F.lit(0).alias("sum"), F.lit(0).alias("at"), F.lit(None).cast("int").alias("first"), F.lit(None).cast("int").alias("last"))

    def step(s: Column, x: Column) -> Column:
        come, go = x["come"], x["go"]
        out = F.when(go >= 0, F.get(s["counts"], go)).otherwise(F.lit(1))
        into = F.get(s["counts"], come) - F.when(come == go, 1).otherwise(0)
        total = s["sum"] + F.get(table, out - 1) - F.get(table, out) + F.get(table, into + 1) - F.get(table, into)
        total = F.when(go >= 0, total).otherwise(s["sum"] + F.get(table, into + 1) - F.get(table, into))
        more = counted(s["counts"], come, 1)
        counts = F.when(come == go, s["counts"]).when(go >= 0, counted(more, go, -1)).otherwise(more)
        start = s["at"] - (WINDOW - 1)
        hit = (start >= 0) & (total <= most)
        moved = F.struct(counts.alias("counts"), total.alias("sum"), (s["at"] + 1).alias("at"), F.when(hit & s["first"].isNull(), start).otherwise(s["first"]).alias("first"), F.when(hit, start).otherwise(s["last"]).alias("last"))
        return F.when(come.isNull(), s).otherwise(moved)

    return F.aggregate(steps, zero, step, lambda s: F.struct(s["first"].alias("first"), s["last"].alias("last")))


def entropy_spans(text: Column, classes: Sequence[EntropyClass] = CLASSES) -> Column:
    """Spans of the entropy kinds, of the same form as those of the patterns."""
    runs = pattern_spans(text, CANDIDATE, KINDS[0])
    parts = F.flatten(F.transform(runs, lambda x: F.transform(parts_between(x["part"], ALLOWED), lambda p: F.struct((x["start"] + p["at"]).alias("start"), p["part"].alias("part")))))
    candidates = F.filter(parts, lambda x: (F.length(x["part"]) >= WINDOW) & x["part"].rlike("[0-9]") & x["part"].rlike("[A-Za-z]"))

    def chosen(value: Column, of) -> Column:
        out = F.lit(of(classes[-1]))
        for c in reversed(classes[:-1]):
            out = F.when(value.rlike(c.pattern), F.lit(of(c))).otherwise(out)
        return out

    rated = F.transform(candidates, lambda x: F.struct(x["start"].alias("start"), chosen(x["part"], lambda c: KINDS.index(c.kind)).alias("nth"), entropy_bounds(x["part"], chosen(x["part"], lambda c: most_concentration(c.least_bits))).alias("b")))
    return F.transform(F.filter(rated, lambda x: x["b"]["first"].isNotNull()), lambda x: F.struct((x["start"] + x["b"]["first"]).alias("start"), x["nth"].alias("nth"), (x["start"] + x["b"]["last"] + WINDOW).alias("end"), F.lit("").alias("part")))


def written_spans(spans: Column) -> Column:
    """kind:start:end of each span by start, then kind as listed, comma-joined."""
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.concat_ws(",", F.transform(F.sort_array(spans), lambda x: F.concat(F.get(names, x["nth"]), F.lit(":"), x["start"].cast("string"), F.lit(":"), x["end"].cast("string"))))


def scanned(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", carry: Sequence[str] = ()) -> DataFrame:
    """Per row: doc_id, counts of the base kinds, base_sha256, spans (all), n_entropy."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    d = docs.select(F.col(id_col).alias("doc_id"), *carry, text.alias("text"))
    d = d.select("doc_id", *carry, F.filter(pattern_spans(F.col("text"), ASSIGN, "assign", 2), lambda x: F.length(x["part"]) >= LEAST_SECRET).alias("assign"), pattern_spans(F.col("text"), ACCESS, "access").alias("access"), pattern_spans(F.col("text"), HEX, "hex").alias("hex"), entropy_spans(F.col("text")).alias("entropy"))
    base = F.concat("assign", "access", "hex")
    sizes = {f"n_{k}": F.size(k).cast("long") for k in ("assign", "access", "hex", "entropy")}
    return d.select("doc_id", *carry, *(v.alias(k) for k, v in sizes.items()), F.sha2(written_spans(base), 256).alias("base_sha256"), written_spans(F.concat(base, "entropy")).alias("spans"))
