"""Quality rules: a table of thresholds compiled into one projection of built-in expressions.

Measures of a text are columns over its words and lines; a rule is a row (name, measure, lowest, highest),
and compile_rules turns the table into the projection of verdicts. Nothing here is a user function, and
nothing is shuffled: a text is judged where it is read.

Repeated windows: each word has a 64-bit hash, and 5-word windows with equal hashes throughout are equal.
Sorting short hashes of the windows puts candidates side by side, so most texts need no more than one sort of
numbers; the union of the places that occur twice counts the words.

A null text has no words, and fails like any text with too few. Extra columns are ignored, repeated rows
are judged alike.
"""

from __future__ import annotations

from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C

SYMBOLS = "#*$%&|<>"
# Fixed word list: very frequent short words of English, French, German and Spanish.
STOP_WORDS = ("the", "of", "and", "to", "a", "in", "is", "that", "for", "it", "as", "was", "with", "on", "be", "by", "at", "this", "are", "or", "an", "from", "not", "de", "la", "le", "les", "et", "des", "en", "un", "une", "du", "que", "est", "pour", "qui", "dans", "par", "sur", "au", "der", "die", "und", "den", "von", "zu", "das", "mit", "sich", "des", "auf", "für", "ist", "im", "dem", "nicht", "ein", "eine", "einer", "el", "y", "los", "las", "del", "se", "por", "con", "para", "su", "al", "lo", "como", "una", "es")


class Rule(NamedTuple):
    name: str
    measure: str
    lowest: float | None
    highest: float | None
    least_words: int = 0


RULES = (
    Rule("word_length", "mean_word_chars", 2.0, 20.0),
    Rule("symbols", "symbol_ratio", None, 0.1),
    Rule("stop_words", "stop_ratio", 0.03, None, 20),
    Rule("duplicate_lines", "dup_line_ratio", None, 0.6),
)


def split_words(text: Column) -> Column:
    """Words of a text: its blanks become spaces, at which it is split."""
    return F.array_remove(F.split(F.regexp_replace(text, r"[\x09-\x0D]", " "), " ", -1), "")


PLACE_BITS = 20  # of a window's number beside its hash; longer texts are sorted with whole hashes
PLACE = (1 << PLACE_BITS) - 1


def union_of(starts: Column, window: int) -> Column:
    """Words in the windows that begin at the places."""
    zero = F.struct(F.lit(0).alias("n"), F.lit(0).alias("end"))
    return F.aggregate(F.sort_array(starts), zero, lambda s, i: F.struct((s["n"] + (i + window - F.greatest(s["end"], i))).alias("n"), (i + window).alias("end")), lambda s: s["n"])


def neighbours(values: Column, same) -> Column:
    """Places 1.. of a sorted array whose value is the same as the one before."""
    return F.when(F.size(values) < 2, F.array().cast("array<int>")).otherwise(F.filter(F.sequence(F.lit(1), F.greatest(F.size(values) - 1, F.lit(1))), lambda j: same(F.get(values, j - 1), F.get(values, j))))


def repeated_words(d: DataFrame, carry: Sequence[str], window: int) -> DataFrame:
    """carry and n_repeat_words, from ``hashes`` of the words (held, one array of numbers a text).

    Sorted are numbers of 44 bits of a window's hash and its place, so neighbours with equal bits are the
    candidates; their word hashes are compared. Where candidates differ after all, and in texts of very many
    words, windows are sorted by all their word hashes instead.
    """
    n = F.size("hashes") - (window - 1)
    place = F.lit(PLACE).cast("long")
    parts = lambda i: [F.get("hashes", i + k) for k in range(window)]
    places = F.when(n < 1, F.array().cast("array<int>")).otherwise(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))))
    packed = F.when(n > PLACE, F.array().cast("array<bigint>")).otherwise(F.transform(places, lambda i: F.xxhash64(*parts(i)).bitwiseAND(F.lit(~PLACE).cast("long")).bitwiseOR(i.cast("long"))))
    d = C.held(d, [*carry, "hashes"], packed=F.sort_array(packed))
    d = C.held(d, [*carry, "hashes", "packed"], at=neighbours(F.col("packed"), lambda a, b: F.shiftright(a.bitwiseXOR(b), PLACE_BITS) == 0))
    number = lambda j: F.get("packed", j).bitwiseAND(place).cast("int")
    agree = F.forall("at", lambda j: F.slice("hashes", number(j - 1) + 1, window) == F.slice("hashes", number(j) + 1, window))
    starts = F.flatten(F.transform("at", lambda j: F.array(number(j - 1), number(j))))
    d = C.held(d, [*carry, "hashes"], quick=F.when((n <= PLACE) & (F.size("at") == 0), F.lit(0)).when((n <= PLACE) & agree, union_of(starts, window)))
    whole = F.sort_array(F.transform(places, lambda i: F.struct(F.slice("hashes", i + 1, window).alias("h"), i.alias("i"))))
    d = C.held(d, [*carry, "quick"], whole=F.when(F.col("quick").isNull(), whole))
    d = C.held(d, [*carry, "quick", "whole"], at=F.when(F.col("quick").isNull(), neighbours(F.col("whole"), lambda a, b: a["h"] == b["h"])))
    starts = F.flatten(F.transform("at", lambda j: F.array(F.get("whole", j - 1)["i"], F.get("whole", j)["i"])))
    return C.held(d, carry, n_repeat_words=F.coalesce("quick", union_of(starts, window)).cast("long"))


def measures(docs: DataFrame, carry: Sequence[str], *, text_col: str = "text", window: int = 5) -> DataFrame:
    """carry and the counts that rules are about."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    d = C.held(docs.select(*carry, text.alias("text")), [*carry, "text"], words=split_words(F.col("text")))
    lines = F.filter(F.split("text", "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    longest = max(map(len, STOP_WORDS))
    d = C.held(
        d, carry,
        n_words=F.size("words").cast("long"),
        word_chars=F.length(F.array_join("words", "")).cast("long"),
        n_symbols=(F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long"),
        lines=lines,
        n_stop_words=F.size(F.filter("words", lambda w: (F.length(w) <= longest) & F.lower(w).isin(*dict.fromkeys(STOP_WORDS)))).cast("long"),
        hashes=F.transform("words", lambda w: F.xxhash64(w)),
    )
    counts = ["n_words", "word_chars", "n_symbols", "n_stop_words"]
    d = C.held(d, [*carry, *counts, "hashes"], n_lines=F.size("lines").cast("long"), n_dup_lines=(F.size("lines") - F.size(F.array_distinct("lines"))).cast("long"))
    # held: filters on the counts stay above them
    return repeated_words(d, [*carry, *counts, "n_lines", "n_dup_lines"], window)


def ratios() -> dict[str, Column]:
    words = F.greatest("n_words", F.lit(1))
    return {
        "mean_word_chars": F.col("word_chars") / words,
        "symbol_ratio": F.col("n_symbols") / words,
        "stop_ratio": F.col("n_stop_words") / words,
        "dup_line_ratio": F.col("n_dup_lines") / F.greatest("n_lines", F.lit(1)),
    }


def compile_rules(rules: Sequence[Rule]) -> dict[str, Column]:
    """A boolean column per rule: true where the text fails it."""
    measure, out = ratios(), {}
    for r in rules:
        m, fails = measure[r.measure], F.lit(False)
        if r.lowest is not None:
            fails = fails | (m < r.lowest)
        if r.highest is not None:
            fails = fails | (m > r.highest)
        out[f"fails_{r.name}"] = fails & (F.col("n_words") >= r.least_words)
    return out


def judged(docs: DataFrame, *, id_col: str = "doc_id", carry: Sequence[str] = (), rules: Sequence[Rule] = RULES, least_words: int = 10, most_repeat_percent: int = 20) -> DataFrame:
    """Per row: doc_id, the counts, base_failed, kept and a column per rule."""
    d = docs.select(F.col(id_col).alias("doc_id"), *carry, "text")
    base = (F.col("n_words") < least_words) | (100 * F.col("n_repeat_words") > most_repeat_percent * F.col("n_words"))
    verdicts = compile_rules(rules)
    failed = base
    for v in verdicts.values():
        failed = failed | v
    return measures(d, ["doc_id", *carry]).select("doc_id", *carry, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), (~failed).alias("kept"), *(v.alias(k) for k, v in verdicts.items()))
