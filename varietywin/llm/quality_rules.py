"""Quality rules as a short-circuit cascade, in DataFrame functions only.

Measures of a text (null: no words, all zero): n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words. Windows of
eight words are told apart by chained 64-bit hashes, compared only within one document. Each rule has a cost and a
selectivity, estimated on a bounded sample; rules then run in order of rejections per second, and a measure is computed
only for documents that every earlier rule kept. The order changes the work, never the verdict.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_SPACE = " \t\n\x0b\x0c\r"
_SYMBOLS = "#*$%&|<>"
_WINDOW = 8
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _without(text: Column, letters: str) -> Column:
    return F.translate(text, letters, "")


def _chained(df: DataFrame, name: str, step: int) -> DataFrame:
    """Hash of each element with the one step later: windows of twice the length."""
    return df.withColumn(name, F.transform(name, lambda x, i: F.xxhash64(x, F.get(F.col(name), i + F.lit(step)))))


def _words(df: DataFrame, guard: Column) -> DataFrame:
    if "_words" in df.columns:
        return df
    return df.withColumn("_words", F.when(guard, F.array_remove(F.split(F.coalesce("text", F.lit("")), "[\\x20\\x09-\\x0D]+"), "")))


def _n_words(df: DataFrame, guard: Column) -> DataFrame:
    return _words(df, guard).withColumn("n_words", F.when(guard, F.size("_words").cast("long")))


def _word_chars(df: DataFrame, guard: Column) -> DataFrame:
    return df.withColumn("word_chars", F.when(guard, F.coalesce(F.length(_without(F.col("text"), _SPACE)), F.lit(0)).cast("long")))


def _n_symbols(df: DataFrame, guard: Column) -> DataFrame:
    found = F.length("text") - F.length(_without(F.col("text"), _SYMBOLS))
    return df.withColumn("n_symbols", F.when(guard, F.coalesce(found, F.lit(0)).cast("long")))


def _n_dup_lines(df: DataFrame, guard: Column) -> DataFrame:
    lines = F.filter(F.split(F.coalesce("text", F.lit("")), "\n"), lambda line: _without(line, _SPACE) != "")
    df = df.withColumn("_lines", F.when(guard, lines)).withColumn("n_lines", F.when(guard, F.size("_lines").cast("long")))
    return df.withColumn("n_dup_lines", F.when(guard, (F.col("n_lines") - F.size(F.array_distinct("_lines"))).cast("long"))).drop("_lines")


def _n_repeat_words(df: DataFrame, guard: Column) -> DataFrame:
    df = _n_words(df, guard)
    df = df.withColumn("_h", F.when(guard, F.transform("_words", lambda w: F.xxhash64(w))))
    for step in (1, 2, 4):
        df = _chained(df, "_h", step)
    df = df.withColumn("_h", F.slice("_h", F.lit(1), F.greatest(F.col("n_words") - (_WINDOW - 1), F.lit(0)).cast("int")))
    repeated = F.size(F.array_distinct("_h")) < F.size("_h")
    df = df.withColumn("_at", F.when(repeated, F.array_sort(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    same = lambda i, k: F.get(F.col("_at"), i + F.lit(k))["h"]
    twice = F.filter("_at", lambda x, i: F.coalesce((x["h"] == same(i, -1)), F.lit(False)) | F.coalesce((x["h"] == same(i, 1)), F.lit(False)))
    df = df.withColumn("_at", F.array_sort(F.transform(twice, lambda x: x["i"])))
    covered = F.transform("_at", lambda p, i: F.least(F.coalesce(F.get(F.col("_at"), i + F.lit(1)) - p, F.lit(_WINDOW)), F.lit(_WINDOW)))
    df = df.withColumn("_cover", covered)
    total = F.aggregate("_cover", F.lit(0).cast("long"), lambda a, x: a + x)
    return df.withColumn("n_repeat_words", F.when(guard, F.coalesce(total, F.lit(0).cast("long")))).drop("_h", "_at", "_cover")


_MEASURE: dict[str, Callable[[DataFrame, Column], DataFrame]] = {"n_words": _n_words, "word_chars": _word_chars, "n_symbols": _n_symbols, "n_dup_lines": _n_dup_lines, "n_lines": _n_dup_lines, "n_repeat_words": _n_repeat_words}


@dataclass(frozen=True)
class Rule:
    """rejects(measures by name) is true for documents to drop."""

    name: str
    measures: tuple[str, ...]
    rejects: Callable[[dict[str, Column]], Column]
    base: bool = False


#: Thresholds: fewer than 20 words; over 30 % of words in repeated windows; over 60 % of lines repeated;
#: more than one symbol for two words; a mean word of under 2 or over 20 code points.
RULES = (
    Rule("few_words", ("n_words",), lambda m: m["n_words"] < 20, base=True),
    Rule("repeated_windows", ("n_words", "n_repeat_words"), lambda m: 100 * m["n_repeat_words"] > 30 * m["n_words"], base=True),
    Rule("repeated_lines", ("n_dup_lines", "n_lines"), lambda m: 5 * m["n_dup_lines"] > 3 * m["n_lines"]),
    Rule("symbols", ("n_words", "n_symbols"), lambda m: 2 * m["n_symbols"] > m["n_words"]),
    Rule("word_length", ("n_words", "word_chars"), lambda m: (m["word_chars"] < 2 * m["n_words"]) | (m["word_chars"] > 20 * m["n_words"])),
)


def _measured(df: DataFrame, names: tuple[str, ...], guard: Column) -> DataFrame:
    for name in names:
        if name not in df.columns:
            df = _MEASURE[name](df, guard)
    return df


def _verdict(rule: Rule) -> Column:
    return ~F.coalesce(rule.rejects({m: F.col(m) for m in rule.measures}), F.lit(False))


def _texts(docs: DataFrame) -> DataFrame:
    """Only the text, under no other name that a measure could clash with."""
    return docs.select("text")


def order_rules(docs: DataFrame, rules: tuple[Rule, ...] = RULES, sample_rows: int = 1000, repeats: int = 3) -> list[Rule]:
    """Rules by rejections for their cost on the first sample_rows rows, those first that reject most for it.

    Only verdicts reach the driver, and only as many partitions are read as hold the sample. The cost is the least time
    of some runs less that of fetching as many rows without a rule, in steps of a doubling, so that noise seldom counts;
    ties keep the given order.
    """
    def run(df: DataFrame) -> tuple[float, list]:
        began = time.perf_counter()
        rows = df.take(sample_rows)
        return time.perf_counter() - began, rows

    def timed(df: DataFrame) -> tuple[float, list]:
        runs = [run(df) for _ in range(repeats)]
        return min(t for t, _ in runs), runs[0][1]

    empty, _ = timed(_texts(docs).select(F.col("text").isNull().alias("rejected")))
    rated = []
    for place, rule in enumerate(rules):
        seconds, rows = timed(_measured(_texts(docs), rule.measures, F.lit(True)).select((~_verdict(rule)).alias("rejected")))
        cost = math.ceil(math.log2(max(seconds - empty, 0.01)))
        rated.append((-sum(r.rejected for r in rows) / 2.0**cost, cost, place, rule))
    return [rule for *_, rule in sorted(rated, key=lambda r: r[:3])]


def cascade(docs: DataFrame, rules: list[Rule] | tuple[Rule, ...]) -> DataFrame:
    """docs without the rows that a rule rejects; columns as they were. The given order is the order of evaluation."""
    kept = docs.columns
    # The whole row travels as one struct, so that columns of any name pass unharmed.
    df = docs.select(F.struct(*(F.col(f"`{c}`") for c in kept)).alias("_row"), F.col("text").alias("text"), F.lit(True).alias("_alive"))
    for rule in rules:
        df = _measured_guarded(df, rule)
    # A filter on measures would be pushed below them, each measure copied into the lambdas of the next; a column
    # that depends on the row's place stops that.
    return df.withColumn("_place", F.monotonically_increasing_id()).where("_alive and _place >= 0").select("_row.*")


def _measured_guarded(df: DataFrame, rule: Rule) -> DataFrame:
    df = _measured(df, rule.measures, F.col("_alive"))
    return df.withColumn("_alive", F.when(F.col("_alive"), _verdict(rule)).otherwise(False))


def quality_filter(docs: DataFrame, rules: tuple[Rule, ...] = RULES, sample_rows: int = 1000) -> DataFrame:
    """Keep what no rule rejects, rules ordered by a sample. Empty in, empty out; null texts have no words and go."""
    return cascade(docs, order_rules(docs, rules, sample_rows))


def quality_report(docs: DataFrame, rules: tuple[Rule, ...] = RULES, sample_rows: int = 1000) -> DataFrame:
    """Every document with all measures, base_failed and kept; repeated rows each give a row."""
    ordered = order_rules(docs, rules, sample_rows)
    df = _measured(docs.select("doc_id", "text"), (*MEASURES, "n_lines"), F.lit(True))
    failed, kept = F.lit(False), None
    for rule in (r for r in ordered if r.base):
        failed = failed | ~_verdict(rule)
    kept = F.when(failed, False)
    for rule in (r for r in ordered if not r.base):
        kept = kept.when(~_verdict(rule), False)
    return df.select("doc_id", *MEASURES, failed.alias("base_failed"), kept.otherwise(True).alias("kept"))
