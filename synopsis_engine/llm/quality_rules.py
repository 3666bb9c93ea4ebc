"""Heuristic quality rules as a short-circuit cascade, on DataFrame functions only.

A rule is a condition over the contract's five measures, which every row of the result carries, or over a measure of its own
(lines that break off, bullets, digits, capitals, links, words without letters). A measure of its own is computed inside the rule's branch
of one CASE, so a text that an earlier rule rejects is not measured by the later ones. Costs are measured: each rule runs over the
raw texts of a bounded sample, and the time of the same job without the rule is taken off. The cascade runs rules by
rejection per cost, highest first. As the verdict is a conjunction, the order changes the time and never the verdict.
`cascade` reports order, costs and rejections; `expected_cost` what the order saves.

Measures walk the whole text: words are runs without space characters. Repeated five-word windows are found in two
steps: hashes of all windows, where no repeat of a hash proves that no window repeats; only else the windows
themselves are sorted and neighbours compared, n log n in the words of a text.

Defined cases: null and empty texts have no words and fail the least-words rule; repeated rows give repeated rows; an empty
table gives none; other columns are ignored.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE_CLASS, pinned, scratch
from .folds import bounded_sample

WINDOW, SAMPLE_ROWS, TIMINGS = 5, 2048, 2
SYMBOLS = "[#*$%&|<>]"
INT_ARRAY = "array<int>"


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(text, SPACE_CLASS + "+"), "")


def _kept_lines(text: Column) -> Column:
    """Lines that hold a word, bare of nothing."""
    return F.filter(F.split(text, "\n"), lambda x: F.rlike(x, F.lit(r"[^\x20\x09-\x0D]")))


def duplicate_lines(text: Column) -> Column:
    lines = _kept_lines(text)
    return F.size(lines) - F.size(F.array_distinct(lines))


def _window_starts(n_words: Column) -> Column:
    return F.when(n_words >= WINDOW, F.sequence(F.lit(1), n_words - WINDOW + 1)).otherwise(F.expr("array()").cast(INT_ARRAY))


def window_hashes(words: Column, n_words: Column) -> Column:
    return F.transform(_window_starts(n_words), lambda i: F.xxhash64(*[F.get(words, i - 1 + j) for j in range(WINDOW)]))


def _covered(starts: Column) -> Column:
    """Words under windows at these starts (an array column, any order)."""
    zero = F.struct(F.lit(0).alias("upto"), F.lit(0).alias("n"))
    step = lambda a, i: F.struct((i + WINDOW).alias("upto"), (a["n"] + i + WINDOW - F.greatest(a["upto"], i)).alias("n"))
    return F.aggregate(F.sort_array(starts), zero, step, lambda a: a["n"])


def _touching(rows: str, field: str) -> Column:
    """Elements of a sorted array column whose field equals that of a neighbour."""
    at = lambda k: F.get(F.col(rows), k)[field]
    same = lambda x, y: F.coalesce(x == y, F.lit(False))
    return F.filter(F.col(rows), lambda x, k: same(at(k + 1), x[field]) | same(at(k - 1), x[field]))


def with_words(docs: DataFrame) -> DataFrame:
    """docs with _words and n_words of column text."""
    return docs.withColumn("_words", pinned(words_of(F.coalesce("text", F.lit(""))))).withColumn("n_words", F.size("_words").cast("long"))


def with_repeats(worded: DataFrame) -> DataFrame:
    """worded with n_repeat_words. Each step is a column of its own, so that no lambda evaluates it again."""
    n = F.col("n_words").cast("int")
    hashed = worded.withColumn("_hashes", pinned(window_hashes(F.col("_words"), n)))
    numbered = F.transform("_hashes", lambda h, i: F.struct(h.alias("h"), (i + 1).alias("i")))
    maybe = F.size(F.array_distinct("_hashes")) < F.size("_hashes")
    ordered = hashed.withColumn("_ordered", pinned(F.when(maybe, F.array_sort(numbered)).otherwise(F.array().cast("array<struct<h:bigint,i:int>>"))))
    likely = ordered.withColumn("_likely", pinned(_touching("_ordered", "h")))
    window = lambda x: F.struct(F.array_join(F.slice("_words", x["i"], WINDOW), " ").alias("w"), x["i"].alias("i"))
    named = likely.withColumn("_named", pinned(F.array_sort(F.transform("_likely", window))))
    starts = named.withColumn("_starts", F.transform(_touching("_named", "w"), lambda x: x["i"]))
    out = starts.withColumn("n_repeat_words", _covered(F.col("_starts")).cast("long"))
    return out.drop("_hashes", "_ordered", "_likely", "_named", "_starts")


def measures(docs: DataFrame) -> DataFrame:
    """docs with _text, _words, word_chars, n_words, n_symbols, n_dup_lines, n_repeat_words (long) of column text."""
    return with_repeats(with_words(docs)).withColumn("_text", F.coalesce(F.col("text"), F.lit(""))).withColumns(
        {
            "word_chars": F.length(F.array_join("_words", "")).cast("long"),
            "n_symbols": F.size(F.regexp_extract_all("_text", F.lit(SYMBOLS), F.lit(0))).cast("long"),
            "n_dup_lines": duplicate_lines(F.col("_text")).cast("long"),
        }
    )


@dataclass(frozen=True)
class Rule:
    """Rejects a row where `rejects` is true: SQL over the five measures, or over _text and _words."""

    name: str
    rejects: str


#: The contract's two rules, then bounds in the manner of public corpus filters.
BASE_RULES = (Rule("few_words", "n_words < 10"), Rule("repetition", "100 * n_repeat_words > 20 * n_words"))
METHOD_RULES = (
    Rule("long_words", "word_chars > 30 * n_words"),
    Rule("short_words", "word_chars < 2 * n_words"),
    Rule("symbols", "10 * n_symbols > n_words"),
    Rule("duplicate_lines", r"n_dup_lines > 5 and 10 * n_dup_lines > 3 * size(split(_text, '\n'))"),
    Rule("no_letters", r"not rlike(_text, '\\p{L}')"),
    Rule("words_without_letters", r"10 * size(filter(_words, w -> rlike(w, '\\p{L}'))) < 6 * n_words"),
    Rule("broken_off_lines", r"10 * size(filter(split(_text, '\n'), x -> rlike(x, '(\\.\\.\\.|…)[\\x20\\x09-\\x0D]*\\z'))) > 3 * size(split(_text, '\n'))"),
    Rule("bullets", r"10 * size(filter(split(_text, '\n'), x -> rlike(x, '\\A[\\x20\\x09-\\x0D]*[-*•‣·]'))) > 9 * size(split(_text, '\n'))"),
    Rule("digits", "2 * length(regexp_replace(_text, '[^0-9]', '')) > word_chars"),
    Rule("capitals", "10 * length(regexp_replace(_text, '[^A-Z]', '')) > 6 * length(regexp_replace(_text, '[^A-Za-z]', ''))"),
    Rule("links", "5 * regexp_count(_text, 'https?://') > n_words"),
)


def sampled(docs: DataFrame, rows: int) -> DataFrame:
    """At most `rows` documents: ids of least hash are chosen without their texts, and the few are broadcast back."""
    chosen = bounded_sample(docs.select("doc_id").where("doc_id is not null"), "doc_id", rows).distinct()
    return docs.join(F.broadcast(chosen), "doc_id").limit(rows)


def _seconds(frame: DataFrame, *sums: Column) -> tuple[float, tuple]:
    """The least time of some runs of an aggregate that reads the texts, and its values."""
    best, values = float("inf"), ()
    job = frame.agg(F.count("*"), F.sum(F.length("_text")), F.sum(F.size("_words")), *sums)
    for _ in range(TIMINGS):
        began = time.perf_counter()
        values = tuple(job.head())
        best = min(best, time.perf_counter() - began)
    return best, values


def estimate(measured: DataFrame, rules: tuple[Rule, ...]) -> list[tuple[Rule, float, float]]:
    """Each rule with its cost (seconds a row) and the share of rows it rejects, over the raw texts of a sample."""
    spark = measured.sparkSession
    path = scratch(spark, "rule-sample")
    measured.drop("text").write.parquet(path)
    sample = spark.read.parquet(path)
    empty, (n, *_) = _seconds(sample)
    out = []
    for rule in rules:
        took, values = _seconds(sample, F.coalesce(F.sum(F.expr(f"cast(coalesce({rule.rejects}, false) as long)")), F.lit(0)))
        out.append((rule, max(took - empty, 1e-6) / max(n, 1), values[-1] / max(n, 1)))
    return out


def in_order(estimates: list[tuple[Rule, float, float]]) -> list[Rule]:
    """By rejection per cost, highest first; of those that reject nothing the cheapest first; ties by name."""
    return [r for r, _, _ in sorted(estimates, key=lambda x: (-x[2] / max(x[1], 1e-12), x[1], x[0].name))]


def expected_cost(estimates: list[tuple[Rule, float, float]], order: list[Rule]) -> float:
    """Seconds a row that rules cost in this order, if they reject independently: a rule is paid by what is left."""
    by_rule, left, out = {r: (cost, share) for r, cost, share in estimates}, 1.0, 0.0
    for rule in order:
        cost, share = by_rule[rule]
        out, left = out + left * cost, left * (1 - share)
    return out


def cascade(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """position, rule, seconds_a_row, rejected_share of the cascade for docs(doc_id, text), from a bounded sample."""
    estimates = estimate(_base(sampled(docs.select("doc_id", "text"), sample_rows)).where("not base_failed"), METHOD_RULES)
    by_rule = {r: (r.name, cost, share) for r, cost, share in estimates}
    rows = [(i, *by_rule[r]) for i, r in enumerate(in_order(estimates))]
    return docs.sparkSession.createDataFrame(rows, "position int, rule string, seconds_a_row double, rejected_share double")


def first_rejection(rules: list[Rule]) -> Column:
    """Name of the first rule that rejects a row, null if none does: one CASE, so later rules are not evaluated."""
    out = F.when(F.expr(rules[0].rejects), F.lit(rules[0].name))
    for rule in rules[1:]:
        out = out.when(F.expr(rule.rejects), F.lit(rule.name))
    return out


def _base(docs: DataFrame) -> DataFrame:
    return measures(docs).withColumn("base_failed", F.expr(" or ".join(f"({r.rejects})" for r in BASE_RULES)))


def judged(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, rejected_by.

    Rules are tried on rows that pass the base rules; costs and rejections are estimated on such rows of the sample.
    """
    docs = docs.select("doc_id", "text")
    order = in_order(estimate(_base(sampled(docs, sample_rows)).where("not base_failed"), METHOD_RULES))
    out = _base(docs).withColumn("rejected_by", F.when(F.col("base_failed"), F.lit("base")).otherwise(first_rejection(order)))
    columns = ("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")
    return out.select(*columns, F.col("rejected_by").isNull().alias("kept"), "rejected_by")
