"""Quality rules as a short-circuit cascade of native expressions.

A rule is a boolean expression over the base columns and the text: true rejects. On a bounded random sample the planner measures
what each rule costs (the time its evaluation adds) and how much it rejects, orders the rules by rejections per cost, and
builds one CASE whose branches run until the first that rejects. The order changes the work only: a row is kept if no rule
rejects it. Everything stays in the JVM: no Python runs on executors.
"""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

WINDOW = 5
SAMPLE_ROWS = 2_000
REPEATS = 3
#: Fixed values of the base: symbol characters and white space inside texts.
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"


@dataclass(frozen=True)
class Rule:
    name: str
    rejects: Column
    least_cost_s: float = 1e-4


def _without(text: Column, chars: str) -> Column:
    for c in chars:
        text = F.replace(text, F.lit(c), F.lit(""))
    return text


def _repeated_words(words: Column, hashes: Column) -> Column:
    """Words inside those windows whose hash comes twice or more; windows are sorted by (hash, place), then by place."""

    def marked(s: Column) -> Column:
        twice = lambda x, k: ((k > 0) & (F.get(s, k - 1)["h"] == x["h"])) | F.coalesce(F.get(s, k + 1)["h"] == x["h"], F.lit(False))
        return F.array_sort(F.transform(F.filter(s, twice), lambda x: x["i"]))

    def covered(p: Column) -> Column:
        steps = F.transform(p, lambda x, k: F.least(F.lit(WINDOW), F.coalesce(F.get(p, k + 1) - x, F.lit(WINDOW))))
        return F.aggregate(steps, F.lit(0).cast("long"), lambda a, x: a + x)

    pairs = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    # a one-element array binds a value to a name, so that it is computed once
    places = F.transform(F.array(pairs), marked)
    return F.when(F.size(F.array_distinct(hashes)) < F.size(hashes), F.transform(places, covered)[0]).otherwise(F.lit(0).cast("long"))


def base_features(docs: DataFrame) -> DataFrame:
    """doc_id, text, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed of each whole text; a null text has no words."""
    flat = F.col("t_")
    for c in SPACES[1:]:
        flat = F.replace(flat, F.lit(c), F.lit(" "))
    rows = docs.select("doc_id", F.col("text"), F.coalesce("text", F.lit("")).alias("t_"))
    rows = rows.select("doc_id", "text", "t_", flat.alias("flat_"))
    rows = rows.select("doc_id", "text", "t_", F.array_remove(F.split("flat_", " "), "").alias("words_"), F.length(F.replace("flat_", F.lit(" "), F.lit(""))).cast("long").alias("word_chars"))
    words, n = F.col("words_"), F.size("words_")
    window = F.transform(F.sequence(F.lit(0), n - WINDOW), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(WINDOW)]))
    lines = F.filter(F.split("t_", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    rows = rows.select("doc_id", "text", "t_", "words_", "word_chars", n.cast("long").alias("n_words"), F.when(n >= WINDOW, window).otherwise(F.array().cast("array<long>")).alias("windows_"), lines.alias("lines_"))
    rows = rows.select(
        "doc_id", "text", "t_", "words_", "n_words", "word_chars",
        (F.length("t_") - F.length(_without(F.col("t_"), SYMBOLS))).cast("long").alias("n_symbols"),
        (F.size("lines_") - F.size(F.array_distinct("lines_"))).cast("long").alias("n_dup_lines"),
        F.size("lines_").cast("long").alias("n_lines"),
        _repeated_words(words, F.col("windows_")).alias("n_repeat_words"),
    )
    return rows.withColumn("base_failed", (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")))


def default_rules() -> list[Rule]:
    text, n = F.col("t_"), F.col("n_words")
    return [
        Rule("symbols", 10 * F.col("n_symbols") > n),
        Rule("duplicate lines", 20 * F.col("n_dup_lines") > 7 * F.col("n_lines")),
        Rule("word length", (2 * F.col("word_chars") < 5 * n) | (F.col("word_chars") > 12 * n)),
        Rule("few distinct words", 4 * F.size(F.array_distinct("words_")) < n),
        Rule("capitals", 5 * (F.length(text) - F.length(F.regexp_replace(text, r"\p{Lu}+", ""))) > 2 * F.length(text)),
        Rule("no letters", ~text.rlike(r"\p{L}")),
    ]


def measured_order(docs: DataFrame, rules: Sequence[Rule], sample_rows: int = SAMPLE_ROWS) -> list[Rule]:
    """The rules by rejections per second of cost, both from a random sample of about `sample_rows` documents of the whole table.

    The sample's features are written to the shared folder, in one partition. All selectivities come from one pass; a rule's
    cost is the least of `REPEATS` timed passes over what that of an empty pass is.
    """
    n = docs.count()
    if not n:
        return list(rules)
    sample = written(base_features(docs.sample(min(1.0, sample_rows / n), 17)).coalesce(1), "quality-sample")
    reject = lambda rule: F.coalesce(rule.rejects, F.lit(False))
    rejected = sample.agg(*[F.count_if(reject(rule)).alias(f"r{i}") for i, rule in enumerate(rules)]).first() if rules else ()

    def seconds(test: Column) -> float:
        best = float("inf")
        for _ in range(REPEATS):
            began = time.perf_counter()
            sample.agg(F.count_if(test)).first()
            best = min(best, time.perf_counter() - began)
        return best

    nothing = F.coalesce(F.col("n_words") + F.size("words_") + F.length("t_") < 0, F.lit(False))
    idle = seconds(nothing)
    found = [(r / max(seconds(reject(rule)) - idle, rule.least_cost_s), rule) for r, rule in zip(rejected, rules, strict=True)]
    return [rule for _, rule in sorted(found, key=lambda x: -x[0])]


def cascade(rules: Sequence[Rule]) -> Column:
    """True where no rule rejects; the branches of a CASE are tried in order and end at the first that holds."""
    verdict = None
    for rule in rules:
        reject = F.coalesce(rule.rejects, F.lit(False))
        verdict = F.when(reject, F.lit(False)) if verdict is None else verdict.when(reject, F.lit(False))
    return F.lit(True) if verdict is None else verdict.otherwise(F.lit(True))


def quality(docs: DataFrame, rules: Sequence[Rule] | None = None, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept of each document.

    A null text counts as empty and fails the base. Null doc_ids and repeated rows stay; an empty table gives an empty
    result. Columns other than doc_id and text are not looked at.
    """
    rows = base_features(docs.select("doc_id", "text"))
    ordered = measured_order(docs.select("doc_id", "text"), default_rules() if rules is None else rules, sample_rows)
    kept = F.when(F.col("base_failed"), F.lit(False)).otherwise(cascade(ordered))
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"))
