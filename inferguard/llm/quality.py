"""Quality rules as a short-circuit cascade, in DataFrame functions only.

Each rule is a column that is true where a document is rejected. On a bounded sample every
rule's time a row and its rejection rate among what the base rules let pass are measured: the
sample is repeated until a rule's own work outweighs the job around it, and the time of the same
job without a rule is taken off. Rules then run in falling order of rejections per
second inside one CASE, so a document that an early rule rejects never pays for a later one.
The order changes cost only: a document stays exactly when no rule rejects it.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, set_aside, stored

SPACES = r"[\x20\x09-\x0D]+"
SYMBOLS = r"[#*$%&|<>]"


@dataclass(frozen=True)
class Rule:
    name: str
    rejects: Column


@dataclass(frozen=True)
class Measured:
    rule: Rule
    micros: float  # a row
    selectivity: float

    @property
    def worth(self) -> float:
        return self.selectivity / max(self.micros, 0.01)


def with_counters(docs: DataFrame, text_col: str = "text", window: int = 8) -> DataFrame:
    """``docs`` plus q_text and n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words.

    Null text has no words, lines or symbols. Repeated windows are found by 64-bit hashes of
    hashes inside one row's arrays: nothing is exploded or shuffled.
    """
    n = F.col("n_words")
    df = docs.withColumn("q_text", F.coalesce(F.col(text_col).cast("string"), F.lit("")))
    df = df.withColumn("q_words", F.array_remove(F.split("q_text", SPACES), ""))
    df = df.withColumn("q_lines", F.filter(F.split("q_text", "\n"), lambda x: x.rlike(WORD)))
    df = df.withColumns({
        "n_words": F.size("q_words").cast("long"),
        "word_chars": F.length(F.array_join("q_words", "")).cast("long"),
        "n_symbols": F.regexp_count("q_text", F.lit(SYMBOLS)).cast("long"),
        "n_lines": F.size("q_lines").cast("long"),
        "n_dup_lines": (F.size("q_lines") - F.size(F.array_distinct("q_lines"))).cast("long"),
        "q_hash": F.transform("q_words", lambda w: F.xxhash64(w)),
    })
    df = df.withColumn("q_win", F.when(n >= window, F.transform(F.sequence(F.lit(0), (n - window).cast("int")), lambda i: F.xxhash64(*[F.get("q_hash", i + k) for k in range(window)]))))
    df = df.withColumn("q_sorted", F.when(F.size(F.array_distinct("q_win")) < F.size("q_win"), F.sort_array(F.transform("q_win", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    twin = lambda x, i: (x["h"] == F.get("q_sorted", i - 1)["h"]) | (x["h"] == F.get("q_sorted", i + 1)["h"])
    df = df.withColumn("q_at", F.sort_array(F.transform(F.filter("q_sorted", lambda x, i: F.coalesce(twin(x, i), F.lit(False))), lambda x: x["i"])))
    step = F.transform("q_at", lambda p, i: F.least(F.lit(window), F.coalesce(F.get("q_at", i + 1) - p, F.lit(window))).cast("long"))
    df = df.withColumn("n_repeat_words", F.coalesce(F.aggregate(step, F.lit(0).cast("long"), lambda a, x: a + x), F.lit(0).cast("long")))
    return df.drop("q_hash", "q_win", "q_sorted", "q_at")


def base_failed() -> Column:
    return (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))


def standard_rules() -> list[Rule]:
    """Rules beside the base ones, over the columns of ``with_counters``."""
    letters, capitals = F.regexp_count("q_text", F.lit(r"\p{L}")), F.regexp_count("q_text", F.lit(r"\p{Lu}"))
    return [
        Rule("symbols", 10 * F.col("n_symbols") > F.col("n_words")),
        Rule("word_length", (F.col("word_chars") < 2 * F.col("n_words")) | (F.col("word_chars") > 14 * F.col("n_words"))),
        Rule("duplicate_lines", 10 * F.col("n_dup_lines") > 3 * F.col("n_lines")),
        Rule("few_letters", 10 * letters < 6 * F.col("word_chars")),
        Rule("capitals", 2 * capitals > letters),
    ]


def measure(docs: DataFrame, rules: list[Rule], sample_rows: int = 1_000, text_col: str = "text", times: int = 5) -> list[Measured]:
    """Rules with microseconds a row and rejection rate on about ``sample_rows`` random rows, best first.

    No rows, or none that the base rules let pass: the given order. The sample only decides the
    order, never a verdict.
    """
    total = docs.count()
    if not total:
        return [Measured(r, 0.0, 0.0) for r in rules]
    sample = stored(with_counters(docs.select(text_col).sample(min(1.0, sample_rows / total), seed=7), text_col), "quality-sample")
    left = sample.where(~base_failed())
    # The number of the repeat is part of each evaluation, so that none is done once for all of them.
    again = left.withColumn("q_again", F.explode(F.array_repeat(F.lit(""), times))).withColumn("q_text", F.concat("q_text", "q_again"))

    def timed(rejects: Column) -> tuple[float, float, int]:
        began = time.perf_counter()
        share, rows = again.agg(F.avg(F.coalesce(rejects, F.lit(False)).cast("int")), F.count("q_text")).first()
        return time.perf_counter() - began, share or 0.0, rows

    timed(F.lit(False))  # compiles and reads
    empty, _, rows = min(timed(F.lit(False)) for _ in range(2))
    if not rows:
        return [Measured(r, 0.0, 0.0) for r in rules]
    found = []
    for rule in rules:
        timed(rule.rejects)
        seconds, share, _ = timed(rule.rejects)
        found.append(Measured(rule, max(0.0, seconds - empty) * 1e6 / rows, share))
    return sorted(found, key=lambda m: -m.worth)


def verdict(order: list[Rule]) -> Column:
    """Name of the first rule of ``order`` that rejects, null if none does; stops at the first."""
    out = F.lit(None).cast("string")
    for rule in reversed(order):
        out = F.when(rule.rejects, F.lit(rule.name)).otherwise(out)
    return out


def quality_cascade(docs: DataFrame, text_col: str = "text", rules: list[Rule] | None = None) -> DataFrame:
    """``docs`` with the counters, base_failed and kept.

    kept is never null: null and empty texts fail the base rules. Extra columns pass through;
    columns named like a counter are replaced. Ids are not read, so rows that repeat one, or have
    none, are judged by their own text. No rows: no rows.
    """
    rules = standard_rules() if rules is None else rules
    order = [m.rule for m in measure(docs, rules, text_col=text_col)]
    counted = with_counters(docs.drop("kept"), text_col).withColumn("base_failed", base_failed())
    kept = F.when(F.col("base_failed"), False).otherwise(verdict(order).isNull())
    # A generator of one row: a filter on ``kept`` stays above it. Pushed below, it would repeat every counter's
    # expression inside the lambdas that use it.
    return counted.select("*", F.explode(F.array(kept)).alias("kept")).drop("q_text", "q_words", "q_lines")


#: Columns that ``quality_cascade`` adds or replaces.
ADDED = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "q_text", "q_words", "q_lines", "q_hash", "q_win", "q_sorted", "q_at")


def passing(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that no rule rejects, with its own columns, whatever they are called."""
    safe, back = set_aside(docs, ADDED, (text_col,))
    return back(quality_cascade(safe, text_col).where("kept"))
