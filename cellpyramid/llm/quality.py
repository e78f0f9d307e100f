"""Quality rules with risk-controlled thresholds, in DataFrame functions only.

Each rule is a measure of a text with a fixed ladder of cutoffs, from mild to strict. On labelled documents, each cutoff is
tested within each stratum (language) against "it rejects more than ``risk`` of the good documents"; its p-value is the exact
binomial probability of so few rejections at that rate. A ladder is tested in sequence, at one level for all its cutoffs,
until a cutoff fails; ladders share ``error`` as in Holm's procedure: one that passes to its end hands its level on to the
others (``certified``). Of the cutoffs that pass, the one that rejects most bad documents is used. With probability
1 - ``error``, no rule of any stratum then rejects more than ``risk`` of its good documents. Languages with too few good
labels to pass any test are pooled into one stratum before anything is tested.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import durable, table

BLANK = r"[\x20\x09-\x0D]"
WINDOW = 5
OTHER = "\x00other"


@dataclass(frozen=True)
class Rule:
    name: str
    high: bool  #: a document fails above the cutoff, else below it
    ladder: tuple[float, ...]  #: from the mildest cutoff to the strictest


RULES = (
    Rule("symbols_per_word", True, (2.0, 1.5, 1.0, 0.75, 0.5, 0.3, 0.2, 0.1)),
    Rule("repeated_words", True, (0.19, 0.18, 0.17, 0.16, 0.15, 0.14, 0.12, 0.1)),
    Rule("duplicate_lines", True, (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2)),
    Rule("mean_word", True, (30.0, 20.0, 16.0, 13.0, 11.0, 10.0, 9.0, 8.0)),
    Rule("mean_word", False, (1.0, 1.5, 2.0, 2.5, 2.75, 3.0, 3.25, 3.5)),
    Rule("cut_words", True, (0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2)),
)


@dataclass(frozen=True)
class Settings:
    risk: float = 0.02  #: share of a stratum's good documents that one rule may reject
    error: float = 0.05  #: chance that any rule of any stratum rejects more
    strata: int = 64  #: languages that may be strata of their own; rarer ones share one


def let(value: Column, use) -> Column:
    """``use(value)`` with ``value`` computed once for each row."""
    return F.element_at(F.transform(F.array(value), use), 1)


def repeated_window_words(words: Column) -> Column:
    """Words inside 5-word windows that occur twice or more, each word once. Windows are compared by 64-bit hash."""

    def of_windows(windows: Column) -> Column:
        return F.when(F.size(F.array_distinct(windows)) == F.size(windows), F.lit(0)).otherwise(
            let(F.sort_array(F.transform(windows, lambda x, i: F.struct(x.alias("x"), i.alias("i")))), covered)
        )

    def covered(ordered: Column) -> Column:
        same = lambda a, b: F.get(ordered, a)["x"] == F.get(ordered, b)["x"]
        again = F.filter(ordered, lambda _, k: (k > 0) & same(F.greatest(k - 1, F.lit(0)), k) | F.coalesce(same(k + 1, k), F.lit(False)))
        starts = F.sort_array(F.transform(again, lambda w: w["i"]))
        return let(starts, lambda s: F.aggregate(
            F.transform(s, lambda at, k: F.least(F.lit(WINDOW), F.coalesce(F.get(s, k + 1) - at, F.lit(WINDOW)))), F.lit(0), lambda a, n: a + n
        ))

    def of_hashes(h: Column) -> Column:
        starts = F.sequence(F.lit(0), F.size(h) - WINDOW)
        return let(F.transform(starts, lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(WINDOW)])), of_windows)

    few = F.size(words) <= WINDOW
    return F.when(few, F.lit(0)).otherwise(let(F.transform(words, lambda w: F.xxhash64(w)), of_hashes)).cast("long")


def features(docs: DataFrame) -> DataFrame:
    """Counts of each row of ``docs(doc_id, lang, text)``; a null text has no words."""
    words = F.array_remove(F.split(F.col("text"), BLANK + "+", -1), "")
    lines = F.filter(F.split(F.col("text"), "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang"), F.coalesce("text", F.lit("")).alias("text"))
    return text.select(
        "doc_id",
        "lang",
        F.char_length(F.regexp_replace("text", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        let(lines, lambda x: F.struct(F.size(x).cast("long").alias("all"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("again"))).alias("lines"),
        let(words, lambda w: F.struct(
            F.size(w).cast("long").alias("n"),
            F.char_length(F.array_join(w, "")).cast("long").alias("chars"),
            F.size(F.filter(w, lambda x: x.startswith("...") | x.endswith("...") | x.endswith("…"))).cast("long").alias("cut"),
            repeated_window_words(w).alias("repeated"),
        )).alias("words"),
    ).select(
        "doc_id", "lang", F.col("words.n").alias("n_words"), F.col("words.chars").alias("word_chars"), "n_symbols",
        F.col("lines.again").alias("n_dup_lines"), F.col("words.repeated").alias("n_repeat_words"), F.col("lines.all").alias("n_lines"),
        F.col("words.cut").alias("n_cut_words"),
    )


def measures() -> dict[str, Column]:
    per = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)
    return {
        "symbols_per_word": per("n_symbols", "n_words"),
        "repeated_words": per("n_repeat_words", "n_words"),
        "duplicate_lines": per("n_dup_lines", "n_lines"),
        "mean_word": per("word_chars", "n_words"),
        "cut_words": per("n_cut_words", "n_words"),
    }


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def _fails(rule: Rule, cutoff: float | Column) -> Column:
    return measures()[rule.name] > cutoff if rule.high else measures()[rule.name] < cutoff


def binomial_tail(k: Column, n: Column, p: float) -> Column:
    """P(X <= k) of a binomial, exactly: the sum of its terms, each from log-factorials (terms below exp(-700) left out)."""
    small = F.array(*[F.lit(math.lgamma(i + 1)) for i in range(32)])

    def log_factorial(x: Column) -> Column:
        y = F.greatest(x, F.lit(1)).cast("double")
        series = y * F.ln(y) - y + 0.5 * F.ln(2 * math.pi * y) + 1 / (12 * y) - 1 / (360 * y * y * y) + 1 / (1260 * F.pow(y, 5))
        return F.when(x < 32, F.get(small, F.least(x, F.lit(31)).cast("int"))).otherwise(series)

    def term(i: Column) -> Column:
        log = log_factorial(n) - log_factorial(i) - log_factorial(n - i) + i * math.log(p) + (n - i) * math.log1p(-p)
        return F.exp(log)

    low = F.greatest(F.lit(0), F.floor(k - 40 * F.sqrt(n * p + 1.0) - 700)).cast("long")
    return F.aggregate(F.sequence(low, k.cast("long")), F.lit(0.0), lambda a, i: a + term(i))


class Chosen(list):
    """``(stratum, rule number, cutoff)`` of the rules that pass; ``tested``: the languages that were strata of their own."""

    def __init__(self, rules: list[tuple[str, int, float]], tested: list[str]):
        super().__init__(rules)
        self.tested = tested


def own_strata(good: dict[str, int], settings: Settings) -> list[str]:
    """Languages that are tested by themselves: as many of the largest as could pass a test with no good document rejected
    at the level that a ladder has at the start. Only the numbers of good labels decide."""
    ranked = sorted((k for k in good if k != OTHER), key=lambda k: (-good[k], k))[: settings.strata]
    for size in range(len(ranked), 0, -1):
        if (1 - settings.risk) ** good[ranked[size - 1]] <= settings.error / (len(RULES) * (size + 1)):
            return ranked[:size]
    return []


def certified(ladders: dict[tuple, list[float]], error: float) -> dict[tuple, int]:
    """How many cutoffs of each ladder of p-values pass, from the mildest on.

    Every ladder is tested in sequence at ``error`` over the number of ladders that have not passed whole; when one has,
    the others go on at their larger share. The chance that any true null hypothesis is rejected is at most ``error``.
    """
    passed = dict.fromkeys(ladders, 0)
    while True:
        left = [k for k, p in ladders.items() if passed[k] < len(p)]
        level, before = error / max(1, len(left)), sum(passed.values())
        for k in left:
            while passed[k] < len(ladders[k]) and ladders[k][passed[k]] <= level:
                passed[k] += 1
        if sum(passed.values()) == before:
            return passed


def thresholds(counts: DataFrame, labels: DataFrame, settings: Settings = Settings()) -> Chosen:
    """The rules that pass, at most strata + 1 times the rules of them, and the strata they were tested in.

    ``labels(doc_id, quality)``: a document labelled more than once counts as good only if all its labels say 1.
    Documents that the base rules reject are no part of it. Null labels and unknown ids are passed over.
    """
    good = labels.where("quality is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("quality"))
    steps = F.array(*[
        F.struct(F.lit(k).alias("rule"), reduce(lambda a, b: a + b, [_fails(r, c).cast("int") for c in r.ladder]).alias("passed"))
        for k, r in enumerate(RULES)
    ])
    seen = (
        counts.where(~base_failed()).select("doc_id", F.coalesce("lang", F.lit(OTHER)).alias("lang"), steps.alias("steps")).join(good, "doc_id")
        .groupBy("lang", "quality", "steps").agg(F.count("*").alias("n"))
    )
    seen = durable(seen)
    most_good = seen.where("quality = 1").groupBy("lang").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "lang").limit(settings.strata + 1)
    langs = own_strata({r["lang"]: r["n"] for r in most_good.collect()}, settings)
    stratum = F.when(F.col("lang").isin(langs), F.col("lang")).otherwise(OTHER) if langs else F.lit(OTHER)
    # 'passed' counts the cutoffs, mildest first, that reject the document
    cells = seen.select(stratum.alias("stratum"), "quality", "n", F.explode("steps").alias("s")).groupBy("stratum", F.col("s.rule").alias("rule"), F.col("s.passed").alias("passed")).agg(
        F.sum(F.when(F.col("quality") == 1, F.col("n")).otherwise(0)).alias("good"), F.sum(F.when(F.col("quality") == 1, 0).otherwise(F.col("n"))).alias("bad")
    )
    most = max(len(r.ladder) for r in RULES)
    tests = cells.select("stratum", "rule", "passed", "good", "bad", F.explode(F.sequence(F.lit(1), F.lit(most))).alias("step"))
    tests = tests.groupBy("stratum", "rule", "step").agg(
        F.sum("good").alias("n"), F.sum(F.when(F.col("passed") >= F.col("step"), F.col("good")).otherwise(0)).alias("k"),
        F.sum(F.when(F.col("passed") >= F.col("step"), F.col("bad")).otherwise(0)).alias("caught"),
    )
    p = F.when((F.col("n") > 0) & (F.col("k") <= F.col("n") * settings.risk), binomial_tail(F.col("k"), F.col("n"), settings.risk)).otherwise(1.0)
    rows = tests.withColumn("p", p).orderBy("stratum", "rule", "step").collect()  # one for each cutoff, rule and stratum
    ladders: dict[tuple, list] = {}
    for r in rows:
        if r["step"] <= len(RULES[r["rule"]].ladder):
            ladders.setdefault((r["stratum"], r["rule"]), []).append(r)
    chosen = []
    for (name, rule), steps_passed in certified({k: [r["p"] for r in v] for k, v in ladders.items()}, settings.error).items():
        best = max(ladders[name, rule][:steps_passed], key=lambda r: (r["caught"], -r["step"]), default=None)
        if best and best["caught"]:
            chosen.append((name, rule, RULES[rule].ladder[best["step"] - 1]))
    return Chosen(chosen, langs)


def verdict(chosen: Chosen, settings: Settings = Settings()) -> Column:
    """Whether no rule of the document's stratum rejects it; a language tested on its own that has no rule is kept whole."""
    langs = sorted({*chosen.tested} - {OTHER})
    stratum = F.coalesce("lang", F.lit(OTHER))
    stratum = F.when(stratum.isin(langs), stratum).otherwise(OTHER) if langs else F.lit(OTHER)
    fired = F.lit(False)
    for s, k, cutoff in chosen:
        fired = fired | (stratum == s) & _fails(RULES[k], cutoff)
    return ~fired


def judge(docs: DataFrame, labels: DataFrame, settings: Settings = Settings()) -> DataFrame:
    """Counts, base_failed and kept for each row of ``docs(doc_id, lang, text)``.

    A null text counts as one without words and fails the base rules; a null language is in the pooled stratum, as are
    languages with few labels or none; repeated rows come back repeated; without labels only the base rules decide.
    Extra columns are ignored.
    """
    counts = durable(features(docs))
    chosen = thresholds(counts, labels, settings)
    return counts.withColumn("base_failed", base_failed()).withColumn("kept", ~F.col("base_failed") & verdict(chosen, settings))


def query(spark, sf_dir: str) -> DataFrame:
    """Counts and verdict of every document."""
    found = judge(table(spark, sf_dir, "documents", "doc_id", "lang", "text"), table(spark, sf_dir, "labels", "doc_id", "quality"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
