"""Quality rules: text statistics and a learned decision list, in DataFrame functions only.

Statistics come from each text alone: no shuffle, whatever key is hot. Words in repeated 8-word windows: texts whose window hashes (64 bits) are all
distinct, nearly all of them, are done with one hash-set pass; the others sort their hashes with places, and count from neighbours.

The decision list rejects documents. It is learned by sequential covering: a rule grows by the threshold condition of most information gain
until it covers no accepted document, is pruned from its end on statistics that growing did not see, and stays if it is precise there; the
documents it covers go, and the next rule is grown. Learning sees labelled statistics only: counts of labelled documents per combination
of feature bins. They come from a bounded sample of labelled rows (SAMPLE_ROWS, in the order of a hash of doc_id), so at most that many
rows reach the driver. The list becomes an ordered CASE expression.

Defined results: null text has no words; texts of one endless word or of millions of words are ordinary; no labels: the list is empty and
only the base rule decides; repeated rows give repeated results; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm.common import staged, table, whole_text

#: Labelled rows that the list is learned from, at most.
SAMPLE_ROWS = 20_000
BINS = 24
MAX_RULES = 12
MAX_CONDITIONS = 3
LEAST_PRECISION = 0.9
LEAST_COVER = 5
WINDOW_WORDS = 8
#: White space that parts words, the symbols counted, and the base rule.
SPACES = " \t\n\x0b\x0c\r"
SPACE_CLASS = "[\\x20\\x09-\\x0D]+"
SYMBOL_CLASS = "[#*$%&|<>]+"
LEAST_WORDS = 20
MOST_REPEATED_PERCENT = 30
FEATURES = ("n_words", "mean_word_chars", "symbols_per_word", "dup_line_share", "repeat_share", "upper_share", "distinct_share", "words_per_line")


def bound(value: Column, use: Callable[[Column], Column]) -> Column:
    """use(value), with value evaluated once: inside nested lambdas a plain column may be inlined and evaluated for every element."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _repeat_words(words: Column) -> Column:
    """Words that some 8-word window covers which the text holds twice or more."""
    starts = F.when(F.size(words) >= WINDOW_WORDS, F.sequence(F.lit(1), F.size(words) - (WINDOW_WORDS - 1))).otherwise(F.array().cast("array<int>"))
    windows = F.transform(starts, lambda i: F.xxhash64(F.slice(words, i, WINDOW_WORDS)))

    def covered(at: Column) -> Column:
        step = F.transform(at, lambda x, i: F.least(F.lit(WINDOW_WORDS), F.coalesce(F.get(at, i + 1) - x, F.lit(WINDOW_WORDS))).cast("long"))
        return F.aggregate(step, F.lit(0).cast("long"), lambda total, x: total + x)

    def places(ranked: Column) -> Column:
        same = lambda w, i: F.coalesce(F.get(ranked, i)["h"] == w["h"], F.lit(False))
        return F.array_sort(F.transform(F.filter(ranked, lambda w, i: same(w, i - 1) | same(w, i + 1)), lambda w: w["i"]))

    def count(hashes: Column) -> Column:
        ranked = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(hashes)) < F.size(hashes), bound(bound(ranked, places), covered)).otherwise(F.lit(0).cast("long"))

    return bound(windows, count)


def with_statistics(docs: DataFrame) -> DataFrame:
    """_given (all columns of `docs`), then n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed and the features f_*.

    The row number `_barrier` keeps filters on these columns above this computation, which they would otherwise repeat.
    """
    given = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("_given")
    text = F.col("_text")
    trimmed = F.btrim(text, F.lit(SPACES))
    words = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE_CLASS))
    lines = F.filter(F.split(text, "\n"), lambda line: F.btrim(line, F.lit(SPACES)) != "")
    of_words = lambda w: F.struct(
        F.size(w).cast("long").alias("n"), F.char_length(F.array_join(w, "")).cast("long").alias("chars"), F.size(F.array_distinct(w)).cast("long").alias("distinct"), _repeat_words(w).alias("repeats")
    )
    of_lines = lambda v: F.struct(F.size(v).cast("long").alias("n"), (F.size(v) - F.size(F.array_distinct(v))).cast("long").alias("again"))
    less = lambda pattern: (F.char_length(text) - F.char_length(F.regexp_replace(text, pattern, ""))).cast("long")
    rows = docs.select(given, whole_text().alias("_text"))
    rows = rows.select("_given", bound(words, of_words).alias("_w"), bound(lines, of_lines).alias("_l"), less(SYMBOL_CLASS).alias("n_symbols"), less("[A-Z]+").alias("n_upper"), F.monotonically_increasing_id().alias("_barrier"))
    rows = rows.select(
        "_given", "_barrier", F.col("_w.n").alias("n_words"), F.col("_w.chars").alias("word_chars"), "n_symbols", F.col("_l.again").alias("n_dup_lines"), F.col("_w.repeats").alias("n_repeat_words"),
        "n_upper", F.col("_l.n").alias("n_lines"), F.col("_w.distinct").alias("n_distinct"),
    )
    per = lambda a, b: F.round(F.col(a) / F.greatest(F.col(b), F.lit(1)), 6)
    share = {
        "n_words": F.col("n_words").cast("double"), "mean_word_chars": per("word_chars", "n_words"), "symbols_per_word": per("n_symbols", "n_words"), "dup_line_share": per("n_dup_lines", "n_lines"),
        "repeat_share": per("n_repeat_words", "n_words"), "upper_share": per("n_upper", "word_chars"), "distinct_share": per("n_distinct", "n_words"), "words_per_line": per("n_words", "n_lines"),
    }
    failed = (F.col("n_words") < LEAST_WORDS) | (F.col("n_repeat_words") * 100 > F.col("n_words") * MOST_REPEATED_PERCENT)
    return rows.select("_given", "_barrier", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), *(v.alias(f"f_{k}") for k, v in share.items()))


@dataclass(frozen=True)
class Condition:
    """feature <= threshold, or above it."""

    feature: str
    at_most: bool
    threshold: float
    bin: int

    def column(self) -> Column:
        value = F.col(f"f_{self.feature}")
        return value <= F.lit(self.threshold) if self.at_most else value > F.lit(self.threshold)

    def covers(self, bins: dict[str, int]) -> bool:
        return (bins[self.feature] <= self.bin) == self.at_most

    def __str__(self) -> str:
        return f"{self.feature} {'<=' if self.at_most else '>'} {self.threshold:g}"


@dataclass(frozen=True)
class Cell:
    """Labelled documents of one combination of feature bins."""

    bins: dict[str, int]
    grows: bool
    bad: int
    good: int


def _counts(cells: Iterable[Cell]) -> tuple[int, int]:
    bad = good = 0
    for c in cells:
        bad, good = bad + c.bad, good + c.good
    return bad, good


def grow(cells: list[Cell], candidates: list[Condition]) -> list[Condition]:
    """Conditions of greatest information gain, one after another, until no accepted document is covered."""
    rule: list[Condition] = []
    covered = cells
    while len(rule) < MAX_CONDITIONS:
        bad, good = _counts(covered)
        if not bad or not good:
            break
        best, chosen = 1e-9, None
        totals: dict[tuple[str, int], list[int]] = {}
        for c in covered:
            for f, b in c.bins.items():
                t = totals.setdefault((f, b), [0, 0])
                t[0] += c.bad
                t[1] += c.good
        for f in FEATURES:
            below = [0, 0]
            for k in (k for k in candidates if k.feature == f and k.at_most):
                below = [sum(v[i] for (g, b), v in totals.items() if g == f and b <= k.bin) for i in (0, 1)]
                for at_most, (p, n) in ((True, below), (False, [bad - below[0], good - below[1]])):
                    if p:
                        gain = p * (math.log2(p / (p + n)) - math.log2(bad / (bad + good)))
                        if gain > best:
                            best, chosen = gain, Condition(f, at_most, k.threshold, k.bin)
        if chosen is None:
            break
        rule.append(chosen)
        covered = [c for c in covered if chosen.covers(c.bins)]
    return rule


def prune(rule: list[Condition], cells: list[Cell]) -> tuple[list[Condition], float, int]:
    """The beginning of the rule that is best on unseen statistics, its precision there, and how many it rejects there."""
    best: tuple = (-2.0, [], 0.0, 0)
    covered = cells
    for length, condition in enumerate(rule, 1):
        covered = [c for c in covered if condition.covers(c.bins)]
        bad, good = _counts(covered)
        worth = (bad - good) / (bad + good) if bad + good else -1.0
        if worth > best[0]:
            best = (worth, rule[:length], bad / (bad + good) if bad + good else 0.0, bad)
    return best[1], best[2], best[3]


def cover(cells: list[Cell], thresholds: dict[str, list[float]]) -> list[list[Condition]]:
    """The decision list: rules in order, each a conjunction."""
    candidates = [Condition(f, True, t, b) for f, ts in thresholds.items() for b, t in enumerate(ts)]
    rules: list[list[Condition]] = []
    left = cells
    while len(rules) < MAX_RULES:
        rule = grow([c for c in left if c.grows], candidates)
        if not rule:
            break
        rule, precision, rejected = prune(rule, [c for c in left if not c.grows])
        if not rule or precision < LEAST_PRECISION or rejected < LEAST_COVER:
            break
        rules.append(rule)
        left = [c for c in left if not all(k.covers(c.bins) for k in rule)]
    return rules


def labelled_sample(docs: DataFrame, labels: DataFrame, most: int = SAMPLE_ROWS) -> DataFrame:
    """Documents of at most `most` labelled rows, with column `label`."""
    chosen = labels.where("quality is not null and doc_id is not null").select(F.col("doc_id").alias("_labelled"), F.col("quality").cast("int").alias("label"))
    chosen = chosen.orderBy(F.xxhash64("_labelled"), "_labelled", "label").limit(most)
    # `most` rows: a bound of the parameter
    return docs.join(F.broadcast(chosen), docs.doc_id == chosen._labelled).drop("_labelled")


def learn(docs: DataFrame, labels: DataFrame, most: int = SAMPLE_ROWS) -> list[list[Condition]]:
    sample = labelled_sample(docs.select("doc_id", "text"), labels, most)
    rows = staged(with_statistics(sample).select(F.col("_given.doc_id").alias("doc_id"), F.col("_given.label").alias("label"), "base_failed", *(f"f_{f}" for f in FEATURES))).where(~F.col("base_failed"))
    shares = [i / BINS for i in range(1, BINS)]
    found = rows.agg(*(F.percentile(f"f_{f}", shares).alias(f) for f in FEATURES)).first()
    thresholds = {f: sorted(set(found[f] or [])) for f in FEATURES}
    bins = {f: sum(((F.col(f"f_{f}") > F.lit(t)).cast("int") for t in ts), F.lit(0)) for f, ts in thresholds.items()}
    grows = F.pmod(F.xxhash64("doc_id", F.lit("grow")), F.lit(3)) > 0
    cells = rows.groupBy(*(b.alias(f) for f, b in bins.items()), grows.alias("grows")).agg(F.count_if(F.col("label") == 0).alias("bad"), F.count_if(F.col("label") != 0).alias("good"))
    gathered = [Cell({f: r[f] for f in FEATURES}, r["grows"], r["bad"], r["good"]) for r in cells.collect()]  # as many as sample rows, at most
    gathered.sort(key=lambda c: (*c.bins.values(), c.grows))
    return cover(gathered, thresholds)


def verdict(rules: list[list[Condition]]) -> Column:
    """True where no rule rejects: an ordered CASE expression."""
    column = None
    for rule in rules:
        holds = rule[0].column()
        for condition in rule[1:]:
            holds = holds & condition.column()
        column = F.when(holds, F.lit(False)) if column is None else column.when(holds, F.lit(False))
    return F.lit(True) if column is None else column.otherwise(F.lit(True))


def apply_rules(docs: DataFrame, rules: list[list[Condition]]) -> DataFrame:
    rows = with_statistics(docs)
    return rows.withColumn("kept", ~F.col("base_failed") & verdict(rules))


def kept_documents(docs: DataFrame, rules: list[list[Condition]]) -> DataFrame:
    """The documents that stay, with their own columns."""
    return apply_rules(docs, rules).where("kept and _barrier >= 0").select("_given.*")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rules = learn(docs, table(spark, sf_dir, "labels"))
    rows = apply_rules(docs.select("doc_id", "text"), rules)
    return rows.select(F.col("_given.doc_id").cast("long").alias("doc_id"), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
