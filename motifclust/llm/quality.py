"""Quality rules: a learned decision list over native text statistics.

Statistics of a whole text are built-in column expressions. A bounded sample of
labelled documents gives their values to a sequential-covering learner: each
rule grows by the threshold that gains most, is pruned on rows it did not grow
on, and its covered rows leave before the next rule grows. The list becomes one
ordered ``CASE`` expression, so judging a document never leaves the JVM.

Defined results: a null or empty text has no words, fails the base rule and is
not kept; without usable labels (none, or one class only) the list is empty and
the base rule alone decides; repeated document rows are judged one by one; of
repeated label rows for a document the lowest quality counts. Extra columns do
not matter to the result and pass through ``keep_good`` untouched.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANK_CLASS

#: Labelled documents that the list is fitted on at most, taken in hash order of doc_id.
MAX_LABELLED = 20_000
MIN_WORDS = 50
REPEAT_PERCENT = 50
SYMBOLS = "#*$%&|<>"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
BLANKS = " \t\n\x0b\x0c\r"
#: Statistics a rule may test; all are ratios, so a rule means the same for short and long texts.
FEATURES = ("mean_word", "symbol_ratio", "capital_ratio", "exclaim_ratio", "digit_ratio", "dup_line_ratio", "repeat_ratio", "words_per_line", "stop_ratio")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Bind ``value`` to a lambda variable: evaluated once, whatever the optimizer collapses."""
    return F.transform(F.array(value), body)[0]


def words_column(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), BLANK_CLASS + "+"), lambda w: w != "")


def _without(text: Column, chars: str) -> Column:
    return F.translate(text, chars, "")


def repeated_words(words: Column) -> Column:
    """Word positions inside a 3-word window that occurs twice or more in ``words``."""

    def covered(w: Column) -> Column:
        hashes = F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))

        def doubles(s: Column) -> Column:
            same = lambda j, k: F.get(s, j)["h"].eqNullSafe(F.get(s, k)["h"])
            found = F.filter(F.sequence(F.lit(0), F.size(s) - 1), lambda j: same(j, j - 1) | same(j, j + 1))
            at = lambda j: F.get(s, j)["i"]
            return F.size(F.array_distinct(F.flatten(F.transform(found, lambda j: F.array(at(j), at(j) + 1, at(j) + 2)))))

        def unless_distinct(h: Column) -> Column:  # most texts repeat no window, and need no sort
            indexed = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
            return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(let(indexed, doubles))

        return F.when(F.size(w) < 3, F.lit(0)).otherwise(let(hashes, unless_distinct))

    return covered(words)


def statistics(text: Column) -> Column:
    """A struct of counts over one whole text."""
    whole = F.coalesce(text, F.lit(""))

    def counted(w: Column) -> Column:
        lines = F.filter(F.split(whole, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]"))
        line_counts = let(lines, lambda x: F.struct(F.size(x).alias("all"), F.size(F.array_distinct(x)).alias("once")))
        chars = F.length(whole)
        return F.struct(
            F.size(w).cast("long").alias("n_words"),
            F.length(_without(whole, BLANKS)).cast("long").alias("word_chars"),
            (chars - F.length(_without(whole, SYMBOLS))).cast("long").alias("n_symbols"),
            line_counts.alias("lines"),
            repeated_words(w).cast("long").alias("n_repeat_words"),
            (chars - F.length(_without(whole, CAPITALS))).cast("long").alias("n_capitals"),
            (chars - F.length(_without(whole, "!"))).cast("long").alias("n_exclaims"),
            (chars - F.length(_without(whole, "0123456789"))).cast("long").alias("n_digits"),
            F.size(F.filter(w, lambda x: F.length(x) <= 3)).cast("long").alias("n_short"),
        )

    return let(words_column(text), counted)


def with_statistics(docs: DataFrame, text_col: str = "text", into: str = "stats") -> DataFrame:
    return docs.withColumn(into, statistics(F.col(text_col)))


def features(stats: Column) -> dict[str, Column]:
    words = F.greatest(stats["n_words"], F.lit(1))
    chars = F.greatest(stats["word_chars"], F.lit(1))
    lines = F.greatest(stats["lines"]["all"], F.lit(1))
    return {
        "mean_word": stats["word_chars"] / words,
        "symbol_ratio": stats["n_symbols"] / words,
        "capital_ratio": stats["n_capitals"] / chars,
        "exclaim_ratio": stats["n_exclaims"] / words,
        "digit_ratio": stats["n_digits"] / chars,
        "dup_line_ratio": (stats["lines"]["all"] - stats["lines"]["once"]) / lines,
        "repeat_ratio": stats["n_repeat_words"] / words,
        "words_per_line": stats["n_words"] / lines,
        "stop_ratio": stats["n_short"] / words,
    }


@dataclass(frozen=True)
class Test:
    """``feature >= bound`` (or ``<=``)."""

    feature: str
    above: bool
    bound: float

    def rows(self, x: dict[str, np.ndarray]) -> np.ndarray:
        return x[self.feature] >= self.bound if self.above else x[self.feature] <= self.bound

    def column(self, values: dict[str, Column]) -> Column:
        return values[self.feature] >= self.bound if self.above else values[self.feature] <= self.bound


Rule = tuple[Test, ...]


def covers(rule: Rule, x: dict[str, np.ndarray], n: int) -> np.ndarray:
    out = np.ones(n, bool)
    for test in rule:
        out &= test.rows(x)
    return out


def _grow(x: dict[str, np.ndarray], bad: np.ndarray, bounds: dict[str, np.ndarray], most: int) -> Rule:
    rule: list[Test] = []
    inside = np.ones(len(bad), bool)
    while len(rule) < most:
        p0, n0 = bad[inside].sum(), (~bad)[inside].sum()
        if n0 == 0 or p0 == 0:
            break
        best, gain = None, 1e-9
        before = np.log2(p0 / (p0 + n0))
        for name, cuts in bounds.items():
            v, b = x[name][inside], bad[inside]
            order = np.argsort(v, kind="stable")
            v, b = v[order], np.concatenate([[0], np.cumsum(b[order])])
            for above in (True, False):
                k = np.searchsorted(v, cuts, "left" if above else "right")
                p = b[-1] - b[k] if above else b[k]
                total = len(v) - k if above else k
                with np.errstate(divide="ignore", invalid="ignore"):
                    g = np.where(p > 0, p * (np.log2(p / np.maximum(total, 1)) - before), 0.0)
                j = int(np.argmax(g))
                if g[j] > gain:
                    best, gain = Test(name, above, float(cuts[j])), float(g[j])
        if best is None:
            break
        rule = [t for t in rule if (t.feature, t.above) != (best.feature, best.above)] + [best]
        inside &= best.rows(x)
    return tuple(rule)


def _worth(rule: Rule, x: dict[str, np.ndarray], bad: np.ndarray) -> float:
    hit = covers(rule, x, len(bad))
    p, n = bad[hit].sum(), (~bad)[hit].sum()
    return (p - n) / (p + n) if p + n else -1.0


def fit_rules(
    x: dict[str, np.ndarray], bad: np.ndarray, *, most_rules: int = 16, most_tests: int = 3, least_precision: float = 0.95, least_share: float = 0.002
) -> list[Rule]:
    """Sequential covering: rules that describe the rows marked ``bad``."""
    n = len(bad)
    if n == 0 or bad.all() or not bad.any():
        return []
    growing = np.arange(n) % 3 != 2  # rows come in hash order, so this split is as good as a random one
    left = np.ones(n, bool)
    bounds = {k: np.unique(np.round(np.quantile(v, np.linspace(0.005, 0.995, 100)), 4)) for k, v in x.items()}
    rules: list[Rule] = []
    while len(rules) < most_rules:
        g, c = left & growing, left & ~growing
        if bad[g].sum() < max(3, least_share * n):
            break
        rule = _grow({k: v[g] for k, v in x.items()}, bad[g], bounds, most_tests)
        if not rule:
            break
        held = {k: v[c] for k, v in x.items()}
        rule = max((rule[:k] for k in range(len(rule), 0, -1)), key=lambda r: _worth(r, held, bad[c]))
        hit = left & covers(rule, x, n)
        checked = hit & ~growing
        # of few rows set aside one may be a miss by chance
        if bad[hit].mean() < least_precision or (~bad[checked]).sum() > max(1, (1 - least_precision) * checked.sum()):
            break
        rules.append(rule)
        left &= ~hit
    return rules


def learn_rules(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_labelled: int = MAX_LABELLED) -> list[Rule]:
    """Rules for documents labelled 0, from at most ``max_labelled`` labelled documents."""
    chosen = (
        labels.filter(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1))
        .groupBy(F.col(id_col).alias("id"))
        .agg(F.min(label_col).alias("good"))
        .orderBy(F.xxhash64("id"), "id")
        .limit(max_labelled)
    )
    text = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    # the labelled side is bounded by max_labelled rows of two numbers, whatever the corpus
    joined = text.join(F.broadcast(chosen), "id").select("id", "good", statistics(F.col("text")).alias("s"))
    f = features(F.col("s"))
    found = joined.select("id", "good", F.col("s.n_words").alias("n_words"), *(f[k].cast("double").alias(k) for k in FEATURES))
    # too short texts are left out here: as a filter of the plan that would be judged before the join, on every document
    rows = [r for r in found.orderBy(F.xxhash64("id"), "id").limit(max_labelled).collect() if r["n_words"] >= MIN_WORDS]
    x = {k: np.array([r[k] for r in rows], float) for k in FEATURES}
    return fit_rules(x, np.array([r["good"] == 0 for r in rows], bool))


def verdict(stats: Column, rules: Sequence[Rule]) -> Column:
    """The ordered conditional expression: false at the first rule that fits, else true."""
    values = features(stats)
    out = F.when(F.lit(False), F.lit(False))
    for rule in rules:
        both = rule[0].column(values)
        for test in rule[1:]:
            both = both & test.column(values)
        out = out.when(both, F.lit(False))
    return out.otherwise(F.lit(True))


def describe(rules: Sequence[Rule]) -> list[str]:
    return [" and ".join(f"{t.feature} {'>=' if t.above else '<='} {t.bound:g}" for t in r) for r in rules]


def base_failed(stats: Column) -> Column:
    return (stats["n_words"] < MIN_WORDS) | (100 * stats["n_repeat_words"] > REPEAT_PERCENT * stats["n_words"])


def judge(docs: DataFrame, rules: Sequence[Rule], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    s = F.col("s")
    rows = docs.select(F.col(id_col).alias("doc_id"), statistics(F.col(text_col)).alias("s"))
    return rows.select(
        "doc_id",
        s["n_words"].alias("n_words"),
        s["word_chars"].alias("word_chars"),
        s["n_symbols"].alias("n_symbols"),
        (s["lines"]["all"] - s["lines"]["once"]).cast("long").alias("n_dup_lines"),
        s["n_repeat_words"].alias("n_repeat_words"),
        base_failed(s).alias("base_failed"),
        (~base_failed(s) & verdict(s, rules)).alias("kept"),
    )


def keep_good(docs: DataFrame, rules: Sequence[Rule], *, text_col: str = "text") -> DataFrame:
    """The documents, all columns, that neither the base rule nor the list rejects."""
    s = statistics(F.col(text_col))
    return docs.filter(let(s, lambda x: ~base_failed(x) & verdict(x, rules)))
