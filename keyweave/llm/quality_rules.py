"""Quality rules as a learned decision list, in DataFrame expressions only.

Document statistics are built-in expressions. A bounded sample of labelled rows is
summarised to the driver, where sequential covering grows threshold conjunctions on
two thirds of it, prunes them on the last third, and stops when a rule is no longer
precise. The list comes back as one ordered ``CASE WHEN`` over the statistics.

Defined results: null text counts as empty; empty text has zero words and fails the
base rule; repeated rows are judged each by itself; no labels, or labels of one class,
give an empty list, which keeps what the base rule keeps; further columns are untouched, but for
``_stat`` and ``_kept``, which are the result's.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keyweave.llm._shared import text_of, words_of

SYMBOLS = "#*$%&|<>"
BASE_COLUMNS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
#: Ratios on which rules may test, beside the five counts.
RATIOS = ["chars_per_word", "symbols_per_word", "dup_lines_per_line", "repeat_share", "digit_share", "upper_share", "stop_share"]
#: Labelled rows used at most to learn the list.
MAX_TRAINING_ROWS = 20_000
WINDOW = 5
#: Frequent function words of the four languages.
FUNCTION_WORDS = ["the", "of", "and", "to", "in", "is", "der", "die", "und", "das", "le", "la", "de", "et", "les", "que", "el", "los", "en", "un"]


def _repeat_words(words: Column, n_words: Column) -> Column:
    """Words covered by five-word windows that occur at least twice in the text.

    Window hashes are sorted with their places only where a distinct count shows a repeat,
    so the cost stays n log n in the words of one text.
    """
    hashed = F.transform(words, lambda w: F.xxhash64(w))

    def windows(h: Column) -> Column:
        return F.transform(
            F.slice(h, 1, F.greatest(F.size(h) - (WINDOW - 1), F.lit(0))),
            lambda w, i: F.xxhash64(w, *[F.get(h, i + j) for j in range(1, WINDOW)]),
        )

    def covered(h: Column) -> Column:
        placed = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        twice = F.transform(
            F.array(placed),
            lambda s: F.sort_array(
                F.filter(
                    F.transform(s, lambda x, i: F.when((F.get(s, i - 1)["h"] == x["h"]) | (F.get(s, i + 1)["h"] == x["h"]), x["i"])),
                    lambda x: x.isNotNull(),
                )
            ),
        )
        return F.aggregate(
            F.flatten(F.transform(twice, lambda p: F.transform(p, lambda x, i: F.least(F.lit(WINDOW), F.get(p, i + 1) - x)))),
            F.lit(0),
            lambda a, x: a + x,
        )

    # a one-element array binds each intermediate to a lambda variable, so it is computed once
    counted = F.transform(
        F.transform(F.array(hashed), windows),
        lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(covered(h)),
    )
    return F.when(n_words < WINDOW, F.lit(0)).otherwise(counted[0])


def statistics_of(text: Column) -> Column:
    """A struct of the five counts and the ratios of one text, as one expression: no column is added on the way."""

    def counted(body: Column, words: Column) -> Column:
        n = F.size(words)
        lines = F.filter(F.split(body, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
        counts = {
            "n_words": n,
            "word_chars": F.length(F.translate(body, " \t\n\x0b\f\r", "")),
            "n_symbols": F.length(body) - F.length(F.translate(body, SYMBOLS, "")),
            "lines": F.size(lines),
            "n_dup_lines": F.size(lines) - F.size(F.array_distinct(lines)),
            "n_repeat_words": _repeat_words(words, n),
            "digits": F.length(body) - F.length(F.translate(body, "0123456789", "")),
            "upper": F.length(body) - F.length(F.translate(body, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "")),
            "stops": F.size(F.filter(words, lambda w: w.isin(FUNCTION_WORDS))),
        }
        return F.struct(*[v.cast("long").alias(k) for k, v in counts.items()])

    def rated(c: Column) -> Column:
        per_word, per_char = F.greatest(c["n_words"], F.lit(1)), F.greatest(c["word_chars"], F.lit(1))
        ratios = {
            "chars_per_word": c["word_chars"] / per_word,
            "symbols_per_word": c["n_symbols"] / per_word,
            "dup_lines_per_line": c["n_dup_lines"] / F.greatest(c["lines"], F.lit(1)),
            "repeat_share": c["n_repeat_words"] / per_word,
            "digit_share": c["digits"] / per_char,
            "upper_share": c["upper"] / per_char,
            "stop_share": c["stops"] / per_word,
        }
        return F.struct(*[c[k].alias(k) for k in BASE_COLUMNS], *[v.alias(k) for k, v in ratios.items()])

    # a one-element array binds each intermediate to a lambda variable, so it is computed once
    split = F.transform(F.array(text), lambda b: F.struct(b.alias("b"), words_of(b).alias("w")))
    return F.transform(F.transform(split, lambda x: counted(x["b"], x["w"])), rated)[0]


def with_statistics(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` plus a struct column ``_stat`` of the five counts and the ratios."""
    return docs.withColumn("_stat", statistics_of(text_of(text)))


@dataclass
class Rule:
    """All tests hold -> the text is rejected. A test is (statistic, '<=' or '>=', threshold)."""

    tests: list[tuple[str, str, float]] = field(default_factory=list)

    def mask(self, x: dict[str, np.ndarray]) -> np.ndarray:
        out = np.ones(len(next(iter(x.values()))), bool)
        for name, op, cut in self.tests:
            out &= x[name] <= cut if op == "<=" else x[name] >= cut
        return out

    def column(self, stat: str = "_stat") -> Column:
        out = F.lit(True)
        for name, op, cut in self.tests:
            c = F.col(stat)[name].cast("double")
            out = out & (c <= F.lit(float(cut)) if op == "<=" else c >= F.lit(float(cut)))
        return out


def _grow(x: dict[str, np.ndarray], bad: np.ndarray, max_tests: int) -> Rule:
    rule, inside = Rule(), np.ones(len(bad), bool)
    while len(rule.tests) < max_tests and bad[inside].any() and not bad[inside].all():
        p0, n0 = bad[inside].sum(), (~bad[inside]).sum()
        base, best = np.log2(p0 / (p0 + n0)), (1e-9, None)
        for name in sorted(x):
            v = x[name][inside]
            order = np.argsort(v, kind="stable")
            v, b = v[order], bad[inside][order]
            edge = np.flatnonzero(v[1:] > v[:-1])
            if not len(edge):
                continue
            p, k = np.cumsum(b)[edge].astype(float), edge + 1.0
            for op, pos, total, cut in (("<=", p, k, v[edge]), (">=", p0 - p, len(v) - k, v[edge + 1])):
                gain = np.where(pos > 0, pos * (np.log2(np.maximum(pos, 1e-9) / total) - base), 0)
                at = int(np.argmax(gain))
                if gain[at] > best[0]:
                    near = v[edge[at]] if op == ">=" else v[edge[at] + 1]
                    best = (gain[at], (name, op, float((cut[at] + near) / 2)))
        if best[1] is None:
            break
        rule.tests.append(best[1])
        inside = rule.mask(x)
    return rule


def _prune(rule: Rule, x: dict[str, np.ndarray], bad: np.ndarray) -> Rule:
    def worth(r: Rule) -> float:
        m = r.mask(x)
        return (bad[m].sum() - 2 * (~bad[m]).sum()) / max(1, m.sum())

    best = rule
    for k in range(len(rule.tests) - 1, 0, -1):
        shorter = Rule(rule.tests[:k])
        if worth(shorter) > worth(best):
            best = shorter
    return best


def learn_rules(x: dict[str, np.ndarray], bad: np.ndarray, *, max_rules: int = 12, max_tests: int = 4, min_precision: float = 0.9, min_cover: int = 3) -> list[Rule]:
    """Ordered reject rules by sequential covering. Rows are split 2:1 by position for growing and pruning."""
    rules: list[Rule] = []
    left = np.ones(len(bad), bool)
    fold = np.arange(len(bad)) % 3 == 2
    for _ in range(max_rules):
        g, p = left & ~fold, left & fold
        if not bad[g].any():
            break
        rule = _prune(_grow({k: v[g] for k, v in x.items()}, bad[g], max_tests), {k: v[p] for k, v in x.items()}, bad[p])
        hit = rule.mask(x) & left
        if not rule.tests or hit.sum() < min_cover or bad[hit].mean() < min_precision or (hit & p).any() and bad[hit & p].mean() < min_precision:
            break
        rules.append(rule)
        left &= ~hit
    return rules


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> list[Rule]:
    """Rules from at most ``max_rows`` labelled rows, the first by hash of doc_id; rows without a label are left out."""
    sample = (
        labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("quality").alias("_quality"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    )
    # ids may repeat in the documents: of each labelled id one row, so the bound holds whatever the documents are
    first = F.min_by(F.struct("text"), F.xxhash64("text"))
    picked = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").groupBy("doc_id", "_quality").agg(first.alias("_t")).select("doc_id", "_quality", F.col("_t.text").alias("text"))
    rows = with_statistics(picked).select("doc_id", "_quality", "_stat.*").collect()
    rows.sort(key=lambda r: (hash((r["doc_id"] * 2654435761) % 2**32), r["doc_id"]))
    if not rows:
        return []
    names = BASE_COLUMNS + RATIOS
    x = {k: np.array([r[k] for r in rows], float) for k in names}
    return learn_rules(x, np.array([r["_quality"] == 0 for r in rows]))


def base_failed(stat: str = "_stat") -> Column:
    s = F.col(stat)
    return (s["n_words"] < 10) | (F.lit(100) * s["n_repeat_words"] > F.lit(20) * s["n_words"])


def verdict(rules: list[Rule], stat: str = "_stat") -> Column:
    """The decision list as ordered conditions: base rule first, then the learned rules, then keep."""
    out = F.when(base_failed(stat), F.lit(False))
    for rule in rules:
        out = out.when(rule.column(stat), F.lit(False))
    return out.otherwise(F.lit(True))


def judge(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAINING_ROWS) -> DataFrame:
    """``docs`` plus ``_stat`` and boolean ``_kept``."""
    rules = train(docs, labels, max_rows)
    return with_statistics(docs).withColumn("_kept", verdict(rules))
