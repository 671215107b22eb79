"""Quality classifier: a sparse ensemble of conjunctive rules over text statistics.

Small boosted trees propose rules (the path to each of their nodes), a lasso
logistic regression keeps few of them, and those are compiled into one Spark
column, so that scoring is a narrow projection without Python.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from idlink.llm.common import fold, texts
from idlink.llm.labelled import sample

#: Rows to learn from at most, trees and their depth, rules that the lasso may keep.
SAMPLE, TREES, DEPTH, MOST_RULES = 16_000, 40, 3, 40
BINS = 32
#: (name of the right side's comparison, threshold): one condition of a rule.
Rule = tuple[tuple[str, str, float], ...]


def statistics(text: Column) -> dict[str, Column]:
    """Measures of a whole text; those of a null or empty text are those of no characters."""
    text = F.coalesce(text, F.lit(""))
    words, lines = F.filter(F.split(text, "\\s+"), lambda w: w != ""), F.split(text, "\n")
    chars, n_words = F.greatest(F.char_length(text), F.lit(1)), F.greatest(F.size(words), F.lit(1))
    count = lambda pattern: F.regexp_count(text, F.lit(pattern))
    marks = "[!-/:-@\\[-`{-~]"
    return {
        "log_words": F.log1p(F.size(words).cast("double")),
        "word_length": F.char_length(text) / n_words,
        "upper": count("[A-Z]") / chars,
        "digits": count("[0-9]") / chars,
        "marks": count(marks) / n_words,
        "odd_marks": count("[!#-&*+/<-@\\[-`{-~]") / n_words,
        "mark_runs": count(f"{marks}{marks}+") / n_words,
        "lone_marks": count(f"\\s{marks}+(?=\\s)") / n_words,
        "distinct_words": F.size(F.array_distinct(words)) / n_words,
        "repeated_words": F.size(F.filter(F.arrays_zip(F.slice(words, 2, F.greatest(F.size(words), F.lit(1))).alias("a"), words.alias("b")), lambda p: p["a"] == p["b"])) / n_words,
        "distinct_lines": F.size(F.array_distinct(lines)) / F.size(lines),
        "line_words": n_words / F.size(lines),
    }


def _split(codes: np.ndarray, rows: np.ndarray, residual: np.ndarray, weight: np.ndarray, least: int) -> tuple[float, int, int]:
    """The best gain, with its feature and bin, of parting `rows`."""
    best, r, w = (1e-6, -1, -1), residual[rows], weight[rows]
    total_r, total_w = r.sum(), w.sum() + 1e-9
    for f in range(codes.shape[1]):
        c = codes[rows, f]
        left_n = np.bincount(c, minlength=BINS).cumsum()[:-1]
        left_r = np.bincount(c, r, BINS).cumsum()[:-1]
        left_w = np.bincount(c, w, BINS).cumsum()[:-1] + 1e-9
        gain = left_r**2 / left_w + (total_r - left_r) ** 2 / np.maximum(total_w - left_w, 1e-9) - total_r**2 / total_w
        gain[(left_n < least) | (len(rows) - left_n < least)] = 0
        if gain.max() > best[0]:
            best = (float(gain.max()), f, int(gain.argmax()))
    return best


def grown_rules(x: np.ndarray, y: np.ndarray, names: list[str], trees: int = TREES, depth: int = DEPTH, rate: float = 0.3) -> list[Rule]:
    """The conjunctions along the paths of boosted trees, each once."""
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, BINS + 1)[1:-1])) for f in range(x.shape[1])]
    codes = np.stack([np.searchsorted(e, x[:, f], "left") for f, e in enumerate(edges)], 1)
    rules: dict[Rule, None] = {}
    score = np.full(len(y), np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    least = max(3, len(y) // 400)

    def grow(rows: np.ndarray, rule: Rule, left: int) -> None:
        found = _split(codes, rows, residual, weight, least) if left else (0, -1, -1)
        if found[1] < 0 or found[2] >= len(edges[found[1]]):
            score[rows] += rate * residual[rows].sum() / (weight[rows].sum() + 1)
            return
        _, f, b = found
        for sign, side in (("<=", codes[rows, f] <= b), (">", codes[rows, f] > b)):
            longer = (*rule, (names[f], sign, float(edges[f][b])))
            rules[longer] = None
            grow(rows[side], longer, left - 1)

    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        residual, weight = y - p, p * (1 - p)
        grow(np.arange(len(y)), (), depth)
    return list(rules)


def held(rules: list[Rule], x: np.ndarray, names: list[str]) -> np.ndarray:
    at = {n: i for i, n in enumerate(names)}
    out = np.ones((len(x), len(rules)), np.float32)
    for j, rule in enumerate(rules):
        for name, sign, cut in rule:
            column = x[:, at[name]]
            out[:, j] *= column <= cut if sign == "<=" else column > cut
    return out


def lasso(z: np.ndarray, y: np.ndarray, penalty: float, steps: int = 400) -> tuple[float, np.ndarray]:
    """Logistic weights under an absolute penalty by accelerated proximal steps; the intercept is free."""
    mean = z.mean(0)
    z = z - mean
    n, k = z.shape
    step = 4 / (1 + float(np.linalg.eigvalsh(z.T @ z / n)[-1])) if k else 1.0
    w, v, b, c, t = np.zeros(k), np.zeros(k), 0.0, 0.0, 1.0
    for _ in range(steps):
        error = 1 / (1 + np.exp(-(z @ v + c))) - y
        moved = v - step * (z.T @ error / n)
        new_w, new_b = np.sign(moved) * np.maximum(np.abs(moved) - step * penalty, 0), c - step * error.mean()
        new_t = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = new_w + (t - 1) / new_t * (new_w - w), new_b + (t - 1) / new_t * (new_b - b)
        w, b, t = new_w, new_b, new_t
    return b - float(mean @ w), w


def fit(x: np.ndarray, y: np.ndarray, names: list[str], most_rules: int = MOST_RULES) -> tuple[float, list[tuple[float, Rule]]]:
    """Intercept and weighted rules; without both classes no rule, and the share of label 1 alone (half if unlabelled)."""
    share = (y.sum() + 0.5) / (len(y) + 1)
    if len(np.unique(y)) < 2:
        return float(np.log(share / (1 - share))), []
    rules = grown_rules(x, y.astype(float), names)
    z = held(rules, x, names)
    _, first = np.unique(z, axis=1, return_index=True)
    rules = [rules[i] for i in sorted(first)]
    z = z[:, sorted(first)].astype(float)
    for penalty in (0.0005, 0.001, 0.002, 0.004, 0.008, 0.016):
        b, w = lasso(z, y, penalty)
        if (np.abs(w) > 1e-6).sum() <= most_rules:
            break
    kept = np.flatnonzero(np.abs(w) > 1e-6)
    b, w = lasso(z[:, kept], y, 1e-5)  # the kept rules' weights without the penalty's shrinkage
    return b, [(float(a), rules[i]) for a, i in zip(w, kept, strict=True) if abs(a) > 1e-6]


def compiled(intercept: float, rules: list[tuple[float, Rule]]) -> Column:
    """The ensemble as a column over the statistics' columns."""
    total = F.lit(float(intercept))
    for weight, rule in rules:
        held = F.lit(True)
        for name, sign, cut in rule:
            held = held & (F.col(name) <= cut if sign == "<=" else F.col(name) > cut)
        total = total + F.when(held, F.lit(weight)).otherwise(F.lit(0.0))
    return 1 / (1 + F.exp(-total))


def learned(docs: DataFrame, labels: DataFrame, most: int = SAMPLE, parts: int = 3, held_out: int = 1) -> tuple[float, list[tuple[float, Rule]]]:
    """The ensemble of `most` labelled rows at most, outside the held-out fold."""
    measures = statistics(F.col("text"))
    names = list(measures)
    rows = sample(docs, labels, "quality", parts, held_out, most).select("y", *(m.cast("double").alias(k) for k, m in measures.items())).collect()
    x = np.array([[r[n] for n in names] for r in rows], float).reshape(len(rows), len(names))
    return fit(x, np.array([r["y"] for r in rows], float), names)


def scored(docs: DataFrame, labels: DataFrame, most: int = SAMPLE) -> DataFrame:
    """doc_id, held_out, score and predicted of every document, by its text alone.

    A null text counts as empty and is scored by the statistics of no
    characters; equal texts score alike; a null id is never held out; without
    labels the score is 0.5.  Other columns are ignored.
    """
    score = compiled(*learned(docs, labels, most))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *(m.cast("double").alias(k) for k, m in statistics(F.col("text").cast("string")).items()))
    return rows.select("doc_id", (fold(F.col("doc_id"), 3) == 1).alias("held_out"), score.alias("score")).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def accepted(docs: DataFrame, ensemble: tuple[float, list[tuple[float, Rule]]], least: float = 0.5) -> DataFrame:
    """The rows of `docs`, with all their columns, whose text scores `least` or more."""
    row, measures = F.struct(*docs.columns).alias("row"), statistics(F.col("text").cast("string"))
    rows = docs.select(row, *(m.cast("double").alias(k) for k, m in measures.items()))
    return rows.where(compiled(*ensemble) >= least).select("row.*")
