"""A sparse rule ensemble: tree paths over text statistics, lasso logistic weights, Spark columns.

Trees are grown on a bounded sample of labelled rows; every path from a root is a conjunctive rule. An
L1-penalised logistic fit keeps a few rules, which become one Column, so scoring never leaves the JVM.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semgraph.llm.common import held_out, narrow, words_column

FEATURES = ["n_words", "word_length", "symbols", "upper", "marks", "digits", "pipes", "distinct_words", "distinct_lines", "stops"]


def statistics(docs: DataFrame) -> DataFrame:
    """The features of each text; further columns are kept. Empty and null texts have zeros."""
    text = F.coalesce("text", F.lit(""))
    kept = [c for c in docs.columns if c != "text"]
    less = lambda p: F.length(text) - F.length(F.regexp_replace(text, p, ""))
    raw = docs.select(*kept, F.length(text).alias("chars"), words_column(text).alias("w"), F.split(text, "\n").alias("l"), less("[#*$%&<>]+").alias("sym"), less("[A-Z]+").alias("up"), less("[!?]+").alias("mk"), less("[0-9]+").alias("dg"), less(r"\|+").alias("pp"), less("[.]+").alias("st"))
    raw = raw.select("*", F.size("w").alias("n"), F.size(F.array_distinct("w")).alias("nd"), F.size("l").alias("nl"), F.size(F.array_distinct("l")).alias("nld"))
    n, chars = F.greatest("n", F.lit(1)), F.greatest("chars", F.lit(1))
    made = [F.col("n"), (F.col("chars") - F.col("n")) / n, F.col("sym") / n, F.col("up") / chars, F.col("mk") / n, F.col("dg") / chars, F.col("pp") / n, F.col("nd") / n, F.col("nld") / F.greatest("nl", F.lit(1)), F.col("st") / n]
    return raw.select(*kept, *(c.cast("double").alias(f) for c, f in zip(made, FEATURES)))


Rule = tuple[tuple[int, bool, float], ...]  # (feature, above, threshold) conditions


def _fires(rule: Rule, x: np.ndarray) -> np.ndarray:
    return np.logical_and.reduce([(x[:, f] > t) == above for f, above, t in rule])


def tree_rules(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int = 3, cuts: int = 12) -> list[Rule]:
    """Grow one tree on a resample with random features at each split; return the paths to all its nodes."""
    rules: list[Rule] = []

    def grow(rows: np.ndarray, path: Rule, left: int) -> None:
        if path:
            rules.append(path)
        if not left or len(rows) < 20 or y[rows].min() == y[rows].max():
            return
        best = None
        for f in rng.choice(x.shape[1], max(2, x.shape[1] // 3), replace=False):
            for t in np.unique(np.quantile(x[rows, f], np.linspace(0.04, 0.96, cuts)).round(4)):
                high = x[rows, f] > t
                k = int(high.sum())
                if min(k, len(rows) - k) < 5:
                    continue
                gini = sum(m * p * (1 - p) for m, p in ((k, y[rows][high].mean()), (len(rows) - k, y[rows][~high].mean())))
                if best is None or gini < best[0]:
                    best = (gini, int(f), float(t), high)
        if best:
            _, f, t, high = best
            grow(rows[high], (*path, (f, True, t)), left - 1)
            grow(rows[~high], (*path, (f, False, t)), left - 1)

    grow(rng.integers(0, len(x), len(x)), (), depth)
    return rules


def lasso_logistic(z: np.ndarray, y: np.ndarray, penalty: float, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Accelerated proximal gradient; the intercept is free of penalty."""
    n, m = z.shape
    w, b, v, c, t = np.zeros(m), 0.0, np.zeros(m), 0.0, 1.0
    step = 4 * n / (np.linalg.norm(z[: min(n, 2000)], 2) ** 2 * n / min(n, 2000) + n)
    for _ in range(rounds):
        g = 1 / (1 + np.exp(-(z @ v + c))) - y
        new = v - step * (z.T @ g) / n
        new = np.sign(new) * np.maximum(np.abs(new) - step * penalty, 0)
        new_b = c - step * g.mean()
        s = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = new + (t - 1) / s * (new - w), new_b + (t - 1) / s * (new_b - b)
        w, b, t = new, new_b, s
    return w, b


@dataclass
class RuleEnsemble:
    rules: list[Rule]
    weights: list[float]
    intercept: float

    def score(self) -> Column:
        """The probability of label 1, over the columns of statistics()."""
        total = F.lit(self.intercept)
        for rule, w in zip(self.rules, self.weights):
            fires = reduce(lambda a, b: a & b, [F.col(FEATURES[f]) > t if above else F.col(FEATURES[f]) <= t for f, above, t in rule])
            total = total + F.when(fires, F.lit(w)).otherwise(F.lit(0.0))
        return 1 / (1 + F.exp(-total))

    def describe(self) -> list[tuple[str, float]]:
        return [(" and ".join(f"{FEATURES[f]} {'>' if above else '<='} {t:g}" for f, above, t in r), w) for r, w in zip(self.rules, self.weights)]


def fit_rules(docs: DataFrame, labels: DataFrame, *, sample: int = 8000, trees: int = 30, penalty: float = 0.002, seed: int = 7, label: str = "quality", text: str = "text", doc_id: str = "doc_id") -> RuleEnsemble:
    """Learn from at most about `sample` labelled rows outside the held-out fold (the bound of what is collected).

    Null labels and null ids teach nothing; a document with several labels teaches each. Without both labels
    the ensemble is its intercept.
    """
    marked = labels.select(labels[doc_id].cast("long").alias("doc_id"), labels[label].cast("double").alias("y")).filter("doc_id is not null and y is not null").filter(~held_out(F.col("doc_id")))
    n = marked.count()
    share = int(min(1.0, sample / max(n, 1)) * 1_000_000)
    pick = lambda df: df.filter(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share)
    rows = statistics(pick(narrow(docs, text, doc_id)).join(pick(marked), "doc_id")).select("doc_id", "y", *FEATURES).collect()
    if not rows:
        return RuleEnsemble([], [], 0.0)
    data = np.array(sorted(tuple(r) for r in rows))
    y, x = (data[:, 1] > 0).astype(float), data[:, 2:]
    prior = float(np.log((y.sum() + 1) / (len(y) - y.sum() + 1)))
    if y.min() == y.max():
        return RuleEnsemble([], [], prior)
    rng = np.random.default_rng(seed)
    found = dict.fromkeys(r for _ in range(trees) for r in tree_rules(x, y, rng))
    fired: dict[bytes, Rule] = {}
    for r in found:
        fired.setdefault(np.packbits(_fires(r, x)).tobytes(), r)
    rules = list(fired.values())
    if not rules:
        return RuleEnsemble([], [], prior)
    w, b = lasso_logistic(np.column_stack([_fires(r, x) for r in rules]).astype(float), y, penalty)
    used = np.flatnonzero(np.abs(w) > 1e-3)
    return RuleEnsemble([rules[i] for i in used], [float(w[i]) for i in used], float(b))


def score_quality(docs: DataFrame, model: RuleEnsemble, *, threshold: float = 0.3, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, held_out, score and predicted (1 if score >= threshold) of each row, empty texts included."""
    stats = statistics(narrow(docs, text, doc_id))
    return stats.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), model.score().alias("score")).withColumn("predicted", F.when(F.col("score") >= threshold, 1).otherwise(0))
