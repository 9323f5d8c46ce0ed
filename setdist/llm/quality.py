"""Quality by a sparse rule ensemble: paths of boosted shallow trees over text statistics become
conjunctive rules, a lasso logistic fit keeps few of them, and those are compiled into a Spark
column expression."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setdist.llm.common import held_out

#: Labelled training rows at most: those whose doc_id has the smallest hashes.
SAMPLE_ROWS = 20_000
TREES, DEPTH, BINS, LEAST_LEAF = 40, 3, 32, 10
LASSO, STEPS = 2e-3, 600
THRESHOLD = 0.3


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def statistics(text: Column) -> Column:
    """A struct of statistics of the whole text, doubles all. An empty text has zeros."""
    blank = "[ \\t\\r\\n\\x0B\\f]+"

    def of(p: Column) -> Column:
        chars, words, lines = F.greatest(F.length(text), F.lit(1)).cast("double"), p["words"], p["lines"]
        n = F.greatest(F.size(words), F.lit(1)).cast("double")
        of_signs = lambda signs: (F.length(p["signs"]) - F.length(F.translate(p["signs"], signs, ""))) / chars
        values = {
            "log_chars": F.log1p(F.length(text).cast("double")),
            "log_words": F.log1p(F.size(words).cast("double")),
            "word_length": F.length(text) / n,
            "distinct_words": F.size(F.array_distinct(words)) / n,
            "distinct_lines": F.size(F.array_distinct(lines)) / F.greatest(F.size(lines), F.lit(1)).cast("double"),
            "line_length": F.length(text) / F.greatest(F.size(lines), F.lit(1)).cast("double"),
            "upper": F.length(p["capitals"]) / chars,
            "digits": of_signs("0123456789"),
            "marks": of_signs(".,;:?"),
            "shouts": of_signs("!"),
            "symbols": of_signs("#$%&*@^~_=<>{}[]\\/+"),
            "bars": of_signs("|"),
            "hyphens": of_signs("-\"'()"),
            "stops": of_signs(".") * chars / n,
        }
        return F.struct(*[v.cast("double").alias(k) for k, v in values.items()])

    words = F.filter(F.split(text, blank, -1), lambda w: w != "")
    lines = F.filter(F.split(text, "\n", -1), lambda x: x != "")
    # two passes over the text leave the few characters that are counted; letters and blanks are most of it
    signs = F.regexp_replace(text, "[a-zA-Z \\n\\t\\r\\u00C0-\\u024F]+", "")
    capitals = F.regexp_replace(text, "[^A-ZÀÂÄÇÈÉÊËÌÍÎÏÑÒÓÔÖÙÚÛÜ]+", "")
    return _let(F.struct(words.alias("words"), lines.alias("lines"), signs.alias("signs"), capitals.alias("capitals")), of)


NAMES = ("log_chars", "log_words", "word_length", "distinct_words", "distinct_lines", "line_length", "upper", "digits", "marks", "shouts", "symbols", "bars", "hyphens", "stops")


@dataclass(frozen=True)
class Rule:
    """A conjunction of (statistic, is at most, bound) terms."""

    terms: tuple[tuple[int, bool, float], ...]

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = np.ones(len(x), bool)
        for j, low, bound in self.terms:
            out &= (x[:, j] <= bound) if low else (x[:, j] > bound)
        return out

    def column(self, stats: Column) -> Column:
        out = F.lit(True)
        for j, low, bound in self.terms:
            out = out & ((stats[NAMES[j]] <= bound) if low else (stats[NAMES[j]] > bound))
        return out


def _grow(x, codes, edges, grad, hess, rows, depth, terms, out) -> None:
    """Best splits by gain over binned statistics; every node below the root is a rule."""
    if terms:
        out.append((Rule(tuple(terms)), rows, grad[rows].sum() / (hess[rows].sum() + 1.0)))
    if depth == 0 or len(rows) < 2 * LEAST_LEAF:
        return
    g, h, best = grad[rows].sum(), hess[rows].sum(), (1e-6, None)
    for j in range(x.shape[1]):
        if len(edges[j]) == 0:
            continue
        size = len(edges[j]) + 1
        gs, hs, ns = (np.bincount(codes[rows, j], w, size).cumsum()[:-1] for w in (grad[rows], hess[rows], None))
        fits = (ns >= LEAST_LEAF) & (len(rows) - ns >= LEAST_LEAF)
        gain = np.where(fits, gs**2 / (hs + 1) + (g - gs) ** 2 / (h - hs + 1) - g**2 / (h + 1), -1)
        k = int(np.argmax(gain))
        if gain[k] > best[0]:
            best = (gain[k], (j, k))
    if best[1] is None:
        return
    j, k = best[1]
    low = codes[rows, j] <= k
    for side, part in ((True, rows[low]), (False, rows[~low])):
        _grow(x, codes, edges, grad, hess, part, depth - 1, [*terms, (j, side, float(edges[j][k]))], out)


def tree_rules(x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH) -> list[Rule]:
    """The distinct paths of `trees` trees, each fitted to what those before it leave over."""
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) for j in range(x.shape[1])]
    codes = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)
    score, rules, pick = np.zeros(len(y)), {}, np.random.default_rng(17)
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        rows = np.flatnonzero(pick.random(len(y)) < 0.7)
        found: list = []
        _grow(x, codes, edges, y - p, p * (1 - p), rows, depth, [], found)
        for rule, _, step in found:
            rules.setdefault(rule)
            if len(rule.terms) == depth:
                score[rule.holds(x)] += 0.3 * step
    return list(rules)


def lasso(z: np.ndarray, y: np.ndarray, penalty: float = LASSO, steps: int = STEPS) -> tuple[np.ndarray, float]:
    """Weights and intercept of a logistic fit with an absolute penalty, by accelerated proximal steps."""
    n, k = z.shape
    w, b = np.zeros(k), float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    v, c, t = w.copy(), b, 1.0
    top = max(1e-9, np.linalg.norm(z, 2) ** 2 / n) if k else 1.0
    rate = 4 / (top + 1)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-(z @ v + c)))
        new = v - rate * (z.T @ (p - y) / n)
        new = np.sign(new) * np.maximum(np.abs(new) - rate * penalty, 0)
        bias, t2 = c - rate * float((p - y).mean()), (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = new + (t - 1) / t2 * (new - w), bias + (t - 1) / t2 * (bias - b)
        w, b, t = new, bias, t2
    return w, b


class RuleEnsemble:
    """Rules with weights that aren't zero, and an intercept."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        if len(y) == 0 or y.min() == y.max():
            self.rules, self.weights, self.bias = [], [], 0.0 if len(y) == 0 else float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
            return
        rules = tree_rules(x, y)
        z = np.stack([r.holds(x) for r in rules], axis=1).astype(float) if rules else np.zeros((len(y), 0))
        w, self.bias = lasso(z, y)
        kept = [i for i in range(len(rules)) if abs(w[i]) > 1e-4]
        self.rules, self.weights = [rules[i] for i in kept], [float(w[i]) for i in kept]

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.bias)
        for rule, w in zip(self.rules, self.weights, strict=True):
            total += w * rule.holds(x)
        return 1 / (1 + np.exp(-total))

    def column(self, stats: Column) -> Column:
        total = F.lit(self.bias)
        for rule, w in zip(self.rules, self.weights, strict=True):
            total = total + F.when(rule.column(stats), w).otherwise(0.0)
        return 1 / (1 + F.exp(-total))


def _whole(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))


def learn(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> RuleEnsemble:
    """Fits on `rows` labelled documents at most (a documented bound), none of them held out: those
    whose crc32(doc_id as text) mod 5 is 0 are never learned from. Null labels are left out."""
    marked = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("double").alias("y")).filter("doc_id is not null and y is not null")
    chosen = marked.filter(~held_out(F.col("doc_id"))).orderBy(F.xxhash64("doc_id", F.lit(23)), "doc_id", "y").limit(rows)
    stats = _whole(docs).join(F.broadcast(chosen), "doc_id").select("doc_id", "y", F.xxhash64("text").alias("t"), statistics(F.col("text")).alias("s"))
    # rows that repeat an id multiply in the join; the order makes the same ones stay each time
    got = stats.select("doc_id", "y", "t", "s.*").orderBy(F.xxhash64("doc_id", F.lit(23)), "doc_id", "y", "t").limit(rows).toPandas().sort_values(["doc_id", "y", "t"]) if rows else None
    if got is None or not len(got):
        return RuleEnsemble(np.zeros((0, len(NAMES))), np.zeros(0))
    return RuleEnsemble(got[list(NAMES)].to_numpy(float), got["y"].to_numpy(float))


def scored(docs: DataFrame, model: RuleEnsemble) -> DataFrame:
    """Per row: doc_id, held_out, score (0 to 1, higher: label 1 likelier), predicted (1 if the score
    is THRESHOLD or more). Null texts count as empty and are scored too; repeated rows each. Only the
    text is looked at. Nothing is shuffled, and no Python runs on the executors."""
    s = _whole(docs).select("doc_id", statistics(F.col("text")).alias("s"))
    out = s.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), _let(F.col("s"), model.column).alias("score"))
    return out.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))
