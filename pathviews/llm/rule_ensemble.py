"""Quality classifier: a sparse ensemble of rules over text statistics.

Shallow trees are boosted on subsamples of the labelled statistics; every path from a root becomes a
conjunctive rule; a lasso-penalised logistic regression keeps few of them; the kept rules are compiled
into one Spark expression, so scoring is a single pass of built-in functions.

Edge cases: null texts count as empty and are scored; rows without a label, and labels of documents
that are absent, are ignored in learning; with no labels the score is 0.5, with one class it is that
class's share with one of each class added; repeated rows are scored alike; extra columns are kept
untouched by ``score`` and never read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import statistics as st
from .common import one_text, shielded, table

#: Labelled rows that a fit takes at most: those with the smallest hash of doc_id.
MAX_FIT_ROWS = 20_000
FEATURES = (
    "log_words", "word_length", "symbols", "exclaims", "stops", "capitals", "digits", "fresh_words",
    "line_words", "repeated_lines",
)


@dataclass(frozen=True)
class Rule:
    """A conjunction of (feature, is_above, threshold)."""

    terms: tuple[tuple[int, bool, float], ...]

    def holds(self, x: np.ndarray) -> np.ndarray:
        out = np.ones(len(x), dtype=bool)
        for feature, above, at in self.terms:
            out &= (x[:, feature] > at) == above
        return out

    def column(self, features: list[Column]) -> Column:
        out = F.lit(True)
        for feature, above, at in self.terms:
            out = out & ((features[feature] > at) if above else (features[feature] <= at))
        return out


@dataclass(frozen=True)
class RuleEnsemble:
    intercept: float
    rules: tuple[tuple[Rule, float], ...]

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.intercept)
        for rule, weight in self.rules:
            z += weight * rule.holds(x)
        return 1 / (1 + np.exp(-z))

    def column(self, features: list[Column]) -> Column:
        z = F.lit(self.intercept)
        for rule, weight in self.rules:
            z = z + F.when(rule.column(features), weight).otherwise(0.0)
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-z))


def with_features(docs: DataFrame, text: str = "text", name: str = "__features") -> DataFrame:
    """Add a struct of the statistics of a text, each computed once per row."""
    body = F.coalesce(F.col(text), F.lit(""))
    frame = docs.withColumn("__words", st.words(body)).withColumn("__lines", st.lines(body))
    n = F.size("__words")
    each = lambda x: x / F.greatest(n, F.lit(1))
    values = {
        "log_words": F.log1p(n),
        "word_length": each(F.char_length(F.array_join("__words", ""))),
        "symbols": each(st.count_of(body, r"#*$%&|<>~^=+@\\{}\[\]_")),
        "exclaims": each(st.count_of(body, "!?")),
        "stops": each(st.count_of(body, ".,;:")),
        "capitals": each(st.count_of(body, r"\p{Lu}")),
        "digits": each(st.count_of(body, r"\p{Nd}")),
        "fresh_words": each(F.size(F.array_distinct("__words"))),
        "line_words": n / F.greatest(F.size("__lines"), F.lit(1)),
        "repeated_lines": st.repeated_lines(F.col("__lines")) / F.greatest(F.size("__lines"), F.lit(1)),
    }
    # A generator keeps the optimizer from copying these expressions into every rule that reads them.
    made = F.array(F.struct(*[values[f].cast("double").alias(f) for f in FEATURES]))
    return frame.withColumn(name, F.explode(made)).drop("__words", "__lines")


def _tree(x: np.ndarray, bins: list[np.ndarray], grad: np.ndarray, hess: np.ndarray, depth: int, least: int, path=()):
    """Paths of a tree of Newton steps, with the value of each leaf."""
    value = -grad.sum() / (hess.sum() + 1.0)
    found = [(path, value)] if path else []
    if depth == 0 or len(x) < 2 * least:
        return found, [(path, value)]
    base, best = grad.sum() ** 2 / (hess.sum() + 1.0), (1e-6, None)
    for feature, cuts in enumerate(bins):
        if not len(cuts):
            continue
        place = np.searchsorted(cuts, x[:, feature], side="left")
        g, h, n = (np.bincount(place, w, len(cuts) + 1).cumsum()[:-1] for w in (grad, hess, np.ones(len(x))))
        gain = g**2 / (h + 1.0) + (grad.sum() - g) ** 2 / (hess.sum() - h + 1.0) - base
        gain[(n < least) | (len(x) - n < least)] = 0
        if gain.max() > best[0]:
            best = (gain.max(), (feature, cuts[gain.argmax()]))
    if best[1] is None:
        return found, [(path, value)]
    feature, at = best[1]
    leaves = []
    for above in (False, True):
        side = (x[:, feature] > at) == above
        more, ends = _tree(x[side], bins, grad[side], hess[side], depth - 1, least, (*path, (feature, above, float(at))))
        found, leaves = found + more, leaves + ends
    return found, leaves


def grow_rules(x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 3, share: float = 0.5, rate: float = 0.3, seed: int = 7) -> list[Rule]:
    """Distinct rules of all paths of boosted trees."""
    draw, z, rules = np.random.default_rng(seed), np.zeros(len(x)), {}
    bins = [np.unique(np.quantile(x[:, f], np.linspace(0.01, 0.99, 48))) for f in range(x.shape[1])]
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        part = draw.random(len(x)) < share
        if part.sum() < 20:
            part[:] = True
        paths, leaves = _tree(x[part], bins, (p - y)[part], (p * (1 - p))[part], depth, max(5, int(part.sum()) // 500))
        for path, _value in paths:
            rules[Rule(tuple(sorted(path)))] = None
        for path, value in leaves:
            z += rate * value * Rule(path).holds(x)
    return list(rules)


def fit_lasso(a: np.ndarray, y: np.ndarray, penalty: float, steps: int = 300) -> tuple[float, np.ndarray]:
    """Logistic regression with an L1 penalty on all weights but the intercept, by accelerated proximal steps."""
    n, k = a.shape
    w, b = np.zeros(k), math.log((y.sum() + 1) / (n - y.sum() + 1))
    # The largest eigenvalue of A'A / 4n bounds the curvature; power iteration finds it.
    v = np.ones(k) / math.sqrt(max(k, 1))
    for _ in range(30):
        v = a.T @ (a @ v)
        norm = np.linalg.norm(v) or 1.0
        v /= norm
    step = 1 / (1.1 * (norm / n + 1) / 4)
    u, c, t = w.copy(), b, 1.0
    for _ in range(steps):
        gap = (1 / (1 + np.exp(-(a @ u + c))) - y) / n
        moved = u - step * (a.T @ gap)
        new = np.sign(moved) * np.maximum(np.abs(moved) - step * penalty, 0)
        new_b, new_t = c - step * gap.sum(), (1 + math.sqrt(1 + 4 * t * t)) / 2
        u, c = new + (t - 1) / new_t * (new - w), new_b + (t - 1) / new_t * (new_b - b)
        w, b, t = new, new_b, new_t
    return b, w


def fit(x: np.ndarray, y: np.ndarray, penalties=(0.01, 0.003, 0.001, 0.0003), seed: int = 7) -> RuleEnsemble:
    """Rules and weights; a third of the rows chooses the penalty."""
    if not len(y):
        return RuleEnsemble(0.0, ())
    if y.min() == y.max():
        return RuleEnsemble(math.log((y.sum() + 1) / (len(y) - y.sum() + 1)), ())
    rules = grow_rules(x, y, seed=seed)
    held = np.stack([r.holds(x) for r in rules], axis=1) if rules else np.zeros((len(x), 0), dtype=bool)
    keep = np.flatnonzero((held.mean(0) > 0) & (held.mean(0) < 1))
    rules, held = [rules[i] for i in keep], held[:, keep]
    test = np.random.default_rng(seed + 1).random(len(x)) < 1 / 3
    # Floats take eight times the memory of a rule's answers: the driver has those of one part at a time.
    part = held[~test].astype(float)
    fits = [fit_lasso(part, y[~test], penalty) for penalty in penalties]
    del part
    part = held[test].astype(float)
    margins = [part @ w + b for b, w in fits]
    losses = [float(np.mean(np.logaddexp(0, z) - y[test] * z)) for z in margins]
    del part
    part = held.astype(float)
    b, w = fit_lasso(part, y, penalties[int(np.argmin(losses))])
    return RuleEnsemble(float(b), tuple((r, float(v)) for r, v in zip(rules, w, strict=True) if v))


def fold(doc_id: str = "doc_id") -> Column:
    return F.crc32(F.col(doc_id).cast("string")) % 3


def learn(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_FIT_ROWS, held_out: int | None = 1) -> RuleEnsemble:
    """Fit on at most ``max_rows`` labelled documents outside the held-out fold.

    The rows are those of the smallest hash of doc_id, so the choice does not depend on partitioning;
    their ids are a bounded table, which is why they are broadcast.
    """
    known = labels.where("quality IS NOT NULL AND doc_id IS NOT NULL")
    if held_out is not None:
        known = known.where(fold() != held_out)
    known = known.select("doc_id", F.col("quality").cast("double").alias("__y"))
    picked = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    rows = with_features(one_text(docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id")))
    got = rows.select("__y", *[F.col(f"__features.{f}") for f in FEATURES]).toArrow()
    data = np.column_stack([c.to_numpy() for c in got.columns]).astype(float)
    data = data[np.lexsort(data.T[::-1])]
    return fit(data[:, 1:], data[:, 0])


def score(docs: DataFrame, model: RuleEnsemble, name: str = "score") -> DataFrame:
    features = [F.col(f"__features.{f}") for f in FEATURES]
    return shielded(docs, lambda frame: with_features(frame).withColumn(name, model.column(features)).drop("__features"))


def op2_rule_ensemble(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality scores of all documents, learned outside the held-out fold."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = learn(docs, table(spark, sf_dir, "labels"))
    return score(docs, model).select(
        "doc_id",
        (fold() == 1).alias("held_out"),
        "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"),
    )
