"""Quality rules: a learned decision list over native text statistics.

Sequential covering: a rule grows threshold by threshold on two thirds of the labelled statistics,
is pruned back on the remaining third, and takes its rows away before the next one starts. The
ordered rules become one ``CASE WHEN`` expression, so deciding is a single pass of built-in functions.

Edge cases: null texts count as empty; texts without words have all counts zero and fail the base
check; without labels, or with labels of one class, the list is empty and its default is to keep;
repeated rows are decided alike; extra columns stay untouched, except that one named like a statistic
or verdict is replaced.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import statistics as st
from .common import one_text, shielded, table

#: Labelled rows that learning takes at most: those with the smallest hash of doc_id.
MAX_FIT_ROWS = 20_000
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_capitals", "n_exclaims")
#: The base check: fewest words, and the largest percentage of repeated words.
LEAST_WORDS, MOST_REPEATED = 50, 50


@dataclass(frozen=True)
class ListRule:
    """If all (statistic, is_above, threshold) hold, the row's class is ``keep``."""

    terms: tuple[tuple[str, bool, float], ...]
    keep: bool


@dataclass(frozen=True)
class DecisionList:
    rules: tuple[ListRule, ...]
    default: bool = True

    def column(self, values: dict[str, Column]) -> Column:
        """The list as an ordered conditional expression."""
        out = None
        for rule in self.rules:
            holds = F.lit(True)
            for name, above, at in rule.terms:
                holds = holds & ((values[name] > at) if above else (values[name] <= at))
            out = F.when(holds, rule.keep) if out is None else out.when(holds, rule.keep)
        return F.lit(self.default) if out is None else out.otherwise(self.default)

    def decide(self, x: dict[str, np.ndarray]) -> np.ndarray:
        n = len(next(iter(x.values())))
        out, open_ = np.full(n, self.default), np.ones(n, dtype=bool)
        for rule in self.rules:
            hit = open_ & _holds(rule.terms, x)
            out[hit], open_ = rule.keep, open_ & ~hit
        return out


def with_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add the integer statistics named in ``COUNTS``."""
    body = F.coalesce(F.col(text), F.lit(""))
    frame = docs.withColumns({"__tokens": st.words(body), "__held": st.lines(body)})
    frame = frame.withColumns(
        {
            "n_words": F.size("__tokens").cast("long"),
            "word_chars": F.char_length(F.array_join("__tokens", "")).cast("long"),
            "n_symbols": st.count_of(body, "#*$%&|<>"),
            "n_dup_lines": st.repeated_lines(F.col("__held")),
            "n_capitals": st.count_of(body, r"\p{Lu}"),
            "n_exclaims": st.count_of(body, "!?"),
        }
    ).drop("__held")
    frame = st.with_repeated_words(frame, "__tokens", "n_repeat_words")
    # A generator keeps filters on these counts from being pushed, and copied, into the steps above.
    made = F.array(F.struct(*COUNTS))
    return frame.withColumn("__made", F.explode(made)).withColumns({c: F.col(f"__made.{c}") for c in COUNTS}).drop("__made", "__tokens")


def ratios(get) -> dict:
    """The statistics that rules test; ``get`` maps a count's name to a column or array."""
    share = lambda name: get(name) / get("n_words_or_1")
    return {
        "words": get("n_words"),
        "word_length": share("word_chars"),
        "symbols": share("n_symbols"),
        "repeated": share("n_repeat_words"),
        "dup_lines": get("n_dup_lines"),
        "capitals": share("n_capitals"),
        "exclaims": share("n_exclaims"),
    }


def ratio_columns() -> dict[str, Column]:
    return ratios(lambda name: F.greatest(F.col("n_words"), F.lit(1)) if name == "n_words_or_1" else F.col(name))


def _holds(terms, x: dict[str, np.ndarray]) -> np.ndarray:
    out = np.ones(len(next(iter(x.values()))), dtype=bool)
    for name, above, at in terms:
        out &= (x[name] > at) == above
    return out


def _grow(x: dict[str, np.ndarray], bad: np.ndarray, most_terms: int) -> list:
    """Add the term of the largest information gain until only bad rows are covered."""
    terms, rows = [], np.ones(len(bad), dtype=bool)
    while len(terms) < most_terms and (~bad[rows]).any():
        p, n = bad[rows].sum(), (~bad[rows]).sum()
        before, best = math.log2(p / (p + n)), (1e-9, None)
        for name, all_values in x.items():
            values, labels = all_values[rows], bad[rows]
            cuts = np.unique(np.quantile(values, np.linspace(0, 1, 65)))
            place = np.searchsorted(cuts, values, side="left")
            low_p = np.bincount(place[labels], minlength=len(cuts) + 1).cumsum()[: len(cuts)]
            low_n = np.bincount(place[~labels], minlength=len(cuts) + 1).cumsum()[: len(cuts)]
            for above, tp, tn in ((False, low_p, low_n), (True, p - low_p, n - low_n)):
                with np.errstate(divide="ignore", invalid="ignore"):
                    gain = np.where(tp > 0, tp * (np.log2(tp / (tp + tn)) - before), 0)
                if gain.max() > best[0]:
                    best = (gain.max(), (name, above, float(cuts[gain.argmax()])))
        if best[1] is None:
            break
        terms.append(best[1])
        rows &= _holds(terms[-1:], x)
    return terms


def _prune(terms: list, x: dict[str, np.ndarray], bad: np.ndarray) -> list:
    """The shortest prefix of the rule with the best (p - n) / (p + n) on rows it did not grow from."""
    def worth(k: int) -> float:
        hit = _holds(terms[:k], x)
        p, n = (bad & hit).sum(), (~bad & hit).sum()
        return (p - n) / (p + n) if p + n else -1.0

    values = [worth(k) for k in range(1, len(terms) + 1)]
    return terms[: int(np.argmax(values)) + 1]


def fit(x: dict[str, np.ndarray], keep: np.ndarray, most_rules: int = 12, most_terms: int = 4, purity: float = 0.9, seed: int = 7) -> DecisionList:
    """Rules for rejecting, most general first found; the default keeps.

    A rule is taken only if at least ``purity`` of the rows it covers, in both parts, are bad.
    """
    if not len(keep) or keep.all() or not keep.any():
        return DecisionList(())
    draw, left, rules = np.random.default_rng(seed), np.ones(len(keep), dtype=bool), []
    least = max(3, len(keep) // 2000)
    while len(rules) < most_rules and (left & ~keep).sum() >= least:
        grows = draw.random(len(keep)) < 2 / 3
        part = lambda rows: ({k: v[rows] for k, v in x.items()}, ~keep[rows])
        gx, gbad = part(left & grows)
        if not gbad.any():
            break
        terms = _grow(gx, gbad, most_terms)
        if not terms:
            break
        px, pbad = part(left & ~grows)
        terms = _prune(terms, px, pbad) if len(pbad) else terms
        hit = left & _holds(terms, x)
        if hit.sum() < least or (hit & ~keep).sum() < purity * hit.sum():
            break
        rules.append(ListRule(tuple(terms), False))
        left &= ~hit
    return DecisionList(tuple(rules))


def learn(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_FIT_ROWS) -> DecisionList:
    """Learn from at most ``max_rows`` labelled documents that pass the base check.

    The sample's ids are a bounded table, which is why they are broadcast.
    """
    known = labels.where("quality IS NOT NULL AND doc_id IS NOT NULL").select("doc_id", F.col("quality").alias("__y"))
    picked = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    rows = with_counts(one_text(docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id")))
    got = rows.where(~base_failed()).select("__y", *COUNTS).collect()
    data = np.array(sorted(map(tuple, got)), dtype=float).reshape(-1, 1 + len(COUNTS))
    counts = {name: data[:, 1 + i] for i, name in enumerate(COUNTS)}
    counts["n_words_or_1"] = np.maximum(counts["n_words"], 1)
    return fit(ratios(counts.__getitem__), data[:, 0] == 1)


def base_failed() -> Column:
    n = F.col("n_words")
    return (n < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * n)


def decide(docs: DataFrame, rules: DecisionList) -> DataFrame:
    """Add the statistics, base_failed and kept."""
    verdict = ~F.col("base_failed") & rules.column(ratio_columns())
    return shielded(docs, lambda frame: with_counts(frame).withColumn("base_failed", base_failed()).withColumn("kept", verdict))


def op6_decision_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Statistics and verdict of every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    rules = learn(docs, table(spark, sf_dir, "labels"))
    return decide(docs, rules).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"
    )
