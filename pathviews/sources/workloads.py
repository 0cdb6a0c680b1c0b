"""Workloads: queries with frequencies, from logs, from templates over the derived graphs, and samples."""

from __future__ import annotations

import random
import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import rpq as q

#: Queries with known answers, by graph.
FIXED = {
    "H": ["click_hi/view_hi", "purchase_top/click_top*", "click_top|view_top", "click_top+", "click_top*", "click_top?", "click_top*/view_top*", "(click_top/view_top)+", "(click_top|view_top)+"],
    "C": ["click+", "click+/view", "view/click+", "error*", "click|view|error", "(click|view)+/purchase"],
    "T": ["(user/assistant)+", "system?/(user/assistant)*"],
    "B": ["offered_by/seller_nation", "contains/offered_by/seller_nation/in_region", "places/next_1*", "^buyer_nation/places", "seller_nation/in_region"],
    "U": ["click_top+/places/contains_R"],
}
#: Templates of the log: x, y and z are replaced by labels of the graph.
TEMPLATES = ("x/y", "x/y*", "x|y", "x*", "x+", "x/y+", "x*/y*", "x|y|z", "(x/y)+", "(x|y)+/z", "x/y/z", "x/y/z*", "x?/y", "(x/y)*/z")
#: Labels per graph that keep closures small enough for repeated runs.
LOG_LABELS = {
    "H": ["click_top", "view_top", "purchase_top", "signup_top", "error_top"],
    "C": ["click", "view", "purchase", "error"],
    "T": ["system", "user", "assistant"],
}
#: Labels of typed graphs that follow each other; templates take neighbours, as others would match nothing.
LOG_CHAINS = {"B": [["places", "contains", "offered_by", "seller_nation", "in_region"], ["places", "next_1", "contains_R"], ["^buyer_nation", "places", "next_2"], ["next_1", "next_2", "next_3"]]}
#: Queries per distinct query in the published log.
REPEATS = 1930 / 442


def fixed_workload(graph: str) -> dict[str, int]:
    return {str(q.parse(t)): 1 for t in FIXED[graph]}


def log_workload(graph: str, distinct: int = 24, seed: int = 42) -> dict[str, int]:
    """Distinct queries from the templates, with Zipf frequencies that sum to about ``REPEATS`` times their number."""
    draw, found = random.Random(f"{graph}-{seed}"), []
    while len(found) < distinct:
        picks = _neighbours(draw, LOG_CHAINS[graph]) if graph in LOG_CHAINS else draw.sample(LOG_LABELS[graph], 3)
        text = re.sub("[xyz]", lambda m: picks["xyz".index(m[0])], draw.choice(TEMPLATES))
        key = str(q.parse(text))
        if key not in found:
            found.append(key)
    weights = [1 / (i + 1) for i in range(distinct)]
    scale = distinct * REPEATS / sum(weights)
    return {key: max(1, round(scale * w)) for key, w in zip(found, weights, strict=True)}


def _neighbours(draw: random.Random, chains: list[list[str]]) -> list[str]:
    chain = draw.choice(chains)
    at = draw.randrange(len(chain) - 2)
    return chain[at : at + 3]


def samples(workload: dict[str, int], n: int, k: int = 5, seed: int = 0) -> list[dict[str, int]]:
    """k smaller workloads of n independent draws each, by frequency."""
    keys = sorted(workload)
    out = []
    for i in range(k):
        draws = random.Random(f"{seed}-{i}").choices(keys, [workload[x] for x in keys], k=n)
        out.append({x: draws.count(x) for x in sorted(set(draws))})
    return out


def path_log(events: DataFrame) -> DataFrame:
    """A query (rpq) for every three events that a user has one after the other; equal neighbours become a closure."""
    order = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
    three = events.select(F.col("event_type").alias("a"), F.expr(f"lead(event_type) {order}").alias("b"), F.expr(f"lead(event_type, 2) {order}").alias("c")).dropna()
    once, again = F.col("a") == F.col("b"), F.col("b") == F.col("c")
    path = F.when(once & again, F.concat("a", F.lit("+"))).when(once, F.concat("a", F.lit("+/"), "c")).when(again, F.concat("a", F.lit("/"), "b", F.lit("+")))
    return three.select(path.otherwise(F.concat_ws("/", "a", "b", "c")).alias("rpq"))


def workload_from_log(log: DataFrame, column: str = "rpq") -> DataFrame:
    """Distinct texts of a log with their frequencies."""
    return log.where(F.col(column).isNotNull()).groupBy(F.trim(F.col(column)).alias("rpq")).agg(F.count("*").alias("freq"))


def canonical_workload(frame: DataFrame) -> dict[str, int]:
    """A workload table on the driver, queries that differ only in form merged; distinct queries are few."""
    out: dict[str, int] = {}
    for row in frame.collect():
        try:
            key = str(q.parse(row.rpq))
        except ValueError:
            continue
        out[key] = out.get(key, 0) + int(row.freq)
    return out


def filter_workload(workload: dict[str, int], labels: list[str]) -> dict[str, int]:
    """Without queries that have unknown labels, or that go along an edge and straight back."""
    known = set(labels)
    parsed = {t: q.parse(t) for t in workload}
    return {t: f for t, f in workload.items() if q.labels(parsed[t]) <= known and not q.has_wedge(parsed[t])}


def workload_df(spark: SparkSession, workload: dict[str, int]) -> DataFrame:
    rows = [(f"q{i:04d}", t, int(f)) for i, (t, f) in enumerate(sorted(workload.items()))]
    return spark.createDataFrame(rows, "query_id string, rpq string, freq long")
