"""Measures of runs: times, speedups, memory, accuracy and work, as small tables."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import algebra as alg
from ..operators.joinsizes import exact_join_sizes, known_from, sampled_join_sizes
from ..plans import rpq as q
from ..plans.estimate import Estimator, KnownJoins
from ..plans.plandag import PlanDag
from ..plans.planner import needed_joins, plan
from ..sources.graph import EdgeGraph

RUNS = "method string, rpq string, freq long, rows long, seconds double, pairs long"
BUCKETS = ((1.0, "<1"), (2.0, "1-2"), (10.0, "2-10"), (100.0, "10-100"))


def time_workload(spark: SparkSession, method: str, workload: dict[str, int], run: Callable[[str], tuple[int, int]], warm: int = 0) -> DataFrame:
    """Each distinct query timed once: ``run`` gives its rows and the pairs it touched, or a function for these
    that is called after the clock has stopped."""
    for text in sorted(workload)[:warm]:
        run(text)
    out = []
    for text, freq in sorted(workload.items()):
        began = time.perf_counter()
        rows, pairs = run(text)
        took = time.perf_counter() - began
        out.append((method, text, int(freq), int(rows), took, int(pairs() if callable(pairs) else pairs)))
    return spark.createDataFrame(out, RUNS)


def report(runs: DataFrame, reference: str, sizes: dict[str, tuple[float, int, float, float]] | None = None, graph_bytes: float = 0.0) -> DataFrame:
    """One row per method: workload seconds with repeats, speedup over the reference, memory and ratios.

    ``sizes`` has (view bytes, views, selection seconds, materialization seconds) per method.
    """
    spark = runs.sparkSession
    totals = runs.groupBy("method").agg(F.sum(F.col("seconds") * F.col("freq")).alias("seconds"), F.sum(F.col("pairs") * F.col("freq")).alias("pairs"))
    base = totals.where(F.col("method") == reference).select(F.col("seconds").alias("base"), F.col("pairs").alias("base_pairs"))
    known = [(m, float(b), int(n), float(s), float(w)) for m, (b, n, s, w) in (sizes or {}).items()]
    table = spark.createDataFrame(known, "method string, view_bytes double, n_views int, select_s double, materialize_s double")
    out = totals.crossJoin(base).join(table, "method", "left").na.fill(0)
    out = out.withColumn("speedup", F.col("base") / F.col("seconds")).withColumn("speedup_with_materialization", F.col("base") / (F.col("seconds") + F.col("materialize_s")))
    out = out.withColumn("work_ratio", F.col("base_pairs") / F.greatest(F.col("pairs"), F.lit(1)))
    out = out.withColumn("mem_ratio", F.lit(1.0) * F.col("view_bytes") / F.lit(graph_bytes or 1.0))
    return out.withColumn("speedup_mem", F.when(F.col("mem_ratio") > 0, F.col("speedup") / F.col("mem_ratio"))).drop("base", "base_pairs")


def speedup_distribution(runs: DataFrame, method: str, reference: str) -> DataFrame:
    """Queries by range of speedup, counted once each and with their repeats."""
    pick = lambda m, name: runs.where(F.col("method") == m).select("rpq", "freq", F.col("seconds").alias(name))
    both = pick(method, "own").join(pick(reference, "base").drop("freq"), "rpq")
    name = F.lit(">100")
    for limit, text in reversed(BUCKETS):
        name = F.when(F.col("base") / F.col("own") < limit, text).otherwise(name)
    return both.groupBy(name.alias("speedup")).agg(F.count("*").alias("queries"), F.sum("freq").alias("with_repeats"))


def by_pattern(runs: DataFrame, method: str, reference: str) -> DataFrame:
    """Share of queries and speedup of each operator pattern. Queries are few, so patterns are a small table."""
    spark = runs.sparkSession
    texts = [(r.rpq, q.pattern_of(q.parse(r.rpq))) for r in runs.select("rpq").distinct().collect()]
    named = runs.join(F.broadcast(spark.createDataFrame(texts, "rpq string, pattern string")), "rpq")
    sums = named.groupBy("pattern").pivot("method", [method, reference]).agg(F.sum("seconds"))
    counts = named.where(F.col("method") == reference).groupBy("pattern").agg(F.count("*").alias("queries"))
    total = F.sum("queries").over(Window.partitionBy())
    out = counts.withColumn("share", 100 * F.col("queries") / total).join(sums, "pattern")
    return out.select("pattern", "queries", "share", (F.col(f"`{reference}`") / F.col(f"`{method}`")).alias("speedup"))


def pattern_histogram(spark: SparkSession, workload: dict[str, int]) -> DataFrame:
    rows = [(q.pattern_of(q.parse(t)), t, int(f)) for t, f in sorted(workload.items())]
    frame = spark.createDataFrame(rows, "pattern string, rpq string, freq long")
    return frame.groupBy("pattern").agg(F.count("*").alias("queries"), F.sum("freq").alias("freq"))


def accuracy(dag: PlanDag, g: EdgeGraph, keys: list[str]) -> DataFrame:
    """Estimated and true pairs of planned queries, with the q-error and the signed ratio."""
    rows = []
    for key in keys:
        est, truth = float(dag.nodes[key].estimate.card), int(alg.reference(g, dag.nodes[key].rpq).df.count())
        a, b = max(est, 1.0), max(truth, 1)
        rows.append((key, est, truth, max(a / b, b / a), est / b))
    return g.edges.sparkSession.createDataFrame(rows, "rpq string, est double, truth long, q_error double, ratio double")


def sampler_error(g: EdgeGraph, need: set[tuple[str, str]], sizes: list[int], seeds: list[int]) -> DataFrame:
    """Sampled against exact join sizes by sample size."""
    truth, rows = exact_join_sizes(g, need).sizes, []
    for size in sizes:
        for seed in seeds:
            for pair, value in known_from(sampled_join_sizes(g, need, size, seed)).sizes.items():
                rows.append((size, seed, *pair, float(value), float(truth[pair])))
    frame = g.edges.sparkSession.createDataFrame(rows, "sample int, seed int, label string, then string, estimate double, truth double")
    return frame.withColumn("error", F.abs(F.col("estimate") - F.col("truth")) / F.greatest(F.col("truth"), F.lit(1.0)))


def join_sizes(g: EdgeGraph, need: set[tuple[str, str]], joins: str = "sampled", sample: int = 10, seed: int = 0) -> KnownJoins:
    """Join sizes for planning. Exact ones evaluate sub-queries in full: they are for tests and yardsticks."""
    if not need:
        return KnownJoins({})
    return exact_join_sizes(g, need) if joins == "exact" else known_from(sampled_join_sizes(g, need, sample, seed))


def planned(g: EdgeGraph, workload: dict[str, int], stats, joins: str = "sampled", sample: int = 10, seed: int = 0, **options) -> tuple[PlanDag, Estimator]:
    """A workload's graph, planned with sampled or exact join sizes."""
    dag = PlanDag.build(workload)
    est = Estimator(stats, join_sizes(g, needed_joins(dag), joins, sample, seed), **options)
    plan(dag, est)
    return dag, est


def plan_late(dag: PlanDag, est: Estimator, g: EdgeGraph, texts: list[str]) -> None:
    """Add queries to a graph whose views are chosen, and plan them over these views."""
    for text in texts:
        dag.add_query(text)
    more = needed_joins(dag) - set(est.joins.sizes)
    est.joins = KnownJoins(dict(est.joins.sizes) | join_sizes(g, more).sizes)
    plan(dag, est)
    dag.usage_counts()
