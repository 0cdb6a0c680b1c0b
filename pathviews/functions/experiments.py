"""The experiments as tables: budgets, equal bytes, competitors, workload sizes, work, and speedups over the log.

Times are of this session; view choices, pairs and answers do not depend on it. Queries are timed once
each and weighted by their frequencies; selection and materialization are timed apart.
"""

from __future__ import annotations

import time
import uuid
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..operators import baselines, joinsizes, views
from ..operators.execute import Evaluator
from ..plans import planner, selection
from ..plans import rpq as q
from ..plans.estimate import Estimator, LabelStats
from ..plans.plandag import PlanDag
from ..sources import workloads
from ..sources.graph import EdgeGraph
from ..sources.shared import shared_folder
from . import measures

#: Budgets as shares of the graph's edges; the last one is as good as none.
SHARES = (1e-3, 1e-1, 1.0, 1e6)
#: Queries of the log on each of its graphs.
LOG_QUERIES = 15


def timed(fn: Callable):
    began = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - began


def graph_bytes(g: EdgeGraph) -> int:
    """The edges as files, clustered as views are, so that both are measured alike."""
    spark = g.edges.sparkSession
    path = f"{shared_folder(spark)}/graph-{uuid.uuid4().hex}"
    g.edges.repartition(8, "src").sortWithinPartitions("label", "src", "dst").write.parquet(path)
    size = views.stored_bytes(spark, path)
    views.removed(spark, path)
    return size


@dataclass
class Stored:
    """A planned workload with its views, and what they took."""

    dag: PlanDag
    views: dict
    n_views: int
    est_pairs: float
    pairs: int
    bytes: int
    plan_s: float
    select_s: float
    materialize_s: float
    modelled: float


def stored_for(g: EdgeGraph, stats: dict[str, LabelStats], work: dict[str, int], budget: float, pick=selection.select_views) -> Stored:
    (dag, est), plan_s = timed(lambda: measures.planned(g, work, stats))
    picked, select_s = timed(lambda: pick(dag, est, budget))
    (catalog, stored), materialize_s = timed(lambda: views.materialize(dag, g, picked))
    rows = catalog.select("card", "bytes").collect()
    return Stored(dag, stored, len(rows), sum(n.estimate.card for n in picked.picked), sum(r.card for r in rows), sum(r.bytes for r in rows), plan_s, select_s, materialize_s, planner.modelled_cost(dag))


def by_plan(dag: PlanDag, g: EdgeGraph, stored: dict) -> Callable[[str], DataFrame]:
    return lambda text: Evaluator(dag, g, stored).run(text)


def seconds_of(work: dict[str, int], run: Callable[[str], DataFrame]) -> dict[str, float]:
    return {text: timed(lambda t=text: run(t).count())[1] for text in sorted(work)}


def total(work: dict[str, int], seconds: dict[str, float]) -> float:
    return sum(f * seconds[t] for t, f in work.items())


def budgets(g: EdgeGraph, work: dict[str, int], shares=SHARES) -> DataFrame:
    """One row per budget: views, their size against the graph's, times of every step, and speedups over the
    plan without views, with and without materialization."""
    stats = joinsizes.collected_stats(g)
    edges, size = sum(s.card for s in stats.values()), graph_bytes(g)
    plain, _ = measures.planned(g, work, stats)
    seconds_of(work, by_plan(plain, g, {}))  # who runs first must not pay for a cold session
    base, rows = total(work, seconds_of(work, by_plan(plain, g, {}))), []
    for share in shares:
        s = stored_for(g, stats, work, share * edges)
        spent = total(work, seconds_of(work, by_plan(s.dag, g, s.views)))
        rows.append((float(share), s.n_views, float(s.est_pairs), s.pairs, s.bytes, s.bytes / size, s.modelled, s.plan_s, s.select_s, s.materialize_s, base, spent, base / spent, base / (spent + s.materialize_s)))
    schema = "share double, n_views int, est_pairs double, pairs long, bytes long, mem_ratio double, modelled_cost double, plan_s double, select_s double, materialize_s double, planned_s double, views_s double, speedup double, speedup_with_materialization double"
    return g.edges.sparkSession.createDataFrame(rows, schema)


def equal_bytes(g: EdgeGraph, work: dict[str, int], share: float = 1.0) -> DataFrame:
    """The selection, and whole queries by frequency within the bytes that the selection came to."""
    stats = joinsizes.collected_stats(g)
    s = stored_for(g, stats, work, share * sum(x.card for x in stats.values()))
    rows = [("selection", s.n_views, s.pairs, s.bytes, s.materialize_s, total(work, seconds_of(work, by_plan(s.dag, g, s.views))))]
    dag, _ = measures.planned(g, work, stats)
    (catalog, kept), took = timed(lambda: views.pick_whole_queries(dag, g, s.bytes, on_exceed="skip"))
    sizes = catalog.select("card", "bytes").collect()
    rows.append(("whole_queries", len(sizes), sum(r.card for r in sizes), sum(r.bytes for r in sizes), took, total(work, seconds_of(work, by_plan(dag, g, kept)))))
    return g.edges.sparkSession.createDataFrame(rows, "method string, n_views int, pairs long, bytes long, materialize_s double, seconds double")


def competitors(g: EdgeGraph, work: dict[str, int], share: float, cluster: Callable[[PlanDag, Estimator, EdgeGraph, list[str], float], selection.Selection], dampings=(0.2, 0.5, 0.8)) -> DataFrame:
    """One row per method: seconds, speedup over the plan without views, memory and their ratio."""
    spark, stats, size = g.edges.sparkSession, joinsizes.collected_stats(g), graph_bytes(g)
    budget = share * sum(s.card for s in stats.values())
    plain, est = measures.planned(g, work, stats)
    runs, sizes = None, {}

    def add(method: str, run: Callable[[str], DataFrame]) -> None:
        nonlocal runs
        more = measures.time_workload(spark, method, work, lambda t: (run(t).count(), 0))
        runs = more if runs is None else runs.unionByName(more)

    seconds_of(work, by_plan(plain, g, {}))  # who runs first must not pay for a cold session
    add("planned", by_plan(plain, g, {}))
    add("min_dfa", lambda t: baselines.min_dfa(g, q.parse(t)))
    add("reverse_nfa", lambda t: baselines.reverse_nfa(g, q.parse(t)))
    add("split_batch", lambda t: baselines.split_batch(g, q.parse(t)))
    picks = {"views": selection.select_views, "closures_only": selection.pick_closures_only}
    for damping in dampings:
        picks[f"clustering_{damping}"] = lambda dag, est, _, d=damping: cluster(dag, est, g, sorted(work), d)
    for method, pick in picks.items():
        s = stored_for(g, stats, work, budget, pick)
        sizes[method] = (s.bytes, s.n_views, s.select_s, s.materialize_s)
        add(method, by_plan(s.dag, g, s.views))
    return measures.report(runs, "planned", sizes, size).drop("pairs", "work_ratio")


def workload_sizes(g: EdgeGraph, work: dict[str, int], share: float = 0.1, draws=(40, 10), k: int = 5) -> DataFrame:
    """Speedups on samples of the workload; a query's plan without views, and so its time, is that of the whole."""
    stats = joinsizes.collected_stats(g)
    budget = share * sum(s.card for s in stats.values())
    plain, _ = measures.planned(g, work, stats)
    base, rows = seconds_of(work, by_plan(plain, g, {})), []
    for n in draws:
        for i, sample in enumerate(workloads.samples(work, n, k)):
            s = stored_for(g, stats, sample, budget)
            spent = total(sample, seconds_of(sample, by_plan(s.dag, g, s.views)))
            rows.append((n, i, len(sample), s.n_views, s.pairs, total(sample, base), spent, total(sample, base) / spent))
    return g.edges.sparkSession.createDataFrame(rows, "draws int, sample int, queries int, n_views int, pairs long, planned_s double, views_s double, speedup double")


def log_runs(graphs: dict[str, EdgeGraph], share: float = 1.0, distinct: int = LOG_QUERIES) -> list[tuple]:
    """The log on all its graphs by automaton, by plan and with views, as rows of ``measures.RUNS``. The graphs' labels differ, and so do their texts."""
    out = []
    for g in graphs.values():
        spark, stats = g.edges.sparkSession, joinsizes.collected_stats(g)
        work = workloads.log_workload(g.version[0], distinct)
        plain, _ = measures.planned(g, work, stats)
        s = stored_for(g, stats, work, share * sum(x.card for x in stats.values()))
        for method, run in (("min_dfa", lambda t, g=g: baselines.min_dfa(g, q.parse(t))), ("planned", by_plan(plain, g, {})), ("views", by_plan(s.dag, g, s.views))):
            out += map(tuple, measures.time_workload(spark, method, work, lambda t, run=run: (run(t).count(), 0), warm=1).collect())
    return out


def work_of(g: EdgeGraph, work: dict[str, int], share: float = 1.0) -> DataFrame:
    """Rows that all steps of each method yield, counted alike: edges and views scanned, joins, unions, rounds."""
    stats = joinsizes.collected_stats(g)
    plain, _ = measures.planned(g, work, stats)
    s = stored_for(g, stats, work, share * sum(x.card for x in stats.values()))
    rows = []
    for text, freq in sorted(work.items()):
        counter = Counter()
        n = baselines.min_dfa(g, q.parse(text), work=counter).count()
        rows.append(("min_dfa", text, int(freq), n, int(counter["pairs"])))
        for method, dag, stored in (("planned", plain, {}), ("views", s.dag, s.views)):
            runner = Evaluator(dag, g, stored, count=True)
            n = runner.run(text).count()
            rows.append((method, text, int(freq), n, int(runner.work["pairs"])))
    return g.edges.sparkSession.createDataFrame(rows, "method string, rpq string, freq long, rows long, pairs long")
