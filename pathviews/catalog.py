"""Registered queries of the path-query engine and their DuckDB counterparts."""

from __future__ import annotations

import time
import uuid
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import duck_sql, experiments, measures
from .operators import algebra as alg
from .operators import baselines, joinsizes, views
from .operators.execute import Evaluator, evaluate
from .plans import clustering, planner, selection
from .plans import rpq as q
from .plans.estimate import Estimator, KnownJoins, chain_uniform
from .plans.plandag import PlanDag
from .sources import workloads
from .sources.graph import EdgeGraph, build_graph, graph_stats, label_stats
from .sources.shared import settled, shared_folder
from .streaming.maintenance import ChainMaintainer

CORE_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
CORE_ORACLES: dict[str, str] = {}
_GRAPHS: dict[tuple[str, str, str], EdgeGraph] = {}


def graph(spark: SparkSession, sf_dir: str, name: str) -> EdgeGraph:
    """A derived graph, built once per session and kept as a table in the shared folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _GRAPHS:
        made = build_graph(spark, sf_dir, name)
        _GRAPHS[key] = EdgeGraph(settled(made.edges), version=made.version)
    return _GRAPHS[key]


def query(name: str, oracle: str | None = None):
    def register(fn: Callable[[SparkSession, str], DataFrame]):
        CORE_QUERIES[name] = fn
        if oracle is not None:
            CORE_ORACLES[name] = oracle
        return fn

    return register


def run_planned(spark: SparkSession, sf_dir: str, name: str, text: str, **options) -> DataFrame:
    """One query planned with sampled join sizes and evaluated."""
    g = graph(spark, sf_dir, name)
    dag, _ = measures.planned(g, {text: 1}, joinsizes.collected_stats(g))
    return evaluate(dag, g, text, **options)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_planned(spark, sf_dir, "C", "click+/view")


# Planned evaluation of every operator and template.
PLANNED = {
    "inverse_scan": ("B", "^places"),
    "concat2": ("H", "click_hi/view_hi"),
    "concat3": ("C", "click/view/purchase"),
    "concat4_commerce": ("B", "contains/offered_by/seller_nation/in_region"),
    "alternation": ("H", "click_top|view_top"),
    "alternation3": ("C", "click|view|error"),
    "optional": ("H", "click_top?"),
    "plus_chain": ("C", "click+"),
    "plus_cyclic": ("H", "click_hi+"),
    "star_cyclic": ("H", "click_top*"),
    "star_chain": ("C", "error*"),
    "plus_of_concat": ("H", "(click_top/view_top)+"),
    "plus_of_alt": ("H", "(click_top|view_top)+"),
    "star_star": ("H", "click_top*/view_top*"),
    "concat_then_star": ("H", "purchase_top/click_top*"),
    "star_then_concat": ("H", "click_top*/view_top/purchase_top"),
    "plus_then_label": ("C", "click+/view"),
    "label_then_plus": ("C", "view/click+"),
    "alt_plus_then_label": ("C", "(click|view)+/purchase"),
    "inverse_concat": ("B", "^buyer_nation/places"),
    "places_then_star": ("B", "places/next_1*"),
    "sellers_of_parts": ("B", "offered_by/seller_nation"),
    "turn_loop": ("T", "(user/assistant)+"),
    "optional_then_loop": ("T", "system?/(user/assistant)*"),
    "cross_graph": ("U", "click_top+/places/contains_R"),
}
for _name, (_graph, _text) in PLANNED.items():
    query(_name, duck_sql.answer_sql(_graph, _text))(lambda spark, sf_dir, g=_graph, t=_text: run_planned(spark, sf_dir, g, t))

# The same answers by other evaluators and modes.
for _name, _graph, _text, _options in (
    ("no_sideways_passing", "C", "click+/view", {"sip": False}),
    ("eager_identity", "H", "click_top*/view_top*", {"eps": "eager"}),
    ("loop_full_concat", "H", "(click_top/view_top)+", {"loop": "full"}),
    ("loop_partial_concat", "H", "(click_top/view_top)+", {"loop": "partial"}),
    ("loop_none_concat", "H", "(click_top/view_top)+", {"loop": "none"}),
    ("loop_none_turns", "T", "(user/assistant)+", {"loop": "none"}),
    ("loop_partial_turns", "T", "(user/assistant)+", {"loop": "partial"}),
):
    query(_name, duck_sql.answer_sql(_graph, _text))(lambda spark, sf_dir, g=_graph, t=_text, o=_options: run_planned(spark, sf_dir, g, t, **o))

for _kind, _run in (("min_dfa", baselines.min_dfa), ("reverse_nfa", baselines.reverse_nfa), ("split_batch", baselines.split_batch)):
    for _name, _graph, _text in (
        ("chain", "C", "click+/view"),
        ("cyclic", "H", "click_top*/view_top*"),
        ("turns", "T", "system?/(user/assistant)*"),
        ("commerce", "B", "offered_by/seller_nation/in_region"),
    ):
        query(f"{_kind}_{_name}", duck_sql.answer_sql(_graph, _text))(lambda spark, sf_dir, g=_graph, t=_text, r=_run: r(graph(spark, sf_dir, g), q.parse(t)))


# Statistics of graphs.
for _graph in "HCBT":
    query(
        f"label_stats_{_graph.lower()}",
        duck_sql.with_edges(_graph, "SELECT label, count(*) AS card, count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst FROM edges GROUP BY label"),
    )(lambda spark, sf_dir, g=_graph: label_stats(graph(spark, sf_dir, g)))
query("graph_stats_u", duck_sql.with_edges("U", "SELECT (SELECT count(*) FROM nodes) AS n_nodes, count(*) AS n_edges, count(DISTINCT label) AS n_labels FROM edges"))(
    lambda spark, sf_dir: graph_stats(graph(spark, sf_dir, "U"))
)


# Algebra beyond plans.
@query("power_3", duck_sql.answer_sql("C", "click/click/click"))
def power_3(spark, sf_dir):
    return alg.power(alg.scan(graph(spark, sf_dir, "C"), "click"), 3).df


@query("bounded_closure_3", duck_sql.answer_sql("C", "click|click/click|click/click/click"))
def bounded_closure_3(spark, sf_dir):
    return alg.bounded_closure(alg.scan(graph(spark, sf_dir, "C"), "click"), 3).df


@query("closure_doubling", duck_sql.answer_sql("H", "click_hi+"))
def closure_doubling(spark, sf_dir):
    return alg.closure(alg.scan(graph(spark, sf_dir, "H"), "click_hi"), strategy="doubling").df


_BUYERS = "SELECT DISTINCT src AS id FROM edges WHERE label = 'purchase_top'"


def _purchasers(g: EdgeGraph) -> DataFrame:
    return alg.scan(g, "purchase_top").df.select(F.col("src").alias("id")).distinct()


@query("restricted_sources", duck_sql.with_edges("H", f"SELECT src, dst FROM ({duck_sql.pairs_sql(q.parse('click_hi+'))[0]}) WHERE src IN ({_BUYERS})"))
def restricted_sources(spark, sf_dir):
    g = graph(spark, sf_dir, "H")
    return alg.closure(alg.scan(g, "click_hi"), srcs=_purchasers(g)).df


@query("restricted_targets", duck_sql.with_edges("H", f"SELECT src, dst FROM ({duck_sql.pairs_sql(q.parse('click_hi+'))[0]}) WHERE dst IN ({_BUYERS})"))
def restricted_targets(spark, sf_dir):
    g = graph(spark, sf_dir, "H")
    return alg.closure(alg.scan(g, "click_hi"), dsts=_purchasers(g)).df


@query("lcr", duck_sql.answer_sql("H", "(click_top|view_top)+"))
def lcr(spark, sf_dir):
    return alg.label_constrained_reach(graph(spark, sf_dir, "H"), ["click_top", "view_top"]).df


# Join sizes and estimates.
@query(
    "join_card_exact",
    duck_sql.with_edges(
        "B",
        "SELECT CAST(coalesce(sum(i * o), 0) AS BIGINT) AS pairs, count(*) AS join_nodes FROM (SELECT dst AS id, count(*) AS i FROM edges WHERE label = 'contains' GROUP BY 1)"
        " JOIN (SELECT src AS id, count(*) AS o FROM edges WHERE label = 'offered_by' GROUP BY 1) USING (id)",
    ),
)
def join_card_exact(spark, sf_dir):
    return joinsizes.join_card_exact(graph(spark, sf_dir, "B"), "contains", "offered_by")


_SYNOPSIS = "SELECT a.label AS l1, b.label AS l2, count(DISTINCT a.dst) AS join_nodes, count(DISTINCT b.dst) AS n_dst FROM (SELECT DISTINCT label, dst FROM edges) a JOIN edges b ON a.dst = b.src GROUP BY 1, 2"


@query("label_pair_synopsis", duck_sql.with_edges("C", _SYNOPSIS))
def label_pair_synopsis(spark, sf_dir):
    return joinsizes.label_pair_synopsis(graph(spark, sf_dir, "C"))


_PAIR_ESTIMATE = f"""SELECT l1, l2, round(a.card * (join_nodes / a.n_dst) * (b.card / b.n_src), 6) AS card
FROM ({_SYNOPSIS}) s JOIN stats a ON a.label = l1 JOIN stats b ON b.label = l2"""
_STATS = "SELECT label, count(*) AS card, count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst FROM edges GROUP BY label"
_PAIR_SQL = f"WITH edges AS MATERIALIZED ({duck_sql.EDGES['C']}), stats AS ({_STATS})\n{_PAIR_ESTIMATE}"


@query("est_pair_uniform", _PAIR_SQL)
def est_pair_uniform(spark, sf_dir):
    g = graph(spark, sf_dir, "C")
    stats = joinsizes.collected_stats(g)
    synopsis = {(r.l1, r.l2): (float(r.join_nodes), float(r.n_dst)) for r in joinsizes.label_pair_synopsis(g).collect()}
    rows = [(a, b, round(chain_uniform(stats, synopsis, [q.Lab(a), q.Lab(b)]).card, 6)) for a, b in sorted(synopsis)]
    return spark.createDataFrame(rows, "l1 string, l2 string, card double")


@query("est_concat_exact_join", _PAIR_SQL)
def est_concat_exact_join(spark, sf_dir):
    g = graph(spark, sf_dir, "C")
    stats = joinsizes.collected_stats(g)
    need = {(a, b) for a in stats for b in stats}
    sizes = joinsizes.exact_join_sizes(g, need)
    est = Estimator(stats, sizes)
    rows = [(a, b, round(est.concat(est.leaf(q.Lab(a)), est.leaf(q.Lab(b)), q.Lab(b))[0].card, 6)) for a, b in sorted(need) if sizes.sizes[a, b]]
    return spark.createDataFrame(rows, "l1 string, l2 string, card double")


@query(
    "join_size_exact",
    duck_sql.with_edges("H", f"SELECT 'purchase_top' AS label, 'click_top/view_top' AS \"then\", count(*) AS n FROM (SELECT dst FROM edges WHERE label = 'purchase_top' INTERSECT SELECT src FROM ({duck_sql.pairs_sql(q.parse('click_top/view_top'))[0]}))"),
)
def join_size_exact(spark, sf_dir):
    found = joinsizes.exact_join_sizes(graph(spark, sf_dir, "H"), {("purchase_top", "click_top/view_top")})
    return spark.createDataFrame([(a, b, int(n)) for (a, b), n in found.sizes.items()], "label string, then string, n long")


@query("sampled_join_sizes")
def sampled_join_sizes(spark, sf_dir):
    need = planner.needed_joins(PlanDag.build(workloads.fixed_workload("C")))
    return joinsizes.sampled_join_sizes(graph(spark, sf_dir, "C"), need)


@query("sampler_error")
def sampler_error(spark, sf_dir):
    need = planner.needed_joins(PlanDag.build(["click+/view", "view/click"]))
    return measures.sampler_error(graph(spark, sf_dir, "C"), need, [2, 10], [0])


# Workloads.
@query("workload_freq", "SELECT event_type || '/' || nxt AS rpq, count(*) AS freq FROM (SELECT event_type, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL GROUP BY 1")
def workload_freq(spark, sf_dir):
    """A log of the two-step paths that users took, as a workload."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    nxt = F.expr("lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id)")
    return workloads.workload_from_log(events.select(F.concat("event_type", F.lit("/"), nxt).alias("rpq")))


_THREE = "SELECT event_type AS a, lead(event_type) OVER w AS b, lead(event_type, 2) OVER w AS c FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"
_LOGGED = f"""SELECT CASE WHEN a = b AND b = c THEN a || '+' WHEN a = b THEN a || '+/' || c WHEN b = c THEN a || '/' || b || '+' ELSE a || '/' || b || '/' || c END AS rpq,
CASE WHEN a = b AND b = c THEN '()+' WHEN a = b THEN '()+/' WHEN b = c THEN '/()+' ELSE '//' END AS pattern FROM ({_THREE}) WHERE a IS NOT NULL AND b IS NOT NULL AND c IS NOT NULL"""


@query("pattern_histogram", f"SELECT pattern, count(DISTINCT rpq) AS queries, CAST(count(*) AS BIGINT) AS freq FROM ({_LOGGED}) GROUP BY 1")
def pattern_histogram(spark, sf_dir):
    """Patterns of a log of the three-step paths that users took, a repeated step being a closure."""
    log = workloads.path_log(spark.read.parquet(f"{sf_dir}/events.parquet"))
    return measures.pattern_histogram(spark, workloads.canonical_workload(workloads.workload_from_log(log)))


@query("wedge_filter", "SELECT * FROM (VALUES ('^buyer_nation/places', 1), ('places/contains', 2)) AS t(rpq, freq)")
def wedge_filter(spark, sf_dir):
    work = {"^places/places": 3, "places/^places/contains": 1, "^buyer_nation/places": 1, "places/contains": 2, "places/unknown": 4}
    kept = workloads.filter_workload(work, graph(spark, sf_dir, "B").labels())
    return workloads.workload_df(spark, kept).select("rpq", F.col("freq").cast("int").alias("freq"))


# Selection, views and answers from them.
def _selected(spark: SparkSession, sf_dir: str, name: str, work: dict[str, int], share: float = 1.0, pick=selection.select_views):
    g = graph(spark, sf_dir, name)
    stats = joinsizes.collected_stats(g)
    dag, est = measures.planned(g, work, stats)
    return g, dag, est, pick(dag, est, share * sum(s.card for s in stats.values()))


def _answers(spark: SparkSession, g: EdgeGraph, dag: PlanDag, work, stored) -> DataFrame:
    runner, out = Evaluator(dag, g, stored), None
    for text in sorted(work):
        rows = runner.run(text).select(F.lit(text).alias("rpq"), "src", "dst")
        out = rows if out is None else out.unionByName(rows)
    return out


def _answers_sql(name: str, work) -> str:
    return duck_sql.with_edges(name, " UNION ALL ".join(f"SELECT '{t}' AS rpq, src, dst FROM ({duck_sql.answer_select(t)})" for t in sorted(work)))


for _graph in "CTH":
    _work = workloads.fixed_workload(_graph)

    @query(f"answer_with_views_{_graph.lower()}", _answers_sql(_graph, _work))
    def answer_with_views(spark, sf_dir, name=_graph, work=_work):
        g, dag, _, picked = _selected(spark, sf_dir, name, work)
        _, stored = views.materialize(dag, g, picked)
        return _answers(spark, g, dag, work, stored)


_CHAIN = {t: 1 for t in ("click+", "click+/view", "view/click+")}


@query("answer_whole_queries", _answers_sql("C", _CHAIN))
def answer_whole_queries(spark, sf_dir):
    g = graph(spark, sf_dir, "C")
    dag, _ = measures.planned(g, _CHAIN, joinsizes.collected_stats(g))
    _, stored = views.pick_whole_queries(dag, g, 1e9)
    return _answers(spark, g, dag, _CHAIN, stored)


@query("answer_closures_only", _answers_sql("C", _CHAIN))
def answer_closures_only(spark, sf_dir):
    g, dag, _, picked = _selected(spark, sf_dir, "C", _CHAIN, 10.0, selection.pick_closures_only)
    _, stored = views.materialize(dag, g, picked)
    return _answers(spark, g, dag, _CHAIN, stored)


def cluster_views(dag: PlanDag, est: Estimator, g: EdgeGraph, texts: list[str], damping: float = 0.8) -> selection.Selection:
    """The clustering baseline's views on a planned graph: its queries become nodes that cost a scan."""
    out = selection.Selection(dag)
    for text in clustering.pick_by_clustering(texts, damping):
        node = dag.node(q.parse(text))
        if not node.operators:
            continue
        more = planner.needed_joins(dag) - set(est.joins.sizes)
        if more:
            est.joins = KnownJoins(dict(est.joins.sizes) | measures.join_sizes(g, more).sizes)
            planner.plan(dag, est)
            dag.usage_counts()
        _, delta = planner.replan_with(dag, est, node)
        if delta.choices:
            planner.apply_delta(dag, node, delta)
        node.materialized = True
        out.picked.append(node)
    planner.replan_full(dag, est)
    return out


@query("answer_by_clustering", _answers_sql("C", _CHAIN))
def answer_by_clustering(spark, sf_dir):
    g = graph(spark, sf_dir, "C")
    dag, est = measures.planned(g, _CHAIN, joinsizes.collected_stats(g))
    picked = cluster_views(dag, est, g, sorted(_CHAIN))
    _, stored = views.materialize(dag, g, picked)
    return _answers(spark, g, dag, _CHAIN, stored)


@query("view_lookup", duck_sql.with_edges("C", f"SELECT src, dst FROM ({duck_sql.pairs_sql(q.parse('click+'))[0]}) WHERE src IN (1, 2, 3, 5, 8, 13, 21, 34, 55, 89)"))
def view_lookup(spark, sf_dir):
    """Pairs of a stored closure with constant sources."""
    g, dag, _, picked = _selected(spark, sf_dir, "C", {"click+": 1}, 10.0)
    _, stored = views.materialize(dag, g, picked)
    whole = stored.get("click+") or Evaluator(dag, g).pairs(dag.nodes["click+"])
    return alg.lookup(whole, srcs=[1, 2, 3, 5, 8, 13, 21, 34, 55, 89]).df


@query("plan_table")
def plan_table(spark, sf_dir):
    g = graph(spark, sf_dir, "C")
    dag, _ = measures.planned(g, workloads.fixed_workload("C"), joinsizes.collected_stats(g))
    dag.usage_counts()
    return dag.to_df(spark)


@query("selection_trace")
def selection_trace(spark, sf_dir):
    return _selected(spark, sf_dir, "C", workloads.log_workload("C", 16))[3].trace_df(spark)


@query("view_catalog")
def view_catalog(spark, sf_dir):
    g, dag, _, picked = _selected(spark, sf_dir, "C", workloads.fixed_workload("C"))
    return views.materialize(dag, g, picked)[0].drop("path")


@query("accuracy_report")
def accuracy_report(spark, sf_dir):
    g = graph(spark, sf_dir, "C")
    work = workloads.fixed_workload("C")
    dag, _ = measures.planned(g, work, joinsizes.collected_stats(g))
    return measures.accuracy(dag, g, sorted(work))


@query("speedup_report")
def speedup_report(spark, sf_dir):
    """The workload by minimal automaton, by plan, and by plan with views: time, work and memory."""
    work = {t: f for t, f in zip(sorted(workloads.fixed_workload("C")), (6, 4, 3, 2, 1, 1), strict=True)}
    took = {}

    def timed_selection(dag, est, budget):
        began = time.perf_counter()
        picked = selection.select_views(dag, est, budget)
        took["select"] = time.perf_counter() - began
        return picked

    g, dag, est, picked = _selected(spark, sf_dir, "C", work, pick=timed_selection)
    began = time.perf_counter()
    catalog, stored = views.materialize(dag, g, picked)
    took["materialize"] = time.perf_counter() - began
    plain, _ = measures.planned(g, work, est.stats)

    def by(make):
        """Rows by the plain way; work by a second run that counts."""

        def run(text):
            def touched():
                counter = Counter()
                make(text, counter).count()
                return counter["pairs"]

            return make(text, None).count(), touched

        return run

    def by_plan(which, kept):
        def make(text, counter):
            runner = Evaluator(which, g, kept, count=counter is not None)
            runner.work = runner.work if counter is None else counter
            return runner.run(text)

        return make

    runs = measures.time_workload(spark, "min_dfa", work, by(lambda t, c: baselines.min_dfa(g, q.parse(t), work=c)))
    runs = runs.unionByName(measures.time_workload(spark, "planned", work, by(by_plan(plain, {}))))
    runs = runs.unionByName(measures.time_workload(spark, "views", work, by(by_plan(dag, stored))))
    stored_bytes = catalog.agg(F.coalesce(F.sum("bytes"), F.lit(0))).first()[0]
    return measures.report(runs, "planned", {"views": (float(stored_bytes), len(stored), took["select"], took["materialize"])}, graph_bytes=experiments.graph_bytes(g))


# The experiments. Workloads come from the log of each graph; times are of the session.
_RUNS: dict[tuple[str, str], list[tuple]] = {}


def _log_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of all queries of the log on each graph, made once per session."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _RUNS:
        _RUNS[key] = experiments.log_runs({name: graph(spark, sf_dir, name) for name in "HCBT"})
    return spark.createDataFrame(_RUNS[key], measures.RUNS)


_LOGS = {name: list(workloads.log_workload(name, experiments.LOG_QUERIES)) for name in "HCBT"}
_FIRST = [(name, text, x.name) for name, texts in _LOGS.items() for text in texts for x in sorted(q.first_labels(q.parse(text)), key=str)]
_FIRST_SQL = ", ".join(f"('{name}', '{text}', '{label}')" for name, text, label in _FIRST)
_CARDS_SQL = " UNION ALL ".join(f"SELECT '{name}' AS graph, label, count(*) AS n FROM ({duck_sql.EDGES[name]}) GROUP BY label" for name in "HCBT")


@query("log_workloads", f"SELECT graph, rpq, CAST(sum(n) AS BIGINT) AS freq FROM (VALUES {_FIRST_SQL}) AS f(graph, rpq, label) JOIN ({_CARDS_SQL}) USING (graph, label) GROUP BY graph, rpq")
def log_workloads(spark, sf_dir):
    """The log's distinct queries on all graphs; each edge that a path of a query can begin with counts as one asking."""
    cards = None
    for name in "HCBT":
        more = graph(spark, sf_dir, name).edges.groupBy("label").agg(F.count("*").alias("n")).select(F.lit(name).alias("graph"), "label", "n")
        cards = more if cards is None else cards.unionByName(more)
    first = spark.createDataFrame(_FIRST, "graph string, rpq string, label string")
    return cards.join(F.broadcast(first), ["graph", "label"]).groupBy("graph", "rpq").agg(F.sum("n").alias("freq"))


@query("budget_report")
def budget_report(spark, sf_dir):
    return experiments.budgets(graph(spark, sf_dir, "C"), workloads.log_workload("C", 4))


@query("equal_bytes_report")
def equal_bytes_report(spark, sf_dir):
    return experiments.equal_bytes(graph(spark, sf_dir, "C"), workloads.log_workload("C", 6))


@query("competitor_report")
def competitor_report(spark, sf_dir):
    return experiments.competitors(graph(spark, sf_dir, "C"), workloads.log_workload("C", 4), 1.0, cluster_views)


@query("workload_size_report")
def workload_size_report(spark, sf_dir):
    return experiments.workload_sizes(graph(spark, sf_dir, "T"), workloads.log_workload("T", 4))


@query("log_pattern_report")
def log_pattern_report(spark, sf_dir):
    return measures.by_pattern(_log_runs(spark, sf_dir), "views", "planned")


@query("log_speedup_report")
def log_speedup_report(spark, sf_dir):
    """Queries by range of speedup, by plan over automaton and with views over plan."""
    runs = _log_runs(spark, sf_dir)
    first = measures.speedup_distribution(runs, "planned", "min_dfa").withColumn("method", F.lit("planned over min_dfa"))
    return first.unionByName(measures.speedup_distribution(runs, "views", "planned").withColumn("method", F.lit("views over planned")))


@query("work_report")
def work_report(spark, sf_dir):
    return experiments.work_of(graph(spark, sf_dir, "C"), workloads.fixed_workload("C"))


_LATE = {t: 1 for t in ("click+/view/purchase", "view/click+/error", "(click|view)+", "click+/error", "error*/view")}


@query("answer_late_queries", _answers_sql("C", _LATE))
def answer_late_queries(spark, sf_dir):
    """Queries that come after selection, planned over the stored views of others."""
    g, dag, est, picked = _selected(spark, sf_dir, "C", _CHAIN, 10.0)
    _, stored = views.materialize(dag, g, picked)
    measures.plan_late(dag, est, g, sorted(_LATE))
    return _answers(spark, g, dag, _LATE, stored)


@query("clustered_layouts", duck_sql.answer_sql("B", "^in_region/^seller_nation/^offered_by"))
def clustered_layouts(spark, sf_dir):
    """A query on the written layouts, one sorted by each end."""
    key = (spark.sparkContext.applicationId, sf_dir, "B written")
    if key not in _GRAPHS:
        path = f"{shared_folder(spark)}/layouts-{uuid.uuid4().hex}"
        graph(spark, sf_dir, "B").write(path)
        _GRAPHS[key] = EdgeGraph.read(spark, path)
    g, text = _GRAPHS[key], "^in_region/^seller_nation/^offered_by"
    dag, _ = measures.planned(g, {text: 1}, joinsizes.collected_stats(g))
    return evaluate(dag, g, text)


# Streams.
@query("streaming_edges_batch_equiv", duck_sql.with_edges("C", "SELECT src, label, dst FROM edges"))
def streaming_edges_batch_equiv(spark, sf_dir):
    """The chain graph kept up over three micro-batches."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    cut = events.agg(F.percentile_approx(F.unix_micros("ts"), [0.33, 0.66]).alias("p")).first().p
    part = F.when(F.unix_micros("ts") <= cut[0], 0).when(F.unix_micros("ts") <= cut[1], 1).otherwise(2)
    keeper = ChainMaintainer(spark, "click")
    for i in range(3):
        keeper.add(events.where(part == i), i)
    return keeper.edges


@query("streaming_closure_batch_equiv", duck_sql.answer_sql("C", "click+"))
def streaming_closure_batch_equiv(spark, sf_dir):
    """The closure of clicks kept up over two micro-batches."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    cut = events.agg(F.percentile_approx(F.unix_micros("ts"), 0.6).alias("p")).first().p
    keeper = ChainMaintainer(spark, "click")
    keeper.add(events.where(F.unix_micros("ts") <= cut), 0)
    keeper.add(events.where(F.unix_micros("ts") > cut), 1)
    return keeper.pairs
