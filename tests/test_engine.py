import random
from collections import Counter

import pytest

from pathviews.catalog import CORE_ORACLES, CORE_QUERIES, flagship
from pathviews.operators import algebra as alg
from pathviews.operators import baselines, joinsizes, views
from pathviews.operators.execute import Evaluator, execute_workload
from pathviews.functions import experiments, measures
from pathviews.plans import planner, selection
from pathviews.plans import rpq as q
from pathviews.plans.estimate import Estimator
from pathviews.plans.plandag import PlanDag
from pathviews.sources import workloads
from pathviews.sources.graph import EdgeGraph, similar_edges
from pathviews.streaming import maintenance
from tests import paths
from tests.conftest import DATA


def graph_of(spark, edges) -> EdgeGraph:
    rows = [(a, k, b) for k, v in edges.items() for a, b in v]
    return EdgeGraph.from_triples(spark.createDataFrame(rows, "src long, label string, dst long"))


def found(df):
    rows = [tuple(r) for r in df.select("src", "dst").collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.fixture(scope="module")
def f1(spark):
    g = graph_of(spark, paths.F1)
    g = EdgeGraph(alg.settled(g.edges))
    dag, est = measures.planned(g, dict.fromkeys(paths.F1_WORKLOAD, 1), joinsizes.collected_stats(g), joins="exact", fixed_depth=6)
    return g, dag, est


def test_seeded_closure_keeps_steps_between(spark):
    g = graph_of(spark, {"d": [(8, 12), (12, 13), (13, 14)]})
    only = spark.createDataFrame([(8,)], "id long")
    assert found(alg.closure(alg.scan(g, "d"), srcs=only).df) == {(8, 12), (8, 13), (8, 14)}
    end = spark.createDataFrame([(14,)], "id long")
    assert found(alg.closure(alg.scan(g, "d"), dsts=end).df) == {(8, 14), (12, 14), (13, 14)}


@pytest.mark.parametrize("text", ["x?/y", "x/y?", "x?/y?"])
def test_empty_path_lets_all_rows_through(spark, text):
    edges = {"x": [(1, 2)], "y": [(2, 3)]}
    g = graph_of(spark, edges)
    assert found(alg.emit(alg.reference(g, q.parse(text)), g)) == paths.answer(edges, text)


def test_cycle(spark):
    g = graph_of(spark, {"z": [(1, 2), (2, 3), (3, 1)]})
    sizes = {t: alg.emit(alg.reference(g, q.parse(t)), g).count() for t in ("z+", "z*", "z?")}
    assert sizes == {"z+": 9, "z*": 9, "z?": 6}


def _written(monkeypatch):
    """Tables that closures write from now on."""
    tables, write = [], alg.settled_and_counted
    monkeypatch.setattr(alg, "settled_and_counted", lambda frame: tables.append(1) or write(frame))
    return tables


@pytest.mark.parametrize("strategy", ["components", "doubling"])
def test_long_cycle_needs_no_rounds(spark, monkeypatch, strategy):
    """A cycle with a way in and a way out: rounds as many as nodes, or ever larger joins, would not end at size."""
    n, tables = 300, _written(monkeypatch)
    g = graph_of(spark, {"z": [(i, (i + 1) % n) for i in range(n)] + [(-2, -1), (-1, 0), (0, 900), (900, 901)]})
    df = alg.closure(alg.scan(g, "z"), strategy=strategy).df
    total = df.agg({"*": "count"}).first()[0]
    assert total == df.distinct().count() == n * (n + 2) + 2 * (n + 2) + 1 + 1
    assert len(tables) == 1


def test_closure_from_sources_and_to_targets_needs_no_rounds(spark, monkeypatch):
    n, tables = 40, _written(monkeypatch)
    z = [(i, (i + 1) % n) for i in range(n)] + [(0, 900), (900, 901)]
    g = graph_of(spark, {"z": z})
    ends = spark.createDataFrame([(0,), (900,), (901,), (7777,)], "id long")
    want = paths.answer({"z": z}, "z+")
    keep = {0, 900, 901}
    assert found(alg.closure(alg.scan(g, "z"), srcs=ends).df) == {p for p in want if p[0] in keep}
    assert found(alg.closure(alg.scan(g, "z"), dsts=ends).df) == {p for p in want if p[1] in keep}
    assert len(tables) == 2


@pytest.mark.parametrize("run", [baselines.min_dfa, baselines.reverse_nfa])
def test_automata_walk_long_paths_without_rounds(spark, monkeypatch, run):
    """Rounds as many as the path is long made the log's runs by automaton endless."""
    edges = {"x": [(i, i + 1) for i in range(-60, 0)] + [(0, -60), (5, 5)], "y": [(0, 5), (5, -7)]}
    g, tables, write = graph_of(spark, edges), [], baselines.settled_and_counted
    monkeypatch.setattr(baselines, "settled_and_counted", lambda frame: tables.append(1) or write(frame))
    for text in ("x/y", "x+/y*", "(x|^y)*/y"):
        assert found(run(g, q.parse(text))) == paths.answer(edges, text), text
    assert len(tables) == 3


def test_closure_with_null_ends(spark):
    """As in SQL, no step goes on from a null end, and a null source leads on."""
    steps = spark.createDataFrame([(None, 1), (1, 2), (2, 1), (2, None)], "src long, dst long")
    got = {tuple(r) for r in alg.closure(alg.PairSet(steps)).df.collect()}
    assert got == {(None, 1), (None, 2), (None, None), (1, 1), (1, 2), (2, 1), (2, 2), (1, None), (2, None)}


def test_closures_by_components_and_by_rounds_agree(spark, monkeypatch):
    draw = random.Random(5)
    steps = sorted({(draw.randrange(60), draw.randrange(60)) for _ in range(75)})
    g = graph_of(spark, {"z": steps})
    want = found(alg.closure(alg.scan(g, "z"), strategy="seminaive").df)
    assert found(alg.closure(alg.scan(g, "z")).df) == want
    monkeypatch.setattr(alg.reach, "MOST_STEPS", 10)
    assert found(alg.closure(alg.scan(g, "z"), strategy="doubling").df) == want


def test_exact_join_sizes_join_no_tables_of_nodes(spark, monkeypatch):
    """One grouping for all pairs: a join per pair would send its nodes to the driver to broadcast them."""
    g, plans = graph_of(spark, paths.F1), []
    frame = type(g.edges)
    collect = frame.collect
    monkeypatch.setattr(frame, "collect", lambda self: plans.append(self._jdf.queryExecution().optimizedPlan().toString()) or collect(self))
    sizes = joinsizes.exact_join_sizes(g, {(a, b) for a in paths.F1 for b in paths.F1}).sizes
    truth = paths.SetJoins(paths.F1)
    assert sizes == {(a, b): truth.size(q.parse(a), q.parse(b)) for a, b in sizes} and len(sizes) == len(paths.F1) ** 2
    assert plans and not any("Join" in p for p in plans)


def test_from_triples_drops_nulls_and_repeats(spark):
    frame = spark.createDataFrame([(1, "a", 2), (1, "a", 2), (None, "a", 2), (1, None, 2)], "src long, label string, dst long")
    assert EdgeGraph.from_triples(frame).edges.count() == 1


def test_written_layouts(spark, tmp_path):
    graph_of(spark, paths.F1).write(str(tmp_path), 2)
    g = EdgeGraph.read(spark, str(tmp_path))
    assert found(alg.scan(g, "b", inv=True, by_dst=True).df) == {(6, 5), (7, 5)}
    plan = alg.scan(g, "b").df._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(label" in plan


def test_worked_example_answers_and_views(spark, f1):
    g, dag, est = f1
    for text in paths.F1_WORKLOAD:
        assert found(Evaluator(dag, g).run(text)) == paths.answer(paths.F1, text)
    picked = selection.select_views(dag, est, 12)
    assert sorted(picked.keys()) == ["a/b/c", "b/c"]
    catalog, stored = views.materialize(dag, g, picked)
    assert {r.rpq: r.card for r in catalog.collect()} == {"a/b/c": 8, "b/c": 2}
    for text in paths.F1_WORKLOAD:
        assert found(Evaluator(dag, g, stored).run(text)) == paths.answer(paths.F1, text)
    assert set(views.load_views(catalog, g.version)) == set(stored) and not views.load_views(catalog, "other")
    small, kept = views.materialize(dag, g, picked, budget=3)
    assert [r.rpq for r in small.collect()] == ["b/c"]


def test_evaluators_agree_on_random_graphs(spark):
    draw = random.Random(11)
    for _ in range(5):
        edges, r = paths.random_graph(draw), paths.random_query(draw, 3)
        text, want = str(r), paths.answer(edges, str(r))
        g = EdgeGraph(alg.settled(graph_of(spark, edges).edges))
        dag = PlanDag.build([text])


        planner.plan(dag, Estimator(paths.stats(edges), paths.SetJoins(edges)))
        assert found(Evaluator(dag, g).run(text)) == want, text
        assert found(Evaluator(dag, g, sip=False, loop="partial").run(text)) == want, text
        assert found(Evaluator(dag, g, eps="eager").run(text)) == want, text
        assert found(baselines.min_dfa(g, r)) == want, text
        assert found(baselines.reverse_nfa(g, r)) == want, text
        assert found(baselines.split_batch(g, r)) == want, text


def test_join_sizes(spark, f1):
    g, dag, _ = f1
    need = planner.needed_joins(dag)
    exact = joinsizes.exact_join_sizes(g, need).sizes
    truth = paths.SetJoins(paths.F1)
    assert exact == {(a, b): truth.size(q.parse(a), q.parse(b)) for a, b in need}
    # All targets drawn, each once: the sample is the whole.
    whole = joinsizes.known_from(joinsizes.sampled_join_sizes(g, need, 100, replace=False)).sizes
    assert whole == exact
    one = joinsizes.sampled_join_sizes(g, need, 3, seed=4)
    again = joinsizes.sampled_join_sizes(EdgeGraph(g.edges.repartition(7)), need, 3, seed=4)
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, again.collect()))
    card = joinsizes.join_card_exact(g, "b", "c").first()
    assert (card.pairs, card.join_nodes) == (2, 2)


def test_split_costs(f1):
    _, _, est = f1
    assert len(baselines.splits(q.parse("a/b/c/d/a"))) == 1 + 4 + 6 + 4
    asked = baselines.split_joins(q.parse("a/b/c"))
    assert ("a", "b/c") in asked and ("b", "c") in asked
    est.joins = paths.SetJoins(paths.F1)
    assert baselines.split_cost([q.parse("a"), q.parse("b/c")], est) > 0


def test_workload_tools(spark, f1):
    g, dag, _ = f1
    log = spark.createDataFrame([("b|a",), ("a|b",), ("a/b ",), (None,)], "rpq string")
    assert workloads.canonical_workload(workloads.workload_from_log(log)) == {"a|b": 2, "a/b": 1}
    work = workloads.log_workload("C", 12)
    assert work == workloads.log_workload("C", 12) and 3 < sum(work.values()) / len(work) < 6
    assert all(sum(s.values()) == 10 for s in workloads.samples(work, 10))
    runs = execute_workload(dag, g, {"a/b/c/d*": 2}).collect()
    assert runs[0].rows == 24 and runs[0].freq == 2


def test_reports(spark):
    rows = [("x", "a/b", 2, 1, 1.0, 10), ("y", "a/b", 2, 1, 4.0, 50), ("x", "a*", 1, 1, 1.0, 1), ("y", "a*", 1, 1, 0.5, 1)]
    runs = spark.createDataFrame(rows, measures.RUNS)
    out = {r.method: r for r in measures.report(runs, "y", {"x": (32.0, 1, 0.0, 3.0)}, 16.0).collect()}
    assert out["x"].speedup == pytest.approx(8.5 / 3) and out["x"].mem_ratio == 2
    assert out["x"].speedup_with_materialization == pytest.approx(8.5 / 6)
    assert {r.speedup: r.queries for r in measures.speedup_distribution(runs, "x", "y").collect()} == {"2-10": 1, "<1": 1}
    assert {r.pattern: r.share for r in measures.by_pattern(runs, "x", "y").collect()} == {"/": 50.0, "()*": 50.0}


def test_stream_of_files_equals_batch(spark, tmp_path):
    events = spark.read.parquet(f"{DATA}/events.parquet")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = maintenance.windowed_label_stats(maintenance.read_events(spark, str(tmp_path / "in"), 1), "1 day", late="3650 days")
    running = stream.writeStream.format("memory").queryName("label_stats").outputMode("complete").start()
    running.processAllAvailable()
    running.stop()
    assert spark.table("label_stats").selectExpr("sum(n)").first()[0] == events.count()


def test_insert_into_concat(spark):
    df = lambda *rows: spark.createDataFrame(list(rows) or [], "src long, dst long")
    known = df((1, 3))
    grown = maintenance.insert_into_concat(known, df((1, 2)), df((2, 3)), df((9, 2)), df((2, 4)))
    assert found(grown) == {(1, 3), (1, 4), (9, 3), (9, 4)}


def test_similar_edges_are_the_nearest(spark):
    import numpy as np

    rows = spark.read.parquet(f"{DATA}/embeddings.parquet").limit(60).collect()
    frame = spark.createDataFrame(rows)
    got = {}
    for r in similar_edges(frame, k=2, block=16).collect():
        got.setdefault(r.src, set()).add(r.dst)
    x = np.array([r.embedding for r in rows], dtype=float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = np.argsort(-(x @ x.T - 2 * np.eye(len(x))), axis=1)[:, :2]
    assert got == {r.vec_id: {rows[j].vec_id for j in near[i]} for i, r in enumerate(rows)}


def test_work_is_counted_alike(spark, f1):
    """A plan of one scan, and an automaton of one move, both yield the label's edges; a view only its rows."""
    g, _, _ = f1
    work = experiments.work_of(g, {"b/c": 1, "b": 1}, share=1e6)
    pairs = {(r.method, r.rpq): r.pairs for r in work.collect()}
    b = len(paths.F1["b"])
    assert pairs["planned", "b"] == b and pairs["min_dfa", "b"] == 2 * b
    assert pairs["views", "b/c"] == len(paths.answer(paths.F1, "b/c")) < pairs["planned", "b/c"]


def test_budgets_and_equal_bytes(spark, f1):
    g, _, _ = f1
    work = {"a/b/c": 2, "b/c": 3}
    rows = {r.share: r for r in experiments.budgets(g, work, (1e-3, 1e6)).collect()}
    assert rows[1e-3].n_views == 0 and rows[1e-3].bytes == 0
    assert rows[1e6].n_views >= 1 and rows[1e6].modelled_cost < rows[1e-3].modelled_cost and rows[1e6].mem_ratio > 0
    assert rows[1e6].speedup_with_materialization < rows[1e6].speedup
    same = {r.method: r for r in experiments.equal_bytes(g, work, 1e6).collect()}
    assert same["whole_queries"].bytes <= same["selection"].bytes


def test_log_covers_all_graphs():
    for name in "HCBT":
        work = workloads.log_workload(name, experiments.LOG_QUERIES)
        assert len(work) == experiments.LOG_QUERIES and all(str(q.parse(t)) == t for t in work)


def test_closures_come_in_short_lists():
    """Spark holds all pairs of a row of lists at once: 300 nodes on a ring, and what they lead to, must not be one row."""
    import numpy as np

    from pathviews.operators import reach

    ring, tail = np.arange(300), np.arange(300, 900)
    src, dst = np.concatenate([ring, [0], tail[:-1]]), np.concatenate([np.roll(ring, -1), [300], tail[1:]])
    shape, pairs = reach.shape_of(src, dst), []
    for batch in reach.lists_of(shape, np.unique(src)):
        for srcs, dsts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            assert len(srcs) * len(dsts) <= reach.ROW_PAIRS
            pairs += [(a, b) for a in srcs for b in dsts]
    assert len(pairs) == len(set(pairs))
    assert set(pairs) == {(a, b) for a in range(899) for b in range(900) if a < 300 or a < b}


def test_closures_make_small_files(spark, tmp_path):
    """Two million pairs of a chain, far under a byte each: runs of a target, and the same few sources again and again."""
    n = 2000
    steps = spark.range(n).selectExpr("id * 7919 AS src", "(id + 1) * 7919 AS dst")
    alg.closure(alg.PairSet(steps)).df.write.parquet(str(tmp_path / "pairs"))
    assert spark.read.parquet(str(tmp_path / "pairs")).distinct().count() == n * (n + 1) // 2
    assert sum(f.stat().st_size for f in (tmp_path / "pairs").glob("*.parquet")) < n * (n + 1) // 8


def test_closures_to_targets_make_small_files(spark, tmp_path):
    n = 2000
    steps = spark.range(n).selectExpr("id * 7919 AS src", "(id + 1) * 7919 AS dst")
    ends = spark.range(n // 2, n + 1).selectExpr("id * 7919 AS id")
    alg.closure(alg.PairSet(steps), dsts=ends).df.write.parquet(str(tmp_path / "pairs"))
    pairs = sum(range(n // 2, n + 1))
    assert spark.read.parquet(str(tmp_path / "pairs")).distinct().count() == pairs
    assert sum(f.stat().st_size for f in (tmp_path / "pairs").glob("*.parquet")) < pairs // 4


@pytest.mark.parametrize("ends", [{}, {"srcs": [0]}, {"dsts": [2]}])
def test_closures_declare_their_ends_without_nulls(spark, ends):
    """Files of closures need no levels for nulls, unless steps have any."""
    given = {k: spark.createDataFrame([(i,) for i in v], "id long") for k, v in ends.items()}
    steps = spark.createDataFrame([(0, 1), (1, 2)], "src long, dst long")
    assert not any(f.nullable for f in alg.closure(alg.PairSet(steps), **given).df.schema)
    more = alg.closure(alg.PairSet(steps.union(spark.sql("SELECT 2L, CAST(NULL AS BIGINT)")))).df
    assert all(f.nullable for f in more.schema) and more.where("dst IS NULL").count() == 3


def test_label_constrained_reach_makes_small_files(spark, tmp_path):
    n = 2000
    edges = spark.range(n).selectExpr("id * 7919 AS src", "IF(id % 3 = 0, 'a', 'b') AS label", "(id + 1) * 7919 AS dst")
    alg.label_constrained_reach(EdgeGraph(edges), ["a", "b"]).df.write.parquet(str(tmp_path / "pairs"))
    assert spark.read.parquet(str(tmp_path / "pairs")).distinct().count() == n * (n + 1) // 2
    assert sum(f.stat().st_size for f in (tmp_path / "pairs").glob("*.parquet")) < n * (n + 1) // 8


def test_planned_closure_of_alternatives_makes_small_files(spark, tmp_path):
    n = 2000
    edges = spark.range(n).selectExpr("id * 7919 AS src", "IF(id % 3 = 0, 'a', 'b') AS label", "(id + 1) * 7919 AS dst")
    g = EdgeGraph(edges)
    dag, _ = measures.planned(g, {"(a|b)+": 1}, joinsizes.collected_stats(g))
    Evaluator(dag, g).run("(a|b)+").write.parquet(str(tmp_path / "pairs"))
    assert spark.read.parquet(str(tmp_path / "pairs")).distinct().count() == n * (n + 1) // 2
    assert sum(f.stat().st_size for f in (tmp_path / "pairs").glob("*.parquet")) < n * (n + 1) // 8


def test_two_closures_meet_without_a_join(spark):
    """A chain of 60 nodes twice over: closures meet in 34,220 ways, but lead to 1,711 ends; negative nodes and rings, too."""
    draw = random.Random(5)
    some = sorted({(draw.randrange(-30, 30), lab, draw.randrange(-30, 30)) for lab in "ab" for _ in range(40)})
    for triples in ([(i, lab, i + 1) for i in range(59) for lab in "ab"], some):
        g = EdgeGraph(spark.createDataFrame(triples, "src long, label string, dst long"))
        dag, _ = measures.planned(g, {"a*/b*": 1}, joinsizes.collected_stats(g))
        a, b = (alg.closure(alg.scan(g, lab)) for lab in "ab")
        met = alg.followed(a, b)
        assert sorted(map(tuple, met.collect())) == sorted(map(tuple, alg.joined(a.df, b.df).distinct().collect()))
        assert found(Evaluator(dag, g).run("a*/b*")) == found(alg.emit(alg.concat(alg.PairSet(a.df, True), alg.PairSet(b.df, True)), g))


def test_flagship(spark):
    assert flagship(spark, DATA).count() == 47


@pytest.mark.parametrize("name", ["concat4_commerce", "plus_cyclic", "optional_then_loop", "cross_graph", "label_pair_synopsis", "est_pair_uniform", "workload_freq", "streaming_edges_batch_equiv", "restricted_targets", "answer_late_queries", "clustered_layouts"])
def test_registered_queries(same, name):
    same(CORE_QUERIES[name], CORE_ORACLES[name])


@pytest.mark.parametrize(("name", "least"), [("pattern_histogram", 500), ("log_workloads", 2000)])
def test_logs_come_from_tables(spark, same, name, least):
    """A table of 1000 events asks more often than the made-up logs did."""
    same(CORE_QUERIES[name], CORE_ORACLES[name])
    assert CORE_QUERIES[name](spark, DATA).agg({"freq": "sum"}).first()[0] > least


@pytest.fixture
def whole_log(monkeypatch):
    """The log's queries as {graph: texts}; runs of reports take made-up times, nothing is evaluated or stored."""
    from pathviews import catalog

    made = lambda spark, method, work, run, warm=0: spark.createDataFrame([(method, t, f, 1, {"min_dfa": 4.0, "planned": 3.0, "views": 1.0}[method], 0) for t, f in work.items()], measures.RUNS)
    monkeypatch.setattr(catalog, "_RUNS", {})
    monkeypatch.setattr(experiments.measures, "time_workload", made)
    monkeypatch.setattr(experiments.views, "materialize", lambda dag, g, picked: (g.edges.sparkSession.createDataFrame([], "card long, bytes long"), {}))
    return {name: workloads.log_workload(name, experiments.LOG_QUERIES) for name in "HCBT"}


def test_log_pattern_report_takes_the_whole_log(spark, whole_log):
    want = Counter(q.pattern_of(q.parse(t)) for work in whole_log.values() for t in work)
    got = {r.pattern: r for r in CORE_QUERIES["log_pattern_report"](spark, DATA).collect()}
    assert {p: r.queries for p, r in got.items()} == want and sum(want.values()) == 60
    assert sum(r.share for r in got.values()) == pytest.approx(100) and {r.speedup for r in got.values()} == {3.0}


def test_log_speedup_report_takes_the_whole_log(spark, whole_log):
    asked = sum(sum(work.values()) for work in whole_log.values())
    got = {(r.method, r.speedup, r.queries, r.with_repeats) for r in CORE_QUERIES["log_speedup_report"](spark, DATA).collect()}
    assert got == {("planned over min_dfa", "1-2", 60, asked), ("views over planned", "2-10", 60, asked)}


def test_speedup_report_counts_the_cost_of_views(spark, monkeypatch):
    """Selection and materialization are timed; the queries themselves are not run here."""
    from pathviews import catalog

    made = lambda spark, method, work, run: spark.createDataFrame([(method, "click+", 1, 1, 0.5 if method == "views" else 1.0, 1)], measures.RUNS)
    monkeypatch.setattr(catalog.measures, "time_workload", made)
    out = {r.method: r for r in catalog.speedup_report(spark, DATA).collect()}
    views = out["views"]
    assert views.select_s > 0 and views.materialize_s > 0 and views.speedup == 2.0
    assert views.speedup_with_materialization == pytest.approx(1.0 / (0.5 + views.materialize_s))
    assert out["planned"].select_s == out["planned"].materialize_s == 0
