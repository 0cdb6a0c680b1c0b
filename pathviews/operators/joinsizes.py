"""Join sizes for the estimator: exact, from a synopsis of label pairs, or by batched sampling."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans import automata as auto
from ..plans import rpq as q
from ..plans.estimate import KnownJoins, LabelStats
from ..sources.graph import EdgeGraph, label_stats
from ..sources.shared import settled
from . import algebra as alg


def collected_stats(g: EdgeGraph) -> dict[str, LabelStats]:
    """Statistics per label; one row per label reaches the driver."""
    return {r.label: LabelStats(float(r.card), float(r.n_src), float(r.n_dst)) for r in label_stats(g).collect()}


def oriented(g: EdgeGraph) -> DataFrame:
    """Edges in both directions: (label text, near, far)."""
    there = g.edges.select("label", F.col("src").alias("near"), F.col("dst").alias("far"))
    back = g.edges.select(F.concat(F.lit("^"), "label").alias("label"), F.col("dst").alias("near"), F.col("src").alias("far"))
    return there.unionByName(back)


def join_card_exact(g: EdgeGraph, l1: str, l2: str) -> DataFrame:
    """Pairs of edges that meet, as the sum of in-degree times out-degree over joining nodes."""
    ins = g.edges.where(F.col("label") == l1).groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("i"))
    outs = g.edges.where(F.col("label") == l2).groupBy(F.col("src").alias("id")).agg(F.count("*").alias("o"))
    return ins.join(outs, "id").agg(F.coalesce(F.sum(F.col("i") * F.col("o")), F.lit(0)).alias("pairs"), F.count("*").alias("join_nodes"))


def label_pair_synopsis(g: EdgeGraph) -> DataFrame:
    """For each pair of labels: joining nodes, and distinct targets of the joined pairs.

    Nodes carry the set of labels that end at them; a node's set is bounded by the number of labels, so
    no pair of edges is materialized.
    """
    ends = g.edges.groupBy(F.col("dst").alias("id")).agg(F.collect_set("label").alias("ins"))
    begins = g.edges.select(F.col("src").alias("id"), F.col("label").alias("l2"), "dst")
    meet = begins.join(ends, "id").select("id", F.explode("ins").alias("l1"), "l2", "dst")
    return meet.groupBy("l1", "l2").agg(F.count_distinct("id").alias("join_nodes"), F.count_distinct("dst").alias("n_dst"))


def exact_join_sizes(g: EdgeGraph, need: set[tuple[str, str]], work=None) -> KnownJoins:
    """The nodes that end a label's edge and begin a non-empty match, counted for every asked pair.

    Nodes carry the labels that end at them and the matches that begin at them, so one exchange serves all pairs and no
    table of nodes is sent to the driver.
    """
    if not need:
        return KnownJoins({})
    tagged = lambda ids, label, then: ids.select("id", F.lit(label).cast("string").alias("label"), F.lit(then).cast("string").alias("then"))
    parts = []
    for label in sorted({a for a, _ in need}):
        x = q.parse(label)
        parts.append(tagged(alg.scan(g, x.name, x.inv).df.select(F.col("dst").alias("id")), label, None))
    for then in sorted({b for _, b in need}):
        parts.append(tagged(alg.reference(g, q.parse(then)).df.select(F.col("src").alias("id")), None, then))
    ends = parts[0]
    for p in parts[1:]:
        ends = ends.unionByName(p)
    nodes = ends.where("id IS NOT NULL").groupBy("id").agg(F.collect_set("label").alias("ins"), F.collect_set("then").alias("outs"))
    meet = nodes.select(F.explode("ins").alias("label"), "outs").select("label", F.explode("outs").alias("then"))
    found = {(r.label, r.then): float(r.n) for r in meet.groupBy("label", "then").agg(F.count("*").alias("n")).collect()}
    return KnownJoins({pair: found.get(pair, 0.0) for pair in sorted(need)})


def sampled_join_sizes(g: EdgeGraph, need: set[tuple[str, str]], sample: int = 10, seed: int = 0, replace: bool = True, most_steps: int | None = None) -> DataFrame:
    """Estimates for all asked pairs at once: (label, then, draws, hits, n_dst, estimate).

    From the targets of each label ``sample`` are drawn by seeded hashes, so that the draw does not depend
    on partitioning: with replacement, draw i takes the target of least hash under i; without, the draws are
    those of the least hashes. Tasks keep only their best of each draw, so no label is sorted. All draws of
    all pairs walk one frontier through their automata; a draw that matches leaves it at once.
    """
    spark = g.edges.sparkSession
    pairs = sorted(need)
    probes, moves = [], []
    for i, (label, then) in enumerate(pairs):
        probes.append((i, label, then))
        moves += [(i, s, ("^" if inv else "") + name, t, t in a.accepting) for a in (auto.min_dfa_of(q.parse(then)),) for s, name, inv, t in a.rows()]
    schema = "probe int, state int, label string, next int, done boolean"
    table = F.broadcast(spark.createDataFrame(moves, schema))
    asked = spark.createDataFrame(probes, "probe int, label string, then string")
    edges = oriented(g)
    used = sorted({p[1] for p in probes})
    targets = edges.where(F.col("label").isin(used)).select("label", F.col("far").alias("id"))
    counts = targets.groupBy("label").agg(F.count_distinct("id").alias("n_dst"))
    drawn = asked.join(F.broadcast(counts), "label", "left").na.fill(0, ["n_dst"])
    if replace:
        best = targets.groupBy("label").agg(*(F.min_by("id", F.xxhash64("id", F.lit(seed), F.lit(i))).alias(f"d{i}") for i in range(sample)))
        chosen = best.select("label", F.posexplode(F.array(*(f"d{i}" for i in range(sample)))).alias("draw", "id"))
    else:
        order = Window.partitionBy("label").orderBy(F.xxhash64("id", F.lit(seed)), "id")
        chosen = targets.distinct().withColumn("draw", F.row_number().over(order)).where(F.col("draw") <= sample)
    picks = settled(asked.join(chosen, "label").select("probe", "draw", "id"))
    frontier = picks.select("probe", "draw", F.col("id").alias("node"), F.lit(0).alias("state"))
    seen, hits, steps = frontier, None, 0
    while (most_steps is None or steps < most_steps) and not frontier.isEmpty():
        ahead = frontier.join(table, ["probe", "state"])
        stepped = ahead.join(edges.withColumnRenamed("label", "by"), (ahead.node == F.col("near")) & (ahead.label == F.col("by")))
        stepped = settled(stepped.select("probe", "draw", F.col("far").alias("node"), F.col("next").alias("state"), "done").distinct())
        done = stepped.where("done").select("probe", "draw").distinct()
        hits = done if hits is None else hits.unionByName(done)
        fresh = stepped.select("probe", "draw", "node", "state").join(done, ["probe", "draw"], "left_anti")
        frontier = settled(fresh.join(seen, ["probe", "draw", "node", "state"], "left_anti"))
        seen, steps = seen.unionByName(frontier), steps + 1
    found = (hits if hits is not None else frontier.select("probe", "draw")).distinct().groupBy("probe").agg(F.count("*").alias("hits"))
    draws = picks.groupBy("probe").agg(F.count("*").alias("draws"))
    out = drawn.join(draws, "probe", "left").join(found, "probe", "left").na.fill(0, ["draws", "hits"])
    share = F.when(F.col("draws") > 0, F.col("hits") / F.col("draws")).otherwise(0.0)
    return out.select("label", "then", "draws", "hits", "n_dst", (share * F.col("n_dst")).alias("estimate"))


def known_from(sampled: DataFrame) -> KnownJoins:
    """A sampled table as the planner's strategy; a row per asked pair reaches the driver."""
    return KnownJoins({(r.label, r.then): float(r.estimate) for r in sampled.collect()})
