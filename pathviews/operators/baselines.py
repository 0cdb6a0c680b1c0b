"""Ways to answer queries without the planner: automata, and a split chain run in parallel."""

from __future__ import annotations

from collections import Counter
from concurrent.futures import ThreadPoolExecutor
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import automata as auto
from ..plans import rpq as q
from ..plans.estimate import Estimate, Estimator
from ..sources.graph import EdgeGraph
from ..sources.shared import settled, settled_and_counted
from . import algebra as alg
from . import reach
from .algebra import PairSet


def _moves(g: EdgeGraph, rows: list[tuple[int, str, bool, int]]) -> DataFrame:
    """(src, state, dst, next): edges under each move. The moves are as many as a query's transitions."""
    spark = g.edges.sparkSession
    table = F.broadcast(spark.createDataFrame(rows, "state int, label string, inv boolean, next int"))
    edges = g.edges.where(F.col("label").isin(sorted({r[1] for r in rows})))
    ends = edges.join(table, "label")
    far, near = F.when(F.col("inv"), F.col("src")).otherwise(F.col("dst")), F.when(F.col("inv"), F.col("dst")).otherwise(F.col("src"))
    return ends.select(near.alias("near"), "state", far.alias("far"), "next")


def _walk_by_components(g: EdgeGraph, a: auto.Automaton, rows: list[tuple[int, str, bool, int]], starts: frozenset[int], srcs: DataFrame | None) -> DataFrame | None:
    """The walks as a closure of steps between nodes in states; None if the moves are too many or their ends no numbers to code."""
    moves, size = settled_and_counted(_moves(g, rows))
    if size > reach.MOST_STEPS or not a.accepting:
        return None
    n = 1 + max(max(r[0], r[3]) for r in rows)
    seen = moves.agg(F.min(F.least("near", "far")).alias("low"), F.max(F.greatest("near", "far")).alias("high"), F.count("near").alias("near"), F.count("far").alias("far")).first()
    if min(seen.near, seen.far) < size or (size and max(seen.high, -seen.low) >= 2**62 // n):
        return None
    coded = lambda node, state: (F.col(node) * F.lit(n) + F.col(state)).cast("long")
    first = moves.where(F.col("state").isin(sorted(starts)))
    if srcs is not None:
        first = first.join(srcs.select(F.col("id").alias("near")), "near", "left_semi")
    pairs = reach.closed(moves.select(coded("near", "state").alias("src"), coded("far", "next").alias("dst")).distinct(), first.select(coded("near", "state").alias("id")))
    node = lambda end: F.expr(f"({end} - pmod({end}, {n})) div {n}").alias(end)
    found = pairs.where(F.expr(f"pmod(dst, {n})").isin(sorted(a.accepting))).select(node("src"), node("dst"))
    return found.distinct() if len(starts) > 1 or len(a.accepting) > 1 else found


def walk(g: EdgeGraph, a: auto.Automaton, starts: frozenset[int], srcs: DataFrame | None = None, work: Counter | None = None) -> DataFrame:
    """Pairs (src, dst) of walks of one step or more from a start state to an accepting one.

    The frontier holds (source, node, state) from every possible source; known triples are not visited
    again. Each round is written to the shared folder. ``work`` counts the edges scanned and what each round yields; without
    it, up to ``reach.MOST_STEPS`` moves are walked by components of nodes in states instead.
    """
    rows = a.rows()
    spark = g.edges.sparkSession
    if not rows:
        return alg.empty_like(g).df
    if work is None:
        quick = _walk_by_components(g, a, rows, starts, srcs)
        if quick is not None:
            return quick
    moves = _moves(g, rows).persist()
    if work is None:
        work = Counter()
    else:
        work["pairs"] += moves.count()
    first = moves.where(F.col("state").isin(sorted(starts)))
    if srcs is not None:
        first = first.join(srcs.select(F.col("id").alias("near")), "near", "left_semi")
    delta, size = settled_and_counted(first.select(F.col("near").alias("origin"), F.col("far").alias("node"), F.col("next").alias("at")).distinct())
    known, parts = delta, 1
    work["pairs"] += size
    while size:
        ahead = delta.join(moves, (delta.node == moves.near) & (delta["at"] == moves.state))
        reached = ahead.select("origin", F.col("far").alias("node"), F.col("next").alias("at")).distinct()
        old = known.select(F.col("origin").alias("o"), F.col("node").alias("n"), F.col("at").alias("s"))
        fresh = reached.join(old, (reached.origin == old.o) & (reached.node == old.n) & (reached["at"] == old.s), "left_anti")
        delta, size = settled_and_counted(fresh)
        parts += 1
        work["pairs"] += size
        work["rounds"] += 1
        if size:
            known = known.unionByName(delta)
            known = settled(known) if parts % alg.FOLD == 0 else known
    moves.unpersist()
    accepting = F.broadcast(spark.createDataFrame([(s,) for s in sorted(a.accepting)], "at int")) if a.accepting else None
    if accepting is None:
        return alg.empty_like(g).df
    return known.join(accepting, "at", "left_semi").select(F.col("origin").alias("src"), F.col("node").alias("dst")).distinct()


def min_dfa(g: EdgeGraph, r: q.Rpq, srcs: DataFrame | None = None, work: Counter | None = None) -> DataFrame:
    """A query by its minimal deterministic automaton."""
    a = auto.min_dfa_of(r)
    found = PairSet(walk(g, a, frozenset((a.start,)), srcs, work), a.start in a.accepting)
    return alg.emit(found, g)


def reverse_nfa(g: EdgeGraph, r: q.Rpq, dsts: DataFrame | None = None, work: Counter | None = None) -> DataFrame:
    """A query by its position automaton, walked from the targets back on the far-end layout."""
    turned, starts = auto.reversed_nfa(auto.position_nfa(r))
    layout = EdgeGraph(g.by_dst, g.given_nodes) if g.by_dst is not None else g
    back = walk(layout, turned, starts, dsts, work)
    return alg.emit(alg.flipped(PairSet(back, q.nullable(r))), g)


def walk_closure(g: EdgeGraph, body: q.Rpq, star: bool, srcs: DataFrame | None, dsts: DataFrame | None, work: Counter | None = None) -> PairSet:
    """A closure walked label by label, without a result of its body."""
    a = auto.min_dfa_of(q.Plus(body))
    out = PairSet(walk(g, a, frozenset((a.start,)), srcs, work), star or q.nullable(body))
    return alg.restrict(out, None, dsts)


def splits(r: q.Rpq, most: int = 4) -> list[list[q.Rpq]]:
    """Ways to cut a chain into at most ``most`` parts."""
    if not isinstance(r, q.Cat):
        return [[r]]
    n, out = len(r.parts), []
    for cuts in (c for k in range(min(most, n)) for c in combinations(range(1, n), k)):
        bounds = [0, *cuts, n]
        out.append([q.cat(*r.parts[a:b]) for a, b in zip(bounds, bounds[1:], strict=False)])
    return out


def split_cost(parts: list[q.Rpq], est: Estimator, unroll: int = 6) -> float:
    """The dearest part, as parts run side by side, and the joins from left to right."""
    def price(r: q.Rpq) -> tuple[Estimate, float]:
        if isinstance(r, q.Eps):
            return est.empty_path(), 0.0
        if isinstance(r, q.Lab):
            leaf = est.leaf(r)
            return leaf, leaf.card
        if isinstance(r, q.Cat):
            out, cost = price(r.parts[0])
            for i in range(1, len(r.parts)):
                more, extra = price(r.parts[i])
                joint, nodes = est.concat(out, more, r.parts[i])
                cost = est.concat_cost(out, more, nodes, cost, extra)[0]
                out = joint
            return out, cost
        if isinstance(r, q.Alt):
            made = [price(p) for p in r.parts]
            return est.alternation([e for e, _ in made]), sum(c + e.card for e, c in made)
        body, cost = price(r.body)
        if isinstance(r, q.Opt):
            return est.optional(body), cost
        bounded = Estimator(est.stats, est.joins, est.ending, est.nullable_terms, est.clamp, fixed_depth=unroll)
        return bounded.closure(body, r.body, isinstance(r, q.Star)), bounded.closure_cost(body, r.body, cost)

    made = [price(p) for p in parts]
    total, out = max(c for _, c in made), made[0][0]
    for (more, _), then in zip(made[1:], parts[1:], strict=True):
        joint, _ = est.concat(out, more, then)
        total, out = total + out.card + more.card, joint
    return total


def split_joins(r: q.Rpq) -> set[tuple[str, str]]:
    """(label, query) pairs that costing any split of a query asks for."""
    need: set[tuple[str, str]] = set()

    def walk_tree(t: q.Rpq) -> None:
        if isinstance(t, q.Cat):
            n = len(t.parts)
            for i in range(1, n):
                for j in range(i + 1, n + 1):
                    then = q.cat(*t.parts[i:j])
                    for k in range(i):
                        need.update((str(x), str(then)) for x in q.ending_labels(q.cat(*t.parts[k:i])))
        if isinstance(t, (q.Star, q.Plus)):
            need.update((str(x), str(t.body)) for x in q.ending_labels(t.body))
        for c in q.children(t):
            walk_tree(c)

    walk_tree(r)
    return need


def split_batch(g: EdgeGraph, r: q.Rpq, est: Estimator | None = None, most: int = 4, work: Counter | None = None) -> DataFrame:
    """The parts of the cheapest split evaluated side by side without candidates, then joined.

    Without an estimator the chain is cut into as many parts as allowed.
    """
    ways = splits(r, most)
    best = min(ways, key=lambda parts: split_cost(parts, est)) if est is not None else max(ways, key=len)

    def run(part: q.Rpq) -> PairSet:
        p = alg.reference(g, part)
        return PairSet(settled(p.df), p.has_eps)

    with ThreadPoolExecutor(len(best)) as pool:
        made = list(pool.map(run, best))
    out = made[0]
    for p in made[1:]:
        out = alg.concat(out, p)
    if work is not None:
        work["pairs"] += sum(p.df.count() for p in made)
    return alg.emit(out, g)
