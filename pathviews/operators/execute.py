"""Running chosen plans: sideways candidate passing, lazy empty paths, cached loops, views."""

from __future__ import annotations

import time
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import rpq as q
from ..plans.plandag import Choice, PlanDag
from ..sources.graph import EdgeGraph
from . import algebra as alg
from .algebra import PairSet

LOOPS = ("full", "partial", "none")


class Evaluator:
    """Evaluates nodes of a planned graph on an edge graph.

    ``views`` maps keys to stored results. ``sip`` passes the ends of the side that runs first to the
    other as candidates. ``eps='eager'`` adds the identity at every optional part instead of once at
    the end. ``loop`` says how much of a closure's body is computed before its rounds. ``count`` writes what
    every scan, view, join, union and round yields and adds its rows to ``work``: for comparing work, not time.
    """

    def __init__(self, dag: PlanDag, g: EdgeGraph, views: dict[str, PairSet] | None = None, sip: bool = True, eps: str = "lazy", loop: str = "full", share: bool = False, count: bool = False):
        if loop not in LOOPS or eps not in ("lazy", "eager"):
            raise ValueError(f"unknown mode {loop!r} or {eps!r}")
        self.dag, self.g, self.views = dag, g, views or {}
        self.sip, self.eps, self.loop, self.share, self.count = sip, eps, loop, share, count
        self.work: Counter = Counter()
        self.shared: dict[str, PairSet] = {}

    def run(self, query: str | Choice) -> DataFrame:
        node = self.dag.nodes[str(q.parse(query))] if isinstance(query, str) else query
        return alg.emit(self.pairs(node), self.g)

    def pairs(self, node: Choice, srcs: DataFrame | None = None, dsts: DataFrame | None = None) -> PairSet:
        """Pairs of a node that begin in ``srcs`` and end in ``dsts``."""
        if node.key in self.views:
            return self._counted(alg.restrict(self.views[node.key], srcs, dsts))
        if self.share and node.usage > 1 and node.operators:
            if node.key not in self.shared:
                whole = self._operate(node, None, None)
                self.shared[node.key] = PairSet(whole.df.persist(), whole.has_eps)
            return alg.restrict(self.shared[node.key], srcs, dsts)
        p = self._operate(node, srcs, dsts)
        # Rounds of closures are counted where they are made.
        return p if isinstance(node.rpq, (q.Star, q.Plus, q.Opt)) else self._counted(p)

    def _counted(self, p: PairSet) -> PairSet:
        if not self.count:
            return p
        df, n = alg.settled_and_counted(p.df)
        self.work["pairs"] += n
        return PairSet(df, p.has_eps)

    def release(self) -> None:
        """Give back what ``share`` keeps."""
        for p in self.shared.values():
            p.df.unpersist()
        self.shared.clear()

    def _operate(self, node: Choice, srcs: DataFrame | None, dsts: DataFrame | None) -> PairSet:
        if not node.operators:
            if isinstance(node.rpq, q.Eps):
                return PairSet(alg.empty_like(self.g).df, True)
            return alg.restrict(alg.scan(self.g, node.rpq.name, node.rpq.inv, by_dst=srcs is None and dsts is not None), srcs, dsts)
        op = node.target
        if op.kind == "cat":
            return self._concat(op, srcs, dsts)
        if op.kind == "alt":
            return alg.alternate([self.pairs(c, srcs, dsts) for c in op.children])
        body = op.children[0]
        if op.kind == "opt":
            return self._identity(alg.optional(self.pairs(body, srcs, dsts)), srcs, dsts)
        return self._identity(self._closure(body, op.kind == "star", srcs, dsts), srcs, dsts)

    def _identity(self, p: PairSet, srcs: DataFrame | None, dsts: DataFrame | None) -> PairSet:
        """With eager empty paths, the identity as rows; else the flag as it is."""
        if self.eps == "lazy" or not p.has_eps:
            return p
        own = PairSet(self.g.nodes.select(F.col("id").alias("src"), F.col("id").alias("dst")))
        return PairSet(p.df.unionByName(alg.restrict(own, srcs, dsts).df).distinct(), True)

    def _candidates(self, ends: DataFrame, own: DataFrame | None, has_eps: bool) -> DataFrame | None:
        """What the side that runs second may begin or end with; None if everything."""
        if not self.sip:
            return own if has_eps else None
        if not has_eps:
            return ends
        return None if own is None else ends.union(own.select("id")).distinct()

    def _concat(self, op, srcs: DataFrame | None, dsts: DataFrame | None) -> PairSet:
        left, right = op.children
        if op.direction == "forward":
            first = self.pairs(left, srcs, None)
            ends = first.df.select(F.col("dst").alias("id")).distinct()
            second = self.pairs(right, self._candidates(ends, srcs, first.has_eps), dsts)
        else:
            second = self.pairs(right, None, dsts)
            ends = second.df.select(F.col("src").alias("id")).distinct()
            first = self.pairs(left, srcs, self._candidates(ends, dsts, second.has_eps))
        # Rows that an empty path lets through must meet this node's own candidates, too.
        df = alg.followed(first, second)
        if first.has_eps:
            df = df.unionByName(alg.restrict(PairSet(second.df), srcs, dsts).df)
        if second.has_eps:
            df = df.unionByName(alg.restrict(PairSet(first.df), srcs, dsts).df)
        return PairSet(alg.restrict(PairSet(df), srcs if op.direction == "backward" else None, dsts if op.direction == "forward" else None).df.distinct(), first.has_eps and second.has_eps)

    def _closure(self, body: Choice, star: bool, srcs: DataFrame | None, dsts: DataFrame | None) -> PairSet:
        if self.loop == "none":
            from .baselines import walk_closure

            return walk_closure(self.g, body.rpq, star, srcs, dsts, self.work)
        if self.loop == "partial" and isinstance(body.rpq, q.Cat):
            return self._alternating(body, star, srcs, dsts)
        # Work is compared by what rounds yield.
        return alg.closure(self.pairs(body), star, srcs, dsts, "seminaive" if self.count else "components", work=self.work)

    def _alternating(self, body: Choice, star: bool, srcs: DataFrame | None, dsts: DataFrame | None) -> PairSet:
        """A loop over a chain of which only the part behind the first step is computed ahead.

        Each round walks the first step and then the cached rest.
        """
        head, rest = body.rpq.parts[0], q.cat(*body.rpq.parts[1:])
        first, then = self.pairs(self.dag.node(head)), self.pairs(self._planned(rest))
        whole = alg.concat(first, then)
        seed = alg.restrict(whole, srcs).df if srcs is not None else whole.df
        delta, size = alg.settled_and_counted(seed.distinct())
        known = delta
        self.work["pairs"] += size
        while size:
            step = alg.joined(delta, first.df)
            if first.has_eps:
                step = step.unionByName(delta)
            reached = alg.joined(step.distinct(), then.df)
            if then.has_eps:
                reached = reached.unionByName(step)
            old = known.select(F.col("src").alias("s"), F.col("dst").alias("d"))
            fresh = reached.distinct()
            delta, size = alg.settled_and_counted(fresh.join(old, (fresh.src == old.s) & (fresh.dst == old.d), "left_anti"))
            self.work["pairs"] += size
            self.work["rounds"] += 1
            known = known.unionByName(delta) if size else known
        out = PairSet(known, star or whole.has_eps)
        return alg.restrict(out, None, dsts)

    def _planned(self, r: q.Rpq) -> Choice:
        """The node of a query, with targets for parts that planning has not seen."""
        node = self.dag.node(r)
        for n in sorted(self.dag.below(node), key=lambda n: n.height):
            if n.operators and n.target is None:
                n.target = n.operators[0]
        return node


def evaluate(dag: PlanDag, g: EdgeGraph, query: str | Choice, views: dict[str, PairSet] | None = None, **options) -> DataFrame:
    """The pairs of one planned query."""
    return Evaluator(dag, g, views, **options).run(query)


def execute_workload(dag: PlanDag, g: EdgeGraph, workload: dict[str, int], views: dict[str, PairSet] | None = None, **options) -> DataFrame:
    """Every distinct query once: rows, seconds and work of each, with its frequency."""
    rows = []
    runner = Evaluator(dag, g, views, **options)
    for text, freq in sorted(workload.items()):
        runner.work.clear()
        began = time.perf_counter()
        n = runner.run(text).count()
        rows.append((text, int(freq), int(n), time.perf_counter() - began, {k: int(v) for k, v in runner.work.items()}))
    runner.release()
    return g.edges.sparkSession.createDataFrame(rows, "rpq string, freq long, rows long, seconds double, work map<string,long>")
