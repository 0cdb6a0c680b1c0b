"""Operators on sets of node pairs: the reference semantics of path queries.

A ``PairSet`` holds distinct (src, dst) rows and, apart from them, whether the empty path belongs to
the language. The identity over all nodes is only added by ``emit``.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import rpq as q
from ..sources.graph import EdgeGraph
from ..sources.shared import settled, settled_and_counted
from . import reach

#: Rounds after which the known pairs of a closure become one table again.
FOLD = 8


@dataclass(frozen=True)
class PairSet:
    df: DataFrame
    has_eps: bool = False
    #: If given, ``df`` has all pairs that one or more of these few steps lead from and to.
    steps: DataFrame | None = None


def scan(g: EdgeGraph, label: str, inv: bool = False, by_dst: bool = False) -> PairSet:
    """Pairs of a label's edges, turned round for an inverse step."""
    edges = g.by_dst if by_dst and g.by_dst is not None else g.edges
    rows = edges.where(F.col("label") == label)
    ends = ("dst", "src") if inv else ("src", "dst")
    return PairSet(rows.select(F.col(ends[0]).alias("src"), F.col(ends[1]).alias("dst")))


def empty_like(g: EdgeGraph) -> PairSet:
    return PairSet(g.edges.select("src", "dst").limit(0))


def restrict(p: PairSet, srcs: DataFrame | None = None, dsts: DataFrame | None = None) -> PairSet:
    """Pairs that begin in ``srcs`` and end in ``dsts`` (column id); None does not restrict."""
    if srcs is None and dsts is None:
        return p
    df = p.df
    for nodes, end in ((srcs, "src"), (dsts, "dst")):
        if nodes is not None:
            df = df.join(nodes.select(F.col("id").alias(end)), end, "left_semi").select("src", "dst")
    return PairSet(df, p.has_eps)


def lookup(p: PairSet, srcs: list[int] | None = None, dsts: list[int] | None = None) -> PairSet:
    """Pairs with constant ends, as filters that reach the files."""
    df = p.df
    for nodes, end in ((srcs, "src"), (dsts, "dst")):
        if nodes is not None:
            df = df.where(F.col(end).isin(nodes))
    return PairSet(df, p.has_eps)


def joined(left: DataFrame, right: DataFrame) -> DataFrame:
    """Pairs of a step by ``left`` and then one by ``right``, repeats included.

    Both sides are named anew: a join of a frame with itself must not share column identities.
    """
    first = left.select(F.col("src").alias("a"), F.col("dst").alias("mid"))
    then = right.select(F.col("src").alias("mid"), F.col("dst").alias("z"))
    return first.join(then, "mid").select(F.col("a").alias("src"), F.col("z").alias("dst"))


def followed(left: PairSet, right: PairSet) -> DataFrame:
    """Pairs of ``left`` and then ``right``, repeats included unless both are closures of few steps: pairs of closures
    meet in far more ways than there are ends, so that such go by components of the steps instead of a join."""
    if left.steps is not None and right.steps is not None:
        df = reach.chained(left.steps, right.steps)
        if df is not None:
            return df
    return joined(left.df, right.df)


def concat(left: PairSet, right: PairSet) -> PairSet:
    """Left, then right. An empty path on one side lets every pair of the other through."""
    df = joined(left.df, right.df)
    if left.has_eps:
        df = df.unionByName(right.df)
    if right.has_eps:
        df = df.unionByName(left.df)
    return PairSet(df.distinct(), left.has_eps and right.has_eps)


def alternate(parts: list[PairSet]) -> PairSet:
    df = parts[0].df
    for p in parts[1:]:
        df = df.unionByName(p.df)
    return PairSet(df.distinct() if len(parts) > 1 else df, any(p.has_eps for p in parts))


def optional(p: PairSet) -> PairSet:
    return PairSet(p.df, True)


def emit(p: PairSet, g: EdgeGraph) -> DataFrame:
    """The pairs, and the identity over all nodes if the empty path belongs to them."""
    if not p.has_eps:
        return p.df.select("src", "dst")
    return p.df.select("src", "dst").unionByName(g.nodes.select(F.col("id").alias("src"), F.col("id").alias("dst"))).distinct()


def flipped(p: PairSet) -> PairSet:
    return PairSet(p.df.select(F.col("dst").alias("src"), F.col("src").alias("dst")), p.has_eps)


def closure(
    body: PairSet,
    star: bool = False,
    srcs: DataFrame | None = None,
    dsts: DataFrame | None = None,
    strategy: str = "components",
    most_rounds: int | None = None,
    work: Counter | None = None,
) -> PairSet:
    """Least fix-point of repeated steps by ``body``.

    Candidates filter where paths begin (or, without source candidates, where they end), never the
    body: steps between must stay possible. Bodies of up to ``reach.MOST_STEPS`` pairs are closed by components.
    Larger ones (by either strategy), and all by ``seminaive``, go by rounds: each extends the newest pairs only, and its result is
    written to the shared folder, so that lost executors cost one round and plans stay short. ``doubling`` joins the
    newest pairs with all known ones instead, for fewer and larger rounds.
    """
    if srcs is None and dsts is not None:
        return flipped(closure(flipped(body), star, srcs=dsts, strategy=strategy, most_rounds=most_rounds, work=work))
    steps, size = settled_and_counted(body.df)
    work = Counter() if work is None else work
    if strategy != "seminaive" and most_rounds is None and size <= reach.MOST_STEPS:
        work["pairs"] += size
        out = PairSet(reach.closed(steps, srcs), star or body.has_eps, steps if srcs is None else None)
        return restrict(out, dsts=dsts) if dsts is not None else out
    delta = steps
    if srcs is not None:
        delta, size = settled_and_counted(restrict(PairSet(steps), srcs=srcs).df.distinct())
    known, parts, rounds = delta, 1, 1
    whole = strategy == "doubling" and srcs is None
    work["pairs"] += size
    while size and (most_rounds is None or rounds < most_rounds):
        reached = joined(delta, known if whole else steps)
        if whole:
            reached = reached.unionByName(joined(known, delta))
        old = known.select(F.col("src").alias("s"), F.col("dst").alias("d"))
        fresh = reached.distinct()
        fresh = fresh.join(old, (fresh.src == old.s) & (fresh.dst == old.d), "left_anti")
        delta, size = settled_and_counted(fresh)
        work["pairs"] += size
        work["rounds"] += 1
        rounds, parts = rounds + 1, parts + 1
        if size:
            known = known.unionByName(delta)
            if parts % FOLD == 0:
                known = settled(known)
    out = PairSet(known, star or body.has_eps)
    return restrict(out, dsts=dsts) if dsts is not None else out


def power(p: PairSet, k: int) -> PairSet:
    """Exactly k steps."""
    out = p
    for _ in range(k - 1):
        out = concat(out, p)
    return out


def bounded_closure(p: PairSet, k: int, star: bool = False) -> PairSet:
    """One to k steps, as one lazy plan."""
    reached = parts = PairSet(p.df)
    for _ in range(k - 1):
        reached = concat(reached, PairSet(p.df))
        parts = PairSet(parts.df.unionByName(reached.df))
    return PairSet(parts.df.distinct(), star or p.has_eps)


def label_constrained_reach(g: EdgeGraph, names: list[str], srcs: DataFrame | None = None, star: bool = False) -> PairSet:
    """Paths of any length over a set of labels."""
    return closure(alternate([scan(g, n) for n in names]), star, srcs=srcs)


def reference(g: EdgeGraph, r: q.Rpq) -> PairSet:
    """A query evaluated operator by operator, left to right, without a planner."""
    if isinstance(r, q.Eps):
        return PairSet(empty_like(g).df, True)
    if isinstance(r, q.Lab):
        return scan(g, r.name, r.inv)
    if isinstance(r, q.Cat):
        out = reference(g, r.parts[0])
        for p in r.parts[1:]:
            out = concat(out, reference(g, p))
        return out
    if isinstance(r, q.Alt):
        return alternate([reference(g, p) for p in r.parts])
    body = reference(g, r.body)
    return optional(body) if isinstance(r, q.Opt) else closure(body, isinstance(r, q.Star))
