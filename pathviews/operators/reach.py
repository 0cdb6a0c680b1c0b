"""Closures over strongly connected components: the graph's shape reaches every task, which reads off its sources' pairs.

Nodes of one component reach the same nodes, so components are found once on the driver and only pairs of
components are ever searched. Tasks search for many sources at once, a bit each, and hand out lists of sources with
lists of targets that all of them lead to; Spark expands these to pairs as they are read, and no pair is exchanged or
written before. Lists are short: Spark holds all pairs of a row at once, and runs of a target with the same few
sources again and again make small files.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.shared import ship_package

#: Steps up to which a graph's shape is held by the driver and each task: some 16 bytes each there.
MOST_STEPS = 500_000
#: Components searched at once, and nodes handed over at once: few, so that Spark writes while a task still searches.
BLOCK, HANDED = 128, 1 << 14
#: Sources and pairs of a row at most.
ROW_SOURCES, ROW_PAIRS = 256, 1 << 13
#: Pairs of a task, as sampled, and tasks at most.
TASK_PAIRS, MOST_TASKS = 1 << 24, 1024
#: Lists of nodes without nulls: writers of pairs then keep no levels for these.
LISTS = T.StructType([T.StructField(c, T.ArrayType(T.LongType(), False), False) for c in ("srcs", "dsts")])
#: Nodes that stand for null: no step goes on from a null end.
NULLS = {"src": -(2**63), "dst": -(2**63) + 1}


@dataclass(frozen=True)
class Shape:
    """A graph by components, numbered so that steps lead to components of smaller numbers."""

    ids: np.ndarray  # nodes in order
    component: np.ndarray  # of each of these
    members: np.ndarray  # nodes by component
    starts: np.ndarray  # of each component's members, and the end
    heads: np.ndarray  # of each component's next ones, and the end
    tails: np.ndarray  # components that follow, each once
    cyclic: np.ndarray  # whether a component's nodes reach themselves


def components(heads: np.ndarray, tails: np.ndarray) -> np.ndarray:
    """The component of each node; a component is numbered after all that it leads to."""
    begin, ends = heads.tolist(), tails.tolist()
    n = len(begin) - 1
    place, low, out = [0] * n, [0] * n, [-1] * n
    at, open_nodes, clock, made = begin[:-1], [], 0, 0
    for root in range(n):
        if place[root]:
            continue
        path = [root]
        while path:
            v = path[-1]
            if not place[v]:
                clock += 1
                place[v] = low[v] = clock
                open_nodes.append(v)
            i, end, down = at[v], begin[v + 1], -1
            while i < end:
                w = ends[i]
                i += 1
                if not place[w]:
                    down = w
                    break
                if out[w] < 0 and place[w] < low[v]:
                    low[v] = place[w]
            at[v] = i
            if down >= 0:
                path.append(down)
                continue
            path.pop()
            if low[v] == place[v]:
                while True:
                    w = open_nodes.pop()
                    out[w] = made
                    if w == v:
                        break
                made += 1
            if path and low[v] < low[path[-1]]:
                low[path[-1]] = low[v]
    return np.array(out, np.int64)


def _rows(src: np.ndarray, dst: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Targets by source, each once: where a source's begin, and the targets."""
    keys = np.unique(src.astype(np.int64) * n + dst)
    return np.searchsorted(keys, np.arange(n + 1, dtype=np.int64) * n), keys % max(n, 1)


def shape_of(src: np.ndarray, dst: np.ndarray) -> Shape:
    ids, places = np.unique(np.concatenate([src, dst]), return_inverse=True)
    a, b = places[: len(src)], places[len(src) :]
    component = components(*_rows(a, b, len(ids)))
    n = int(component.max(initial=-1)) + 1
    order = np.argsort(component, kind="stable")
    inside = component[a] == component[b]
    cyclic = np.zeros(n, bool)
    cyclic[component[a][inside]] = True
    heads, tails = _rows(component[a][~inside], component[b][~inside], n)
    return Shape(ids, component.astype(np.int32), ids[order], np.searchsorted(component[order], np.arange(n + 1)), heads, tails.astype(np.int32), cyclic)


def _ranges(begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """The numbers of all half-open ranges, one range after the other."""
    n = end - begin
    return np.arange(n.sum()) + np.repeat(begin - (np.cumsum(n) - n), n)


def _searched(shape: Shape, block: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Components that paths of one step or more lead to from a block of these, and a bit for each of the block."""
    found = np.zeros(len(shape.cyclic), bool)
    found[block], ahead = True, block
    while len(ahead):
        more = shape.tails[_ranges(shape.heads[ahead], shape.heads[ahead + 1])]
        ahead = np.unique(more[~found[more]])
        found[ahead] = True
    rows = np.flatnonzero(found)[::-1]  # a component before all that it leads to
    row_of = np.empty(len(shape.cyclic), np.int32)
    row_of[rows] = np.arange(len(rows), dtype=np.int32)
    bits = np.zeros((len(rows), BLOCK // 64), np.uint64)
    own = np.arange(len(block))
    at, word, bit = row_of[block], own // 64, np.uint64(1) << (own % 64).astype(np.uint64)
    bits[at, word] = bit
    begin, end = shape.heads[rows].tolist(), shape.heads[rows + 1].tolist()
    for i in range(len(rows)):
        if begin[i] < end[i]:
            bits[row_of[shape.tails[begin[i] : end[i]]]] |= bits[i]
    alone = ~shape.cyclic[block]
    bits[at[alone], word[alone]] &= ~bit[alone]
    return rows, bits


def _unpacked(bits: np.ndarray, n: int) -> np.ndarray:
    """The first n bits of each row, one below the other."""
    return np.ascontiguousarray(np.unpackbits(bits.view(np.uint8), axis=1, bitorder="little")[:, :n].T)


def reached(shape: Shape, wanted: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """Each wanted component (distinct) with the nodes that paths of one step or more lead to from it."""
    for first in range(0, len(wanted), BLOCK):
        block = wanted[first : first + BLOCK]
        rows, bits = _searched(shape, block)
        for c, hits in zip(block.tolist(), _unpacked(bits, len(block)), strict=True):
            to = rows[np.flatnonzero(hits)]
            yield c, shape.members[_ranges(shape.starts[to], shape.starts[to + 1])]


def rectangles(shape: Shape, ids: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Sources and targets, each of the first leading to each of the second; every pair from distinct ``ids`` is in one of these."""
    component = shape.component[np.searchsorted(shape.ids, ids)]
    order = np.argsort(component, kind="stable")
    wanted, begin = np.unique(component[order], return_index=True)
    groups = np.split(ids[order], begin[1:])
    for first in range(0, len(wanted), BLOCK):
        block = wanted[first : first + BLOCK]
        rows, bits = _searched(shape, block)
        kinds, kind = np.unique(bits, axis=0, return_inverse=True)
        kind = kind.ravel()
        by_kind = np.argsort(kind, kind="stable")
        bounds = np.searchsorted(kind[by_kind], np.arange(len(kinds) + 1))
        for i, hits in enumerate(_unpacked(kinds, len(block)).T):
            from_block = np.flatnonzero(hits)
            if not len(from_block):
                continue
            to = rows[by_kind[bounds[i] : bounds[i + 1]]]
            dsts = shape.members[_ranges(shape.starts[to], shape.starts[to + 1])]
            srcs = np.concatenate([groups[first + j] for j in from_block.tolist()])
            for a in range(0, len(srcs), ROW_SOURCES):
                some = srcs[a : a + ROW_SOURCES]
                most = ROW_PAIRS // len(some)
                for b in range(0, len(dsts), most):
                    yield some, dsts[b : b + most]


def _lists(parts: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, parts)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(parts)))


def lists_of(shape: Shape, ids: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Rows (srcs, dsts) for distinct sources: each of the first leads to each of the second."""
    srcs, dsts, held = [], [], 0
    for group, to in rectangles(shape, ids):
        srcs.append(group)
        dsts.append(to)
        held += len(group) + len(to)
        if held > HANDED:
            yield pa.RecordBatch.from_arrays([_lists(srcs), _lists(dsts)], ["srcs", "dsts"])
            srcs, dsts, held = [], [], 0
    if srcs:
        yield pa.RecordBatch.from_arrays([_lists(srcs), _lists(dsts)], ["srcs", "dsts"])


def _in_tasks(shared) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield from lists_of(shared.value, batch.column(0).to_numpy(zero_copy_only=False))

    return run


def tasks_for(shape: Shape, sources: np.ndarray, sample: int = 64) -> int:
    """Tasks for so many pairs as some of the sources lead to; a guess sets only how the work is dealt."""
    if not len(sources):
        return 1
    some = np.unique(shape.component[np.searchsorted(shape.ids, sources[:: max(1, len(sources) // sample)])])
    size = {c: len(to) for c, to in reached(shape, some)}
    picked = shape.component[np.searchsorted(shape.ids, sources[:: max(1, len(sources) // sample)])]
    mean = sum(size[c] for c in picked.tolist()) / len(picked)
    return min(MOST_TASKS, 1 + int(mean * len(sources) / TASK_PAIRS) + len(sources) // 8192)


def closed(steps: DataFrame, srcs: DataFrame | None = None) -> DataFrame:
    """All pairs (src, dst) that one step or more lead from and to, from sources of ``srcs`` (column id) only if given.

    ``steps`` has MOST_STEPS distinct rows at most. Pairs are distinct and computed when they are read.
    """
    spark = steps.sparkSession
    ship_package(spark)
    held = steps.select("src", "dst").toArrow()
    unknown = held.column("src").null_count + held.column("dst").null_count > 0
    src, dst = (pc.fill_null(held.column(c), NULLS[c]).to_numpy() for c in ("src", "dst"))
    shape = shape_of(src, dst)
    tasks = tasks_for(shape, np.unique(src))
    begins = steps.select("src").distinct()
    if srcs is not None:
        begins = begins.join(srcs.select(F.col("id").alias("src")), "src", "left_semi")
    dealt = begins.select(F.coalesce("src", F.lit(NULLS["src"])).alias("src")).repartition(tasks, "src")
    lists = dealt.mapInArrow(_in_tasks(spark.sparkContext.broadcast(shape)), LISTS)
    pairs = lists.select("srcs", F.explode("dsts").alias("dst")).select(F.explode("srcs").alias("src"), "dst")
    return pairs.select(*(F.nullif(c, F.lit(v)).alias(c) for c, v in NULLS.items())) if unknown else pairs


def chained(first: DataFrame, then: DataFrame) -> DataFrame | None:
    """All distinct pairs that one or more of the first steps and then one or more of the others lead from and to.

    They are the pairs of a closure of steps between nodes in stages; None if these are too many or their ends no numbers to code.
    """
    stages, size = 3, 0
    for steps in (first, then):
        seen = steps.agg(F.count(F.lit(1)).alias("n"), F.count("src").alias("src"), F.count("dst").alias("dst"), F.min(F.least("src", "dst")).alias("low"), F.max(F.greatest("src", "dst")).alias("high")).first()
        size += 2 * seen.n
        if min(seen.src, seen.dst) < seen.n or (seen.n and max(seen.high, -seen.low) >= 2**62 // stages):
            return None
    if size > MOST_STEPS:
        return None

    def moved(steps: DataFrame, near: int, far: int) -> DataFrame:
        return steps.select((F.col("src") * stages + near).alias("src"), (F.col("dst") * stages + far).alias("dst"))

    moves = moved(first, 0, 1).unionByName(moved(first, 1, 1)).unionByName(moved(then, 1, 2)).unionByName(moved(then, 2, 2))
    pairs = closed(moves, moved(first, 0, 1).select(F.col("src").alias("id")))
    node = lambda end: F.expr(f"({end} - pmod({end}, {stages})) div {stages}").alias(end)
    return pairs.where(F.expr(f"pmod(dst, {stages})") == 2).select(node("src"), node("dst"))
