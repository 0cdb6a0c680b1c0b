"""Pairs of documents whose five-word shingles have a Jaccard similarity of at least 0.8, all of them.

Shingles are put into one fixed order, common ones last. Sets of n and m shingles that are similar enough
share at least 4/9 of n + m, hence one of the first n - ceil(4n/5) + 1 shingles of each: every such pair meets
at one of these as a key, whatever the edits. Sizes and the places of the key rule out most others, and what is
left is decided by the sets themselves. Which shingles count as common comes from a bounded sample of the
documents: it changes the cost, never the result.

Edge cases: texts with fewer than five words are one shingle; null and empty texts have the empty set; equal
sets are one node.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Tables, return_memory, ship_package
from .groups import BLOCK, in_pairs_of_blocks, sorted_groups
from .slices import runs

WIDTH, SEED = 5, 42
#: Least similarity of linked sets, as a fraction.
UPPER, LOWER = 4, 5
#: Documents whose shingles are counted to find common ones, about; how often those occur there; how many are kept.
SAMPLE, OFTEN, MOST_COMMON = 20_000, 2, 200_000
#: Partners that a row of a large group proposes in each round; in the last one all. What is found similar in a
#: round is one component in the next, so that copies of one text do not come as all their pairs.
LIMITS = (2, None)
#: Rows of a group all of whose pairs are proposed at once; rows of one that is searched by its rarer components.
FEW, MANY = 32, 64
#: Bits of a sketch: each tells whether an odd number of the set's shingles fall on it. Sets of more than half as
#: many shingles have a wide one besides, as this one is too full to tell them apart.
SKETCH = 1024
#: Bits of a shingle that its key leaves out; shingles of one key only make more pairs to be compared.
KEY_SHIFT = 12
#: Bits below a set's size that hold a key's place in it.
PLACE_BITS = 31
#: Bytes of texts whose shingles a worker holds at once, about: one text at least.
TEXT_BYTES = 1_000_000
#: Ids of documents that are broadcast, at most; more are joined by exchange.
MOST_BROADCAST = 500_000


def shingle_set(words: list[bytes], word_hashes: dict[bytes, int] | None = None) -> np.ndarray:
    """The distinct hashes of the five-word shingles, sorted as signed integers."""
    if not words:
        return np.zeros(0, dtype=np.int64)
    known = word_hashes if word_hashes is not None else {w: xxhash.xxh64_intdigest(w, SEED) for w in set(words)}
    h = np.fromiter(map(known.__getitem__, words), dtype=np.uint64, count=len(words))
    n, total = max(1, len(h) - WIDTH + 1), None
    for k in range(min(WIDTH, len(h))):
        part = h[k : k + n] * np.uint64(pow(0x9E3779B97F4A7C15, k, 2**64))
        total = part if total is None else total + part
    # Fixed multipliers of a public 64-bit finaliser.
    total = (total ^ (total >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    total = (total ^ (total >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return np.unique((total ^ (total >> np.uint64(31))).view(np.int64))


def hash_of(shingles: np.ndarray) -> int:
    """A hash that stands for a set of shingles."""
    return xxhash.xxh64_intdigest(shingles.tobytes(), SEED) - (1 << 63)


def sketch_of(shingles: np.ndarray, bits: int = SKETCH) -> np.ndarray:
    """The sketch of a set, as words of 64 bits. Halves of a sketch fold into one of half the bits by exclusive or."""
    odd = np.bincount((shingles & (bits - 1)), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def wide_sketch(shingles: np.ndarray) -> np.ndarray | None:
    """The sketch with two to four bits a shingle; none if the usual one has as many."""
    bits = 1 << (2 * len(shingles) - 1).bit_length()
    return sketch_of(shingles, bits) if bits > SKETCH else None


def lists(arrays: list[np.ndarray | None]) -> pa.ListArray:
    """Arrow lists of the arrays, null where there is none."""
    ends = np.cumsum([0, *(0 if a is None else len(a) for a in arrays)]).astype(np.int32)
    there = [a for a in arrays if a is not None]
    flat = pa.array(np.concatenate(there) if there else np.zeros(0, dtype=np.int64))
    return pa.ListArray.from_arrays(pa.array(ends), flat, mask=pa.array([a is None for a in arrays], pa.bool_()))


@dataclass(frozen=True)
class Common:
    """Shingles that occur often, ascending, and the rank of each: the rarest first."""

    shingles: np.ndarray
    rank: np.ndarray

    def first_shingles(self, found: np.ndarray) -> np.ndarray:
        """The shingles that serve as keys of a set (ascending): its first ones, where common ones come last."""
        if not len(found):
            return found
        if len(self.shingles):
            at = np.minimum(np.searchsorted(self.shingles, found), len(self.shingles) - 1)
            found = found[np.lexsort((found, np.where(self.shingles[at] == found, self.rank[at], -1)))]
        return found[: len(found) - -(-UPPER * len(found) // LOWER) + 1]


def sets(docs: DataFrame) -> DataFrame:
    """node and shingles of each row (text, node, hash) whose shingles have that hash; any without a hash."""
    ship_package(docs.sparkSession)

    def made(batches):
        return_memory()
        for batch in batches:
            texts, nodes, hashes = batch.column(0).cast(pa.binary()), batch.column(1), batch.column(2).to_pylist()
            for low, high in runs(pc.binary_length(texts).fill_null(0).to_numpy(), TEXT_BYTES):
                found = [shingle_set((t or b"").lower().split()) for t in texts.slice(low, high - low).to_pylist()]
                kept = [i for i, s in enumerate(found) if hashes[low + i] is None or hashes[low + i] == hash_of(s)]
                yield pa.RecordBatch.from_arrays([nodes.slice(low, high - low).take(pa.array(kept, pa.int64())), lists([found[i] for i in kept])], ["node", "shingles"])

    return docs.select("text", "node", "hash").mapInArrow(made, "node long, shingles array<long>")


def common_shingles(docs: DataFrame) -> Common:
    """Shingles that occur often in a sample of the documents."""
    n = docs.count()
    part = docs if n <= SAMPLE else docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < F.lit(int(1_000_000 * SAMPLE / n) + 1))
    nothing = F.lit(None).cast("long")
    counts = sets(part.select("text", nothing.alias("node"), nothing.alias("hash"))).select(F.explode("shingles").alias("s")).groupBy("s").count().where(F.col("count") >= OFTEN)
    # As Arrow columns: the driver holds no object a row, and tasks pick the most frequent ones.
    held = counts.orderBy(F.desc("count"), "s").limit(MOST_COMMON).toArrow()
    found, often = (held.column(c).to_numpy().astype(np.int64) for c in ("s", "count"))
    order = found[np.lexsort((~found, often))]
    place = np.argsort(order)
    return Common(order[place], place)


class _Groups:
    """Rows (key, part, size and place, node, root, block, and the words of a sketch if there is one), sorted by
    key, part and size, as groups of key and part."""

    def __init__(self, rows: np.ndarray):
        self.rows, self.sketch = rows, rows[:, 6:].view(np.uint64)
        _, self.part, packed, self.node, self.root, self.block = rows[:, :6].T
        self.size, self.place = packed >> PLACE_BITS, packed & ((1 << PLACE_BITS) - 1)
        new = np.flatnonzero(np.concatenate([[True], (rows[1:, :2] != rows[:-1, :2]).any(axis=1)]))
        self.bounds = np.append(new, len(rows))
        counts = np.diff(self.bounds)
        self.group = np.repeat(np.arange(len(new)), counts)
        self.members = np.repeat(counts, counts)
        # Groups of one root have nothing to join.
        self.mixed = np.repeat(np.minimum.reduceat(self.root, new) != np.maximum.reduceat(self.root, new), counts)

    def may_be_similar(self, at: np.ndarray, to: np.ndarray) -> np.ndarray:
        """Whether two rows of a group, by sizes and places of their key, are worth comparing; never wrongly not."""
        most = np.minimum(self.size[at] - self.place[at], self.size[to] - self.place[to])
        near = (self.root[at] != self.root[to]) & ((UPPER + LOWER) * most >= UPPER * (self.size[at] + self.size[to]))
        # Rows of one block meet where it is dealt with itself.
        near &= (self.block[at] != self.block[to]) | (self.part[at] == self.block[at] * ((1 << 31) + 1))
        if self.sketch.shape[1]:
            at, to = at[near], to[near]
            # Sketches differ in no more places than the sets have members apart.
            differ = np.bitwise_count(self.sketch[at] ^ self.sketch[to]).sum(axis=1, dtype=np.int64)
            near[near] = (UPPER + LOWER) * differ <= (2 * LOWER - UPPER - LOWER) * (self.size[at] + self.size[to])
        return near

    def pairs(self, limit: int | None):
        """Pairs of nodes of different roots that may be similar: in groups of more than ``FEW`` rows only each
        row with the next ones up to ``limit``, if there is one."""
        at, lag, found, n_found = np.flatnonzero(self.mixed & ((self.members <= MANY) | (limit is not None))), 0, [], 0
        while len(at):
            lag += 1
            if limit is not None and lag > limit:
                at = at[self.members[at] <= FEW]
            at = at[at + lag < len(self.rows)]
            # Larger sizes come later, so that who has no partner at this distance has none beyond.
            at = at[(self.group[at] == self.group[at + lag]) & (UPPER * self.size[at + lag] <= LOWER * self.size[at])]
            near = at[self.may_be_similar(at, at + lag)]
            if len(near):
                found.append(_ordered(self.node[near], self.node[near + lag]))
                n_found += len(near)
            if n_found > 500_000:
                yield np.unique(np.concatenate(found), axis=0)
                found, n_found = [], 0
        if limit is None:
            for k in np.unique(self.group[self.mixed & (self.members > MANY)]).tolist():
                every = np.arange(self.bounds[k], self.bounds[k + 1])
                roots, counts = np.unique(self.root[every], return_counts=True)
                # A pair of different roots has a member outside the most frequent one.
                for row in every[self.root[every] != roots[counts.argmax()]].tolist():
                    to = every[self.may_be_similar(np.full(len(every), row), every)]
                    found.append(_ordered(np.full(len(to), self.node[row]), self.node[to]))
                    n_found += len(to)
                    if n_found > 500_000:
                        yield np.unique(np.concatenate(found), axis=0)
                        found, n_found = [], 0
        if found:
            yield np.unique(np.concatenate(found), axis=0)

    def later(self) -> np.ndarray:
        """Rows of the groups in which ``limit`` may have left out pairs."""
        return self.rows[self.mixed & (self.members > FEW)]


def _ordered(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)


def _meet(batches, limit: int | None, most: int | None, width: int = 6):
    """Pairs of each group of a sorted stream, up to ``limit``; with ``most``, rows of groups that may have more
    pairs go on, those beyond ``most`` rows numbered by block."""
    return_memory()
    names = ["a", "b", "key", "packed", "node", "block"]
    waiting, size = [], 0

    def pairs_of(found: np.ndarray):
        none = pa.nulls(len(found), pa.int64())
        return pa.RecordBatch.from_arrays([pa.array(found[:, 0].copy()), pa.array(found[:, 1].copy()), none, none, none, none], names)

    def rows_of(rows: np.ndarray, block: np.ndarray):
        none = pa.nulls(len(rows), pa.int64())
        return pa.RecordBatch.from_arrays([none, none, *(pa.array(c.copy()) for c in (rows[:, 0], rows[:, 2], rows[:, 3], block))], names)

    def settled():
        groups = _Groups(np.concatenate(waiting))
        yield from map(pairs_of, groups.pairs(limit))
        if most is not None:
            rows = groups.later()
            yield rows_of(rows, np.zeros(len(rows), dtype=np.int64))

    for rows, before in sorted_groups(batches, width, 2, most):
        if before is not None:
            yield rows_of(rows, (before + np.arange(len(rows))) // BLOCK)
            continue
        waiting.append(rows)
        size += len(rows)
        if size > 100_000:
            yield from settled()
            waiting, size = [], 0
    if waiting:
        yield from settled()


_MET = "a long, b long, key long, packed long, node long, block long"


def first_meetings(nodes: DataFrame, roots: DataFrame, tables: Tables) -> tuple[DataFrame, DataFrame]:
    """Pairs (a, b) of nodes that share a key, may be similar and are not of one component in ``roots``
    (node, root); and the rows of large groups, in which further such pairs may be.

    In: node, size and keys; every node once.
    """
    ship_package(nodes.sparkSession)
    few = roots.count() <= MOST_BROADCAST
    rooted = nodes.select("node", "size", "keys").join(F.broadcast(roots) if few else roots, "node", "left")
    rows = rooted.select("node", "size", F.coalesce("root", "node").alias("root"), F.posexplode("keys").alias("place", "shingle")).withColumn("key", F.shiftrightunsigned("shingle", KEY_SHIFT))
    packed = F.shiftleft("size", PLACE_BITS) + F.col("place")
    zero = F.lit(0).cast("long")
    dealt = rows.select("key", packed.alias("packed"), "node", "root").repartition("key").sortWithinPartitions("key", "packed", "node")
    dealt = dealt.select("key", zero.alias("part"), "packed", "node", "root", zero.alias("block"))
    first = tables.keep(dealt.mapInArrow(lambda b: _meet(b, LIMITS[0], 2 * BLOCK), _MET), "meetings")
    return first.where("key IS NULL").select("a", "b").distinct(), first.where("key IS NOT NULL").drop("a", "b")


def more_meetings(rows: DataFrame, nodes: DataFrame, roots: DataFrame, limit: int | None) -> DataFrame:
    """Pairs (a, b) among the rows of large groups that may be similar, by their sketches too, and are not of one component."""
    few = roots.count() <= MOST_BROADCAST
    rooted = rows.join(F.broadcast(roots) if few else roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    # Groups that have become one component have nothing to join.
    mixed = rooted.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("key")
    rows = rooted.join(mixed, "key", "left_semi")
    about = nodes.select("node", "sketch")
    words, width = [F.col("sketch")[i].alias(f"s{i}") for i in range(SKETCH // 64)], 6 + SKETCH // 64
    dealt = in_pairs_of_blocks(rows).join(about, "node").select("key", "part", "packed", "node", "root", "block", *words)
    dealt = dealt.repartition("key", "part").sortWithinPartitions("key", "part", "packed", "node")
    return dealt.mapInArrow(lambda b: _meet(b, limit, None, width), _MET).select("a", "b").distinct()


def _by_sketches(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """The pairs that sizes and sketches do not rule out: texts of few pairs are read again."""
    sketch = F.coalesce("wide", "sketch")
    left = nodes.select(F.col("node").alias("a"), F.col("size").alias("m"), sketch.alias("x"))
    right = nodes.select(F.col("node").alias("b"), F.col("size").alias("n"), sketch.alias("y"))

    def xor(x, y):
        return x.bitwiseXOR(y)

    def folded(this: str, other: str):
        """The sketch at the other's width; sets of near sizes differ by one fold at most."""
        width = F.size(other)
        halves = F.zip_with(F.slice(this, F.lit(1), width), F.slice(this, width + 1, width), xor)
        return F.when(F.size(this) > width, halves).otherwise(F.col(this))

    bits = F.transform(F.zip_with(folded("x", "y"), folded("y", "x"), xor), F.bit_count)
    differ = F.aggregate(bits, F.lit(0), lambda total, n: total + n)
    near = UPPER * F.greatest("m", "n") <= LOWER * F.least("m", "n")
    kept = F.when(near, (UPPER + LOWER) * differ <= (2 * LOWER - UPPER - LOWER) * (F.col("m") + F.col("n")))
    return pairs.join(left, "a").join(right, "b").where(kept).select("a", "b")


def similar(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, tables: Tables, repeated: bool) -> tuple[DataFrame, list[DataFrame]]:
    """The pairs (a, b) whose sets have at least the similarity asked for, by the sets themselves; and the tables they are made from.

    The sets are made anew from the texts of one document per node of a pair. Their ids are broadcast if a
    count shows that they are few; else texts are joined by exchange. ``repeated`` tells that documents may
    have the same id and text, and so sets may come twice.
    """
    pairs = tables.keep(_by_sketches(pairs, nodes), "pairs")
    ends = pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node"))).distinct()
    wanted = tables.keep(nodes.select("doc_id", "node", "hash").join(ends, "node", "left_semi"), "wanted")
    few = wanted.count() <= MOST_BROADCAST
    texts = docs.select(F.col("doc_id").cast("long"), "text")
    made = sets(texts.join(F.broadcast(wanted) if few else wanted, "doc_id"))
    made = tables.keep(made.dropDuplicates(["node"]) if repeated else made, "sets")
    left = pairs.join(made.select(F.col("node").alias("a"), F.col("shingles").alias("x")), "a")
    both = left.join(made.select(F.col("node").alias("b"), F.col("shingles").alias("y")), "b")
    shared = F.size(F.array_intersect("x", "y"))
    return both.where((UPPER + LOWER) * shared >= UPPER * (F.size("x") + F.size("y"))).select("a", "b"), [pairs, wanted, made]
