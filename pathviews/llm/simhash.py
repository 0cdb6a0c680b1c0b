"""SimHash near-duplicate detection with Golay-code fuzzy hashing.

A fingerprint of 64 bits is cut into three segments. Two fingerprints with at most three differing bits
have, by the pigeonhole principle, either one equal segment and another with at most one error, or one
error in each segment, and then one half of the second and one half of the third segment are equal. A
segment with at most one error shares a nearby codeword index of the [23, 12, 7] code, of which each
segment has six at most. So every such pair shares one of about fifty keys of 32 bits or more; rows of
equal keys are compared, and only links that hold are kept.

Links of a key's group are kept as a spanning forest, never as all its pairs; groups beyond a limit are
compared block by block in further tasks, so none is cut and none lands in one task.

Edge cases: null and empty texts have no words and fingerprint zero, linked like any other; texts with
fewer words than a shingle are one shingle; equal fingerprints, repeated rows and ties form one class;
rows without doc_id take part, and a class of such rows only has a null component; an empty table gives
an empty result; other columns are ignored by the operator and kept by ``keep_one``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import golay, shingles
from .common import Tables, return_memory, ship_package, stored, table
from .components import connected_components
from .groups import BLOCK, in_pairs_of_blocks, sorted_groups
from .slices import runs

#: Differing bits of linked fingerprints, at most. The keys are made for this number.
MOST_BITS = 3
SEED = 42
#: First bit and length of each segment.
SEGMENTS = ((0, 22), (22, 21), (43, 21))
#: Bits of a key below its family.
FAMILY_BITS = 44
#: Groups up to this size are compared place by place for a whole batch.
SMALL = 24


def word_hashes(text: bytes, width: int, distinct: bool) -> np.ndarray:
    """XXH64 of the shingles of ``width`` words, A to Z in lower case."""
    words = text.lower().split()
    if distinct:
        words = list(dict.fromkeys(words))
    if len(words) > width > 1:
        shingles = (b" ".join(x) for x in zip(*(words[i:] for i in range(width)), strict=False))
    else:
        shingles = words if width == 1 else [b" ".join(words)] if words else []
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(s, SEED) for s in shingles), dtype=np.uint64)


def mixed(hashes: np.ndarray, family: int) -> np.ndarray:
    """Further independent hashes made from the first (family 0)."""
    if not family:
        return hashes
    # Increment and multipliers of a public 64-bit finaliser.
    x = hashes + np.uint64((family * 0x9E3779B97F4A7C15) & (2**64 - 1))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def fingerprint(hashes: np.ndarray) -> int:
    """Bits that are set in over half the hashes, as a signed 64-bit integer."""
    n, total = len(hashes), np.zeros(64, dtype=np.int64)
    if not n:
        return 0
    bits = np.unpackbits(hashes.astype(">u8").view(np.uint8)).reshape(n, 64)
    for at in range(0, n, 255):  # sums of up to 255 rows fit into bytes
        total += bits[at : at + 255].sum(axis=0, dtype=np.uint8)
    return int(np.packbits(2 * total > n).view(">i8")[0])


def fingerprints(docs: DataFrame, width: int = 3, distinct: bool = False, families: int = 1) -> DataFrame:
    """doc_id and one signed 64-bit fingerprint per family, as columns fp0, fp1, ..."""
    ship_package(docs.sparkSession)

    def made(batches):
        for batch in batches:
            texts = batch.column(1).cast(pa.binary()).to_pylist()
            out = np.zeros((families, len(texts)), dtype=np.int64)
            for i, text in enumerate(texts):
                if text:
                    hashes = word_hashes(text, width, distinct)
                    for family in range(families):
                        out[family, i] = fingerprint(mixed(hashes, family))
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, out)], ["doc_id", *(f"fp{f}" for f in range(families))])

    schema = "doc_id long, " + ", ".join(f"fp{f} long" for f in range(families))
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(made, schema)


def fuzzy_keys(prints: np.ndarray, families: np.ndarray | int = 0) -> tuple[np.ndarray, np.ndarray]:
    """All keys of fingerprints, and the place of each key's fingerprint. Families share no keys."""
    u = prints.view(np.uint64)
    segments = [((u >> np.uint64(at)) & np.uint64((1 << n) - 1)).astype(np.int64) for at, n in SEGMENTS]
    near = [golay.keys(s) for s in segments]
    halves = [(s & 1023, s >> 10) for s in segments]
    found, places, every = [], [], np.arange(len(u))
    upper = np.broadcast_to(np.asarray(families, dtype=np.int64), len(u))

    def add(kind: int, codes: np.ndarray, rest: np.ndarray) -> None:
        for column in codes.T:
            has = column >= 0
            found.append((upper[has] << FAMILY_BITS) | (np.int64(kind) << 40) | (rest[has] << 12) | column[has])
            places.append(every[has])

    kind = 0
    for i in range(3):
        for j in range(3):
            if i != j:
                add(kind := kind + 1, near[j], segments[i])
    for left in range(2):
        for right in range(2):
            # The upper half of a segment has 11 bits at most.
            add(kind := kind + 1, near[0], (halves[1][left] << 11) | halves[2][right])
    return np.concatenate(found), np.concatenate(places)


def _forest(prints: np.ndarray) -> list[tuple[int, int]]:
    """A spanning forest of the links among distinct fingerprints, breadth first."""
    left, links = prints, []
    while len(left):
        frontier, left = [left[0]], left[1:]
        while frontier and len(left):
            at = frontier.pop()
            near = np.bitwise_count((left ^ at).view(np.uint64)) <= MOST_BITS
            if near.any():
                found = left[near]
                links += [(int(at), int(x)) for x in found]
                frontier += list(found)
                left = left[~near]
    return links


def _linked(keys: np.ndarray, parts: np.ndarray, prints: np.ndarray) -> list[np.ndarray]:
    """Links among rows that are sorted by key and part, each group whole."""
    new = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]) | (parts[1:] != parts[:-1])]))
    sizes = np.diff(np.append(new, len(keys)))
    out = []
    inside = np.repeat(sizes, sizes)
    group = np.repeat(np.arange(len(sizes)), sizes)
    for lag in range(1, SMALL):
        at = np.flatnonzero((inside > lag) & (inside <= SMALL))
        at = at[at + lag < len(keys)]
        at = at[group[at] == group[at + lag]]
        if not len(at):
            break
        a, b = prints[at], prints[at + lag]
        near = np.bitwise_count((a ^ b).view(np.uint64)) <= MOST_BITS
        out.append(np.stack([keys[at[near]] >> FAMILY_BITS, a[near], b[near]], axis=1))
    for k in np.flatnonzero(sizes > SMALL):
        found = np.array(_forest(np.unique(prints[new[k] : new[k] + sizes[k]])), dtype=np.int64).reshape(-1, 2)
        out.append(np.insert(found, 0, keys[new[k]] >> FAMILY_BITS, axis=1))
    return out


def _link_groups(batches, most: int | None):
    """Links of each group of a sorted stream; members of a group beyond ``most`` go on, numbered by block."""
    names = ["family", "a", "b", "key", "block"]
    for rows, before in sorted_groups(batches, 3, 2, most):
        if before is None:
            links = _linked(rows[:, 0], rows[:, 1], np.ascontiguousarray(rows[:, 2]))
            found = np.unique(np.concatenate(links), axis=0) if links else np.zeros((0, 3), dtype=np.int64)
            none = pa.nulls(len(found), pa.int64())
            columns = [*(pa.array(c.copy()) for c in found.T), none, none]
        else:
            none = pa.nulls(len(rows), pa.int64())
            columns = [none, pa.array(rows[:, 2].copy()), none, pa.array(rows[:, 0].copy()), pa.array((before + np.arange(len(rows))) // BLOCK)]
        yield pa.RecordBatch.from_arrays(columns, names)


def links(prints: DataFrame, tables: Tables) -> DataFrame:
    """Links (family, a, b) between distinct fingerprints that keep all components of the full link graph.

    In: columns family and fp, distinct. Exact for any group size.
    """
    ship_package(prints.sparkSession)

    def spread(batches):
        return_memory()
        for batch in batches:
            families, all_prints = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for at in range(0, len(all_prints), 4_000):
                part = np.ascontiguousarray(all_prints[at : at + 4_000])
                keys, places = fuzzy_keys(part, families[at : at + 4_000])
                yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(part[places])], ["key", "fp"])

    schema = "family long, a long, b long, key long, block long"
    keyed = prints.select(F.col("family").cast("long"), "fp").mapInArrow(spread, "key long, fp long").repartition("key")
    keyed = keyed.select("key", F.lit(0).cast("long").alias("part"), "fp").sortWithinPartitions("key", "fp")
    first = tables.keep(keyed.mapInArrow(lambda b: _link_groups(b, 2 * BLOCK), schema), "links")
    found = first.where("key IS NULL").select("family", "a", "b")
    blocks = first.where("key IS NOT NULL").select(F.col("a").alias("fp"), "key", "block")
    if not blocks.isEmpty():
        dealt = in_pairs_of_blocks(blocks).select("key", "part", "fp").repartition("key", "part").sortWithinPartitions("key", "part", "fp")
        found = found.union(dealt.mapInArrow(lambda b: _link_groups(b, None), schema).select("family", "a", "b"))
    return found.distinct()


def classes(prints: DataFrame) -> DataFrame:
    """The component of every row: doc_id, the fingerprint and component_id, the smallest doc_id reachable."""
    tables = Tables(prints.sparkSession)
    distinct = prints.select(F.lit(0).alias("family"), F.col("fp0").alias("fp")).distinct()
    roots = connected_components(links(distinct, tables))
    tables.drop_all()
    low = prints.groupBy("fp0").agg(F.min("doc_id").alias("low"))
    rooted = low.join(roots.withColumnRenamed("node", "fp0"), "fp0", "left").withColumn("root", F.coalesce("root", "fp0"))
    smallest = rooted.groupBy("root").agg(F.min("low").alias("component_id"))
    return prints.join(rooted.join(smallest, "root").select("fp0", "component_id"), "fp0", "left").select(*prints.columns, "component_id")


def described(docs: DataFrame, families: int, common: shingles.Common) -> DataFrame:
    """Per document with doc_id: a hash of its five-word shingles; their number; its fingerprints of
    distinct words; the shingles that serve as keys; a sketch of all, and a wide one of many."""
    ship_package(docs.sparkSession)

    def made(batches):
        return_memory()
        for batch in (whole.slice(low, high - low) for whole in batches for low, high in runs(pc.binary_length(whole.column(1).cast(pa.binary())).fill_null(0).to_numpy(), shingles.TEXT_BYTES)):
            texts = batch.column(1).cast(pa.binary()).to_pylist()
            prints, sets, keys = np.zeros((len(texts), families), dtype=np.int64), [], []
            for i, text in enumerate(texts):
                words = (text or b"").lower().split()
                known = {w: xxhash.xxh64_intdigest(w, SEED) for w in dict.fromkeys(words)}
                hashes = np.fromiter(known.values(), dtype=np.uint64, count=len(known))
                for family in range(families):
                    prints[i, family] = fingerprint(mixed(hashes, family))
                sets.append(shingles.shingle_set(words, known))
                keys.append(common.first_shingles(sets[-1]))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array(list(map(shingles.hash_of, sets)), pa.int64()),
                    pa.array(list(map(len, sets)), pa.int64()),
                    shingles.lists(list(prints)),
                    shingles.lists(keys),
                    shingles.lists(list(map(shingles.sketch_of, sets))),
                    shingles.lists(list(map(shingles.wide_sketch, sets))),
                ],
                ["doc_id", "hash", "size", "prints", "keys", "sketch", "wide"],
            )

    rows = docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long"), "text")
    return rows.mapInArrow(made, "doc_id long, hash long, size long, prints array<long>, keys array<long>, sketch array<long>, wide array<long>")


def fingerprint_pairs(nodes: DataFrame, tables: Tables) -> DataFrame:
    """Pairs (a, b) of nodes with near fingerprints in one of the families. In: node, prints."""
    rows = nodes.select("node", F.posexplode("prints").alias("family", "fp"))
    # Nodes of one fingerprint hang on the smallest of them, fingerprints on each other through these.
    least = tables.keep(rows.groupBy("family", "fp").agg(F.min("node").alias("low")), "fingerprints")
    own = rows.join(least, ["family", "fp"]).select(F.col("node").alias("a"), F.col("low").alias("b"))
    left = least.select("family", F.col("fp").alias("a"), F.col("low").alias("x"))
    right = least.select("family", F.col("fp").alias("b"), F.col("low").alias("y"))
    ends = links(least.select("family", "fp"), tables).join(left, ["family", "a"]).join(right, ["family", "b"]).select("x", "y")
    return own.union(ends).where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def near_copies(docs: DataFrame, families: int = 1) -> DataFrame:
    """The group of each document: doc_id and root, for rows with doc_id, as a table of the shared folder.

    Groups are components of pairs whose five-word shingles have a Jaccard similarity of 0.8 or more.
    Near fingerprints of distinct words propose pairs; all pairs between different groups that these leave
    out meet at a key of their first shingles. No pair counts before its shingles are compared. Rows that
    repeat a doc_id count as copies of each other, with the smallest of their nodes as root of all.
    """
    tables = Tables(docs.sparkSession)
    rows = tables.keep(described(docs, families, shingles.common_shingles(docs)), "described")
    # One row of each set of shingles, under a short id; a document with that set is enough to compare it.
    kept = rows.groupBy("hash").agg(F.min("doc_id").alias("doc_id"), *(F.first(c).alias(c) for c in ("size", "prints", "keys", "sketch", "wide")))
    nodes = tables.keep(kept.withColumn("node", F.monotonically_increasing_id()), "nodes")
    ids = tables.keep(rows.select("doc_id", "hash").distinct().join(nodes.select("hash", "node"), "hash").select("doc_id", "node"), "ids")
    repeated = rows.count() > ids.count()
    tables.drop(rows)
    twice = ids.groupBy("doc_id").agg(F.min("node").alias("a"), F.collect_set("node").alias("b")).where(F.size("b") > 1)
    own = twice.select("a", F.explode("b").alias("b")).where("a <> b")

    def joined(pairs: DataFrame, known: DataFrame) -> DataFrame:
        """Components of the pairs that are similar, and of links that are known."""
        pairs = tables.keep(pairs, "pairs")
        found, used = shingles.similar(pairs, nodes, docs, tables, repeated)
        roots = connected_components(found.union(known))
        tables.drop(pairs, *used)
        return roots

    roots = joined(fingerprint_pairs(nodes, tables), own)
    pairs, left = shingles.first_meetings(nodes, roots, tables)
    for limit in shingles.LIMITS:
        if limit != shingles.LIMITS[0]:
            pairs = shingles.more_meetings(left, nodes, roots, limit)
        roots = joined(pairs, roots.select(F.col("node").alias("a"), F.col("root").alias("b")))
        if left.isEmpty():
            break
    grouped = ids.join(roots, "node", "left").select("doc_id", F.coalesce("root", "node").alias("root")).distinct()
    last = tables.keep(grouped, "groups")
    tables.drop_all(but=last)
    return last


def keep_one(docs: DataFrame, families: int = 1) -> DataFrame:
    """Documents with one of each near-duplicate group: the row with the smallest doc_id.

    Rows that repeat a doc_id count as copies of each other; rows without doc_id are kept.
    """
    groups, tables = near_copies(docs, families), Tables(docs.sparkSession)
    first = groups.groupBy("root").agg(F.min("doc_id").alias("first"))
    gone = tables.keep(groups.join(first, "root").where("doc_id <> first").select("doc_id").distinct(), "gone")
    left = docs.join(gone, "doc_id", "left_anti")
    twice = tables.keep(docs.where("doc_id IS NOT NULL").groupBy("doc_id").count().where("count > 1").select("doc_id"), "repeated")
    if twice.isEmpty():
        return left.select(docs.columns)
    once = left.join(twice, "doc_id", "left_anti").select(docs.columns)
    return once.unionByName(left.join(twice, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(docs.columns))


def op4_golay_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    prints = stored(fingerprints(table(spark, sf_dir, "documents")), "fingerprints")
    found = classes(prints)
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp0")), 16, "0").alias("fingerprint"), "component_id")
