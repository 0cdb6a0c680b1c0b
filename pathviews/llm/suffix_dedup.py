"""Removal of long byte strings that occur more than once, by sorting suffixes in groups.

Every window of ``LENGTH`` bytes has an anchor: its ``GRAM``-byte string of the smallest hash. Equal
windows have equal anchors at equal places, so only windows whose anchors occur twice can repeat, and
only those with one anchor hash need comparing. The strings to the right of a group's anchors and those
to the left, read backwards, are put in order by deep-shallow sorting; a window of d bytes left of the
anchor repeats if two members agree in d bytes to the left and ``LENGTH`` - d to the right, which the
common prefixes of neighbours in both orders tell for all members at once.

Groups beyond a limit are not gathered: their windows are hashed to 128 bits and counted by an
aggregation, which combines in each task, instead. Anchors that are frequent within a task are known to
repeat, so they are dealt by a salt, too. Copies of a text are removed whole, whatever is found in them.

Edge cases: null texts count as empty; texts shorter than ``LENGTH`` bytes stay; equal texts of that
length or more are removed whole, repeated rows included; overlapping repeats inside one text count;
rows without doc_id take part; an empty table gives an empty result; other columns are ignored by the
marking operators and kept by ``remove_repeats``.
"""

from __future__ import annotations


import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shielded, ship_package, stored, table
from .suffix_sort import common_prefix, common_suffix, deep_shallow_sort

LENGTH, GRAM = 200, 64
#: Windows that share an anchor, at most: anchors that one window can choose from.
REACH = LENGTH - GRAM + 1
#: Members of a group up to which pairs are compared, and up to which a group is gathered.
FEW, MOST = 16, 20_000
#: Rows of one hash among a hundred thousand or so beyond which the hash counts as frequent.
FREQUENT = 16
#: Bytes that are searched for anchors at once; places in it fit into the low bits of a key.
PIECE, PLACE_BITS = 1 << 19, 20
KEY = ["__k", "__c1", "__c2"]
#: Odd multipliers of the anchor hash.
_M = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53, 0x2545F4914F6CDD1D)]


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the GRAM bytes at every place."""
    x = data.astype(np.uint64)
    x = x[:-1] | x[1:] << np.uint64(8)
    x = x[:-2] | x[2:] << np.uint64(16)
    x = x[:-4] | x[4:] << np.uint64(32)
    x = x * _M[0]
    x ^= x >> np.uint64(29)
    n = len(data) - GRAM + 1
    out = x[:n] * _M[0]
    for i in range(1, GRAM // 8):
        out += x[8 * i : 8 * i + n] * _M[i]
    out ^= out >> np.uint64(32)
    out *= _M[5]
    out ^= out >> np.uint64(29)
    return out


def anchors(text: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(place, first window, last window, hash) of the anchors of all windows."""
    parts, n = [], len(text)
    for at in range(0, n - LENGTH + 1, PIECE):
        data = np.frombuffer(text, dtype=np.uint8, offset=at, count=min(n - at, PIECE + LENGTH - 1))
        hashes = gram_hashes(data)
        low = np.uint64((1 << PLACE_BITS) - 1)
        keyed = (hashes & ~low) | np.arange(len(hashes), dtype=np.uint64)
        # Minimum of every REACH places: of a block's end and the next block's beginning.
        windows = len(hashes) - REACH + 1
        blocks = -(-len(keyed) // REACH)
        padded = np.full(blocks * REACH, np.iinfo(np.uint64).max)
        padded[: len(keyed)] = keyed
        square = padded.reshape(blocks, REACH)
        ahead = np.minimum.accumulate(square, axis=1).ravel()
        behind = np.minimum.accumulate(square[:, ::-1], axis=1)[:, ::-1].ravel()
        chosen = (np.minimum(behind[:windows], ahead[REACH - 1 : REACH - 1 + windows]) & low).astype(np.int64)
        first = np.concatenate([[0], np.flatnonzero(np.diff(chosen)) + 1])
        last = np.append(first[1:], windows) - 1
        parts.append((chosen[first] + at, first + at, last + at, hashes[chosen[first]]))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _key() -> dict:
    """A row's key: doc_id (or a hash where null) and 128 bits of the content."""
    text = F.coalesce("text", F.lit(""))
    own = F.coalesce(F.col("doc_id").cast("long"), F.xxhash64(text))
    return dict(zip(KEY, (own, F.xxhash64(text), F.xxhash64(F.lit(1), text)), strict=True))


def with_keys(docs: DataFrame) -> DataFrame:
    """doc_id, the text as bytes, and the key."""
    text = F.coalesce("text", F.lit(""))
    return docs.select(
        "doc_id",
        text.cast("binary").alias("__text"),
        *[c.alias(name) for name, c in _key().items()],
        F.octet_length(text).cast("long").alias("n_bytes"),
    )


def anchor_rows(keyed: DataFrame) -> DataFrame:
    """Anchors of all texts that are long enough; a task passes a content over that it has seen.

    Salt 0 goes to the place where repeats of a hash are found. Of a hash that is frequent in a run of
    rows, the first two go there, to tell others, and the rest are spread.
    """
    names = ["h", "salt", "c1", "c2", "place", "k"]

    def out(found):
        h, c1, c2, place, k = (np.concatenate(c) for c in zip(*found, strict=True))
        order = np.argsort(h, kind="stable")
        new = np.concatenate([[True], h[order][1:] != h[order][:-1]])
        first = np.maximum.accumulate(np.where(new, np.arange(len(h)), 0))
        sizes = np.diff(np.append(np.flatnonzero(new), len(h)))
        nth, total = np.empty(len(h), dtype=np.int64), np.empty(len(h), dtype=np.int64)
        nth[order], total[order] = np.arange(len(h)) - first, np.repeat(sizes, sizes)
        salt = np.where((total > FREQUENT) & (nth >= 2), 1 + ((c1 ^ place) & 1023), 0)
        return pa.RecordBatch.from_arrays([pa.array(c) for c in (h, salt, c1, c2, place, k)], names)

    def made(batches):
        seen: set[tuple[int, int]] = set()
        for batch in batches:
            texts = batch.column(0).to_pylist()
            keys = [batch.column(i).to_numpy() for i in (1, 2, 3)]
            found, size = [], 0
            for i, text in enumerate(texts):
                content = (int(keys[1][i]), int(keys[2][i]))
                if content in seen:
                    continue
                if len(seen) < 500_000:
                    seen.add(content)
                place, first, last, hashes = anchors(text)
                packed = place << 16 | (place - first) << 8 | (place - last)
                found.append((hashes.view(np.int64), *(np.full(len(place), keys[j][i]) for j in (1, 2)), packed, np.full(len(place), keys[0][i])))
                size += len(place)
                if size > 100_000:
                    yield out(found)
                    found, size = [], 0
            if found:
                yield out(found)

    rows = keyed.where(F.col("n_bytes") >= LENGTH).select("__text", *KEY)
    return rows.mapInArrow(made, "h long, salt long, c1 long, c2 long, place long, k long")


def repeated_anchors(rows: DataFrame) -> DataFrame:
    """Anchors whose hash occurs at two places or more.

    The rows come sorted, so a task needs only the last row of a hash to tell, whatever its number.
    Salted rows are known to repeat.
    """
    names = ["h", "c1", "c2", "place", "k"]

    def made(batches):
        # The last row waits for the next batch; ``due`` says that its hash occurred before it.
        held, due = np.zeros((0, 6), dtype=np.int64), False
        for batch in batches:
            rows = np.concatenate([held, np.stack([batch.column(i).to_numpy() for i in range(6)], axis=1)])
            if not len(rows):
                continue
            # Copies of a content share all but k, of which the first is the smallest.
            rows = rows[np.concatenate([[True], (rows[1:, :5] != rows[:-1, :5]).any(axis=1)])]
            same = (rows[1:, :2] == rows[:-1, :2]).all(axis=1)
            twice = np.concatenate([[due], same]) | np.append(same, False) | (rows[:, 1] > 0)
            held, due, out = rows[-1:], bool(twice[-1]), rows[:-1][twice[:-1]]
            if len(out):
                yield pa.RecordBatch.from_arrays([pa.array(out[:, i].copy()) for i in (0, 2, 3, 4, 5)], names)
        if due:
            yield pa.RecordBatch.from_arrays([pa.array(held[:, i].copy()) for i in (0, 2, 3, 4, 5)], names)

    dealt = rows.repartition("h", "salt").sortWithinPartitions("h", "salt", "c1", "c2", "place", "k")
    return dealt.mapInArrow(made, "h long, c1 long, c2 long, place long, k long")


def segments(keyed: DataFrame, repeated: DataFrame) -> DataFrame:
    """The bytes of the windows of each repeated anchor: h, key, place, left and right reach, bytes."""
    listed = repeated.groupBy(F.col("k").alias(KEY[0]), F.col("c1").alias(KEY[1]), F.col("c2").alias(KEY[2])).agg(F.collect_list(F.struct("h", "place")).alias("__at"))
    joined = keyed.join(listed.hint("shuffle_hash"), KEY).select("__text", *KEY, "__at")
    names = ["h", "k", "c1", "c2", "place", "bytes"]

    def made(batches):
        for batch in batches:
            for text, k, c1, c2, at in zip(*(batch.column(i) for i in range(5)), strict=True):
                text, hashes, places = text.as_py(), at.values.field("h"), at.values.field("place").to_pylist()
                found = [text[(p >> 16) - (p >> 8 & 255) : (p >> 16) - (p & 255) + LENGTH] for p in places]
                same = [pa.array([x.as_py()] * len(places), pa.int64()) for x in (k, c1, c2)]
                yield pa.RecordBatch.from_arrays([hashes, *same, pa.array(places, pa.int64()), pa.array(found, pa.binary())], names)

    return joined.mapInArrow(made, "h long, k long, c1 long, c2 long, place long, bytes binary")


def repeats_in_group(members: list[tuple[int, bytes]]) -> list[list[tuple[int, int]]]:
    """For each (place, bytes) of a group: spans of distances left of the anchor at which a window repeats."""
    reach = [(p >> 8 & 255, p & 255) for p, _ in members]
    left = [b[:far] for (_, b), (far, _) in zip(members, reach, strict=True)]
    right = [b[far:] for (_, b), (far, _) in zip(members, reach, strict=True)]
    m = len(members)
    if m <= FEW:
        found: list[list[tuple[int, int]]] = [[] for _ in members]
        for i in range(m):
            for j in range(i):
                a, b = common_suffix(left[i], left[j]), LENGTH - common_prefix(right[i], right[j])
                if a >= b:
                    for x in (i, j):
                        low, high = max(b, reach[x][1]), min(a, reach[x][0])
                        if low <= high:
                            found[x].append((low, high))
        return found
    order_r, shared_r = deep_shallow_sort(right)
    order_l, shared_l = deep_shallow_sort([x[::-1] for x in left])
    order_r, order_l, shared_r, shared_l = map(np.array, (order_r, order_l, shared_r, shared_l))
    far, near = np.array(reach).T
    hit = np.zeros((m, REACH + 1), dtype=bool)
    rank_r, rank_l = np.zeros(m, dtype=np.int64), np.zeros(m, dtype=np.int64)
    for d in range(int(near.min()), int(far.max()) + 1):
        here = np.flatnonzero((near <= d) & (d <= far))
        if len(here) < 2:
            continue
        # Neighbours that share fewer bytes than the window needs begin a new class.
        rank_r[order_r] = np.cumsum(shared_r < LENGTH - d)
        rank_l[order_l] = np.cumsum(shared_l < d)
        code = rank_r[here] * (m + 1) + rank_l[here]
        _, which, counts = np.unique(code, return_inverse=True, return_counts=True)
        hit[here, d] = counts[which] > 1
    edges = np.diff(np.pad(hit, ((0, 0), (1, 1))).astype(np.int8), axis=1)
    found = [[] for _ in members]
    for (i, low), (_, high) in zip(np.argwhere(edges == 1), np.argwhere(edges == -1), strict=True):
        found[i].append((int(low), int(high) - 1))
    return found


MARKS = "k long, c1 long, c2 long, start long, stop long"


def mark_groups(batches):
    """Spans to remove from each member of a sorted stream of groups."""
    names = [x.split()[0] for x in MARKS.split(", ")]

    def spans(group):
        if len(group) < 2:
            return []
        rows = []
        for (k, c1, c2, place, _), found in zip(group, repeats_in_group([(g[3], g[4]) for g in group]), strict=True):
            for low, high in found:
                rows.append((k, c1, c2, (place >> 16) - high, (place >> 16) - low + LENGTH))
        return rows

    def batch_of(rows):
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names)

    out, group, hash_ = [], [], None
    for batch in batches:
        for h, *member in zip(*(batch.column(i).to_pylist() for i in range(6)), strict=True):
            if h != hash_:
                out += spans(group)
                group, hash_ = [], h
            elif member[:4] == group[-1][:4]:
                continue  # a repeated row of the same document
            group.append(member)
            if len(out) >= 50_000:
                yield batch_of(out)
                out = []
    out += spans(group)
    if out:
        yield batch_of(out)


def window_rows(found: DataFrame) -> DataFrame:
    """Every window of segments with its 128-bit hash."""
    names = ["k", "c1", "c2", "start", "w1", "w2"]

    def made(batches):
        for batch in batches:
            for k, c1, c2, place, data in zip(*(batch.column(i).to_pylist() for i in range(1, 6)), strict=True):
                n, start = len(data) - LENGTH + 1, (place >> 16) - (place >> 8 & 255)
                hashes = b"".join(xxhash.xxh3_128_digest(data[i : i + LENGTH]) for i in range(n))
                w = np.frombuffer(hashes, dtype="<i8").reshape(n, 2)
                same = [np.full(n, x) for x in (k, c1, c2)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in (*same, start + np.arange(n), w[:, 0].copy(), w[:, 1].copy())], names)

    return found.mapInArrow(made, ", ".join(f"{n} long" for n in names))


def marks(keyed: DataFrame, most: int = MOST) -> DataFrame:
    """Spans (key, start, stop) of repeated windows; spans may overlap."""
    ship_package(keyed.sparkSession)
    repeated = stored(repeated_anchors(anchor_rows(keyed)), "repeated-anchors")
    large = stored(repeated.groupBy("h").count().where(F.col("count") > most).select("h"), "large-groups")
    single = None
    if not large.isEmpty():
        windows = window_rows(segments(keyed, repeated.join(large, "h", "left_semi").select(repeated.columns)))
        own = F.xxhash64("k", "c1", "c2", "start")
        twice = windows.groupBy("w1", "w2").agg(F.min(own).alias("a"), F.max(own).alias("b")).where("a <> b").select("w1", "w2")
        single = windows.join(twice, ["w1", "w2"]).select("k", "c1", "c2", "start", (F.col("start") + LENGTH).alias("stop"))
        repeated = repeated.join(large, "h", "left_anti").select(repeated.columns)
    dealt = segments(keyed, repeated).repartition("h").sortWithinPartitions("h", "k", "c1", "c2", "place")
    spans = dealt.mapInArrow(mark_groups, MARKS)
    spans = spans if single is None else spans.unionByName(single)
    return spans.select(F.col("k").alias(KEY[0]), F.col("c1").alias(KEY[1]), F.col("c2").alias(KEY[2]), "start", "stop")


def cut_texts(keyed: DataFrame, spans: DataFrame) -> DataFrame:
    """Of each content with spans: its key, n_removed, n_spans and the bytes left."""
    listed = spans.groupBy(*KEY).agg(F.collect_list(F.struct("start", "stop")).alias("__spans"))
    joined = keyed.join(listed.hint("shuffle_hash"), KEY).select("__text", *KEY, "__spans")
    names = [*KEY, "n_removed", "n_spans", "kept"]

    def made(batches):
        for batch in batches:
            rows = []
            for text, cuts in zip(batch.column(0).to_pylist(), batch.column(4), strict=True):
                starts, stops = (cuts.values.field(x).to_numpy() for x in ("start", "stop"))
                order = np.argsort(starts, kind="stable")
                starts, ends = starts[order], np.maximum.accumulate(stops[order])
                new = np.concatenate([[True], starts[1:] > ends[:-1]])
                low, high = starts[new].tolist(), ends[np.append(np.flatnonzero(new)[1:], len(ends)) - 1].tolist()
                kept = b"".join(text[a:b] for a, b in zip([0, *high], [*low, len(text)], strict=True))
                rows.append((len(text) - len(kept), len(low), kept))
            kinds = (pa.int64(), pa.int64(), pa.binary())
            made = [pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), kinds, strict=True)] if rows else [pa.array([], kind) for kind in kinds]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in (1, 2, 3)), *made], names)

    return joined.mapInArrow(made, "__k long, __c1 long, __c2 long, n_removed long, n_spans long, kept binary")


def copied(keyed: DataFrame) -> DataFrame:
    """Contents, long enough to be removed, that two rows or more have."""
    return keyed.where(F.col("n_bytes") >= LENGTH).groupBy(*KEY[1:]).count().where("count > 1").select(*KEY[1:], F.lit(True).alias("__whole"))


def removals(docs: DataFrame, most: int = MOST) -> DataFrame:
    """Of every row: doc_id, key, n_bytes, n_removed, n_spans, and kept, null where nothing is removed."""
    keyed = with_keys(docs)
    cut = cut_texts(keyed, marks(keyed, most))
    base = keyed.select("doc_id", *KEY, "n_bytes", F.sha2("__text", 256).alias("__sha"))
    judged = base.join(copied(keyed), KEY[1:], "left").join(cut.dropDuplicates(KEY), KEY, "left")
    whole = F.col("__whole").isNotNull()
    return judged.select(
        "doc_id", *KEY, "n_bytes",
        F.when(whole, F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).alias("n_removed"),
        F.when(whole, F.lit(1)).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"),
        F.when(whole, F.lit("").cast("binary")).otherwise(F.col("kept")).alias("kept"),
        "__sha",
    )


def remove_repeats(docs: DataFrame) -> DataFrame:
    """The documents without repeated strings; bytes that no longer form whole characters read as U+FFFD."""
    left = removals(docs).where("kept IS NOT NULL").select(*KEY, F.col("kept").alias("__kept")).dropDuplicates(KEY)
    text = F.when(F.col("__kept").isNull(), F.col("text")).otherwise(F.make_valid_utf8(F.col("__kept").cast("string")))
    cut = lambda frame: frame.withColumns(_key()).join(left.hint("shuffle_hash"), KEY, "left").withColumn("text", text).select(frame.columns)
    return shielded(docs, cut)


def op8_deep_shallow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Removed bytes and spans of every document, and the hash of what is left."""
    found = removals(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "doc_id", "n_bytes", "n_removed", "n_spans",
        F.when(F.col("kept").isNull(), F.col("__sha")).otherwise(F.sha2("kept", 256)).alias("kept_sha256"),
    )
