"""Token counts that follow edits: a segment tree over the pre-tokens of each document.

The leaves of a tree are runs of pre-tokens; each node holds the characters and the tokens below it. An
edit finds, down the tree, the leaf of the last pre-token that cannot see it; pre-tokens are made anew
from there until one starts where an old one did, behind the edit; only these are encoded, and only the
sums above the leaves they fall into change. Whether a pre-token ends depends on at most three
characters after its start or two after its end, and a special string that begins there ends it, too: the
longest of these and three characters more decide how far before an edit to begin.

Trees are kept as a table (``build_trees``), which a batch of edits reads and leaves anew (``apply_edits``),
so that a later batch costs no more than its own edits.

Edits of a document apply one after another, each to the text the one before left. An edit is (start,
removed, inserted) in code points; a start or end beyond the text is moved to its end.

Edge cases: null texts and insertions count as empty, a null start or removal as zero, null edit lists
as empty; negative starts and removals count as zero; repeated rows are documents of their own; rows
without doc_id are counted too; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import pretokens
from .common import ship_package, table
from .encoder import BatchEncoder, encoder

EDITS = "array<struct<start: long, removed: long, inserted: string>>"
#: Pre-tokens of a fresh leaf.
LEAF = 64
#: Pre-tokens of a leaf that edits have made this large are dealt out anew when its tree is stored.
MOST_LEAF = 8 * LEAF
#: Code points that a pre-token looks ahead, at most; special strings there add their length.
SIGHT = 3
#: Shorter texts are cut one pre-token at a time.
SHORT = 2_000
#: Characters that are made into pre-tokens at once behind an edit, and at most.
STEP, MOST_STEP = 64, 1 << 20


class CountTree:
    """Sums of characters and tokens over runs of pre-tokens, as arrays by level."""

    def __init__(self, lengths: np.ndarray, tokens: np.ndarray):
        cuts = np.arange(0, len(lengths), LEAF)
        both = np.stack([lengths, tokens])
        self.leaves = [both[:, a : a + LEAF] for a in cuts.tolist()]
        width = 1
        while width < max(1, len(self.leaves)):
            width *= 2
        self.width = width
        self.sums = np.zeros((2 * width, 2), dtype=np.int64)
        if len(cuts):
            self.sums[width : width + len(cuts), 0] = np.add.reduceat(lengths, cuts)
            self.sums[width : width + len(cuts), 1] = np.add.reduceat(tokens, cuts)
        low = width
        while low > 1:  # a level at a time
            self.sums[low // 2 : low] = self.sums[low : 2 * low : 2] + self.sums[low + 1 : 2 * low : 2]
            low //= 2

    @classmethod
    def stored(cls, lengths: np.ndarray, tokens: np.ndarray, leaf_sizes: np.ndarray, sums: np.ndarray) -> CountTree:
        """A tree from the arrays that ``arrays`` gave."""
        tree = cls.__new__(cls)
        both = np.stack([lengths, tokens]).astype(np.int64)
        ends = np.cumsum(leaf_sizes).tolist()
        tree.leaves = [both[:, a:b] for a, b in zip([0, *ends], ends, strict=False)]
        tree.sums = sums.reshape(-1, 2).copy()
        tree.width = len(tree.sums) // 2
        return tree

    def arrays(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Characters and tokens of the pre-tokens, pre-tokens of each leaf, and the sums of all nodes."""
        flat = np.concatenate([np.zeros((2, 0), dtype=np.int64), *self.leaves], axis=1)
        sizes = np.array([leaf.shape[1] for leaf in self.leaves], dtype=np.int64)
        if len(sizes) and sizes.max() > MOST_LEAF:
            return CountTree(*flat).arrays()
        return flat[0], flat[1], sizes, self.sums.ravel()

    @property
    def tokens(self) -> int:
        return int(self.sums[1, 1])

    @property
    def characters(self) -> int:
        return int(self.sums[1, 0])

    def leaf_at(self, place: int) -> tuple[int, int]:
        """The leaf that holds a character, and the characters before that leaf."""
        node, before = 1, 0
        while node < self.width:
            node *= 2
            if place - before >= self.sums[node, 0]:
                before += int(self.sums[node, 0])
                node += 1
        leaf = min(node - self.width, max(len(self.leaves) - 1, 0))
        return leaf, before

    def set_leaf(self, leaf: int, values: np.ndarray) -> None:
        """Replace a leaf and the sums on its way to the root."""
        change = values.sum(axis=1) - self.sums[self.width + leaf]
        self.leaves[leaf] = values
        node = self.width + leaf
        while node:
            self.sums[node] += change
            node //= 2

    def boundary_before(self, place: int) -> tuple[int, int, int]:
        """The last pre-token that starts before ``place`` minus sight: (start, leaf, place in leaf)."""
        leaf, before = self.leaf_at(max(0, place))
        ends = before + np.cumsum(self.leaves[leaf][0]) if self.leaves else np.zeros(0, dtype=np.int64)
        inside = int(np.searchsorted(ends, place, side="right"))
        start = before if inside == 0 else int(ends[inside - 1])
        return start, leaf, inside


def edit(tree: CountTree, text: str, start: int, removed: int, inserted: str, sizes, sight: int) -> tuple[str, int]:
    """Apply one edit: the new text, and how many pre-tokens were made anew.

    ``sizes`` gives the lengths and the tokens of a text's pre-tokens, which look ``sight`` characters ahead.
    """
    start = min(max(start, 0), len(text))
    end = min(start + max(removed, 0), len(text))
    new = text[:start] + inserted + text[end:]
    if not tree.leaves:
        tree.__init__(*sizes(new))
        return new, sum(leaf.shape[1] for leaf in tree.leaves)
    # A pre-token whose end is at least as far before the edit as it looks ahead is not touched by it.
    begin, leaf, inside = tree.boundary_before(max(0, start - sight))
    shift, after = len(new) - len(text), start + len(inserted)
    made_lengths: list[int] = []
    made_tokens: list[int] = []
    at, step, done = begin, STEP, False
    old_leaf, old_inside, old_at = leaf, inside, begin
    while not done:
        stop = min(len(new), max(at + step, after + sight + 1))
        lengths, tokens = sizes(new[at:stop])
        settled = stop == len(new)
        moved = at
        for length, count in zip(lengths.tolist(), tokens.tolist(), strict=True):
            if not settled and moved + length + sight > stop:
                break  # more text could change this one
            # Walk the old pre-tokens up to the same place; if one starts here, the rest is as it was.
            while old_at + shift < moved and old_leaf < len(tree.leaves):
                row = tree.leaves[old_leaf][0]
                if old_inside >= len(row):
                    old_leaf, old_inside = old_leaf + 1, 0
                    continue
                old_at += int(row[old_inside])
                old_inside += 1
            if moved >= after and old_at + shift == moved and old_at >= end:
                done = True
                break
            made_lengths.append(length)
            made_tokens.append(count)
            moved += length
        if settled and not done:  # no old boundary was met: all old pre-tokens from here are replaced
            old_leaf, old_inside, done = len(tree.leaves), 0, True
        if moved == at and not done:
            step = min(2 * step, MOST_STEP) if step < MOST_STEP else 2 * step
        at = moved
    fresh = np.array([made_lengths, made_tokens], dtype=np.int64)
    head = tree.leaves[leaf][:, :inside]
    none = fresh[:, :0]
    if old_leaf == leaf:
        tree.set_leaf(leaf, np.concatenate([head, fresh, tree.leaves[leaf][:, old_inside:]], axis=1))
    else:
        tail = tree.leaves[old_leaf][:, old_inside:] if old_leaf < len(tree.leaves) else none
        tree.set_leaf(leaf, np.concatenate([head, fresh], axis=1))
        for between in range(leaf + 1, min(old_leaf, len(tree.leaves))):
            tree.set_leaf(between, none)
        if old_leaf < len(tree.leaves):
            tree.set_leaf(old_leaf, tail)
    return new, fresh.shape[1]


def piece_sizes(encode: BatchEncoder):
    """A function from a text to the lengths of its pre-tokens and their numbers of tokens."""

    def sizes(text: str):
        if len(text) < SHORT and encode.plain:
            pieces = pretokens.split_text(text, encode.slow_split, encode.marks)
            known = dict.fromkeys(p.encode("utf-8", "replace") for p in pieces)
            tokens = dict(zip(known, encode.coder.sizes(encode.coder.distinct_codes(list(known))).tolist(), strict=True))
            made = [tokens[p.encode("utf-8", "replace")] for p in pieces]
            return np.array(list(map(len, pieces)), dtype=np.int64), np.array(made, dtype=np.int64)
        cuts = [(cut.lengths, encode.coder.sizes(encode.codes(cut))) for cut in encode.cut([text])] if text else []
        return cuts[0] if cuts else (np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64))

    return sizes


def _fresh(encode: BatchEncoder, texts: list[str]):
    """Yields the tree of each text, in order."""
    for cut in encode.cut(texts):
        tokens, low = encode.coder.sizes(encode.codes(cut)), 0
        for n in cut.counts.tolist():
            yield CountTree(cut.lengths[low : low + n], tokens[low : low + n])
            low += n


class _Editor:
    """Applies a document's edits to its tree."""

    def __init__(self, tokenizer_path: str | None):
        self.encode = encoder(tokenizer_path)
        self.sizes, self.sight = piece_sizes(self.encode), SIGHT + self.encode.longest_mark

    def apply(self, tree: CountTree, text: str, edits: list[dict] | None) -> tuple[str, tuple]:
        """The text after all edits, and the row of figures of ``FIGURES``."""
        edits, again = edits or [], 0
        before, n = tree.tokens, sum(leaf.shape[1] for leaf in tree.leaves)
        for e in edits:
            text, more = edit(tree, text, e["start"] or 0, e["removed"] or 0, e["inserted"] or "", self.sizes, self.sight)
            again += more
        return text, (len(edits), n, before, tree.tokens, tree.characters, again)


FIGURES = ["n_edits", "n_pretokens", "tokens_before", "tokens_after", "chars_after", "n_reencoded"]
TREES = ["lengths", "tokens", "leaf_sizes", "sums"]


def _tree_columns(trees: list[CountTree]) -> list[pa.Array]:
    lists = zip(*(t.arrays() for t in trees), strict=True) if trees else ([], [], [], [])
    out = []
    for arrays, kind in zip(lists, (pa.int32(), pa.int32(), pa.int32(), pa.int64()), strict=True):
        ends = np.cumsum([0, *map(len, arrays)]).astype(np.int32)
        flat = np.concatenate(arrays) if arrays else np.zeros(0, dtype=np.int64)
        out.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(flat).cast(kind)))
    return out


_TREE_SCHEMA = "doc_id long, text string, lengths array<int>, tokens array<int>, leaf_sizes array<int>, sums array<long>"


def build_trees(docs: DataFrame, tokenizer_path: str | None = None) -> DataFrame:
    """The tree of each document: doc_id, text, and the arrays of its leaves and sums. A table to be written."""
    ship_package(docs.sparkSession)

    def made(batches):
        encode = encoder(tokenizer_path)
        for batch in batches:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string()), *_tree_columns(list(_fresh(encode, texts)))], ["doc_id", "text", *TREES])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(made, _TREE_SCHEMA)


def apply_edits(trees: DataFrame, edits: str = "edits", tokenizer_path: str | None = None) -> DataFrame:
    """Trees after each document's edits, with the figures of these.

    In: the columns of ``build_trees`` and an array of edits. Out: the same columns for the edited texts, and
    n_edits, n_pretokens, tokens_before, tokens_after, chars_after and n_reencoded, the pre-tokens that the edits
    made anew. Texts outside the edits' neighbourhood are not encoded again.
    """
    ship_package(trees.sparkSession)

    def made(batches):
        editor = _Editor(tokenizer_path)
        for batch in batches:
            lists, texts = batch.column(6).to_pylist(), batch.column(1).to_pylist()
            columns = [batch.column(k) for k in range(2, 6)]
            rows, after, left = [], [], []
            for i, text in enumerate(texts):
                tree = CountTree.stored(*(c[i].values.to_numpy(zero_copy_only=False) for c in columns))
                text, row = editor.apply(tree, text or "", lists[i])
                rows.append(row)
                after.append(text)
                left.append(tree)
            figures = np.array(rows, dtype=np.int64).reshape(-1, len(FIGURES)).T
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(after, pa.string()), *_tree_columns(left), *(pa.array(c.copy()) for c in figures)], ["doc_id", "text", *TREES, *FIGURES])

    taken = trees.select("doc_id", "text", *TREES, F.col(edits).cast(EDITS).alias("edits"))
    return taken.mapInArrow(made, _TREE_SCHEMA + "".join(f", {n} long" for n in FIGURES))


def count_with_edits(docs: DataFrame, edits: str = "edits", tokenizer_path: str | None = None) -> DataFrame:
    """Token counts before and after each document's edits, with trees that live for these only.

    In: doc_id, text and an array of edits. Out: doc_id, n_edits, n_pretokens, tokens_before, tokens_after,
    chars_after and n_reencoded, the pre-tokens that all edits together made anew.
    """
    ship_package(docs.sparkSession)

    def made(batches):
        editor = _Editor(tokenizer_path)
        for batch in batches:
            lists = batch.column(2).to_pylist()
            texts = [t or "" for t in batch.column(1).to_pylist()]
            rows = [editor.apply(tree, text, e)[1] for tree, text, e in zip(_fresh(editor.encode, texts), texts, lists, strict=True)]
            columns = np.array(rows, dtype=np.int64).reshape(-1, len(FIGURES)).T
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c.copy()) for c in columns)], ["doc_id", *FIGURES])

    taken = docs.select(F.col("doc_id").cast("long"), "text", F.col(edits).cast(EDITS))
    return taken.mapInArrow(made, "doc_id long" + "".join(f", {n} long" for n in FIGURES))


def trial_edits(text: Column) -> Column:
    """Four edits of a text that cut, join and replace words near its start, quarters and end."""
    n = F.char_length(F.coalesce(text, F.lit("")))
    made = lambda start, removed, inserted: F.struct(start.cast("long").alias("start"), F.lit(removed).cast("long").alias("removed"), F.lit(inserted).alias("inserted"))
    quarter = lambda k: F.floor(n * k / 4)
    return F.array(made(quarter(1), 0, " and it's 2024"), made(quarter(2), 25, ""), made(quarter(3), 3, "\n\n  "), made(n - 1, 1, "'ll end."))


def op3_edit_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of all documents before and after four edits of each."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return count_with_edits(docs.withColumn("edits", trial_edits(F.col("text"))))
