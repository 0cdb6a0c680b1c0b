"""SentencePiece encoding and decoding by a forward search that shares prefixes.

A text is cut into marked words: runs that begin at a word mark and, as no piece holds a mark behind
another character, that no piece crosses. The distinct words of a batch are sorted, which is the
depth-first order of their trie, and walked with one stack of forward states: a word starts from the
depth at which it leaves the word before it.

For unigram models the state of a prefix is its best score, and the best path has the greatest sum of
piece scores. For merging models the state is the last piece of the prefix: a prefix's merged
segmentation is that of a shorter prefix and one piece, namely the piece that merging would leave apart
from the last piece before it. So the same search gives the ids that the library's merges give.
Characters that no piece covers become byte pieces, or the unknown id without these.

Edge cases: null texts count as empty and have no ids; ties between scores go to the longer last piece;
very long words use memory in proportion to their length; repeated rows are encoded alike; rows
without doc_id are kept; an empty table gives an empty result; other columns are kept.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import return_memory, ship_package, table
from .slices import SliceCoder, ranges, runs

MARK = "▁"
MODEL = "piece_bpe_32k.model"
_MARK = MARK.encode()
#: Distinct words that a worker remembers in each of two generations.
MOST_REMEMBERED = 60_000
#: Transitions and pairs of pieces that a walk remembers, at most.
MOST_STEPS = 250_000
#: What an unknown character costs below the lowest score of any piece.
UNKNOWN_PENALTY = 10.0


#: Fixed values of the public model format: fields of the trainer's settings and of the kind of model
#: in them, the kind that merges, and the kind of a model that names none.
TRAINER_FIELD, KIND_FIELD, MERGING, UNIGRAM = 2, 3, 2, 1


def _fields(data: bytes):
    """(field, value) of a serialized message: integers, or bytes of nested fields."""
    at = 0

    def integer() -> int:
        nonlocal at
        value = shift = 0
        while True:
            byte = data[at]
            at += 1
            value |= (byte & 127) << shift
            shift += 7
            if byte < 128:
                return value

    while at < len(data):
        field, wire = divmod(integer(), 8)
        size = {0: 0, 1: 8, 5: 4}.get(wire)
        if wire == 0:
            yield field, integer()
            continue
        size = integer() if size is None else size
        yield field, data[at : at + size]
        at += size


def model_kind(proto: bytes) -> int:
    trainer = next((v for f, v in _fields(proto) if f == TRAINER_FIELD), b"")
    return next((v for f, v in _fields(trainer) if f == KIND_FIELD), UNIGRAM)


class PieceTable:
    """Pieces and scores of a model file, read through the library."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        kinds = range(model.get_piece_size())
        self.unknown = model.unk_id()
        self.byte_ids = {int(model.id_to_piece(i)[3:5], 16): i for i in kinds if model.is_byte(i)}
        usable = [i for i in kinds if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
        self.ids = {model.id_to_piece(i): i for i in usable}
        self.scores = {model.id_to_piece(i): model.get_score(i) for i in usable}
        self.merges = model_kind(model.serialized_model_proto()) == MERGING
        self.beginnings = {p[:n] for p in self.ids for n in range(1, len(p) + 1)} | {""}
        self.worst = min(self.scores.values(), default=0.0) - UNKNOWN_PENALTY
        self.vocabulary = model.get_piece_size()
        if any(MARK in p.lstrip(MARK) for p in self.ids):
            raise ValueError("a piece holds a word mark behind another character")
        #: Characters that lie only in pieces of their own, so that words can be cut around them.
        self.lone = "\n" if not any("\n" in p and len(p) > 1 for p in self.ids) else ""

    def unknown_ids(self, char: str) -> list[int]:
        data = char.encode()
        return [self.byte_ids[b] for b in data] if self.byte_ids else [self.unknown]


class Steps:
    """Forward states along a word, of which the next word keeps those of the prefix that both share.

    ``at`` has, per character, the longest ending of the prefix that begins a piece, which tells all pieces
    that end there; ``last`` has the piece that the best segmentation ends with, None for an unknown
    character. ``following`` maps such an ending and a character to the next one, and the pieces that end there.
    """

    def __init__(self, table: PieceTable):
        self.table, self.at, self.last = table, [""], [None]
        self.following: dict[str, tuple[str, tuple]] = {}
        self.ending: dict[str, tuple] = {"": ()}

    def room(self, size: int) -> None:
        """Room for the states of a word of this length."""
        more = [None] * max(0, size + 1 - len(self.at))
        self.at += more
        self.last += more

    def advance(self, text: str) -> tuple[str, tuple]:
        if len(self.following) > MOST_STEPS:
            self.following.clear()
        state, ids = text, self.table.ids
        while state not in self.table.beginnings:
            state = state[1:]
        if state not in self.ending:
            self.ending[state] = tuple(self.candidate(state[n:]) for n in range(len(state)) if state[n:] in ids)
        found = self.following[text] = (state, self.ending[state])
        return found


class ScoredSteps(Steps):
    """Forward states of a unigram model: the best score, too."""

    def __init__(self, table: PieceTable):
        super().__init__(table)
        self.best = [0.0]

    def room(self, size: int) -> None:
        super().room(size)
        self.best += [0.0] * max(0, size + 1 - len(self.best))

    def candidate(self, piece: str) -> tuple[str, int, float]:
        return piece, len(piece), self.table.scores[piece]

    def walk(self, word: str, depth: int) -> None:
        """Go on from the states of the first ``depth`` characters to the end of the word."""
        at, last, best, following, worst = self.at, self.last, self.best, self.following, self.table.worst
        state = at[depth]
        for end, char in enumerate(word[depth:], depth + 1):
            text = state + char
            state, pieces = following.get(text) or self.advance(text)
            top, found = best[end - 1] + worst, None
            for piece, size, score in pieces:
                score += best[end - size]
                if score > top:
                    top, found = score, piece
            at[end], last[end], best[end] = state, found, top


class MergedSteps(Steps):
    """Forward states of a merging model: a prefix's segmentation is that of a shorter one and one piece."""

    def __init__(self, table: PieceTable):
        super().__init__(table)
        self.made: dict[str, tuple[bool, float, str, str, bool]] = {}
        self.pairs = 0

    def candidate(self, piece: str) -> tuple[str, int, dict]:
        """A piece, its length, and for each piece before it whether the two stay apart."""
        return piece, len(piece), {}

    def walk(self, word: str, depth: int) -> None:
        """Go on from the states of the first ``depth`` characters to the end of the word."""
        at, last, following = self.at, self.last, self.following
        state = at[depth]
        for end, char in enumerate(word[depth:], depth + 1):
            text = state + char
            state, pieces = following.get(text) or self.advance(text)
            at[end], found = state, None
            for piece, size, apart in pieces:
                before = last[end - size]
                fits = apart.get(before)
                if fits is None:
                    fits = self.decide(before, piece, apart)
                if fits:
                    found = piece
                    break
            last[end] = found

    def decide(self, before: str | None, piece: str, apart: dict) -> bool:
        if self.pairs > MOST_STEPS:
            self.pairs = 0
            for pieces in self.ending.values():
                for _, _, known in pieces:
                    known.clear()
        self.pairs += 1
        apart[before] = fits = self.stay_apart(before, piece)
        return fits

    def history(self, text: str) -> tuple[list[str], list[tuple[float, str, str]]]:
        """Pieces after merging neighbours, best score first and leftmost among equals, and the merges."""
        parts, scores, merges = list(text), self.table.scores, []
        while len(parts) > 1:
            ranks = [scores.get(a + b) for a, b in zip(parts, parts[1:], strict=False)]
            known = [r for r in ranks if r is not None]
            if not known:
                break
            at = ranks.index(max(known))
            merges.append((-ranks[at], parts[at], parts[at + 1]))
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts, merges

    def piece(self, text: str) -> tuple[bool, float, str, str, bool]:
        """Whether merging makes the piece of its text; its last merge's rank and halves; whether ranks only rose."""
        found = self.made.get(text)
        if found is None:
            parts, merges = self.history(text)
            rising = all(a[0] < b[0] for a, b in zip(merges, merges[1:], strict=False))
            found = self.made[text] = (len(parts) == 1, *(merges[-1] if merges else (-math.inf, "", "")), rising)
        return found

    def stay_apart(self, a: str | None, b: str) -> bool:
        """Whether merging the text of two pieces leaves just these two.

        The merges inside both are undone, latest first; between two of them, the pieces on either side
        of the border must not have had a better merge with each other. Where ranks of a piece's merges
        do not rise, the order of merges is not known from ranks, and the text is merged anew.
        """
        right = self.piece(b)
        if a is None:
            return right[0]
        left = self.piece(a)
        if not (left[0] and right[0]):
            return False
        if not (left[4] and right[4]):
            return self.history(a + b)[0] == [a, b]
        scores, limit, equal = self.table.scores, math.inf, False
        while True:
            score = scores.get(a + b)
            if score is not None and (-score < limit or equal and -score == limit):
                return False
            rank_a, rank_b = left[1], right[1]
            if rank_a > rank_b:
                limit, equal, a = rank_a, False, left[3]
                left = self.piece(a)
            elif rank_b > -math.inf:
                limit, equal, b = rank_b, True, right[2]
                right = self.piece(b)
            else:
                return True


def shared_prefixes(words: list[str], longest: int = 32) -> list[int]:
    """Characters that each word shares with the one before it."""
    found = []
    for low in range(0, len(words), 20_000):
        some = words[max(0, low - 1) : low + 20_000]
        grid = np.array([w[:longest] for w in some]).view(np.uint32).reshape(len(some), -1)
        differ = (grid[1:] != grid[:-1]) | (grid[1:] == 0)
        found += np.where(differ.any(axis=1), differ.argmax(axis=1), grid.shape[1]).tolist()
    found = [0, *found]
    for i, size in enumerate(found):
        if size == longest:  # long words are compared to their ends
            a, b = words[i - 1], words[i]
            most = min(len(a), len(b))
            while size < most and a[size] == b[size]:
                size += 1
            found[i] = size
    return found


def encode_sorted(words: list[str], table: PieceTable, steps: Steps):
    """Ids of each of the sorted, distinct, non-empty words, in one walk through their trie."""
    steps.room(max(map(len, words), default=0))
    last, walk, ids_of = steps.last, steps.walk, table.ids
    for word, depth in zip(words, shared_prefixes(words), strict=True):
        walk(word, depth)
        ids, at = [], len(word)
        while at:
            piece = last[at]
            if piece is None:
                ids += reversed(table.unknown_ids(word[at - 1]))
                at -= 1
            else:
                ids.append(ids_of[piece])
                at -= len(piece)
        ids.reverse()
        yield ids


class PieceEncoder:
    def __init__(self, path: str, add_prefix: bool = True):
        self.table, self.add_prefix = PieceTable(path), add_prefix
        self.steps = MergedSteps if self.table.merges else ScoredSteps
        self.coder = SliceCoder(self._search, MOST_REMEMBERED)
        self.forget()
        # What each id reads as, end to end; an id beyond the vocabulary reads as the unknown one.
        read = [b" \xe2\x81\x87 "] * (self.table.vocabulary + 1)
        for byte, i in self.table.byte_ids.items():
            read[i] = bytes([byte])
        for piece, i in self.table.ids.items():
            read[i] = piece.replace(MARK, " ").encode()
        self.read = np.frombuffer(b"".join(read), dtype=np.uint8)
        self.read_size = np.array(list(map(len, read)), dtype=np.int64)
        self.read_first = np.cumsum(self.read_size) - self.read_size

    def forget(self) -> None:
        """Keep the table of pieces only: words, transitions and pairs of pieces come to many times its size."""
        self.walk = self.steps(self.table)
        self.coder.forget()

    def _search(self, words: list[bytes]) -> list[list[int]]:
        """Ids of new, distinct words, whose marks are blanks."""
        marked = [w.decode().replace(" ", MARK) for w in words]
        order = sorted(range(len(words)), key=marked.__getitem__)
        found: list = [None] * len(words)
        for i, ids in zip(order, encode_sorted([marked[i] for i in order], self.table, self.walk), strict=True):
            found[i] = ids
        return found

    def marked_words(self, texts: list[bytes]) -> tuple[bytes, np.ndarray, np.ndarray]:
        """Texts end to end, marks as blanks; the bounds of their words; and the words of each text."""
        if self.add_prefix:
            texts = [b" " + t if t else t for t in texts]
        data = b"".join(texts)
        if _MARK in data:
            texts = [t.replace(_MARK, b" ") for t in texts]
            data = b"".join(texts)
        starts = np.cumsum(np.fromiter(map(len, texts), dtype=np.int64, count=len(texts)))
        buffer = np.frombuffer(data, dtype=np.uint8)
        blank = buffer == 32
        begins = np.zeros(len(buffer) + 1, dtype=bool)
        begins[:-1] = blank
        begins[1:-1] &= ~blank[:-1]
        if self.table.lone:
            lone = buffer == ord(self.table.lone)
            begins[:-1] |= lone
            begins[1:] |= lone
        begins[starts] = True
        begins[:1] = True
        bounds = np.flatnonzero(begins)
        counts = np.diff(np.searchsorted(bounds, np.concatenate([[0], starts])))
        return data, bounds.astype(np.int32), counts

    def encode(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts (UTF-8) end to end, and ids per text."""
        data, bounds, counts = self.marked_words(texts)
        codes = self.coder.codes(data, bounds)
        ends = np.concatenate([[0], np.cumsum(self.coder.sizes(codes))])
        return self.coder.ids(codes), np.diff(ends[np.concatenate([[0], np.cumsum(counts)])])

    def decode(self, ids: np.ndarray, sizes: np.ndarray) -> pa.Array:
        """Texts of ids that lie end to end; an unknown id reads as U+2047, broken bytes as U+FFFD."""
        ids = np.where((ids < 0) | (ids > self.table.vocabulary), self.table.vocabulary, ids)
        first, size = self.read_first[ids], self.read_size[ids]
        ends = np.cumsum(sizes)
        if self.add_prefix:  # the blank that a text begins with
            heads = (ends - sizes)[sizes > 0]
            heads = heads[(size[heads] > 0) & (self.read[first[heads]] == 32)]
            first[heads] += 1
            size[heads] -= 1
        data = self.read[ranges(first, size)]
        bounds = np.concatenate([[0], np.cumsum(size)])[np.concatenate([[0], ends])].astype(np.int32)
        texts = pa.Array.from_buffers(pa.string(), len(sizes), [None, pa.py_buffer(bounds), pa.py_buffer(data)])
        try:
            texts.validate(full=True)
        except pa.ArrowInvalid:
            texts = pa.array([t.decode("utf-8", "replace") for t in texts.cast(pa.binary()).to_pylist()], pa.string())
        return texts


@functools.cache
def piece_encoder(path: str | None = None) -> PieceEncoder:
    """One encoder per worker process. By default the public model installed there."""
    if path is None:
        from pathviews import _tokenizer_assets

        path = _tokenizer_assets.path(MODEL)
    return PieceEncoder(path)


def _with_ids(docs: DataFrame, text: str, model_path: str | None, decoded: bool) -> DataFrame:
    ship_package(docs.sparkSession)
    more = ["piece_ids", "decoded"] if decoded else ["piece_ids"]
    rest = [c for c in docs.columns if c not in more]
    place = rest.index(text)

    def made(batches):
        return_memory()
        encoder = piece_encoder(model_path)
        for batch in batches:
            texts = batch.column(place).cast(pa.binary())
            for low, high in runs(pc.binary_length(texts).fill_null(0).to_numpy()):
                ids, sizes = encoder.encode([t or b"" for t in texts.slice(low, high - low).to_pylist()])
                offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
                found = [pa.ListArray.from_arrays(pa.array(offsets), pa.array(ids))]
                if decoded:
                    found.append(encoder.decode(ids, sizes))
                yield pa.RecordBatch.from_arrays([*batch.slice(low, high - low).columns, *found], [*rest, *more])
                del ids, sizes, offsets, found
            del batch, texts  # before the next ones are read
        # A worker lives on and may serve other operators: words and steps are remembered within a task.
        encoder.forget()
        return_memory()

    schema = docs.select(rest).schema.add("piece_ids", T.ArrayType(T.IntegerType()))
    return docs.select(rest).mapInArrow(made, schema.add("decoded", "string") if decoded else schema)


def encode_texts(docs: DataFrame, text: str = "text", model_path: str | None = None) -> DataFrame:
    """Add piece_ids to the rows; a column of that name is replaced."""
    return _with_ids(docs, text, model_path, decoded=False)


def encode_and_decode(docs: DataFrame, text: str = "text", model_path: str | None = None) -> DataFrame:
    """Add piece_ids and the text that they stand for, in one pass of one worker."""
    return _with_ids(docs, text, model_path, decoded=True)


def decode_ids(rows: DataFrame, ids: str = "piece_ids", name: str = "decoded", model_path: str | None = None) -> DataFrame:
    """Add the text that the ids stand for."""
    ship_package(rows.sparkSession)
    rest = [c for c in rows.columns if c != name]
    place = rest.index(ids)

    def made(batches):
        encoder = piece_encoder(model_path)
        for batch in batches:
            lists = batch.column(place)
            sizes = pc.list_value_length(lists).fill_null(0).to_numpy()
            for low, high in runs(sizes, 1_000_000):
                part = lists.slice(low, high - low)
                texts = encoder.decode(part.flatten().fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64), sizes[low:high])
                texts = pc.if_else(part.is_valid(), texts, pa.scalar(None, pa.string()))
                yield pa.RecordBatch.from_arrays([*batch.slice(low, high - low).columns, texts], [*rest, name])

    return rows.select(rest).mapInArrow(made, rows.select(rest).schema.add(name, "string"))


def op5_shared_viterbi(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of all documents, and whether they decode to the text."""
    back = encode_and_decode(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return back.select(
        "doc_id",
        F.size("piece_ids").cast("long").alias("n_pieces"),
        (F.col("decoded") == F.coalesce("text", F.lit(""))).alias("restored"),
        "piece_ids",
    )
