"""Splitting texts into the pre-tokens of byte-level BPE, in whole arrays.

The pattern is that of the public vocabulary files: contractions, then runs of letters, numbers or
other signs with an optional leading space, then white space that leaves one space to the next word.
Character classes come from Unicode 3.2, on which all later versions agree; a text with any other
character is left to the caller's slow path.
"""

from __future__ import annotations

import functools
import re
import unicodedata
from dataclasses import dataclass

import numpy as np

LETTER, NUMBER, OTHER, SPACE, UNKNOWN, STOP = range(6)
#: Endings that follow an apostrophe as one pre-token, in the pattern's order.
CONTRACTIONS = ("s", "t", "re", "ve", "m", "ll", "d")
_APOSTROPHE, _BLANK = ord("'"), ord(" ")


@functools.cache
def char_classes() -> np.ndarray:
    """Class of every code point. Control characters other than tab and line ends count as unknown."""
    old = unicodedata.ucd_3_2_0
    table = np.full(0x110000, UNKNOWN, dtype=np.uint8)
    for code in (*range(0x9, 0xB), 0xD, *range(0x20, 0x7F), *range(0xA0, 0x3000), *range(0x3041, 0x10000)):
        kind, now = old.category(chr(code)), unicodedata.category(chr(code))
        if kind != now or kind[0] == "C" and code not in (0x9, 0xA, 0xD):
            continue
        if code in (0x9, 0xA, 0xD) or kind[0] == "Z":
            table[code] = SPACE
        else:
            table[code] = {"L": LETTER, "N": NUMBER}.get(kind[0], OTHER)
    table[0x180E] = UNKNOWN
    return table


@dataclass
class Cut:
    """Texts as one run of bytes and the bounds of their pre-tokens in it."""

    n_texts: int
    data: bytes
    bounds: np.ndarray  # where slices begin in the bytes, and the end of the last one
    lengths: np.ndarray  # characters of each slice
    kept: np.ndarray | None  # slices that are pre-tokens, None if all are
    counts: np.ndarray  # pre-tokens of each text

    def pieces(self) -> list[str]:
        bounds = self.bounds.tolist()
        found = [self.data[a:b].decode() for a, b in zip(bounds, bounds[1:], strict=False)]
        return found if self.kept is None else [p for p, k in zip(found, self.kept.tolist(), strict=True) if k]


def of_pieces(pieces: list[str]) -> Cut:
    """One text whose pre-tokens are known."""
    coded = [p.encode("utf-8", "replace") for p in pieces]
    bounds = np.cumsum([0, *map(len, coded)]).astype(np.int32)
    return Cut(1, b"".join(coded), bounds, np.array([len(p) for p in pieces], dtype=np.int64), None, np.array([len(pieces)]))


def _certain(texts: list[str], marks: re.Pattern | None) -> Cut | list[int]:
    """The texts cut in whole arrays, or else the places of those with characters of uncertain class."""
    joined = "\0".join(texts) + "\0"
    code = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    kind = char_classes()[code]
    stops = np.cumsum(np.fromiter(map(len, texts), dtype=np.int64, count=len(texts)) + 1) - 1
    kind[stops] = STOP
    unsure = np.flatnonzero(kind == UNKNOWN)
    if len(unsure):
        return np.unique(np.searchsorted(stops, unsure)).tolist()
    special = [m.span() for m in marks.finditer(joined)] if marks else []
    for a, b in special:
        kind[a:b] = STOP
    change = np.concatenate([[0], np.flatnonzero(kind[1:] != kind[:-1]) + 1])
    run = kind[change]
    start = np.zeros(len(kind) + 4, dtype=bool)
    start[change] = True
    # The last character of white space before a word stands alone, or with the word if it is a blank.
    ends = np.append(change[1:], len(kind))
    before_word = np.flatnonzero((run[:-1] == SPACE) & (run[1:] < SPACE))
    start[ends[before_word] - 1] = True
    word = change[before_word + 1]
    start[word[code[word - 1] == _BLANK]] = False
    quotes = np.flatnonzero((run[:-1] == OTHER) & (run[1:] == LETTER) & (ends[:-1] - change[:-1] == 1))
    quotes = change[quotes][code[change[quotes]] == _APOSTROPHE]
    for at in quotes[start[quotes]].tolist():
        for ending in CONTRACTIONS:
            if joined.startswith(ending, at + 1) and kind[at + len(ending)] == LETTER:
                start[at + 1] = False
                if kind[at + 1 + len(ending)] == LETTER:
                    start[at + 1 + len(ending)] = True
                break
    # A NUL after another is a run with it, yet ends a text of its own; so do special strings.
    start[stops] = True
    start[[place for span in special for place in span]] = True
    start[stops + 1] = True
    begins = np.flatnonzero(start[: len(kind)])
    data = joined.encode()
    bounds = np.append(begins, len(kind))
    lengths = np.diff(bounds)
    if len(data) != len(kind):
        width = 1 + (code > 0x7F).view(np.int8) + (code > 0x7FF).view(np.int8)  # no certain class lies beyond
        bounds = np.concatenate([[0], np.cumsum(width, dtype=np.int32)])[bounds]
    kept = np.ones(len(begins), dtype=bool)
    nul = np.searchsorted(begins, stops)
    kept[nul] = False
    counts = np.diff(np.concatenate([[-1], nul])) - 1
    return Cut(len(texts), data, bounds.astype(np.int32), lengths[kept], kept, counts)


def cut_batch(texts: list[str], slow, chunk: int = 2_000_000, marks: re.Pattern | None = None):
    """Yields the texts, in order, in cuts of bounded size.

    ``marks`` finds special strings, which are pre-tokens of their own; ``slow`` splits a text without
    them that has characters of uncertain class.
    """
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) < chunk):
            size += len(texts[end])
            end += 1
        part = texts[at:end]
        made = _certain(part, marks)
        if isinstance(made, Cut):
            yield made
        else:
            low = 0
            for unsure in [*made, len(part)]:
                if low < unsure:
                    yield _certain(part[low:unsure], marks)
                if unsure < len(part):
                    yield of_pieces(split_text(part[unsure], slow, marks))
                low = unsure + 1
        at = end


def split_text(text: str, slow, marks: re.Pattern | None = None) -> list[str]:
    """Pre-tokens of one text by ``slow``, special strings apart."""
    if marks is None:
        return slow(text) if text else []
    found, at = [], 0
    for m in marks.finditer(text):
        found += [*(slow(text[at : m.start()]) if at < m.start() else ()), m.group()]
        at = m.end()
    return found + (slow(text[at:]) if at < len(text) else [])
