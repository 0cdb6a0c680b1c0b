"""Simple-8b word-aligned coding of unsigned integers, packed and unpacked in whole arrays.

A 64-bit word holds a selector in its top four bits and as many integers of one width as fit into the
rest. Selector 0 is an escape: its low bits are a place in a table of integers beyond 60 bits.
"""

from __future__ import annotations

import struct

import numpy as np

#: Integers per word and bits of each, by selector; selector 0 escapes, 1 is a run of zeros.
LAYOUT = {1: (120, 0), 2: (60, 1), 3: (30, 2), 4: (20, 3), 5: (15, 4), 6: (12, 5), 7: (10, 6), 8: (8, 7), 9: (7, 8), 10: (6, 10), 11: (5, 12), 12: (4, 15), 13: (3, 20), 14: (2, 30), 15: (1, 60)}
MAGIC = b"S8B1"
_HEAD = struct.Struct("<4sIQQ")  # magic, escapes, integers, words


def _steps(values: np.ndarray) -> np.ndarray:
    """Selector of the word that would start at each place: the one that holds most integers."""
    n = len(values)
    selector = np.full(n, 15, dtype=np.uint8)
    selector[values >= 1 << 60] = 0
    for s in range(14, 0, -1):
        count, bits = LAYOUT[s]
        if count > n:
            break
        under = values < np.uint64(1 << bits)
        if under.all():
            selector[: n - count + 1] = s
            continue
        if count <= 8:
            fits = under[: n - count + 1].copy()
            for k in range(1, count):
                fits &= under[k : n - count + 1 + k]
        else:
            over = np.concatenate([[0], np.cumsum(~under, dtype=np.int32)])
            fits = over[count:] == over[:-count]
        if not fits.any():
            break
        selector[: n - count + 1][fits] = s
    return selector


def pack(values: np.ndarray) -> bytes:
    values = np.ascontiguousarray(values, dtype=np.uint64)
    selector = _steps(values)
    counts = np.array([1] + [LAYOUT[s][0] for s in range(1, 16)])
    jump, places, at, n = counts[selector].tolist(), [], 0, len(values)
    while at < n:
        places.append(at)
        at += jump[at]
    places = np.array(places, dtype=np.int64)
    chosen = selector[places] if n else np.zeros(0, dtype=np.uint8)
    words = chosen.astype(np.uint64) << np.uint64(60)
    for s, (count, bits) in LAYOUT.items():
        here = np.flatnonzero(chosen == s)
        if bits and len(here):
            for k in range(count):
                words[here] |= values[places[here] + k] << np.uint64(k * bits)
    escaped = np.flatnonzero(chosen == 0)
    words[escaped] = np.arange(len(escaped), dtype=np.uint64)
    return b"".join([_HEAD.pack(MAGIC, len(escaped), n, len(words)), words.astype("<u8").tobytes(), values[places[escaped]].astype("<u8").tobytes()])


def unpack(data: bytes) -> np.ndarray:
    magic, escapes, n, n_words = _HEAD.unpack_from(data)
    if magic != MAGIC or len(data) != _HEAD.size + 8 * (n_words + escapes):
        raise ValueError("not a whole Simple-8b block")
    words = np.frombuffer(data, dtype="<u8", count=n_words, offset=_HEAD.size)
    beyond = np.frombuffer(data, dtype="<u8", count=escapes, offset=_HEAD.size + 8 * n_words)
    chosen = (words >> np.uint64(60)).astype(np.int64)
    counts = np.array([1] + [LAYOUT[s][0] for s in range(1, 16)])[chosen]
    places = np.cumsum(counts) - counts
    out = np.zeros(n, dtype=np.uint64)
    for s, (count, bits) in LAYOUT.items():
        here = np.flatnonzero(chosen == s)
        if bits and len(here):
            mask = np.uint64((1 << bits) - 1)
            for k in range(count):
                out[places[here] + k] = (words[here] >> np.uint64(k * bits)) & mask
    out[places[chosen == 0]] = beyond
    return out
