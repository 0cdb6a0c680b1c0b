"""Codes of the distinct slices of a byte buffer, and the ids that stand for them.

A worker cuts a whole batch of texts into slices by offsets, without an object per slice; Arrow's
dictionary leaves only the distinct ones, and these are looked up, or encoded if they are new.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import chain

import numpy as np
import pyarrow as pa


def ranges(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Places of runs that begin at ``first`` and have ``size`` members, end to end."""
    ends = np.cumsum(size)
    total = int(ends[-1]) if len(ends) else 0
    return np.repeat(first - (ends - size), size) + np.arange(total)


def with_room(array: np.ndarray, size: int) -> np.ndarray:
    """The array, doubled as often as ``size`` needs."""
    while size > len(array):
        array = np.concatenate([array, np.zeros_like(array)])
    return array


class _Known(dict):
    """Codes of slices, -1 for those that are not known."""

    def __missing__(self, key):
        return -1


class IdTable:
    """Ids of slices, end to end in one array."""

    def __init__(self):
        self.code = _Known()
        self.flat, self.used = np.zeros(1 << 16, dtype=np.int32), 0
        self.first, self.size = np.zeros(1 << 14, dtype=np.int64), np.zeros(1 << 14, dtype=np.int64)

    def add(self, slices: list[bytes], flat: np.ndarray, sizes: np.ndarray) -> None:
        at = len(self.code)
        self.flat = with_room(self.flat, self.used + len(flat))
        self.first, self.size = with_room(self.first, at + len(sizes)), with_room(self.size, at + len(sizes))
        self.flat[self.used : self.used + len(flat)] = flat
        self.size[at : at + len(sizes)] = sizes
        self.first[at : at + len(sizes)] = self.used + np.cumsum(sizes) - sizes
        self.used += len(flat)
        self.code.update(zip(slices, range(at, at + len(slices)), strict=True))

    def ids(self, codes: np.ndarray) -> np.ndarray:
        return self.flat[ranges(self.first[codes], self.size[codes])]


class SliceCoder:
    """Ids of slices, remembered in two generations: what was not met while one filled up is forgotten.

    ``encode`` gives the ids of each of some new, distinct slices. Codes hold until the next call.
    """

    def __init__(self, encode: Callable[[list[bytes]], list[list[int]]], most: int):
        self.encode, self.most = encode, most
        self.forget()

    def forget(self) -> None:
        self.young, self.old = IdTable(), IdTable()

    def codes(self, data: bytes, bounds: np.ndarray) -> np.ndarray:
        """Codes of the slices between neighbouring ``bounds`` (int32) of the data."""
        if len(bounds) < 2:
            return np.zeros(0, dtype=np.int64)
        slices = pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer(bounds), pa.py_buffer(data)])
        found = slices.dictionary_encode()
        return self.distinct_codes(found.dictionary.to_numpy(zero_copy_only=False).tolist())[found.indices.to_numpy()]

    def distinct_codes(self, slices: list[bytes]) -> np.ndarray:
        if len(self.young.code) > self.most:
            self.young, self.old = IdTable(), self.young
        codes = np.fromiter(map(self.young.code.__getitem__, slices), dtype=np.int64, count=len(slices))
        missing = np.flatnonzero(codes < 0)
        if len(missing):
            begin = len(self.young.code)
            lost = [slices[i] for i in missing.tolist()]
            before = np.fromiter(map(self.old.code.__getitem__, lost), dtype=np.int64, count=len(lost))
            kept, new = np.flatnonzero(before >= 0), np.flatnonzero(before < 0)
            again = before[kept]
            self.young.add([lost[i] for i in kept.tolist()], self.old.ids(again), self.old.size[again])
            if len(new):
                fresh = [lost[i] for i in new.tolist()]
                ids = self.encode(fresh)
                sizes = np.fromiter(map(len, ids), dtype=np.int64, count=len(ids))
                self.young.add(fresh, np.fromiter(chain.from_iterable(ids), dtype=np.int32, count=int(sizes.sum())), sizes)
            codes[missing[kept]] = begin + np.arange(len(kept))
            codes[missing[new]] = begin + len(kept) + np.arange(len(new))
        return codes

    def sizes(self, codes: np.ndarray) -> np.ndarray:
        return self.young.size[codes]

    def ids(self, codes: np.ndarray) -> np.ndarray:
        return self.young.ids(codes)


def runs(sizes: np.ndarray, most: int = 500_000):
    """Bounds of runs of neighbours whose sizes come to a bounded sum, one member at least."""
    low = total = 0
    for at, size in enumerate(sizes.tolist()):
        if at > low and total + size > most:
            yield low, at
            low, total = at, 0
        total += size
    if low < len(sizes):
        yield low, len(sizes)
