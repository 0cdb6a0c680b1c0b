"""The binary [23, 12, 7] code: nearest codeword indices of 23-bit words, as lookup tables."""

from __future__ import annotations

import functools

import numpy as np

LENGTH = 23
#: Fixed value: the generator polynomial x^11 + x^10 + x^6 + x^5 + x^4 + x^2 + 1 of the code.
GENERATOR = 0b110001110101
#: The most codeword indices that ``keys`` gives a word.
MOST_KEYS = 6


def remainder(words: np.ndarray) -> np.ndarray:
    """Remainder of division by the generator polynomial: the 11-bit syndrome."""
    left = words.astype(np.int64).copy()
    for bit in range(LENGTH - 1, 10, -1):
        left ^= np.where(left >> bit & 1, GENERATOR << (bit - 11), 0)
    return left


@functools.cache
def nearest_error() -> np.ndarray:
    """By syndrome: the error of weight 3 at most. The code is perfect, so there is exactly one."""
    table = np.zeros(1 << 11, dtype=np.int64)
    bits = [1 << i for i in range(LENGTH)]
    errors = bits + [a | b for a in bits for b in bits if a < b] + [a | b | c for a in bits for b in bits for c in bits if a < b < c]
    table[remainder(np.array(errors))] = errors
    return table


@functools.cache
def further_errors() -> np.ndarray:
    """By syndrome: the errors of weight 4 that lead to a codeword, zero-filled to five columns.

    Only words at distance 3 from their codeword have any: five each.
    """
    near, bits = nearest_error(), 1 << np.arange(LENGTH)
    found = bits[None, :] ^ near[remainder(bits)[None, :] ^ np.arange(1 << 11)[:, None]]
    found[(np.bitwise_count(found) != 4) | (np.bitwise_count(near) != 3)[:, None]] = 0
    # Each error of weight 4 was found from each of its four bits.
    return np.sort(found, axis=1)[:, ::-4][:, : MOST_KEYS - 1].copy()


def keys(words: np.ndarray) -> np.ndarray:
    """Codeword indices near each word, -1 where there are fewer than six; two words that differ in at
    most one bit share one.

    The first is that of the nearest codeword. If that is at distance 2 at most, it is also nearest to
    every neighbour. At distance 3 a neighbour may be nearest to one of five codewords at distance 4.
    """
    words = words.astype(np.int64)
    syndrome = remainder(words)
    errors = np.concatenate([nearest_error()[syndrome][:, None], further_errors()[syndrome]], axis=1)
    found = (words[:, None] ^ errors) >> 11
    found[:, 1:][errors[:, 1:] == 0] = -1
    return found
