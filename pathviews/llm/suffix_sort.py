"""Deep-shallow sorting of byte strings, with the common prefixes of neighbours.

Multikey quicksort orders strings byte by byte down to a shallow depth; groups that still agree there
are long common prefixes, and a blind trie, which looks only at the bytes where its strings part,
orders each of them.
"""

from __future__ import annotations

SHALLOW = 24


def common_prefix(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    x = int.from_bytes(a[:n], "little") ^ int.from_bytes(b[:n], "little")
    return ((x & -x).bit_length() - 1) // 8 if x else n


def common_suffix(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if not n:
        return 0
    x = int.from_bytes(a[-n:], "big") ^ int.from_bytes(b[-n:], "big")
    return ((x & -x).bit_length() - 1) // 8 if x else n


def _byte(s: bytes, at: int) -> int:
    return s[at] if at < len(s) else -1


class _Branch:
    __slots__ = ("at", "below")

    def __init__(self, at: int, below: dict):
        self.at, self.below = at, below


def blind_trie(strings: list[bytes], members: list[int]):
    """Members in order, each with its common prefix with the one before (None for the first)."""
    root: list | _Branch = [members[0]]
    for i in members[1:]:
        s, node = strings[i], root
        while isinstance(node, _Branch):
            node = node.below.get(_byte(s, node.at)) or next(iter(node.below.values()))
        t = strings[node[0]]
        shared = common_prefix(s, t)
        if shared == len(s) == len(t):
            node.append(i)
            continue
        over, node = None, root
        while isinstance(node, _Branch) and node.at < shared:
            over, node = (node, _byte(s, node.at)), node.below[_byte(s, node.at)]
        if isinstance(node, _Branch) and node.at == shared:
            node.below[_byte(s, shared)] = [i]
            continue
        branch = _Branch(shared, {_byte(t, shared): node, _byte(s, shared): [i]})
        if over is None:
            root = branch
        else:
            over[0].below[over[1]] = branch
    waiting: list[tuple[list | _Branch, int | None]] = [(root, None)]
    while waiting:
        node, lead = waiting.pop()
        if isinstance(node, _Branch):
            ordered = sorted(node.below)
            for place in range(len(ordered) - 1, -1, -1):
                waiting.append((node.below[ordered[place]], node.at if place else lead))
        else:
            for n, i in enumerate(node):
                yield i, len(strings[i]) if n else lead


def deep_shallow_sort(strings: list[bytes], shallow: int = SHALLOW) -> tuple[list[int], list[int]]:
    """Places of the strings in order, and the common prefix of each with the one before, 0 for the first."""
    order, shared = [], []
    waiting = [(list(range(len(strings))), 0, 0)]
    while waiting:
        members, depth, lead = waiting.pop()
        if not members:
            continue
        if len(members) == 1:
            order.append(members[0])
            shared.append(lead)
            continue
        if depth >= shallow:
            for i, common in blind_trie(strings, members):
                order.append(i)
                shared.append(lead if common is None else common)
            continue
        pivot = _byte(strings[members[len(members) // 2]], depth)
        less, same, more = [], [], []
        for i in members:
            c = _byte(strings[i], depth)
            (same if c == pivot else less if c < pivot else more).append(i)
        waiting.append((more, depth, depth))
        if pivot < 0:  # strings that end here are equal
            order += same
            shared += [lead] + [depth] * (len(same) - 1)
        else:
            waiting.append((same, depth + 1, depth if less else lead))
            waiting.append((less, depth, lead))
    return order, shared
