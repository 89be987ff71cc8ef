"""Deep-shallow sorting of byte strings.

Shallow: multikey quicksort on eight-byte digits, three-way around a pivot, until a segment is small or the shallow depth
is reached; small segments are ordered digit by digit, all of a depth together. Deep: strings that still share the
whole shallow prefix go to a blind trie a group, which looks at one byte a branch and compares whole strings once an
insertion.
"""

from __future__ import annotations

import numpy as np

#: Segments of the quicksort with fewer strings are ordered together.
SMALL = 4096


class BlindTrie:
    """A compact trie over distinct byte strings of one length that branches on the first byte in which they differ."""

    def __init__(self, strings: list[bytes]) -> None:
        self.strings = strings
        self.width = len(strings[0])
        self.root: int | tuple[int, dict] = 0
        for i in range(1, len(strings)):
            self._insert(i)

    def _common(self, a: bytes, b: bytes) -> int:
        """Length of the common prefix of two different strings."""
        bits = (int.from_bytes(a, "big") ^ int.from_bytes(b, "big")).bit_length()
        return self.width - (bits + 7) // 8

    def _insert(self, i: int) -> None:
        s, node = self.strings[i], self.root
        while not isinstance(node, int):  # blindly down to some leaf
            depth, kids = node
            node = kids.get(s[depth])
            if node is None:
                node = next(iter(kids.values()))
        at = self._common(s, self.strings[node])
        above, node = None, self.root
        while not isinstance(node, int) and node[0] < at:
            above, node = node, node[1][s[node[0]]]
        if not isinstance(node, int) and node[0] == at:
            node[1][s[at]] = i
            return
        leaf = node
        while not isinstance(leaf, int):
            leaf = next(iter(leaf[1].values()))
        split = (at, {self.strings[leaf][at]: node, s[at]: i})
        if above is None:
            self.root = split
        else:
            above[1][s[above[0]]] = split

    def order(self) -> list[int]:
        out, stack = [], [self.root]
        while stack:
            node = stack.pop()
            if isinstance(node, int):
                out.append(node)
            else:
                stack.extend(node[1][b] for b in sorted(node[1], reverse=True))
        return out


def _shallow(digits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by the digits and, along it, a number for each group of equal ones."""
    n, depth = digits.shape
    order = np.arange(n)
    done: list[tuple[int, int, int]] = []
    stack = [(0, n, 0)]
    while stack:
        lo, hi, d = stack.pop()
        if hi - lo <= SMALL or d == depth:
            done.append((lo, hi, d))
            continue
        own = order[lo:hi]
        key = digits[own, d]
        pivot = np.partition(key[:: max(1, len(key) // 9)], len(key[:: max(1, len(key) // 9)]) // 2)[len(key[:: max(1, len(key) // 9)]) // 2]
        less, more = key < pivot, key > pivot
        order[lo:hi] = np.concatenate((own[less], own[~less & ~more], own[more]))
        a, b = lo + int(less.sum()), hi - int(more.sum())
        stack += [(x, y, e) for x, y, e in ((lo, a, d), (a, b, d + 1), (b, hi, d)) if y > x]
    group = np.zeros(n, np.int64)
    for lo, _, _ in done:
        group[lo] = 1
    group = np.cumsum(group)
    for d in range(depth):  # a digit that a segment already shares does not disturb it
        key = digits[order, d]
        by = np.lexsort((key, group))
        order, key, old = order[by], key[by], group[by]
        group = np.cumsum(np.concatenate(([0], (old[1:] != old[:-1]) | (key[1:] != key[:-1]))).astype(np.int64))
    return order, group


def sort(rows: np.ndarray, shallow: int) -> np.ndarray:
    """Order of byte strings [n, width] (width a multiple of 8); `shallow` digits are sorted first."""
    n, width = rows.shape
    if n < 2:
        return np.arange(n)
    digits = np.ascontiguousarray(rows).view(">u8").astype(np.uint64)
    order, group = _shallow(digits[:, :shallow])
    tied = np.flatnonzero(np.bincount(group)[group] > 1)
    if not len(tied) or shallow * 8 >= width:
        return order
    # equal strings side by side, so a trie gets each string once
    own = order[tied]
    tail = np.ascontiguousarray(rows[own, shallow * 8 :])
    whole = tail.view([("s", f"V{tail.shape[1]}")])["s"].ravel()
    starts = np.flatnonzero(np.concatenate(([True], group[tied][1:] != group[tied][:-1])))
    ends = np.append(starts[1:], len(tied))
    same = np.zeros(len(tied), bool)
    same[1:] = (tail[1:] == tail[:-1]).all(axis=1)
    differing = np.add.reduceat(~same, starts) > 1
    for a, b in zip(starts[differing].tolist(), ends[differing].tolist(), strict=True):
        members: dict[bytes, list[int]] = {}
        for i, s in zip(own[a:b].tolist(), whole[a:b].tolist(), strict=True):
            members.setdefault(s, []).append(i)
        strings = list(members)
        if len(strings) > 1:
            own[a:b] = [i for k in BlindTrie(strings).order() for i in members[strings[k]]]
    order[tied] = own
    return order


def common_prefixes(rows: np.ndarray, order: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """For each place of the order the bytes that its string shares with the one before (0 for the first)."""
    out = np.zeros(len(order), np.int64)
    if len(order) > 1:
        a, b = rows[order[:-1]], rows[order[1:]]
        apart = a != b
        first = np.where(apart.any(axis=1), apart.argmax(axis=1), rows.shape[1])
        out[1:] = np.minimum(first, np.minimum(lengths[order[:-1]], lengths[order[1:]]))
    return out
