"""The draws of walks, many at a time: md5 over arrays, the same numbers as `functions.uniform` gives.

A draw is the md5 of seed|purpose|start|walk_no|step. Walks whose names are as long are hashed side by side, a few
thousand at a time, so that what is worked on stays in a core's cache; of a walk's draws only the step differs.
"""

from __future__ import annotations

from hashlib import md5

import numpy as np

_K = (np.abs(np.sin(np.arange(1, 65))) * (1 << 32)).astype(np.uint64).astype(np.uint32)
_SHIFT = [x for row in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for x in row * 4]
_WORD = [i if i < 16 else (5 * i + 1) % 16 if i < 32 else (3 * i + 5) % 16 if i < 48 else 7 * i % 16 for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
#: Draws that are hashed side by side.
_TOGETHER = 1 << 14
#: Fewer draws of a kind than this are hashed one by one.
_FEW = 128


def _md5(words: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """The first two words of the md5 of messages of one block: words[i] holds the i-th word of each, `length` the words in use."""
    n = words.shape[1]
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(64):
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:
            np.bitwise_not(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        np.add(a, f, out=a)
        np.add(a, _K[i], out=a)
        if _WORD[i] < length or _WORD[i] == 14:
            np.add(a, words[_WORD[i]], out=a)
        np.left_shift(a, np.uint32(_SHIFT[i]), out=t)
        np.right_shift(a, np.uint32(32 - _SHIFT[i]), out=a)
        np.bitwise_or(a, t, out=a)
        np.add(a, b, out=a)
        a, b, c, d = d, a, b, c
    return a + np.uint32(_START[0]), b + np.uint32(_START[1])


class Names:
    """Walks (start, walk_no) whose draws are asked for, step by step."""

    def __init__(self, seed: int, start: np.ndarray, walk_no: np.ndarray):
        self.seed, self.start, self.walk_no = seed, start, walk_no
        self.kind = np.where((start < 0) | (walk_no < 0), 0, _digits(start) * 32 + _digits(walk_no))  # 0: one by one

    def draw(self, purpose: str, at: np.ndarray, step: int | np.ndarray) -> np.ndarray:
        """Of the walks at these places, each at its step (or all at one): numbers in [0, 1)."""
        out, kinds = np.empty(len(at), np.float64), self.kind[at]
        steps = None if np.isscalar(step) else np.asarray(step)
        if steps is not None:
            kinds = np.where(kinds > 0, kinds * 32 + _digits(steps), 0)
        for kind in np.flatnonzero(np.bincount(kinds)) if len(kinds) else ():
            own = np.flatnonzero(kinds == kind)
            if kind == 0 or len(own) < _FEW:
                out[own] = self._plain(purpose, at[own], step if steps is None else steps[own])
                continue
            for i in range(0, len(own), _TOGETHER):
                some = own[i : i + _TOGETHER]
                walks = at[some]
                out[some] = self._hashed(purpose, walks, step if steps is None else steps[some])
        return out

    def _plain(self, purpose: str, walks: np.ndarray, step: int | np.ndarray) -> np.ndarray:
        names = zip(self.start[walks].tolist(), self.walk_no[walks].tolist(), np.broadcast_to(step, len(walks)).tolist(), strict=True)
        return np.array([int(md5(f"{self.seed}|{purpose}|{s}|{w}|{k}".encode()).hexdigest()[:13], 16) for s, w, k in names], np.float64) / (1 << 52)

    def _hashed(self, purpose: str, walks: np.ndarray, step: int | np.ndarray) -> np.ndarray:
        start, number = self.start[walks], self.walk_no[walks]
        fields = [f"{self.seed}|{purpose}|".encode(), start, b"|", number, b"|", str(step).encode() if np.isscalar(step) else step, b"\x80"]
        sizes = [len(x) if isinstance(x, bytes) else len(str(int(x[0]))) for x in fields]
        size = sum(sizes) - 1
        if size > 55:  # more than one block of md5
            return self._plain(purpose, walks, step)
        text = np.zeros((64, len(walks)), np.uint8)
        at = 0
        for field, n in zip(fields, sizes, strict=True):
            if isinstance(field, bytes):
                text[at : at + n] = np.frombuffer(field, np.uint8)[:, None]
            else:
                left = field.astype(np.uint32 if n < 10 else np.uint64)
                for k in range(at + n - 1, at - 1, -1):
                    rest = left // left.dtype.type(10)  # a division by a constant, unlike divmod
                    text[k] = left - rest * left.dtype.type(10) + left.dtype.type(48)
                    left = rest
            at += n
        quads = text.reshape(16, 4, -1).astype(np.uint32)
        words = quads[:, 0] | quads[:, 1] << 8 | quads[:, 2] << 16 | quads[:, 3] << 24
        words[14] = size * 8
        a, b = _md5(words, at // 4 + 1)
        a, b = a.byteswap().astype(np.uint64), b.byteswap().astype(np.uint64)
        return (a << np.uint64(20) | b >> np.uint64(12)).astype(np.float64) / (1 << 52)


def _digits(x: np.ndarray) -> np.ndarray:
    """Decimal digits of each number."""
    return np.searchsorted(10 ** np.arange(1, 19, dtype=np.int64), x, "right") + 1
