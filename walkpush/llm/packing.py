"""Packed exchanges: a block sends each part one row that holds many sorted numbers, so a shuffle moves few bytes and few rows.

Names of things (n-grams, anchors) are 64-bit hashes. A part takes those with the same upper bits; within a part a
name keeps its lower `BITS` bits, sorted and written as differences, byte plane by byte plane, compressed.
"""

from __future__ import annotations

import struct

import numpy as np
import zstandard
from pyspark.sql import functions as F

#: Bits of a name within its part; the others, 24, choose the part, so there may be up to 2^24 parts.
BITS = 40
_LEVEL = 1


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays as one compressed row, byte plane by byte plane."""
    head, body = [struct.pack("<B", len(arrays))], []
    for a in arrays:
        a = np.ascontiguousarray(a)
        head.append(struct.pack("<2sQ", a.dtype.str[1:].encode(), len(a)))
        body.append(a.view(np.uint8).reshape(len(a), a.itemsize).T.tobytes() if len(a) else b"")
    return zstandard.ZstdCompressor(level=_LEVEL).compress(b"".join(head + body))


def unpack(blob: bytes) -> list[np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(blob)
    n, at, out = raw[0], 1, []
    kinds = []
    for _ in range(n):
        kind, size = struct.unpack_from("<2sQ", raw, at)
        kinds.append((np.dtype("<" + kind.decode()), size))
        at += 10
    for kind, size in kinds:
        planes = np.frombuffer(raw, np.uint8, size * kind.itemsize, at).reshape(kind.itemsize, size)
        out.append(np.ascontiguousarray(planes.T).view(kind).ravel() if size else np.zeros(0, kind))
        at += size * kind.itemsize
    return out


def dealt(names: np.ndarray, parts: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, edges): names by part and then by lower bits; part p is order[edges[p] : edges[p + 1]]."""
    part = (names >> np.uint64(BITS)).astype(np.int64) % parts
    low = names & np.uint64((1 << BITS) - 1)
    if parts <= 1 << (64 - BITS):
        key = part.astype(np.uint64) << np.uint64(BITS) | low
        order = np.argsort(key)
        if len(key) and (key[order][1:] == key[order][:-1]).any():  # ties must fall the same way in every task
            order = np.argsort(key, kind="stable")
    else:
        order = np.lexsort((low, part))
    return order, np.searchsorted(part[order], np.arange(parts + 1))


def differences(names: np.ndarray) -> np.ndarray:
    """Of the lower bits of sorted names."""
    low = names & np.uint64((1 << BITS) - 1)
    return np.diff(low, prepend=np.uint64(0))


def keys(count: int, tasks: int) -> list[int]:
    """`count` numbers that Spark's hash partitioning deals to `tasks` tasks in turn: key i goes to task i mod tasks."""
    want, out, tries = np.full(tasks, -(-count // tasks)), [[] for _ in range(tasks)], 0
    while want.any():
        x = np.arange(tries, tries + 4 * max(count, tasks) + 64, dtype=np.int32)
        tries += len(x)
        task = _murmur(x).astype(np.int64) % tasks
        order = np.argsort(task, kind="stable")
        edges = np.searchsorted(task[order], np.arange(tasks + 1))
        for t in np.flatnonzero(want).tolist():
            own = x[order[edges[t] : edges[t + 1]]][: want[t]].tolist()
            out[t] += own
            want[t] -= len(own)
    return [out[i % tasks][i // tasks] for i in range(count)]


def _murmur(x: np.ndarray, seed: int = 42) -> np.ndarray:
    """Murmur3 of 32-bit integers as Spark takes it for hash partitioning."""
    rotl = lambda v, r: (v << np.uint32(r)) | (v >> np.uint32(32 - r))
    with np.errstate(over="ignore"):
        k = rotl(x.view(np.uint32) * np.uint32(0xCC9E2D51), 15) * np.uint32(0x1B873593)
        h = rotl(np.uint32(seed) ^ k, 13) * np.uint32(5) + np.uint32(0xE6546B64)
        h = h ^ np.uint32(4)
        h = (h ^ (h >> np.uint32(16))) * np.uint32(0x85EBCA6B)
        h = (h ^ (h >> np.uint32(13))) * np.uint32(0xC2B2AE35)
    return (h ^ (h >> np.uint32(16))).view(np.int32)


#: Blocks up to which their keys are chosen so that tasks get as many each; beyond, the law of large numbers does it.
CHOSEN = 20_000


def block_of(blocks: int, tasks: int, *columns) -> F.Column:
    """An int that names a row's block, by a hash of the columns."""
    number = F.pmod(F.xxhash64(*columns), F.lit(blocks)).cast("int")
    if blocks > CHOSEN:
        return number
    return F.element_at(F.array(*[F.lit(k) for k in keys(blocks, tasks)]), number + 1)
