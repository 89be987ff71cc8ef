"""Repeated passages: bytes covered by a 50-byte string that also starts in a document with a smaller doc_id.

Sorting every suffix of 100 TB together is not needed to find equal 50-byte strings: each of them holds 27 24-byte
grams, and the leftmost of smallest hash depends on its content alone, so equal strings have equal anchors. Then

1. texts are dealt into blocks by a hash; a block sends its distinct anchor hashes (one text byte in 14 starts one),
   packed, a row for each part of the hashes;
2. a part marks those in two blocks or more and returns the marks;
3. a block sends, for each anchor that is shared (with another block or between its own documents), the run of windows
   anchored there with their bytes (50 to 76 of them), packed, equal runs once with the smallest document; larger
   documents of the block lose the whole run at once;
4. runs meet by hash. Their suffixes from the anchor on, and what stands before it read backwards, are ordered by
   deep-shallow sorting; common prefixes of neighbours then tell for every window which others are equal, byte for
   byte, and the smallest doc_id among them;
5. the removed spans go back to the blocks and are merged and cut.

An anchor of a popular passage counts once a block for each distinct surrounding, so copies are no hot key; hashes only
choose what is compared. Texts shuffle once (the exchange is reused), nothing is collected.

Cases: a null text is empty; texts under 50 bytes lose nothing; a null doc_id counts as larger than any; rows with equal doc_id do
not cut one another; repeated rows get equal results; an empty table gives no rows; other columns travel along only
in `without_repeats`, which cuts whole characters and keeps a text valid UTF-8.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm import suffix_sort
from walkpush.llm.common import prepare, rest, size_of, table
from walkpush.llm.packing import block_of, dealt as dealt_out, differences, keys, pack, unpack

LENGTH = 50
GRAM = 24
WINDOWS = LENGTH - GRAM + 1
BLOCK_BYTES = 4 << 20
BLOCKS_A_TASK = 16
#: Bytes that the anchors are found in at a time, so that the work stays in a core's cache.
SLICE = 1 << 17
#: Text bytes whose anchors, and whose runs, meet in one part.
BYTES_A_PART = 16 << 20
#: Runs that are sorted together, about.
RUNS_AT_ONCE = 60_000
#: Bytes of a run before its anchor, and from it on, padded to whole digits; the last byte of each is the length.
LEFT, RIGHT = 32, 56
_A, _B, _C, _D = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xD6E8FEB86659FD93), np.uint64(0xFF51AFD7ED558CCD)


def runs_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one anchor: text number, first window's start, windows, anchor's offset in the first, hash."""
    parts: list[tuple[np.ndarray, ...]] = []
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (size < SLICE or j == i):
            size += len(texts[j])
            j += 1
        parts += _runs(texts[i:j], i)
        i = j
    if not parts:
        return tuple(np.zeros(0, np.int64) for _ in range(4)) + (np.zeros(0, np.uint64),)
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _runs(texts: list[bytes], first: int) -> list[tuple[np.ndarray, ...]]:
    long_ = [i for i, t in enumerate(texts) if len(t) >= LENGTH]
    if not long_:
        return []
    data = b"".join([texts[i] for i in long_])
    sizes = np.array([len(texts[i]) for i in long_])
    begin = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    n = len(data)
    eight = np.ndarray((n - 7,), "<u8", data, strides=(1,))
    h = (eight[:-16] * _A) ^ (eight[8:-8] * _B)
    h ^= h >> np.uint64(32)
    h += eight[16:] * _D
    h ^= h >> np.uint64(31)
    h *= _C
    h ^= h >> np.uint64(29)
    m = (h & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(h), dtype=np.uint64)  # leftmost among equals
    width = 1
    while 2 * width <= WINDOWS:
        m = np.minimum(m[:-width], m[width:])
        width *= 2
    if width < WINDOWS:
        m = np.minimum(m[: len(m) - (WINDOWS - width)], m[WINDOWS - width :])
    anchor = (m & np.uint64(0xFFFFFFFF)).astype(np.int64)
    ok = np.ones(len(anchor), bool)  # windows that stay within a text
    for b in begin[1:].tolist():
        ok[max(0, b - LENGTH + 1) : b] = False
    new = np.ones(len(anchor), bool)
    new[1:] = (anchor[1:] != anchor[:-1]) | ~ok[:-1]
    new &= ok
    start = np.flatnonzero(new)
    total = np.cumsum(ok)
    count = np.diff(np.append(total[start] - 1, total[-1]))
    own = np.searchsorted(begin, start, "right") - 1
    return [(np.array(long_)[own] + first, start - begin[own], count, anchor[start] - start, h[anchor[start]])]


def _block(frame: pa.Table) -> tuple[list[int], list[int], list[bytes]]:
    """doc ids (None as the largest), text hashes and raw texts of a block, in ascending (doc id, hash) order, equal rows once."""
    rows = zip(frame.column("doc").to_pylist(), frame.column("t").to_pylist(), frame.column("text").cast(pa.binary()).to_pylist(), strict=True)
    kept = {(d, t): x or b"" for d, t, x in rows}
    keys = sorted(kept)
    return [d for d, _ in keys], [t for _, t in keys], [kept[k] for k in keys]


_PACKED = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("block", T.IntegerType()), T.StructField("number", T.IntegerType()), T.StructField("blob", T.BinaryType())])


def _rows(key, block, number, blob) -> pa.Table:
    return pa.table({"part": pa.array(key, pa.int32()), "block": pa.array(block, pa.int32()), "number": pa.array(number, pa.int32()), "blob": pa.array(blob, pa.binary())})


def _send_anchors(frame: pa.Table, part_keys: list[int]) -> pa.Table:
    rest()
    _, _, texts = _block(frame)
    h, parts = np.unique(runs_of(texts)[4]), len(part_keys)
    by, edges = dealt_out(h, parts)
    blobs = [pack(differences(h[by[a:b]])) for a, b in zip(edges[:-1], edges[1:], strict=True)]
    return _rows(part_keys, [frame.column("block")[0].as_py()] * parts, range(parts), blobs)


def _by_part(batches) -> dict[int, list]:
    """Rows (key, block, blob) of each part in a task."""
    parts: dict[int, list] = {}
    for b in batches:
        for key, block, number, blob in zip(*[c.to_pylist() for c in b.columns], strict=True):
            parts.setdefault(number, []).append((key, block, blob))
    return parts


def _mark_shared(batches):
    """For each block's hashes of a part whether another block has them too, a bit each."""
    parts = _by_part(batches)
    for number in list(parts):
        rows = parts.pop(number)
        names = [np.cumsum(unpack(blob)[0]) for _, _, blob in rows]
        whole = np.concatenate(names)
        by = np.argsort(whole, kind="stable")
        same = whole[by][1:] == whole[by][:-1]
        twice = np.zeros(len(whole), bool)
        twice[by[1:][same]] = True
        twice[by[:-1][same]] = True
        first = 0
        for (key, block, _), own in zip(rows, names, strict=True):
            bits = twice[first : first + len(own)]
            first += len(own)
            if bits.any():
                yield _rows([key], [block], [number], [pack(np.packbits(bits))]).to_batches()[0]


def _send_runs(frame: pa.Table, shared: pa.Table, part_keys: list[int]) -> pa.Table:
    """Runs at shared anchors, equal ones once, by part; a row of number -1 carries spans that the block's own documents lose."""
    if not frame.num_rows:
        return _rows([], [], [], [])
    docs, _, texts = _block(frame)
    block, parts = frame.column("block")[0].as_py(), len(part_keys)
    own, start, count, offset, h = runs_of(texts)
    names, kind = np.unique(h, return_inverse=True)
    by, edges = dealt_out(names, parts)
    use = np.zeros(len(names), bool)
    for number, blob in zip(shared.column("number").to_pylist(), shared.column("blob").to_pylist(), strict=True):
        a, b = edges[number], edges[number + 1]
        use[by[a:b]] = np.unpackbits(unpack(blob)[0], count=b - a).astype(bool)
    doc = np.array(docs, np.int64)
    if len(h):
        low, high = np.full(len(names), np.iinfo(np.int64).max), np.full(len(names), np.iinfo(np.int64).min)
        np.minimum.at(low, kind, doc[own])
        np.maximum.at(high, kind, doc[own])
        use |= low != high
    chosen = np.flatnonzero(use[kind]) if len(h) else np.zeros(0, np.int64)
    met: dict[tuple[int, bytes], tuple] = {}
    lost: list[tuple[int, int, int]] = []
    for r, i, a, c, o in zip(chosen.tolist(), own[chosen].tolist(), start[chosen].tolist(), count[chosen].tolist(), offset[chosen].tolist(), strict=True):
        run = texts[i][a : a + c + LENGTH - 1]
        was = met.get((o, run))
        if was is None:
            met[o, run] = (docs[i], {i: [a]}, r)
        elif was[0] == docs[i]:
            was[1].setdefault(i, []).append(a)
        else:
            lost.append((i, a, a + len(run)))
    flat = [(r, o, run, i, at) for (o, run), (_, places, r) in met.items() for i, at in places.items()]
    blobs = []
    by, edges = dealt_out(h[[x[0] for x in flat]] if flat else np.zeros(0, np.uint64), parts)
    for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
        rows = [flat[k] for k in by[a:b].tolist()]
        i = np.array([x[3] for x in rows], np.int64)
        blobs.append(pack(
            differences(h[[x[0] for x in rows]]) if rows else np.zeros(0, np.uint64),
            np.array([x[1] for x in rows], np.uint8), np.array([len(x[2]) for x in rows], np.uint8), doc[i], i.astype(np.uint32),
            np.array([len(x[4]) for x in rows], np.uint32), np.array([p for x in rows for p in x[4]], np.uint32), np.frombuffer(b"".join([x[2] for x in rows]), np.uint8),
        ))
    gone = np.array(lost, np.uint32).reshape(-1, 3)
    return _rows([*part_keys, part_keys[block % parts]], [block] * (parts + 1), [*range(parts), -1], [*blobs, pack(*gone.T)])


def _merged(flat: list[int]) -> list[int]:
    """Spans start, end, start, end ... as maximal runs in order."""
    out: list[int] = []
    for a, b in sorted(zip(flat[::2], flat[1::2], strict=True)):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += (a, b)
    return out


def _meet(batches):
    """Runs of one task's parts against one another: spans lost to smaller documents, a row for each block."""
    parts = _by_part(batches)
    for key, block, blob in parts.pop(-1, []):
        yield _rows([key], [block], [-1], [blob]).to_batches()[0]
    for number in list(parts):
        rows = parts.pop(number)
        opened = [unpack(blob) for _, _, blob in rows]
        h = np.concatenate([np.cumsum(x[0]) for x in opened])
        source = np.repeat(np.arange(len(rows)), [len(x[0]) for x in opened])
        off, size, doc, text, places, starts, data = (np.concatenate([x[k] for x in opened]) for k in range(1, 8))
        off, size, places = off.astype(np.int64), size.astype(np.int64), places.astype(np.int64)
        begin, place = np.cumsum(size) - size, np.cumsum(places) - places
        by = np.argsort(h, kind="stable")
        edge = np.flatnonzero(np.concatenate(([True], h[by][1:] != h[by][:-1]))) if len(h) else np.zeros(0, np.int64)
        found = []
        i = 0
        while i < len(h):  # whole hashes, about so many runs at a time
            j = int(edge[np.searchsorted(edge, i + RUNS_AT_ONCE)]) if edge[-1] >= i + RUNS_AT_ONCE else len(h)
            own = by[i:j]
            r, a, b = _compare(data, begin[own], off[own], size[own], doc[own])
            r = own[r]
            each = np.repeat(np.arange(len(r)), places[r])  # a run may stand at several places of its text
            at = starts[place[r][each] + np.arange(len(each)) - np.repeat(np.cumsum(places[r]) - places[r], places[r])].astype(np.int64)
            found.append((source[r][each], text[r][each], at + a[each], at + b[each]))
            i = j
        if not found:
            continue
        block, text_, a, b = (np.concatenate(x) for x in zip(*found, strict=True))
        for k in np.unique(block).tolist():
            own = block == k
            yield _rows([rows[k][0]], [rows[k][1]], [number], [pack(text_[own].astype(np.uint32), a[own].astype(np.uint32), b[own].astype(np.uint32))]).to_batches()[0]


def _compare(data: np.ndarray, begin: np.ndarray, off: np.ndarray, size: np.ndarray, doc: np.ndarray):
    """(run, first byte, end) of the parts of runs whose windows occur in a smaller document's run; relative to the run."""
    n, windows = len(begin), size - LENGTH + 1
    sizes = (off, size - off)
    ranked = []
    for width, length, at, shallow in ((LEFT, sizes[0], (begin + off - 1)[:, None] - np.arange(LEFT), 1), (RIGHT, sizes[1], (begin + off)[:, None] + np.arange(RIGHT), GRAM // 8)):
        m = np.where(np.arange(width) < length[:, None], data[np.clip(at, 0, len(data) - 1)], 0).astype(np.uint8)
        m[:, -1] = length
        order = suffix_sort.sort(m, shallow)
        ranked.append((order, suffix_sort.common_prefixes(m, order, length)))
    gone = np.zeros((n, WINDOWS), bool)

    def classes(side: int, depth: int) -> np.ndarray:
        order, shared = ranked[side]
        out = np.empty(n, np.int64)
        out[order] = np.cumsum(shared < depth)
        return out

    for o in range(WINDOWS):  # windows that start o bytes before their anchor
        valid = np.flatnonzero((o <= off) & (o > off - windows))
        if len(valid) < 2:
            continue
        key = classes(0, o)[valid] * (n + 1) + classes(1, LENGTH - o)[valid]
        by = np.argsort(key, kind="stable")
        starts = np.flatnonzero(np.concatenate(([True], key[by][1:] != key[by][:-1])))
        least = np.minimum.reduceat(doc[valid][by], starts)
        hit = doc[valid][by] > np.repeat(least, np.diff(np.append(starts, len(by))))
        w = valid[by[hit]]
        gone[w, off[w] - o] = True
    step = np.diff(np.pad(gone.astype(np.int8), ((0, 0), (1, 1))), axis=1)
    (r, a), (_, b) = np.nonzero(step == 1), np.nonzero(step == -1)
    return r, a, b + LENGTH - 1


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def repeats(docs: DataFrame, keep: list[str], fields: list[tuple[str, T.DataType]], finish) -> DataFrame:
    """`keep` columns of docs and `fields`, made by finish(raw text, maximal removed spans) for each row."""
    spark = prepare(docs.sparkSession)
    _, size = size_of(docs)
    n = max(1, -(-size // BLOCK_BYTES))
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    tasks, parts = max(least, n // BLOCKS_A_TASK), max(least, size // BYTES_A_PART)
    text, doc = F.col("text").cast("string"), F.coalesce(F.col("doc_id"), F.lit((1 << 63) - 1)).cast("long")
    rows = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], doc.alias("doc"), F.xxhash64(F.lit(3), text).alias("t"), text.alias("text"))
    dealt = rows.withColumn("block", block_of(n, tasks, "t", "doc")).repartition(tasks, "block")
    part_keys = keys(parts, parts)
    anchors = dealt.groupBy("block").applyInArrow(lambda x: _send_anchors(x, part_keys), _PACKED)
    shared = anchors.repartition(parts, "part").mapInArrow(_mark_shared, _PACKED)
    sent = dealt.groupBy("block").cogroup(shared.groupBy("block")).applyInArrow(lambda x, y: _send_runs(x, y, part_keys), _PACKED)
    spans = sent.repartition(parts, "part").mapInArrow(_meet, _PACKED)
    m = len(keep)
    out = T.StructType([dealt.schema[f"k{i}"] for i in range(m)] + [T.StructField(f"f{i}", t) for i, (_, t) in enumerate(fields)])

    def cut(frame: pa.Table, lost: pa.Table) -> pa.Table:
        target = _arrow(out)
        if not frame.num_rows:
            return pa.Table.from_batches([], schema=target)
        ids, hashes, _ = _block(frame)
        number = {x: i for i, x in enumerate(zip(ids, hashes, strict=True))}
        found: dict[int, list[int]] = {}
        for blob in lost.column("blob").to_pylist():
            for i, a, b in zip(*[x.tolist() for x in unpack(blob)], strict=True):
                found.setdefault(i, []).extend((a, b))
        made = []
        for d, t, x in zip(frame.column("doc").to_pylist(), frame.column("t").to_pylist(), frame.column("text").cast(pa.binary()).to_pylist(), strict=True):
            made.append(finish(x, _merged(found.get(number[d, t], []))))
        columns = [frame.column(f"k{i}") for i in range(m)] + [pa.array(list(c), target.field(m + i).type) for i, c in enumerate(zip(*made, strict=True))]
        return pa.table(columns, schema=target)

    done = dealt.groupBy("block").cogroup(spans.groupBy("block")).applyInArrow(cut, out)
    names = {name for name, _ in fields}
    return done.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep) if c not in names], *[F.col(f"f{i}").alias(name) for i, (name, _) in enumerate(fields)])


def without(text: bytes, spans: list[int]) -> bytes:
    edges = [0, *spans, len(text)]
    return b"".join([text[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)])


def _digest(text: bytes | None, spans: list[int]):
    text = text or b""
    lost = sum(b - a for a, b in zip(spans[::2], spans[1::2], strict=True))
    return len(text), lost, len(spans) // 2, hashlib.sha256(without(text, spans)).hexdigest()


def whole_characters(text: bytes, spans: list[int]) -> list[int]:
    """Spans drawn in to the characters they cover whole."""
    out: list[int] = []
    for a, b in zip(spans[::2], spans[1::2], strict=True):
        while a < b and text[a] & 0xC0 == 0x80:
            a += 1
        while b > a and b < len(text) and text[b] & 0xC0 == 0x80:
            b -= 1
        if b > a:
            out += (a, b)
    return out


def _shorter(text: bytes | None, spans: list[int]):
    if text is None:
        return None, None
    kept = without(text, whole_characters(text, spans)).decode()
    return kept, len(kept)


def without_repeats(docs: DataFrame) -> DataFrame:
    """The documents, all columns, texts (and n_chars, where there is one) without what smaller documents hold too."""
    sized = "n_chars" in docs.columns
    keep = [c for c in docs.columns if c != "text"]
    done = repeats(docs, keep, [("__text", T.StringType()), ("__n", T.LongType())], _shorter)
    return done.select(*[F.col("__text").alias(c) if c == "text" else F.col("__n").cast(docs.schema[c].dataType).alias(c) if sized and c == "n_chars" else F.col(c) for c in docs.columns])


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return repeats(docs, ["doc_id"], [("n_bytes", T.LongType()), ("n_removed", T.LongType()), ("n_spans", T.LongType()), ("kept_sha256", T.StringType())], _digest)
