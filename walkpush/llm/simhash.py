"""SimHash near-duplicates by anchor points: a covering code's words are the anchors.

A 64-bit fingerprint is cut into three segments of 23, 23 and 18 bits. Two fingerprints that differ in at most
4 bits differ in at most 2 bits on one of the three pairs of segments. On a segment the anchors are the words of the
perfect binary code of length 23 (covering radius 3, 4096 words), so on a pair they are pairs of code words. Every
fingerprint has one home anchor a pair (the nearest word of each segment, at most 3 away) and is replicated to
every anchor within covering radius plus threshold: distances beyond 3 may sum to 2. If x and y differ in at most 2
bits there, y reaches x's home. About 68 replicas a pair of segments, 2^24 anchors a pair.

Fingerprints are compared per anchor (home against replicas) by XOR and bit count. Copies collapse first: only
distinct fingerprints are replicated, and an anchor yields a spanning star for each linked set, never all its pairs.
Components come from alternating stars over these links. Nothing is collected; a hot fingerprint is one row.

Cases: a null text or one without words has fingerprint zero and links as any other; fewer than four words form one
shingle; repeated rows and ties share a fingerprint; a null doc_id never names a component that has an id; an empty
table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window, functions as F, types as T

from walkpush.llm.common import annotate, prepare, rest, settled, table
from walkpush.plans.components import components

SHINGLE = 4
MOST_BITS = 4
SEED = 42
#: Rows that one comparing task takes, about.
ROWS_A_TASK = 1_500_000
#: Anchors with more rows than this are compared by growing linked sets instead of by shifted rows.
WIDE = 48
#: Generator polynomial x^11+x^9+x^7+x^6+x^5+x+1 of the perfect code of length 23; the segments' first bits and lengths.
GENERATOR = 0b101011100011
SEGMENTS = ((0, 23), (23, 23), (46, 18))
PAIRS = ((0, 1), (0, 2), (1, 2))


def fingerprint(text: bytes | None) -> int:
    """Unsigned 64-bit SimHash of the text's word shingles."""
    words = text.lower().split() if text else []
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= SHINGLE:
        return digest(b" ".join(words), SEED)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    first = np.concatenate(([0], ends[: -SHINGLE] + 1)).tolist()
    h = np.array([digest(line[a:b], SEED) for a, b in zip(first, ends[SHINGLE - 1 :].tolist(), strict=True)], np.uint64)
    ones = np.zeros(64, np.int64)
    for i in range(0, len(h), 8192):
        ones += np.unpackbits(h[i : i + 8192].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0])


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """`keep` columns and `fp`, the fingerprint as a signed long."""
    prepare(docs.sparkSession)
    return annotate(docs, keep, text, [("fp", T.LongType())], _marker)


def _marker():
    rest()
    return lambda texts: [[_signed(fingerprint(t)) for t in texts]]


def _syndromes(x: np.ndarray) -> np.ndarray:
    """Remainder of each 23-bit word by the generator."""
    x = x.astype(np.int64).copy()
    for bit in range(22, 10, -1):
        x ^= np.where((x >> bit) & 1, GENERATOR << (bit - 11), 0)
    return x


@cache
def _errors() -> tuple[np.ndarray, np.ndarray]:
    """For each of the 2048 syndromes the error words of weight 5 or less with it, lightest first, and their weights (99: none)."""
    from itertools import combinations

    words = np.array([sum(1 << b for b in c) for k in range(6) for c in combinations(range(23), k)], np.int64)
    weights = np.bitwise_count(words).astype(np.int64)
    syndrome = _syndromes(words)
    order = np.lexsort((words, weights, syndrome))
    first = np.searchsorted(syndrome[order], np.arange(2048))
    rank = np.arange(len(words)) - first[syndrome[order]]
    table_, weight = np.zeros((2048, rank.max() + 1), np.int64), np.full((2048, rank.max() + 1), 99)
    table_[syndrome[order], rank], weight[syndrome[order], rank] = words[order], weights[order]
    return table_, weight


def _segment(fp: np.ndarray, s: int) -> np.ndarray:
    at, n = SEGMENTS[s]
    return ((fp >> np.uint64(at)) & np.uint64((1 << n) - 1)).astype(np.int64)


def homes(fp: np.ndarray, pair: int) -> np.ndarray:
    """Key of each fingerprint's nearest anchor on a pair of segments."""
    key = np.zeros(len(fp), np.int64)
    for s in PAIRS[pair]:
        x = _segment(fp, s)
        key = key << 12 | (x ^ _errors()[0][_syndromes(x), 0]) >> 11
    return key | pair << 24


def replicas(fp: np.ndarray, pair: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) for every anchor within covering radius plus threshold."""
    table_, weight = _errors()
    (x, y) = (_segment(fp, s) for s in PAIRS[pair])
    sx, sy = _syndromes(x), _syndromes(y)
    over = np.maximum(weight[sx] - 3, 0)[:, :, None] + np.maximum(weight[sy] - 3, 0)[:, None, :]
    row, i, j = np.nonzero(over <= 2)
    key = (x[row] ^ table_[sx[row], i]) >> 11 << 12 | (y[row] ^ table_[sy[row], j]) >> 11
    return row, key | pair << 24


def _links(key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links among rows (key, fp) of one task that connect all fingerprints within MOST_BITS of one another at an anchor where one is at home."""
    order = np.argsort(key, kind="stable")
    key, fp = key[order], fp[order]
    start = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
    size = np.diff(np.append(start, len(key)))
    many = size > 1
    start, size = start[many], size[many]
    a, b = [], []
    small = size <= WIDE
    inside = np.zeros(len(key), bool)
    for s, n in zip(start[small].tolist(), size[small].tolist(), strict=True):
        inside[s : s + n] = True
    at = np.flatnonzero(inside)
    for shift in range(1, WIDE):
        at = at[at + shift < len(key)]
        at = at[key[at] == key[at + shift]]
        if not len(at):
            break
        near = at[np.bitwise_count(fp[at] ^ fp[at + shift]) <= MOST_BITS]
        a.append(fp[near])
        b.append(fp[near + shift])
    for s, n in zip(start[~small].tolist(), size[~small].tolist(), strict=True):
        for x, y in _grown(fp[s : s + n]):
            a.append(x)
            b.append(y)
    if not a:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    return np.concatenate(a), np.concatenate(b)


def _grown(fp: np.ndarray, block: int = 64):
    """Stars over one anchor's linked sets: each set grows from a seed, and what it has reached is not compared again."""
    left = np.unique(fp)
    while len(left) > 1:
        seed, left = left[0], left[1:]
        front, reached = left[:0], [seed]
        front = np.array([seed], np.uint64)
        while len(front) and len(left):
            hit = np.zeros(len(left), bool)
            for i in range(0, len(front), block):
                hit |= (np.bitwise_count(front[i : i + block, None] ^ left[None, :]) <= MOST_BITS).any(axis=0)
            front, left = left[hit], left[~hit]
            reached.append(front)
        others = np.concatenate(reached[1:]) if len(reached) > 1 else left[:0]
        if len(others):
            yield np.full(len(others), seed, np.uint64), others


def links(distinct: DataFrame, rows: int) -> DataFrame:
    """Links (a, b) between distinct fingerprints `fp`, `rows` of them, enough to connect every linked set."""
    replicated = T.StructType([T.StructField("key", T.IntegerType()), T.StructField("fp", T.LongType())])
    linked = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])

    def replicate(batches):
        rest()
        for batch in batches:
            fp = batch.column(0).to_numpy().view(np.uint64)
            for pair in range(len(PAIRS)):
                for i in range(0, len(fp), 512):
                    row, key = replicas(fp[i : i + 512], pair)
                    yield pa.RecordBatch.from_arrays([pa.array(key.astype(np.int32)), pa.array(fp[i : i + 512][row].view(np.int64))], names=["key", "fp"])

    def compare(batches):
        rest()
        got = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
        if not got:
            return
        key, fp = (np.concatenate(x) for x in zip(*got, strict=True))
        a, b = _links(key, fp.view(np.uint64))
        if len(a):
            a, b = a.view(np.int64), b.view(np.int64)
            pairs = np.unique(np.stack((np.minimum(a, b), np.maximum(a, b))), axis=1)
            for i in range(0, pairs.shape[1], 10_000):
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(x[i : i + 10_000])) for x in pairs], names=["a", "b"])

    spark = distinct.sparkSession
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows * 204 // ROWS_A_TASK))
    return distinct.select("fp").repartition(n).mapInArrow(replicate, replicated).repartition(n, "key").mapInArrow(compare, linked)


def classes(marked: DataFrame, least: F.Column) -> DataFrame:
    """fp, least, rows and component of each distinct fingerprint of `marked`; `least` is the smallest of a column or struct."""
    own = marked.groupBy("fp").agg(F.min(least).alias("least"), F.count(F.lit(1)).alias("rows"))
    distinct = settled(own)
    found = components(settled(links(distinct, distinct.count())), settled)
    named = distinct.join(found, distinct.fp == found.node, "left")
    return named.select("fp", "least", "rows", F.coalesce("component", "fp").alias("component"))


def near_duplicates(docs: DataFrame, keep: list[str]) -> DataFrame:
    """`keep` columns (doc_id among them), `fp` and `component_id`: the smallest doc_id reachable over links."""
    marked = settled(fingerprints(docs, keep))
    named = classes(marked, F.col("doc_id"))
    least = named.groupBy("component").agg(F.min("least").alias("component_id"), F.sum("rows").alias("n"))
    grouped = settled(named.join(least.where("n > 1"), "component").select(F.col("fp").alias("of"), "component_id"))
    joined = marked.join(grouped, marked.fp == grouped.of, "left")
    return joined.select(*[marked[c] for c in keep], marked.fp, F.coalesce(grouped.component_id, marked.doc_id).alias("component_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The documents, all columns, of which no smaller one is linked: one row of each component.

    The smallest is by doc_id, null last, then by a hash of the text; of rows that agree in both one stays.
    """
    key = {"__d": F.coalesce(F.col("doc_id"), F.lit((1 << 63) - 1)), "__t": F.xxhash64(F.col("text"))}
    marked = settled(fingerprints(docs.withColumns(key), ["__d", "__t"]))
    named = classes(marked, F.struct("__d", "__t"))
    stay = settled(named.groupBy("component").agg(F.min("least").alias("x")).select("x.*"))
    first = Window.partitionBy("__d", "__t").orderBy("text")
    return docs.withColumns(key).join(stay, ["__d", "__t"]).withColumn("__i", F.row_number().over(first)).where("__i = 1").select(*docs.columns)


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"), ["doc_id"])
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
