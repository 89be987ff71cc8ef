"""Benchmark decontamination: one Aho-Corasick automaton over the windows of all test items, each text scanned once.

Words are runs of ASCII letters and digits (A-Z lower-cased) and of all non-ASCII bytes. The automaton's symbols are
words, not characters: a window is ten consecutive words of an item (all its words, where it has fewer), so a match
starts and ends at words by itself, and the automaton has a node for each distinct word prefix of a window.

Items are collected to the driver because they are the stated query set, at most `MOST_ITEM_BYTES` of text at a time, one
automaton and one broadcast each. Every text passes all automata, one after the other, without a shuffle; what those
before have found travels with it as ranges of words and ids. Usually there is one.

Cases: a null text has no words; an item without words has no window; an item_id that occurs in several rows is one
item with the windows of all of them; a null item_id is the item "null"; with no items nothing is contaminated.
Repeated documents are judged each on their own. The rows of a text's batch are the only state in memory.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from walkpush.llm.common import at_work, prepare, raw_texts, table, where_verdict

WINDOW = 10
#: Text bytes of the items of one automaton (one broadcast).
MOST_ITEM_BYTES = 32 << 20
_KEPT = bytes((b + 32 if 0x41 <= b <= 0x5A else b) if b >= 0x80 or chr(b).isalnum() else 0x20 for b in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(_KEPT).split() if text else []


class Scanner:
    """The automaton over items, a list of (id as text, raw text)."""

    def __init__(self, items: list[tuple[str, bytes | None]], window: int = WINDOW) -> None:
        self.codes: dict[bytes, int] = {}
        windows: dict[tuple[int, ...], set[str]] = defaultdict(set)
        for name, text in items:
            own = [self.codes.setdefault(w, len(self.codes) + 1) for w in words_of(text)]
            for i in range(max(1, len(own) - window + 1) if own else 0):
                windows[tuple(own[i : i + window])].add(name)
        self.automaton = None
        if windows:
            self.automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
            for key, names in windows.items():
                self.automaton.add_word(key, (len(key), tuple(sorted(names))))
            self.automaton.make_automaton()

    def hits(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """Word ranges [first, end) that windows cover, merged, and the items they belong to."""
        runs: list[tuple[int, int]] = []
        names: set[str] = set()
        if self.automaton is None or not words:
            return runs, names
        code = self.codes.get
        symbols = tuple([code(w, 0) for w in words])
        if not any(symbols):
            return runs, names
        found = []
        for end, (n, own) in self.automaton.iter(symbols):
            names.update(own)
            found.append((end - n + 1, end + 1))
        for a, b in sorted(found):
            if runs and a <= runs[-1][1]:
                runs[-1] = (runs[-1][0], max(b, runs[-1][1]))
            else:
                runs.append((a, b))
        return runs, names


def char_spans(text: str, runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Word ranges as character ranges [start, end) of the original text."""
    raw = text.encode()
    word = np.frombuffer(raw.translate(_KEPT), np.uint8) != 0x20
    edge = np.diff(np.concatenate(([0], word.view(np.int8), [0])))
    first, last = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    return [(len(raw[: first[a]].decode()), len(raw[: last[b - 1]].decode())) for a, b in runs]


def _scanner(shared) -> Scanner:
    """One automaton a worker process and set of items."""
    key, items, window = shared.value
    return at_work(("scanner", key), lambda: Scanner(items, window))


def parts_of(benchmark: DataFrame, window: int = WINDOW, most: int = MOST_ITEM_BYTES) -> list:
    """Broadcasts of the items, each within `most` bytes or so."""
    spark = benchmark.sparkSession
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("name"), F.col("text").cast("string").alias("text"))
    size = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n, shared = max(1, -(-size // most)), []
    for i in range(n):
        own = items if n == 1 else items.where(F.pmod(F.xxhash64("name"), F.lit(n)) == i)
        rows = sorted((r["name"], None if r["text"] is None else r["text"].encode()) for r in own.collect() if r["text"] is not None)
        key = hashlib.sha256(repr((rows, window)).encode()).hexdigest()
        shared.append(spark.sparkContext.broadcast((key, rows, window)))
    return shared


def contamination(docs: DataFrame, benchmark: DataFrame, keep: list[str], window: int = WINDOW, most: int = MOST_ITEM_BYTES) -> DataFrame:
    """`keep` columns of docs and: n_words, n_hit, n_items, items_sha256, contaminated, spans (character ranges)."""
    from pyspark.sql.pandas.types import to_arrow_schema

    prepare(docs.sparkSession)
    fields = [("n_words", T.LongType()), ("n_hit", T.LongType()), ("n_items", T.LongType()), ("items_sha256", T.StringType()), ("contaminated", T.BooleanType()), ("spans", _RANGES)]
    sent = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], F.col("text").cast("string").alias("t"))
    own, n = sent.schema.fields, len(keep)
    found = T.StructType([*own, T.StructField("runs", _RANGES), T.StructField("names", T.ArrayType(T.StringType()))])
    final = T.StructType([*own[:n], *[T.StructField(f"f{i}", t) for i, (_, t) in enumerate(fields)]])
    shared = parts_of(benchmark, window, most)
    for number, part in enumerate(shared):
        last = number == len(shared) - 1

        def scan(batches, part=part, first=number == 0, last=last):
            scanner, target = _scanner(part), to_arrow_schema(final if last else found)
            for b in batches:
                texts = raw_texts(b.column(n))
                before = [([], ())] * len(texts) if first else zip(b.column(n + 1).to_pylist(), b.column(n + 2).to_pylist(), strict=True)
                made = []
                for text, (was, known) in zip(texts, before, strict=True):
                    words = words_of(text)
                    runs, names = scanner.hits(words)
                    runs, names = _joined([(r["start"], r["end"]) for r in was], runs), names | set(known)
                    made.append(_verdict(text, words, runs, names) if last else ([{"start": x, "end": y} for x, y in runs], sorted(names)))
                columns = [b.column(i).cast(target.field(i).type) for i in range(n if last else n + 1)]
                values = list(zip(*made, strict=True)) or [()] * (len(target) - len(columns))
                columns += [pa.array(list(v), target.field(len(columns) + i).type) for i, v in enumerate(values)]
                yield pa.RecordBatch.from_arrays(columns, schema=target)

        sent = sent.mapInArrow(scan, final if last else found)
    made = {name for name, _ in fields}
    return sent.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep) if c not in made], *[F.col(f"f{i}").alias(name) for i, (name, _) in enumerate(fields)])


_RANGES = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))


def _joined(a: list[tuple[int, int]], b: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Two lists of word ranges as one, merged."""
    if not a or not b:
        return a or b
    out: list[tuple[int, int]] = []
    for x, y in sorted(a + b):
        if out and x <= out[-1][1]:
            out[-1] = (out[-1][0], max(y, out[-1][1]))
        else:
            out.append((x, y))
    return out


def _verdict(t, words, runs, names):
    digest = hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()
    spans = [{"start": a, "end": b} for a, b in char_spans(t.decode(), runs)] if runs else []
    return len(words), sum(b - a for a, b in runs), len(names), digest, bool(runs), spans


def clean_only(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The documents, all columns, in which no window of an item occurs."""
    prepare(docs.sparkSession)
    shared = parts_of(benchmark, window)
    for part in shared:

        def make(part=part):
            scan = _scanner(part)
            return lambda texts: [[not scan.hits(words_of(t))[0] for t in texts]]

        docs = where_verdict(docs, "text", "clean", make)
    return docs


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, benchmark = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    return contamination(docs, benchmark, ["doc_id"])
