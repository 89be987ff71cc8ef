"""Token ids in a content-addressed store.

Each text is encoded by the tokenizers library and ends with id 1. A rolling hash over the last eight ids cuts the
stream of a document into chunks where the content says so, so equal passages give equal chunks; a chunk's name is a
BLAKE2 digest of its bytes. The store is a folder of

* chunks/    digest, ids (payload: unsigned little-endian, 16 bits where the vocabulary allows, else 32), one row for
             each distinct chunk;
* recipes/   in ascending doc_id order, one row a document: its digests in order, n_tokens, leaf (SHA-256 of count and
             digests), part and its start within the part;
* manifest/  Merkle nodes: pages of `PAGE` leaves, a node for each part over its pages, and the root.

Reading checks each chunk against its name and each recipe against its leaf. `read_documents` gives the documents back
(payloads shuffle to their documents); `checksums` also checks the manifest against the leaves, reads every chunk where
it lies and combines checksums.
Nothing is collected but a row for each part. Cutting a text needs its ids only, so a writer holds one batch of texts.

Cases: a null or empty text is the end id alone; equal doc_ids keep one row each, in input order; a null doc_id comes
first; an empty table gives an empty store; special tokens in a text are read as the library reads them; other columns
are not read.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window, functions as F, types as T

from walkpush.llm.common import annotate, at_work, prepare, shared_dir, table

END = 1
#: A cut where the hash's low bits are zero: 1 in 128 ids.
CUT_BITS = 7
LEAST, MOST = 32, 1024
REACH = 8
PAGE = 1024
MOST_CACHED = 500_000
#: Bytes of text encoded at a time, about.
GATHERED = 4 << 20

#: Letters that lower-case one by one and compose with nothing, then punctuation without the apostrophe.
_WORD = r"^(?P<core>[A-Za-zÀ-ÖØ-öø-ÿ]+)(?P<tail>[!-&(-/:-@\[-`{-~]*)$"
_LETTERS = re.compile("[a-zß-öø-ÿ]+")
#: Byte-level vocabularies write printable bytes as themselves and the others, in order, as characters from 256 on.
_PRINTED = {*range(33, 127), *range(161, 173), *range(174, 256)}
_ALPHABET = {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in _PRINTED)}
_GEAR = None


def _gear(n: int = 1 << 16) -> np.ndarray:
    """A fixed random 64-bit number for each id (modulo n)."""
    global _GEAR
    if _GEAR is None:
        _GEAR = np.random.default_rng(7).integers(0, 1 << 63, n, np.uint64)
    return _GEAR


def cuts(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of an id stream, the last one its length."""
    n = len(ids)
    if n <= LEAST:
        return [n]
    g = _gear()[ids & 0xFFFF]
    h = g.copy()
    for k in range(1, REACH):
        h[k:] += g[:-k] << np.uint64(k)
    spots = np.flatnonzero((h >> np.uint64(64 - CUT_BITS - 1)) & np.uint64((1 << CUT_BITS) - 1) == 0) + 1
    out, last = [], 0
    for s in spots.tolist():
        while s - last > MOST:
            last += MOST
            out.append(last)
        if s - last >= LEAST and s < n:
            out.append(s)
            last = s
    while n - last > MOST:
        last += MOST
        out.append(last)
    return [*out, n]


def digest(payload: bytes) -> bytes:
    return hashlib.blake2b(payload, digest_size=16).digest()


def _halves(joined: bytes) -> np.ndarray:
    """Both halves of each digest as longs, [n, 2], which joins sort fast."""
    return np.frombuffer(joined, "<i8").reshape(-1, 2)


def leaf(n: int, digests: list[bytes]) -> bytes:
    return hashlib.sha256(n.to_bytes(8, "little") + b"".join(digests)).digest()


class Encoder:
    """Encodes batches of texts piece by piece through a bounded table.

    The library's normaliser and splitter work within runs of non-space characters, so a text's ids are those of its
    words one after the other. A word of letters with punctuation after it falls into the two in the same way, and the
    letters may be lower-cased first (these letters have no other composition). Words are split and told apart in
    Arrow; only pieces not met before go to the library, in one call.
    """

    def __init__(self, path: str) -> None:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.merge = self.library.model.tokenize
        self._forget()

    def _forget(self) -> None:
        self.met: dict[str, int] = {"": 0}
        self.flat = np.zeros(1 << 20, np.uint32)
        self.ends = np.zeros(1 << 16, np.int64)

    def _numbers(self, pieces: pa.Array) -> np.ndarray:
        """The table's row of each distinct piece."""
        names, met = pieces.to_pylist(), self.met
        at = list(map(met.get, names))
        new = [x for x, k in zip(names, at, strict=True) if k is None]
        for i in range(0, len(new), 8192):
            part = new[i : i + 8192]
            rows = self._ids(part)
            sizes = np.fromiter(map(len, rows), np.int64, len(rows))
            first, at = len(met), self.ends[len(met) - 1]
            while at + sizes.sum() > len(self.flat):
                self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
            while first + len(rows) > len(self.ends):
                self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
            self.ends[first : first + len(rows)] = at + np.cumsum(sizes)
            self.flat[at : at + sizes.sum()] = np.fromiter((x for r in rows for x in r), np.uint32, int(sizes.sum()))
            met.update(zip(part, range(first, first + len(rows)), strict=True))
        if new:
            at = map(met.__getitem__, names)
        return np.fromiter(at, np.int64, len(names))

    def _ids(self, pieces: list[str]) -> list[list[int]]:
        """Ids of new pieces. Plain letters are what the normaliser and splitter leave as they are, so they go straight to the library's merges, in its byte alphabet."""
        merge, out = self.merge, [None] * len(pieces)
        others = []
        for i, x in enumerate(pieces):
            if x.isascii() and x.isalpha() and x.islower():
                out[i] = [t.id for t in merge(x)]
            elif _LETTERS.fullmatch(x):
                out[i] = [t.id for t in merge(x.encode().decode("latin-1").translate(_ALPHABET))]
            else:
                others.append(i)
        if others:
            for i, e in zip(others, self.library.encode_batch_fast([pieces[i] for i in others], add_special_tokens=False), strict=True):
                out[i] = e.ids
        return out

    def __call__(self, texts: list[bytes | None]) -> list[np.ndarray]:
        if not texts:
            return []
        if len(self.met) > MOST_CACHED:
            self._forget()
        lists = pc.ascii_split_whitespace(pa.array([t or b"" for t in texts], pa.binary()).cast(pa.string()))
        per_text = pc.list_value_length(lists).to_numpy()
        words = lists.flatten().dictionary_encode()
        kinds = words.dictionary
        cut = pc.extract_regex(kinds, _WORD)
        plain = pc.is_null(cut)
        core = pc.if_else(plain, kinds, pc.utf8_lower(pc.struct_field(cut, "core"))).dictionary_encode()
        tail = pc.if_else(plain, "", pc.struct_field(cut, "tail")).dictionary_encode()
        pairs = np.stack([self._numbers(x.dictionary)[x.indices.to_numpy()] for x in (core, tail)], axis=1)
        rows = pairs[words.indices.to_numpy()].ravel()
        begin = np.where(rows > 0, self.ends[rows - 1], 0)
        size = np.where(rows > 0, self.ends[rows] - begin, 0)
        total = np.cumsum(size)
        at = np.arange(total[-1] if len(total) else 0) + np.repeat(begin - (total - size), size)
        ids = self.flat[at]
        edges = np.concatenate(([0], total))[np.concatenate(([0], 2 * np.cumsum(per_text)))]
        end = np.array([END], np.uint32)
        return [np.concatenate((ids[a:b], end)).astype("<u4") for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)]


def _encoder(path: str) -> Encoder:
    return at_work(("encoder", path), lambda: Encoder(path))


def write_store(docs: DataFrame, path: str | None = None, folder: str | None = None) -> str:
    """Encodes docs (doc_id, text) into a new store; its folder."""
    from walkpush import _tokenizer_assets

    spark = prepare(docs.sparkSession)
    path, folder = path or _tokenizer_assets.path("word_bpe_49k.json"), folder or shared_dir(spark)
    wide = _vocabulary_size(path) > 1 << 16
    kind = "<u4" if wide else "<u2"
    fields = [("n_tokens", T.LongType()), ("digests", T.ArrayType(T.BinaryType())), ("names", T.ArrayType(T.BinaryType())), ("payloads", T.ArrayType(T.BinaryType()))]

    def make():
        encode = _encoder(path)

        def rows(texts):
            made, seen = [], set()
            for ids in encode(texts):
                small, ends = ids.astype(kind), cuts(ids)
                payloads = [small[a:b].tobytes() for a, b in zip([0, *ends], ends, strict=False)]
                names = [digest(p) for p in payloads]
                new = {n: p for n, p in zip(names, payloads, strict=True) if n not in seen}  # a batch sends a chunk once
                seen.update(new)
                made.append((len(ids), names, list(new), list(new.values())))
            return [list(c) for c in zip(*made, strict=True)] if made else [[], [], [], []]

        return rows

    staged = annotate(docs.select("doc_id", "text"), ["doc_id"], "text", fields, make, gather=GATHERED).withColumn("rid", F.monotonically_increasing_id())
    staged.write.option("compression", "zstd").parquet(f"{folder}/staged")
    staged = spark.read.parquet(f"{folder}/staged")
    chunks = staged.select(F.explode(F.arrays_zip("names", "payloads")).alias("c")).select(F.col("c.names").alias("digest"), F.col("c.payloads").alias("ids"))
    chunks.repartition("digest").mapInArrow(_once, chunks.schema).write.option("compression", "zstd").parquet(f"{folder}/chunks")
    _write_recipes(staged.select("doc_id", "rid", "n_tokens", "digests"), folder)
    _write_manifest(spark, folder)
    _forget(spark, f"{folder}/staged")
    return folder


def _once(batches):
    """The first row of each digest; all rows of a digest are in this task."""
    seen: set[bytes] = set()
    for b in batches:
        names = b.column(0).to_pylist()
        keep = [n not in seen and not seen.add(n) for n in names]
        yield b.filter(pa.array(keep, pa.bool_()))


def _vocabulary_size(path: str) -> int:
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path).get_vocab_size()


def _forget(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def _write_recipes(rows: DataFrame, folder: str) -> None:
    """Sorted by doc_id, with leaf, part, place and start within the part, and the page's root on its last row."""
    own = rows.schema.fields
    schema = T.StructType([*own, T.StructField("leaf", T.BinaryType()), T.StructField("part", T.IntegerType()), T.StructField("place", T.LongType()), T.StructField("start_in_part", T.LongType())])

    def run(batches):
        from pyspark import TaskContext

        part, place, start = TaskContext.get().partitionId(), 0, 0
        for b in batches:
            n, names = b.column(2).to_pylist(), b.column(3).to_pylist()
            leaves = [leaf(k, x) for k, x in zip(n, names, strict=True)]
            at = start + np.concatenate(([0], np.cumsum(n)))
            extra = [pa.array(leaves, pa.binary()), pa.array([part] * len(n), pa.int32()), pa.array(range(place, place + len(n)), pa.int64()), pa.array(at[:-1].astype(np.int64))]
            place, start = place + len(n), int(at[-1])
            yield pa.RecordBatch.from_arrays([*b.columns, *extra], names=[f.name for f in schema.fields])

    ordered = rows.repartitionByRange(F.col("doc_id").asc_nulls_first(), F.col("rid")).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "rid")
    ordered.mapInArrow(run, schema).write.option("compression", "zstd").parquet(f"{folder}/recipes")


def merkle(recipes: DataFrame) -> DataFrame:
    """(level, part, page, node, rows) from recipes: pages, parts, root."""
    pages = recipes.groupBy("part", F.floor(F.col("place") / PAGE).alias("page")).agg(F.array_sort(F.collect_list(F.struct("place", "leaf"))).alias("x"), F.sum("n_tokens").alias("tokens"))
    fold = lambda c, name: F.sha2(F.concat_ws("", F.transform(c, lambda x: F.hex(x[name]))), 256)
    pages = pages.select(F.lit(0).alias("level"), "part", "page", fold("x", "leaf").alias("node"), F.size("x").cast("long").alias("rows"), "tokens")
    parts = pages.groupBy("part").agg(F.array_sort(F.collect_list(F.struct("page", "node"))).alias("x"), F.sum("rows").alias("rows"), F.sum("tokens").alias("tokens"))
    parts = parts.select(F.lit(1).alias("level"), "part", F.lit(None).cast("long").alias("page"), F.sha2(F.concat_ws("", F.transform("x", lambda x: x["node"])), 256).alias("node"), "rows", "tokens")
    return pages.union(parts)


def _write_manifest(spark: SparkSession, folder: str) -> None:
    nodes = merkle(spark.read.parquet(f"{folder}/recipes"))
    nodes.write.parquet(f"{folder}/manifest")


def root(spark: SparkSession, folder: str) -> str:
    """The root over the parts' nodes, in order."""
    parts = spark.read.parquet(f"{folder}/manifest").where("level = 1").orderBy("part").select("node").collect()
    return hashlib.sha256("".join(r["node"] for r in parts).encode()).hexdigest()


def read_recipes(spark: SparkSession, folder: str) -> DataFrame:
    """Recipes with `start`, the ids of all documents before."""
    parts = spark.read.parquet(f"{folder}/manifest").where("level = 1").select("part", "tokens")
    before = parts.select("part", F.coalesce(F.sum("tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    recipes = spark.read.parquet(f"{folder}/recipes")
    return recipes.join(F.broadcast(before), "part").withColumn("start", F.col("before") + F.col("start_in_part")).drop("before")


def read_documents(spark: SparkSession, folder: str, wide: bool = False, ids: bool = False) -> DataFrame:
    """leaf, n_tokens, ids_crc32 (and ids) of each distinct recipe, rebuilt from chunks; raises where a check fails."""
    recipes, chunks = spark.read.parquet(f"{folder}/recipes"), spark.read.parquet(f"{folder}/chunks")
    distinct = recipes.groupBy("leaf").agg(F.first(F.struct("n_tokens", "digests")).alias("r")).select("leaf", "r.*")
    pieces = distinct.select("leaf", "n_tokens", F.posexplode("digests").alias("seq", "digest"))
    rows = pieces.join(chunks, "digest", "left").select("leaf", "n_tokens", "seq", "digest", F.col("ids").alias("payload"))
    rows = rows.repartition("leaf").sortWithinPartitions("leaf", "seq")
    schema = T.StructType([T.StructField("leaf", T.BinaryType()), T.StructField("n", T.LongType()), T.StructField("ids_crc32", T.LongType())] + [T.StructField("ids", T.BinaryType())] * ids)
    kind = "<u4" if wide else "<u2"

    def close(name, n, names, payloads):
        got = np.frombuffer(b"".join(payloads), kind).astype("<u4")
        if len(got) != n or leaf(n, names) != name:
            raise ValueError(f"recipe {name.hex()} does not verify")
        return (name, n, zlib.crc32(got.tobytes())) + ((got.tobytes(),) if ids else ())

    def run(batches):
        name, n, names, payloads = None, 0, [], []
        for b in batches:
            out = []
            for own, count, key, payload in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True):
                if own != name:
                    if name is not None:
                        out.append(close(name, n, names, payloads))
                    name, n, names, payloads = own, count, [], []
                if payload is None or digest(payload) != key:
                    raise ValueError(f"chunk {key.hex()} is missing or damaged")
                names.append(key)
                payloads.append(payload)
            if out:
                yield _batch(out, schema)
        if name is not None:
            yield _batch([close(name, n, names, payloads)], schema)

    return rows.mapInArrow(run, schema)


def _batch(rows: list[tuple], schema: T.StructType) -> pa.RecordBatch:
    kinds = {"binary": pa.binary(), "bigint": pa.int64(), "int": pa.int32()}
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[f.dataType.simpleString()]) for c, f in zip(zip(*rows, strict=True), schema.fields, strict=True)], names=[f.name for f in schema.fields])


def verify(spark: SparkSession, folder: str) -> bool:
    """Whether the stored Merkle nodes equal those of the recipes."""
    now, was = merkle(spark.read.parquet(f"{folder}/recipes")), spark.read.parquet(f"{folder}/manifest")
    both = now.withColumn("by", F.lit(1)).unionByName(was.withColumn("by", F.lit(-1)))
    return both.groupBy(*now.columns).agg(F.sum("by").alias("by")).where("by <> 0").isEmpty()


def _times(a: int, b: int) -> int:
    """Product of two polynomials modulo the CRC-32 polynomial (fixed value 0xEDB88320, bits reflected)."""
    out = 0
    for bit in range(31, -1, -1):
        if a >> bit & 1:
            out ^= b
        b = (b >> 1) ^ 0xEDB88320 if b & 1 else b >> 1
    return out


@cache
def _shifts(bit: int) -> np.ndarray:
    """Tables [4, 256] that multiply a checksum by x to the power 8 * 2^bit: what 2^bit bytes after a text do to its checksum."""
    power = 1 << 23
    for _ in range(bit):
        power = _times(power, power)
    return np.array([[_times(power, byte << (8 * i)) for byte in range(256)] for i in range(4)], np.uint32)


def shifted(crc: np.ndarray, after: np.ndarray) -> np.ndarray:
    """Checksums as they count in a text with so many bytes after their part."""
    crc, bit = crc.astype(np.uint32), 0
    while (left := after >> bit).any():
        use = (left & 1).astype(bool)
        t, c = _shifts(bit), crc[use]
        crc[use] = t[0][c & 255] ^ t[1][(c >> 8) & 255] ^ t[2][(c >> 16) & 255] ^ t[3][c >> 24]
        bit += 1
    return crc


def checksums(spark: SparkSession, folder: str, wide: bool = False) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of each document; raises where a check fails.

    The manifest is held against the leaves, each leaf against its recipe's digests and each chunk, read once, against
    its digest; recipes meet chunks by whole digests. Chunks stay where they are: each gives its length and checksum,
    and a document's checksum is the sum (exclusive or) of those of its chunks, each shifted by the bytes that follow
    it, so only small rows shuffle.
    """
    if not verify(spark, folder):
        raise ValueError("the manifest does not verify")
    kind = "<u4" if wide else "<u2"
    halves = [T.StructField("high", T.LongType()), T.StructField("low", T.LongType())]
    small = T.StructType([*halves, T.StructField("n", T.IntegerType()), T.StructField("crc", T.LongType())])

    def read(batches):
        for b in batches:
            names, payloads = b.column(0).to_pylist(), b.column(1).to_pylist()
            for name, p in zip(names, payloads, strict=True):
                if digest(p) != name:
                    raise ValueError(f"chunk {name.hex()} is damaged")
            sizes = np.fromiter(map(len, payloads), np.int64, len(payloads)) // np.dtype(kind).itemsize
            ids = np.frombuffer(b"".join(payloads), kind).astype("<u4").tobytes()
            ends = 4 * np.cumsum(sizes)
            crc = [zlib.crc32(ids[a:z]) for a, z in zip((ends - 4 * sizes).tolist(), ends.tolist(), strict=True)]
            high, low = _halves(b"".join(names)).T
            yield pa.RecordBatch.from_arrays([pa.array(high), pa.array(low), pa.array(sizes.astype(np.int32)), pa.array(crc, pa.int64())], names=small.names)

    chunks = spark.read.parquet(f"{folder}/chunks").select("digest", "ids").mapInArrow(read, small)
    own = ("doc_id", "rid", "start", "n_tokens")
    recipes = read_recipes(spark, folder)
    listed = T.StructType([*(recipes.schema[x] for x in own), T.StructField("seq", T.IntegerType()), *halves])

    def spread(batches):
        for b in batches:
            lists = b.column(4)
            count = pc.list_value_length(lists).to_numpy()
            last = np.cumsum(count)
            joined = b"".join(lists.flatten().to_pylist())
            for n, name, a, z in zip(b.column(3).to_pylist(), b.column(5).to_pylist(), (last - count).tolist(), last.tolist(), strict=True):
                if hashlib.sha256(n.to_bytes(8, "little") + joined[16 * a : 16 * z]).digest() != name:
                    raise ValueError(f"recipe {name.hex()} does not verify")
            doc, seq = np.repeat(np.arange(len(count)), count), np.arange(count.sum()) - np.repeat(last - count, count)
            high, low = _halves(joined).T
            yield pa.RecordBatch.from_arrays([*(b.column(i).take(pa.array(doc)) for i in range(4)), pa.array(seq.astype(np.int32)), pa.array(high), pa.array(low)], names=listed.names)

    pieces = recipes.select(*own, "digests", "leaf").mapInArrow(spread, listed).join(chunks, ["high", "low"], "left")
    whole = pieces.groupBy(*own).agg(F.collect_list(F.struct("seq", F.coalesce("n", F.lit(-1)).alias("n"), F.coalesce("crc", F.lit(0)).alias("crc"))).alias("x"))
    out = T.StructType([recipes.schema["doc_id"], T.StructField("start", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("ids_crc32", T.LongType())])

    def join(batches):
        for b in batches:
            lists = b.column(4)
            count = pc.list_value_length(lists).to_numpy()
            seq, n, crc = (x.to_numpy().astype(np.int64) for x in lists.flatten().flatten())
            doc = np.repeat(np.arange(len(count)), count)
            by = np.lexsort((seq, doc))
            n, crc = n[by], crc[by]
            total = np.bincount(doc, n, len(count)).astype(np.int64)
            if (n < 0).any() or (total != b.column(3).to_numpy()).any():
                raise ValueError("a recipe does not verify: a chunk is missing or another's")
            ends = np.cumsum(n)
            after = np.repeat(ends[np.cumsum(count) - 1], count) - ends
            sums = np.bitwise_xor.reduceat(shifted(crc, 4 * after), np.cumsum(count) - count) if len(crc) else np.zeros(0, np.uint32)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), b.column(3), pa.array(sums.astype(np.int64))], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return whole.mapInArrow(join, out)


def op7_id_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return checksums(spark, write_store(table(spark, sf_dir, "documents")))
