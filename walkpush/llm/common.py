"""What the text operators share: reading tables, shipping this package to executors, Arrow plumbing."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

#: Rows of an Arrow batch sent to Python; a batch holds whole texts, so it is kept short.
ROWS_A_BATCH = 256


_AT_WORK: dict = {}


def at_work(key, make: Callable):
    """What a worker process keeps between tasks: the state of one operator at a time, the last one's goes."""
    if key not in _AT_WORK:
        _AT_WORK.clear()
        _AT_WORK[key] = make()
    return _AT_WORK[key]


def rest() -> None:
    """Called by operators that keep nothing, so that the one before does not weigh on them."""
    _AT_WORK.clear()


def prepare(spark: SparkSession) -> SparkSession:
    """Ships the package to the executors once a context and keeps Arrow batches short (a runtime setting)."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(ROWS_A_BATCH))
    sc = spark.sparkContext
    if getattr(sc, "_walkpush_shipped", None) is None:
        root = Path(__file__).resolve().parents[1]
        target = Path(tempfile.mkdtemp()) / "walkpush_package.zip"
        with zipfile.ZipFile(target, "w") as z:
            for p in sorted(root.rglob("*.py")):
                z.write(p, p.relative_to(root.parent))
        sc.addPyFile(str(target))
        sc._walkpush_shipped = str(target)
    return spark


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return prepare(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A new folder under spark.checkpoint.dir; a local one only where that is unset and all runs in one process."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        base = getattr(spark.sparkContext, "_walkpush_shared", None) or tempfile.mkdtemp(prefix="walkpush_")
        spark.sparkContext._walkpush_shared = base
    return f"{base.rstrip('/')}/walkpush_{uuid.uuid4().hex}"


def settled(df: DataFrame) -> DataFrame:
    """Writes df to the shared folder and reads it again: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = shared_dir(spark)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def crc_mod(doc_id: str | F.Column, n: int):
    """crc32(doc_id as text) mod n; a null id counts as the empty text."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary")) % n


def raw_texts(column: pa.Array) -> list[bytes | None]:
    """UTF-8 bytes of each text; None stays."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.cast(pa.binary()).to_pylist()


def annotate(docs: DataFrame, keep: list[str], text: str, fields: list[tuple[str, T.DataType]], make: Callable[[], Callable[[list], list[list]]], gather: int = 0) -> DataFrame:
    """The columns `keep` of docs, then `fields`, which the function that `make` gives derives from a batch of raw texts.

    Map-only. Batches of less than `gather` bytes of text are put together first. Columns travel under positional names, so a column of docs may share a field's name: the field wins.
    """
    spark = docs.sparkSession
    sent = docs.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(keep)], F.col(text).cast("string").alias("t"))
    own = [T.StructField(f"k{i}", sent.schema[f"k{i}"].dataType) for i in range(len(keep))]
    schema = T.StructType(own + [T.StructField(f"f{i}", t) for i, (_, t) in enumerate(fields)])
    n = len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        f, target = make(), to_arrow_schema(schema)
        for b in _gathered(batches, gather):
            out = f(raw_texts(b.column(n)))
            columns = [b.column(i).cast(target.field(i).type) for i in range(n)]
            columns += [pa.array(v, type=target.field(n + i).type) for i, v in enumerate(out)]
            yield pa.RecordBatch.from_arrays(columns, schema=target)

    done = sent.mapInArrow(run, schema)
    names = {name for name, _ in fields}
    return done.select(
        *[F.col(f"k{i}").alias(c) for i, c in enumerate(keep) if c not in names],
        *[F.col(f"f{i}").alias(name) for i, (name, _) in enumerate(fields)],
    )


def _gathered(batches: Iterator[pa.RecordBatch], least: int) -> Iterator[pa.RecordBatch]:
    """Consecutive batches joined until they hold so many bytes."""
    held, size = [], 0
    for b in batches:
        held.append(b)
        size += b.nbytes
        if size >= least:
            yield _one(held)
            held, size = [], 0
    if held:
        yield _one(held)


def _one(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
    return batches[0] if len(batches) == 1 else pa.Table.from_batches(batches).combine_chunks().to_batches()[0]


def where_verdict(docs: DataFrame, text: str, name: str, make: Callable[[], Callable[[list], list[list]]]) -> DataFrame:
    """The rows of docs, all their columns, for which the function's only (boolean) field is true."""
    field = f"__{name}"
    return annotate(docs, docs.columns, text, [(field, T.BooleanType())], make).where(F.col(field)).select(*docs.columns)


def size_of(docs: DataFrame, text: str = "text") -> tuple[int, int]:
    """Rows and UTF-8 bytes of the texts."""
    r = docs.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.octet_length(F.col(text))), F.lit(0)).alias("b")).first()
    return r["n"], r["b"]
