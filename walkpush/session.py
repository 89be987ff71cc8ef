"""Session helpers of the graph engine: lineage cuts, settings for loops, table readers, what a session has built already."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

_BUILT: dict[tuple, object] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared(spark: SparkSession) -> str:
    """The folder all executors share; a local one only where spark.checkpoint.dir is unset and all runs in one process."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or getattr(sc, "_walkpush_graph_dir", None)
    if not base:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        base = sc._walkpush_graph_dir = tempfile.mkdtemp(prefix="walkpush_graph_")
    return base.rstrip("/")


def ship(spark: SparkSession) -> None:
    """Sends the package to the executors, once a context."""
    sc = spark.sparkContext
    if getattr(sc, "_walkpush_shipped", None) is None:
        root = Path(__file__).resolve().parent
        target = Path(tempfile.mkdtemp()) / "walkpush_package.zip"
        with zipfile.ZipFile(target, "w") as z:
            for p in sorted(root.rglob("*.py")):
                z.write(p, p.relative_to(root.parent))
        sc.addPyFile(str(target))
        sc._walkpush_shipped = str(target)


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint: later plans start from files, and the partitioning is kept where AQE is off."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared(df.sparkSession))
    return df.checkpoint(eager=True)


def forget(df: DataFrame | None) -> None:
    """Deletes the files of a frame that cut() gave; nothing may read it any more."""
    if df is None:
        return
    plan = df._jdf.queryExecution().analyzed()
    if plan.nodeName() != "LogicalRDD":
        return
    file = plan.rdd().getCheckpointFile()
    if file.isDefined():
        target = df.sparkSession._jvm.org.apache.hadoop.fs.Path(file.get())
        target.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(target, True)


def bucketed(df: DataFrame, parts: int, by: list[str], order: list[str]) -> DataFrame:
    """Written as a table of `parts` buckets by the columns `by`, sorted within them: joins on `by` read it where it lies."""
    spark, name = df.sparkSession, f"walkpush_{uuid.uuid4().hex}"
    rows = df.repartition(parts, *by).sortWithinPartitions(*order)
    rows.write.bucketBy(parts, *by).sortBy(*order).format("parquet").option("path", f"{shared(spark)}/{name}").saveAsTable(name)
    return spark.table(name)


def stored(df: DataFrame) -> DataFrame:
    """Written as Parquet to the shared folder and read again."""
    path = f"{shared(df.sparkSession)}/walkpush_{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@contextmanager
def settings(spark: SparkSession, **values: str):
    """Runtime settings (dots written as __) for a block, restored after it."""
    names = {k.replace("__", "."): v for k, v in values.items()}
    was = {k: spark.conf.get(k, None) for k in names}
    for k, v in names.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in was.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def loop_settings(spark: SparkSession, parts: int | None = None):
    """For loops over a graph of `parts` parts.

    AQE forgets the partitioning of a checkpoint, so it is off; a join may use a partitioning by some of its keys; and
    exchanges make as many partitions as the graph has parts, so that what they give lies beside the edges. Constraints are
    not propagated, since a chain of rounds has very many.
    """
    return settings(
        spark, spark__sql__adaptive__enabled="false", spark__sql__requireAllClusterKeysForCoPartition="false",
        spark__sql__shuffle__partitions=str(parts or partitions(spark)), spark__sql__constraintPropagation__enabled="false",
    )


def once(spark: SparkSession, key: tuple, make):
    """What `make` gives, built once a Spark application."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _BUILT:
        for old in [k for k in _BUILT if k[0] != key[0]]:
            del _BUILT[old]
        _BUILT[key] = make()
    return _BUILT[key]


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def in_order(rows: DataFrame, by: list[Column], **sums: Column) -> DataFrame:
    """rows with `position` (0-based in the order `by`, which leaves no ties) and running totals of `sums`.

    Rows are dealt to ranges of the order; positions and totals are counted inside each, and what comes before a range
    is added up from one row a range.
    """
    spark, names = rows.sparkSession, list(sums)
    own = rows.withColumns({f"__{n}": c for n, c in sums.items()}) if sums else rows
    own = stored(own.repartitionByRange(partitions(spark), *by).withColumn("__range", F.spark_partition_id()))
    parts = own.groupBy("__range").agg(F.count(F.lit(1)).alias("n"), *[F.sum(f"__{n}").alias(f"t_{n}") for n in names])
    before, total = [], [0] * (1 + len(names))
    for r in sorted(parts.collect()):
        before.append((r[0], *total))
        total = [a + (b or 0) for a, b in zip(total, r[1:], strict=True)]
    kinds = [own.schema[f"__{n}"].dataType.simpleString() for n in names]
    kinds = ["double" if k in ("double", "float") else "bigint" for k in kinds]
    before = [(r[0], r[1], *[float(x) if k == "double" else x for x, k in zip(r[2:], kinds, strict=True)]) for r in before]
    schema = ", ".join(["__range int", "__first bigint", *[f"__b_{n} {k}" for n, k in zip(names, kinds, strict=True)]])
    inside = Window.partitionBy("__range").orderBy(*by)
    running = inside.rowsBetween(Window.unboundedPreceding, 0)
    x = own.join(F.broadcast(spark.createDataFrame(before, schema)), "__range")
    x = x.withColumns({"position": F.row_number().over(inside) - 1 + F.col("__first"), **{n: F.sum(f"__{n}").over(running) + F.col(f"__b_{n}") for n in names}})
    return x.drop("__range", "__first", *[f"__{n}" for n in names], *[f"__b_{n}" for n in names])


def evenly(ids: DataFrame, count: int) -> list[int]:
    """`count` of the distinct values of a one-column frame, evenly spaced in their order (all, where there are no more)."""
    name = ids.columns[0]
    x = stored(in_order(ids, [F.col(name)]))
    n = x.count()
    wanted = sorted({i * n // count for i in range(count)} if n > count else range(n))
    at = F.broadcast(ids.sparkSession.createDataFrame([(i,) for i in wanted], "position long"))
    return [r[0] for r in x.join(at, "position", "left_semi").select(name).orderBy(name).collect()]
