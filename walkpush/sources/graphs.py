"""Graphs over the given tables: each builder gives distinct pairs (src, dst), directed."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from walkpush.session import in_order, partitions, stored, table

C = F.col


def both_ways(pairs: DataFrame) -> DataFrame:
    """Each undirected edge as two directed ones, repeats removed."""
    return pairs.select("src", "dst").union(pairs.select(C("dst").alias("src"), C("src").alias("dst"))).distinct()


def numbered(values: DataFrame, name: str) -> DataFrame:
    """(value, number): distinct values in order, from 1, counted in ranges of values."""
    distinct = values.select(C(name).alias("value")).distinct()
    return in_order(distinct, [C("value")]).select("value", (C("position") + 1).alias("number"))


def _sales(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return orders.join(lines, orders.o_orderkey == lines.l_orderkey)


def basket(spark: SparkSession, d: str) -> DataFrame:
    """Customers and the parts they bought, undirected: 2 key for customers, 2 key + 1 for parts."""
    return both_ways(_sales(spark, d).select((2 * C("o_custkey")).alias("src"), (2 * C("l_partkey") + 1).alias("dst")))


def supplychain(spark: SparkSession, d: str) -> DataFrame:
    """Customer to supplier to part to customer: 3 key + 0, 1, 2."""
    s = _sales(spark, d)
    hops = ((C("o_custkey") * 3, C("l_suppkey") * 3 + 1), (C("l_suppkey") * 3 + 1, C("l_partkey") * 3 + 2), (C("l_partkey") * 3 + 2, C("o_custkey") * 3))
    pairs = F.explode(F.array(*[F.struct(a.alias("src"), b.alias("dst")) for a, b in hops])).alias("e")
    return s.select(pairs).select("e.*").distinct()


def handoff(spark: SparkSession, d: str) -> DataFrame:
    """From each event's user to the next event's where that is another, in the order (ts, event_id).

    Events are dealt to ranges of that order. A range is passed once, as arrays: it gives its own pairs, without repeats inside
    a batch, and a row (range, first user, last user); pairs from one range to the next come from these on the driver.
    """
    import numpy as np
    import pyarrow as pa
    from pyspark import TaskContext

    def passed(batches):
        head, last, none = None, None, pa.nulls(1, pa.int64())
        for b in batches:
            if not b.num_rows:
                continue
            users = b.column(0).cast(pa.int64())
            src, dst = pa.concat_arrays([none if last is None else last, users.slice(0, len(users) - 1)]), users
            head, last = users.slice(0, 1) if head is None else head, users.slice(len(users) - 1)
            whole = pa.table({"src": src, "dst": dst}).drop_null()
            a, z = (whole.column(i).to_numpy() for i in (0, 1))
            other = a != z
            pairs = pa.table({"src": a[other], "dst": z[other]}).group_by(["src", "dst"]).aggregate([])
            for x in pairs.combine_chunks().to_batches():
                yield pa.RecordBatch.from_arrays([*(x.column(c) for c in ("src", "dst")), pa.nulls(x.num_rows, pa.int32())], names=["src", "dst", "range"])
        if head is not None:
            yield pa.RecordBatch.from_arrays([head, last, pa.array(np.array([TaskContext.get().partitionId()], np.int32))], names=["src", "dst", "range"])

    e = table(spark, d, "events").select("ts", "event_id", "user_id").repartitionByRange(partitions(spark), "ts", "event_id")
    rows = stored(e.sortWithinPartitions("ts", "event_id").select("user_id").mapInArrow(passed, "src long, dst long, range int"))
    ends = [r[1:] for r in sorted((r["range"], r["src"], r["dst"]) for r in rows.where("range is not null").collect())]
    between = pa.table({"src": pa.array([x[1] for x in ends[:-1]], pa.int64()), "dst": pa.array([x[0] for x in ends[1:]], pa.int64())})
    pairs = rows.where("range is null").select("src", "dst").union(spark.createDataFrame(between))
    return pairs.where("src <> dst").distinct()


def activity(spark: SparkSession, d: str) -> DataFrame:
    """Users and event types, undirected: 2 key, 2 number + 1."""
    e = table(spark, d, "events").select("user_id", "event_type").distinct()
    kinds = F.broadcast(numbered(e, "event_type"))
    return both_ways(e.join(kinds, e.event_type == kinds.value).select((2 * C("user_id")).alias("src"), (2 * C("number") + 1).alias("dst")))


def props(spark: SparkSession, d: str) -> DataFrame:
    """Users and the k of their events' properties, undirected: 2 key, 2 k + 1."""
    e = table(spark, d, "events").select(C("user_id"), F.get_json_object("props", "$.k").cast("long").alias("k")).where("k is not null").distinct()
    return both_ways(e.select((2 * C("user_id")).alias("src"), (2 * C("k") + 1).alias("dst")))


def geo(spark: SparkSession, d: str) -> DataFrame:
    """Customers and suppliers with nations, nations with regions, undirected: 4 key + 0, 1, 2, 3."""
    customers = table(spark, d, "customer").select((4 * C("c_custkey")).alias("src"), (4 * C("c_nationkey").cast("long") + 2).alias("dst"))
    suppliers = table(spark, d, "supplier").select((4 * C("s_suppkey") + 1).alias("src"), (4 * C("s_nationkey").cast("long") + 2).alias("dst"))
    nations = table(spark, d, "nation").select((4 * C("n_nationkey").cast("long") + 2).alias("src"), (4 * C("n_regionkey").cast("long") + 3).alias("dst"))
    return both_ways(customers.union(suppliers).union(nations))


def docsrc(spark: SparkSession, d: str) -> DataFrame:
    """Documents with their source and language, undirected: 3 key, 3 number + 1, 3 number + 2."""
    docs = table(spark, d, "documents").select("doc_id", "source", "lang")
    pairs = []
    for column, kind in (("source", 1), ("lang", 2)):
        names = F.broadcast(numbered(docs, column))
        pairs.append(docs.join(names, docs[column] == names.value).select((3 * C("doc_id")).alias("src"), (3 * C("number") + kind).alias("dst")))
    return both_ways(pairs[0].union(pairs[1]))


def cust2supp(spark: SparkSession, d: str) -> DataFrame:
    """Customers to the suppliers they bought from, directed; suppliers have no edges out: 2 key, 2 key + 1."""
    return _sales(spark, d).select((2 * C("o_custkey")).alias("src"), (2 * C("l_suppkey") + 1).alias("dst")).distinct()


def weblinks(spark: SparkSession, d: str) -> DataFrame:
    """Pages to the targets of their links, directed: 2 page_id, 2 number + 1."""
    links = table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("target")).distinct()
    names = numbered(links, "target")
    return links.join(names, links.target == names.value).select((2 * C("page_id")).alias("src"), (2 * C("number") + 1).alias("dst"))


def convturn(spark: SparkSession, d: str) -> DataFrame:
    """From each conversation turn's kind (role and number) to the next one's, directed."""
    turns = table(spark, d, "conversations").select("conv_id", "turn", F.concat_ws(":", "role", C("turn").cast("string")).alias("kind"))
    follow = turns.withColumn("next", F.lead("kind").over(Window.partitionBy("conv_id").orderBy("turn"))).where("next is not null").select("kind", "next").distinct()
    names = F.broadcast(numbered(turns, "kind"))
    a, b = names.alias("a"), names.alias("b")
    return follow.join(a, C("kind") == C("a.value")).join(b, C("next") == C("b.value")).select(C("a.number").alias("src"), C("b.number").alias("dst"))


def knn(spark: SparkSession, d: str, k: int = 10) -> DataFrame:
    """Each vector's k nearest by cosine (6 digits, ties by id): all vectors are queries."""
    return nearest(table(spark, d, "embeddings").select("vec_id", "embedding"), k).select(C("vec_id").alias("src"), C("other").alias("dst"))


#: Query vectors that travel in one broadcast, and those that are compared with a batch at a time.
MOST_QUERIES, QUERIES_AT_ONCE = 50_000, 1024


def nearest(vectors: DataFrame, k: int, most: int = MOST_QUERIES) -> DataFrame:
    """(vec_id, other, similarity, place): exact, every vector against all.

    Queries travel in blocks of at most `most` vectors, a broadcast of bounded size each; a task keeps the k best of
    each query over all its vectors and sends them once, so rows sent are queries times k times tasks. A vector of
    length zero or without numbers has no cosine and no neighbours.
    """
    import numpy as np
    import pyarrow as pa

    spark = vectors.sparkSession
    vectors = vectors.select("vec_id", C("embedding").cast("array<double>").alias("embedding")).where("embedding is not null and exists(embedding, x -> x <> 0)")
    blocks = max(1, -(-vectors.count() // most))
    found = None
    for block in range(blocks):
        own = vectors if blocks == 1 else vectors.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == block)
        rows = sorted((r["vec_id"], r["embedding"]) for r in own.collect())
        if not rows:
            continue
        queries = spark.sparkContext.broadcast((np.array([i for i, _ in rows], np.int64), np.array([v for _, v in rows], np.float64)))

        def partial(batches, queries=queries):
            ids, q = queries.value
            size = np.sqrt((q * q).sum(axis=1))
            best = np.full((len(ids), k), -2.0)
            names = np.full((len(ids), k), np.iinfo(np.int64).max)
            for b in batches:
                if not b.num_rows:
                    continue
                other = b.column(0).to_numpy()
                v = np.array(b.column(1).to_pylist(), np.float64)
                length = np.sqrt((v * v).sum(axis=1))
                for i in range(0, len(ids), QUERIES_AT_ONCE):
                    part = slice(i, i + QUERIES_AT_ONCE)
                    sim = (q[part] @ v.T) / (size[part, None] * length[None, :])
                    sim = np.round(np.where(ids[part, None] == other[None, :], -2, sim), 6)
                    sims = np.concatenate([best[part], sim], axis=1)
                    all_ = np.concatenate([names[part], np.broadcast_to(other, sim.shape)], axis=1)
                    top = np.lexsort((all_, -sims))[:, :k]
                    best[part], names[part] = np.take_along_axis(sims, top, 1), np.take_along_axis(all_, top, 1)
            at, place = np.nonzero(best > -2)
            for i in range(0, len(at), 10_000):
                a, c = at[i : i + 10_000], place[i : i + 10_000]
                yield pa.RecordBatch.from_arrays([pa.array(ids[a]), pa.array(names[a, c]), pa.array(best[a, c])], names=["vec_id", "other", "similarity"])

        part = vectors.mapInArrow(partial, "vec_id long, other long, similarity double")
        found = part if found is None else found.union(part)
    if found is None:
        found = vectors.select("vec_id", C("vec_id").alias("other"), F.lit(0.0).alias("similarity")).limit(0)
    place = F.row_number().over(Window.partitionBy("vec_id").orderBy(C("similarity").desc(), "other"))
    return found.withColumn("place", place).where(C("place") <= k)


def two_cycle(spark: SparkSession, n: int) -> DataFrame:
    """1 and 2 point at each other, all others at 2."""
    return two_cycle_on(spark.range(1, n + 1), 1, 2)


def two_cycle_on(ids: DataFrame, a: int, b: int) -> DataFrame:
    """The same on given ids (one column, id): a and b point at each other, all others at b."""
    return ids.select(C("id").alias("src"), F.when(C("id") == b, F.lit(a)).otherwise(F.lit(b)).cast("long").alias("dst"))


def pendant(spark: SparkSession, n: int) -> DataFrame:
    """A complete undirected graph on 1, 3 ... n, and 2 hanging on 1."""
    ids = spark.range(1, n + 1).where("id <> 2")
    others = F.explode(F.sequence(F.lit(1).cast("long"), F.lit(n).cast("long"))).alias("dst")
    return both_ways(ids.select(C("id").alias("src"), others).where("src < dst and dst <> 2").union(spark.sql("select 1L, 2L")))


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (basket, supplychain, handoff, activity, props, geo, docsrc, cust2supp, weblinks, convturn, knn)}
