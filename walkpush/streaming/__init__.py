"""Structured Streaming around the methods: windows, state, joins and queries that arrive. Results equal the batch SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F

from walkpush.graph import Graph
from walkpush.session import in_order, settings, shared, stored, table

C = F.col
QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def events(spark, d: str) -> DataFrame:
    """The events table as a stream of files."""
    static = table(spark, d, "events")
    stream = spark.readStream.schema(static.schema).parquet(_folder(spark, d))
    return _utc(stream)


def _utc(stream: DataFrame) -> DataFrame:
    """ts as a timestamp, read as UTC."""
    return stream.withColumn("ts", F.timestamp_micros(F.timestamp_diff("MICROSECOND", F.expr("timestamp_ntz'1970-01-01 00:00:00'"), C("ts"))))


def _folder(spark, d: str) -> str:
    """A folder that holds the events in order of time, a few files."""
    from walkpush.session import once

    def make():
        path = f"{shared(spark)}/events_{uuid.uuid4().hex}"
        table(spark, d, "events").repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(path)
        return path

    return once(spark, ("events", d), make)


#: Keeps state on executors' disks, so that all that a complete stream remembers need not fit in memory.
_ON_DISK = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything the stream gives for what is there now, as a stored frame; its rows never come to the driver.

    Of a complete stream a batch gives the whole result: the last one counts. Of an update stream all batches do.
    """
    spark, path = stream.sparkSession, f"{shared(stream.sparkSession)}/stream_{uuid.uuid4().hex}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", path + "_state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    written: set[int] = set()

    def write(rows: DataFrame, number: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/batch={number}")
        written.add(number)

    with settings(spark, spark__sql__streaming__stateStore__providerClass=_ON_DISK):
        q = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", path + "_state").trigger(availableNow=True).start()
        q.awaitTermination()
    if not written:
        return spark.createDataFrame([], stream.schema)
    batches = [max(written)] if mode == "complete" else sorted(written)
    return spark.read.schema(stream.schema).parquet(*[f"{path}/batch={k}" for k in batches])


@query("select epoch_ms(date_trunc('day', ts)) // 1000 as day, event_type, count(*)::bigint as n from events group by 1, 2")
def stream_tumbling(spark, d):
    x = events(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(x, "complete").select(F.unix_seconds("window.start").alias("day"), "event_type", "n")


@query("select epoch_ms(date_trunc('day', ts) - interval (k) day) // 1000 as day, count(*)::bigint as n from events, range(2) r(k) group by 1")
def stream_sliding(spark, d):
    x = events(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drained(x, "complete").select(F.unix_seconds("window.start").alias("day"), "n")


@query("select user_id, epoch_us(min(ts)) // 1000000 as start, count(*)::bigint as n from (select user_id, ts, sum(new) over (partition by user_id order by ts, event_id) as s from (select *, (coalesce(ts - lag(ts) over (partition by user_id order by ts, event_id) >= interval 6 hour, true))::int as new from events)) group by user_id, s")
def stream_session(spark, d):
    x = events(spark, d).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return drained(x, "complete").select("user_id", F.unix_seconds("session_window.start").alias("start"), "n")


@query("select distinct event_id, user_id from events")
def stream_dedup(spark, d):
    x = events(spark, d).withWatermark("ts", "1 hour").select("event_id", "user_id", "ts")
    return drained(x.union(x).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"))


@query("select a.event_id as first, b.event_id as second from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")
def stream_interval_join(spark, d):
    a = events(spark, d).where("event_type = 'click'").select(C("event_id").alias("first"), C("user_id").alias("u"), C("ts").alias("t")).withWatermark("t", "1 hour")
    b = events(spark, d).where("event_type = 'purchase'").select(C("event_id").alias("second"), "user_id", "ts").withWatermark("ts", "1 hour")
    x = a.join(b, F.expr("u = user_id and ts > t and ts <= t + interval 1 hour"))
    return drained(x.select("first", "second"))


@query("select e.event_id, count(distinct x.event_type)::bigint as kinds from events e join events x on e.user_id = x.user_id group by e.event_id")
def stream_static_join(spark, d):
    deg = Graph.load(spark, d, "activity").vertices.where("v % 2 = 0").select((C("v") / 2).cast("long").alias("u"), C("out_deg").cast("long").alias("kinds"))
    x = events(spark, d).join(F.broadcast(deg), C("user_id") == C("u"))
    return drained(x.select("event_id", "kinds"))


@query("select user_id, event_type as kind, nxt as next_kind, count(*)::bigint as n from (select user_id, event_type, lead(event_type) over (partition by user_id order by ts, event_id) as nxt from events) where nxt is not null group by all")
def stream_handoff_state(spark, d):
    """Each user's last kind of event kept as state; a batch's transitions are counted and emitted."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def moves(key, frames, state):
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        kinds = ([state.get[0]] if state.exists else []) + rows["event_type"].tolist()
        state.update((kinds[-1],))
        pairs = pd.Series(list(zip(kinds[:-1], kinds[1:], strict=True))).value_counts()
        yield pd.DataFrame([(key[0], a, b, int(n)) for (a, b), n in pairs.items()], columns=["user_id", "kind", "next_kind", "n"])

    x = events(spark, d).groupBy("user_id").applyInPandasWithState(moves, "user_id long, kind string, next_kind string, n long", "kind string", "append", GroupStateTimeout.NoTimeout)
    return drained(x).groupBy("user_id", "kind", "next_kind").agg(F.sum("n").alias("n"))


_MIDDLE = "(select date_trunc('day', min(ts) + (max(ts) - min(ts)) / 2) from events)"


def _late_folder(spark, d: str) -> str:
    """Files in the order in which they arrive: the later half of the days, the very last event, then the earlier half."""
    path, e = f"{shared(spark)}/late_{uuid.uuid4().hex}", table(spark, d, "events")
    us = lambda c: F.timestamp_diff("MICROSECOND", F.expr("timestamp_ntz'1970-01-01 00:00:00'"), c)
    low, high = e.agg(F.min(us(C("ts"))), F.max(us(C("ts")))).first()
    last = e.where(us(C("ts")) == high).agg(F.max("event_id")).first()[0]
    middle = us(F.date_trunc("DAY", F.timestamp_micros(F.lit((low + high) // 2))).cast("timestamp_ntz"))
    for part in (e.where((us(C("ts")) >= middle) & (C("event_id") != last)), e.where(C("event_id") == last), e.where(us(C("ts")) < middle)):
        part.coalesce(1).write.mode("append").parquet(path)
    return path


@query(f"select epoch_ms(date_trunc('day', ts)) // 1000 as day, count(*)::bigint as n from events where ts >= {_MIDDLE} group by 1, date_trunc('day', ts) having date_trunc('day', ts) + interval 1 day <= (select max(ts) from events) - interval 1 day")
def stream_late(spark, d):
    """Events out of order under a watermark of a day, append mode: those of the earlier half come last and are dropped,
    and a day is emitted once it lies a day behind."""
    stream = spark.readStream.schema(table(spark, d, "events").schema).option("maxFilesPerTrigger", 1).parquet(_late_folder(spark, d))
    x = _utc(stream).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return drained(x.select(F.unix_seconds("window.start").alias("day"), "n"))


_DAILY = "select '{0}' as mode, epoch_ms(date_trunc('day', ts)) // 1000 as day, count(*)::bigint as n from events group by 2, date_trunc('day', ts)"


@query(" union all ".join([_DAILY.format("append") + " having date_trunc('day', ts) + interval 1 day <= (select max(ts) from events) - interval 1 hour", _DAILY.format("update"), _DAILY.format("complete")]))
def stream_modes(spark, d):
    """The tumbling count in each output mode: append leaves out what the watermark has not passed."""
    out = None
    for mode in ("append", "update", "complete"):
        x = events(spark, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
        one = drained(x.select(F.unix_seconds("window.start").alias("day"), "n"), mode).groupBy("day").agg(F.max("n").alias("n")).select(F.lit(mode).alias("mode"), "day", "n")
        out = one if out is None else out.union(one)
    return out


#: Sources that are served at once; a larger micro-batch is served in several parts.
MOST_AT_ONCE = 50


@query()
def stream_ppr_queries(spark, d):
    """Every user that arrives on the stream becomes a single-source query; a micro-batch is a batch, gamma its size.

    A user is answered when it first arrives; who has arrived is kept in files. A user no event of another follows or
    precedes has no vertex: its walks stay where they are. The driver holds one chunk of MOST_AT_ONCE ids at a time,
    or none where the graph is one block: then chunks are answered within tasks.
    """
    from walkpush.single_source import batch, batches_inside

    g, folder = Graph.load(spark, d, "handoff"), f"{shared(spark)}/served_{uuid.uuid4().hex}"
    answers, arrived, schema = f"{folder}/answers", f"{folder}/arrived", "s long, v long, ppr double"
    spark.createDataFrame([], "user_id long").write.parquet(arrived)
    spark.createDataFrame([], schema).write.parquet(answers)

    def serve(rows: DataFrame, number: int) -> None:
        before = spark.read.schema("user_id long").parquet(arrived)
        new = rows.select("user_id").distinct().join(before, "user_id", "left_anti")
        new = stored(in_order(new, [C("user_id")]).join(g.vertices.select("v"), C("user_id") == C("v"), "left"))
        new.where("v is null").select(C("user_id").alias("s"), C("user_id").alias("v"), F.lit(1.0).alias("ppr")).write.mode("append").parquet(answers)
        known = new.where("v is not null").select(F.floor(C("position") / MOST_AT_ONCE).alias("batch_no"), C("user_id").alias("s"))
        inside = batches_inside(g, known, MOST_AT_ONCE)
        if inside is not None:
            inside.write.mode("append").parquet(answers)
        for i in range(0, new.count() if inside is None else 0, MOST_AT_ONCE):
            part = [r[0] for r in new.where((C("position") >= i) & (C("position") < i + MOST_AT_ONCE) & C("v").isNotNull()).select("user_id").collect()]
            if part:
                batch(g, part, g.guarantee(gamma=len(part)))[0].write.mode("append").parquet(answers)
        new.select("user_id").write.mode("append").parquet(arrived)

    events(spark, d).writeStream.foreachBatch(serve).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(answers).select("s", "v", F.round("ppr", 9).alias("ppr"))
