"""Windows, sorts and limits."""

from __future__ import annotations

from pyspark.sql import Window, functions as F

from walkpush.functions import seconds
from walkpush.graph import Graph
from walkpush.operators.registry import query
from walkpush.plans import oracle_graphs as og, oracle_methods as om
from walkpush.session import in_order, stored, table
from walkpush.single_source import single_source

C = F.col


@query(og.edges("props"))
def win_edge_rank(spark, d):
    return Graph.load(spark, d, "props").edges.select("src", "dst", "rank", "deg")


@query("select s_suppkey, rank() over w::int as r, dense_rank() over w::int as dr from supplier window w as (partition by s_nationkey order by s_acctbal desc)".replace("rank() over w::int as r, dense_rank() over w::int as dr", "(rank() over w)::int as r, (dense_rank() over w)::int as dr"))
def win_rank_dense(spark, d):
    w = Window.partitionBy("s_nationkey").orderBy(C("s_acctbal").desc())
    return table(spark, d, "supplier").select("s_suppkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@query("select c_custkey, (ntile(5) over (order by c_custkey))::int as batch from customer")
def win_ntile_batches(spark, d):
    """All customers in five batches: places are counted in ranges of ids."""
    rows = stored(in_order(table(spark, d, "customer").select("c_custkey"), [C("c_custkey")]))
    n = rows.count()
    more, least = n % 5, n // 5  # the first n % 5 batches have a row more
    at, long_ = C("position"), n % 5 * (n // 5 + 1)
    batch = F.when(at < long_, F.floor(at / (least + 1))).otherwise(more + F.floor((at - long_) / max(1, least)))
    return rows.select("c_custkey", (batch + 1).cast("int").alias("batch"))


@query("select event_id, lead(event_id) over (partition by user_id order by ts, event_id) as next_id from events")
def win_lead_handoff(spark, d):
    return table(spark, d, "events").select("event_id", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("next_id"))


@query("select event_id, (epoch_us(ts) // 1000000 - lag(epoch_us(ts) // 1000000) over (partition by user_id order by ts, event_id))::bigint as gap from events")
def win_lag_gap(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", (seconds("ts") - F.lag(seconds("ts")).over(w)).alias("gap"))


@query(om.single_source("basket", [0], last="select (row_number() over (order by round(ppr, 9) desc, v))::int as rank, v::bigint as v, (sum(round(ppr * 1e9)::bigint) over (order by round(ppr, 9) desc, v rows unbounded preceding))::bigint as mass from ans"))
def win_cum_mass(spark, d):
    """The mass of an answer (in billionths) that its largest values hold, by rank, counted in ranges of values."""
    x = single_source(Graph.load(spark, d, "basket"), [0]).select("v", F.round("ppr", 9).alias("ppr"))
    x = in_order(x, [C("ppr").desc(), C("v")], mass=F.round(C("ppr") * 1e9).cast("long"))
    return x.select((C("position") + 1).cast("int").alias("rank"), "v", "mass")


@query("select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows 6 preceding), 6) as mean from events")
def win_moving_avg(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-6, 0)
    return table(spark, d, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("mean"))


@query("select event_id, (count(*) over (partition by user_id order by epoch_us(ts) // 1000000 range 1800 preceding))::bigint as n from events")
def win_range_activity(spark, d):
    w = Window.partitionBy("user_id").orderBy(seconds("ts")).rangeBetween(-1800, 0)
    return table(spark, d, "events").select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query("select distinct o_custkey, first_value(o_totalprice) over w as first_price, last_value(o_totalprice) over w as last_price from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following)")
def win_first_last(spark, d):
    """One row a customer, so an aggregate by time takes the place of the window."""
    at = F.struct("o_orderdate", "o_orderkey")
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.min_by("o_totalprice", at).alias("first_price"), F.max_by("o_totalprice", at).alias("last_price"))


@query("select s_suppkey, round(percent_rank() over w, 9) as pr, round(cume_dist() over w, 9) as cd from supplier window w as (partition by s_nationkey order by s_acctbal)")
def win_cume_dist(spark, d):
    w = Window.partitionBy("s_nationkey").orderBy("s_acctbal")
    return table(spark, d, "supplier").select("s_suppkey", F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")
def topk_global(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(C("o_totalprice").desc(), "o_orderkey").limit(20)


@query("select o_custkey, o_orderkey from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as k from orders) where k <= 2")
def topk_per_source(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(C("o_totalprice").desc(), "o_orderkey")
    return table(spark, d, "orders").withColumn("k", F.row_number().over(w)).where("k <= 2").select("o_custkey", "o_orderkey")


@query(f"select src::bigint as v, count(*)::int as deg from ({og.PAIRS['props']}) group by src order by 2 desc, 1 limit 50")
def sort_degree(spark, d):
    return Graph.load(spark, d, "props").vertices.select("v", C("out_deg").alias("deg")).orderBy(C("deg").desc(), "v").limit(50)


@query("select c_custkey from customer order by c_acctbal desc, c_custkey limit 10 offset 5")
def limit_offset(spark, d):
    return table(spark, d, "customer").orderBy(C("c_acctbal").desc(), "c_custkey").offset(5).limit(10).select("c_custkey")
