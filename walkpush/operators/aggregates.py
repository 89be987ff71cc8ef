"""Aggregations."""

from __future__ import annotations

from pyspark.sql import functions as F

from walkpush.graph import Graph
from walkpush.operators.registry import query
from walkpush.plans import oracle_graphs as og
from walkpush.session import table

C = F.col


def _n(name="n"):
    return F.count(F.lit(1)).alias(name)


@query(f"with e as ({og.edges('supplychain')}) select v::bigint as v, sum(o)::int as out_deg, sum(i)::int as in_deg from (select src as v, 1 as o, 0 as i from e union all select dst, 0, 1 from e) group by v")
def agg_degree(spark, d):
    return Graph.load(spark, d, "supplychain").vertices.select("v", "out_deg", "in_deg")


@query("select c_nationkey, max(c_name) as last_name from customer group by c_nationkey")
def agg_string_max_sort(spark, d):
    return table(spark, d, "customer").groupBy("c_nationkey").agg(F.max("c_name").alias("last_name"))


_SALES = "orders join lineitem on o_orderkey = l_orderkey"


def _sales(spark, d):
    o, x = table(spark, d, "orders").select("o_orderkey", "o_custkey"), table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return o.join(x, o.o_orderkey == x.l_orderkey)


@query(f"select o_custkey, count(distinct l_partkey)::bigint as parts from {_SALES} group by o_custkey")
def agg_distinct_neighbors(spark, d):
    return _sales(spark, d).groupBy("o_custkey").agg(F.countDistinct("l_partkey").alias("parts"))


@query(f"select o_custkey, count(distinct l_partkey)::bigint as parts, count(distinct l_suppkey)::bigint as suppliers from {_SALES} group by o_custkey")
def agg_multi_distinct(spark, d):
    return _sales(spark, d).groupBy("o_custkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query()
def agg_approx_distinct(spark, d):
    x = table(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("sketch"), F.countDistinct("l_partkey").alias("exact"))
    return x.select("sketch", "exact", (F.abs(C("sketch") - C("exact")) / C("exact")).alias("error"))


@query("select r_name, n_name, count(*)::bigint as n, round(sum(o_totalprice), 2) as price from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")
def agg_rollup_geo(spark, d):
    o, c, n, r = (table(spark, d, x) for x in ("orders", "customer", "nation", "region"))
    x = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), C("c_nationkey") == n.n_nationkey).join(F.broadcast(r), C("n_regionkey") == r.r_regionkey)
    return x.rollup("r_name", "n_name").agg(_n(), F.round(F.sum("o_totalprice"), 2).alias("price"))


@query("select l_returnflag, l_linestatus, count(*)::bigint as n from lineitem group by cube (l_returnflag, l_linestatus)")
def agg_cube_returns(spark, d):
    return table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(_n())


@query("select lang, source, grouping_id(lang, source)::bigint as level, count(*)::bigint as n from documents group by grouping sets ((lang), (source), ())")
def agg_grouping_sets(spark, d):
    table(spark, d, "documents").select("lang", "source").createOrReplaceTempView("walkpush_documents")
    return spark.sql("select lang, source, grouping_id() as level, count(*) as n from walkpush_documents group by grouping sets ((lang), (source), ())")


@query("select user_id, count(*) filter (where event_type = 'click')::bigint as click, count(*) filter (where event_type = 'view')::bigint as view, count(*) filter (where event_type = 'purchase')::bigint as purchase from events group by user_id")
def agg_pivot_event(spark, d):
    x = table(spark, d, "events").groupBy("user_id").pivot("event_type", ["click", "view", "purchase"]).agg(F.count(F.lit(1)))
    return x.select("user_id", *[F.coalesce(k, F.lit(0)).alias(k) for k in ("click", "view", "purchase")])


@query(f"with e as ({og.edges('props')}), g as (select src, count(*) as n from e group by src) select src::bigint as v, n::bigint as n from g where n > (select count(*) from e) / (select count(*) from g)")
def agg_having(spark, d):
    g = Graph.load(spark, d, "props")
    return g.edges.groupBy(C("src").alias("v")).agg(_n()).where(C("n") > g.m / g.n)


@query(f"select o_custkey, arg_min(l_partkey, (-n, l_partkey)) as part, max(n)::bigint as n from (select o_custkey, l_partkey, count(*) as n from {_SALES} group by o_custkey, l_partkey) group by o_custkey")
def agg_maxby_topneighbor(spark, d):
    x = _sales(spark, d).groupBy("o_custkey", "l_partkey").agg(_n())
    return x.groupBy("o_custkey").agg(F.max_by("l_partkey", F.struct("n", -C("l_partkey"))).alias("part"), F.max("n").alias("n"))


_DEG = f"(select src, count(*) as n from ({og.PAIRS['docsrc']}) group by src)"


@query(f"select quantile_cont(n, 0.5) as p50, quantile_cont(n, 0.9) as p90, quantile_cont(n, 0.99) as p99 from {_DEG}")
def agg_degree_percentile(spark, d):
    x = Graph.load(spark, d, "docsrc").vertices
    return x.agg(*[F.percentile("out_deg", F.lit(p)).alias(f"p{round(100 * p)}") for p in (0.5, 0.9, 0.99)])


@query(f"select floor(log2(n))::int as bin, count(*)::bigint as n from {_DEG} g(src, n) group by 1")
def agg_degree_histogram(spark, d):
    return Graph.load(spark, d, "docsrc").vertices.groupBy(F.floor(F.log2("out_deg")).cast("int").alias("bin")).agg(_n())


@query("select o_orderpriority, count(*) filter (where o_totalprice > 200000)::bigint as large, count(*) filter (where o_orderstatus = 'F')::bigint as done from orders group by o_orderpriority")
def agg_filter_clause(spark, d):
    return table(spark, d, "orders").groupBy("o_orderpriority").agg(F.count_if(C("o_totalprice") > 200000).alias("large"), F.count_if(C("o_orderstatus") == "F").alias("done"))


@query("select l_returnflag, round(var_samp(l_quantity), 6) as var, round(stddev_samp(l_quantity), 6) as std, round(corr(l_quantity, l_extendedprice), 6) as corr from lineitem group by l_returnflag")
def agg_stats(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.var_samp("l_quantity"), 6).alias("var"), F.round(F.stddev_samp("l_quantity"), 6).alias("std"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"))
