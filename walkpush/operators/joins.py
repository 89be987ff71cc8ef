"""Joins, sets, subqueries and graph helpers."""

from __future__ import annotations

from pyspark.sql import Window, functions as F

from walkpush.functions import guarded_ceil, seconds
from walkpush.graph import Graph
from walkpush.operators.registry import query
from walkpush.plans import oracle_graphs as og, oracle_methods as om
from walkpush.plans.components import components
from walkpush.session import stored, table

C = F.col
_PER_CUSTOMER = "select o_custkey, count(*)::bigint as n, round(sum(l_extendedprice), 2) as price from orders join lineitem on o_orderkey = l_orderkey group by o_custkey"


def _per_customer(spark, d, hint):
    orders, lines = table(spark, d, "orders").select("o_orderkey", "o_custkey"), table(spark, d, "lineitem").select("l_orderkey", "l_extendedprice")
    x = orders.join(lines.hint(hint), orders.o_orderkey == lines.l_orderkey)
    return x.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


@query(_PER_CUSTOMER)
def join_inner_hash(spark, d):
    return _per_customer(spark, d, "shuffle_hash")


@query(_PER_CUSTOMER)
def join_inner_merge(spark, d):
    return _per_customer(spark, d, "merge")


@query("select c_custkey, n_name, r_name from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def join_broadcast(spark, d):
    """Nations and regions are fixed lists of 25 and 5 rows."""
    c, n, r = (table(spark, d, x) for x in ("customer", "nation", "region"))
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("c_custkey", "n_name", "r_name")


def _order_counts(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


_COUNTS = "select c_custkey, coalesce(n, 0)::bigint as n from customer left join (select o_custkey, count(*) as n from orders group by o_custkey) on c_custkey = o_custkey"


@query(_COUNTS)
def join_left(spark, d):
    c, o = table(spark, d, "customer"), _order_counts(spark, d)
    return c.join(o, c.c_custkey == o.o_custkey, "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@query(_COUNTS)
def join_right(spark, d):
    c, o = table(spark, d, "customer"), _order_counts(spark, d)
    return o.join(c, c.c_custkey == o.o_custkey, "right").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@query("select coalesce(a.k, b.k)::int as k, coalesce(a.n, 0)::bigint as customers, coalesce(b.n, 0)::bigint as suppliers from (select c_nationkey as k, count(*) as n from customer where c_acctbal < 0 group by 1) a full join (select s_nationkey as k, count(*) as n from supplier group by 1) b on a.k = b.k")
def join_full(spark, d):
    a = table(spark, d, "customer").where("c_acctbal < 0").groupBy(C("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("customers"))
    b = table(spark, d, "supplier").groupBy(C("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("suppliers"))
    return a.join(b, "k", "full").select("k", F.coalesce("customers", F.lit(0)).alias("customers"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"))


@query("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 400000)")
def join_semi(spark, d):
    c, o = table(spark, d, "customer").select("c_custkey"), table(spark, d, "orders").where("o_totalprice > 400000").select("o_custkey")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi")


@query("select p_partkey from part where p_partkey not in (select l_partkey from lineitem join orders on o_orderkey = l_orderkey where o_custkey = 0)")
def join_anti(spark, d):
    bought = table(spark, d, "orders").where("o_custkey = 0").join(table(spark, d, "lineitem"), C("o_orderkey") == C("l_orderkey")).select("l_partkey")
    p = table(spark, d, "part").select("p_partkey")
    return p.join(bought, p.p_partkey == bought.l_partkey, "left_anti")


#: Customers of a part that meet those of another block in one group of the join.
BLOCK = 1000


def copurchases(pairs, least, block=BLOCK):
    """(a, b, shared): customers a < b and the parts that both have in pairs (c, p), where `least` or more.

    A part with more than `block` customers deals them to blocks by hash, and each pair of blocks is a join key of its
    own, so a pair of customers meets once for each part and no key has more than about block * block pairs.
    """
    hubs = pairs.groupBy("p").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks")).where("blocks > 1")
    x = pairs.join(hubs, "p", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    x = x.withColumn("own", F.pmod(F.xxhash64("c"), C("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), C("blocks") - 1)))
    a = x.select("p", C("c").alias("a"), C("own").alias("i"), C("other").alias("j"))
    b = x.select("p", C("c").alias("b"), C("other").alias("i"), C("own").alias("j"))
    return a.join(b, ["p", "i", "j"]).where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("shared")).where(C("shared") >= least)


@query("with cp as (select distinct o_custkey as c, l_partkey as p from orders join lineitem on o_orderkey = l_orderkey) select a.c as a, b.c as b, count(*)::bigint as shared from cp a join cp b on a.p = b.p and a.c < b.c group by a.c, b.c having count(*) >= 3")
def join_self_twohop(spark, d):
    """Pairs of customers that bought at least 3 parts in common."""
    o, x = table(spark, d, "orders").select("o_orderkey", C("o_custkey").alias("c")), table(spark, d, "lineitem").select("l_orderkey", C("l_partkey").alias("p"))
    return copurchases(o.join(x, C("o_orderkey") == C("l_orderkey")).select("c", "p").distinct(), 3)


@query(f"{om.base('handoff')}, {om.swept([0])}, {om.walked()} select v::bigint as v, count(*)::bigint as taken, count(distinct \"end\")::bigint as ends from st cross join gp join wk on wk.start = st.v and wk.walk_no < least(w, greatest(1, ceil(r * omega - 1e-9))) where st.i = 2 group by v")
def join_range_walks(spark, d):
    """An equality and a range: each residue after two sweeps with the first of its vertex's walks, as many as it asks for."""
    from walkpush.push import sweeps
    from walkpush.walks import index_of

    g = Graph.load(spark, d, "handoff")
    q = g.guarantee()
    index = index_of(g, q.alpha, q.walks_each)
    asked = sweeps(g, [0], q.alpha, 2).residue.select("v", "salt", F.least(F.lit(index.each), F.greatest(F.lit(1), guarded_ceil(C("r") * float(q.omega)))).alias("w"))
    met = asked.hint("shuffle_hash").join(index.walks, (C("v") == C("start")) & (C("salt") == C("start_salt")) & (C("walk_no") < C("w")))
    return met.groupBy("v").agg(F.count(F.lit(1)).alias("taken"), F.countDistinct("end").alias("ends"))


@query("select a.c_nationkey as nation, count(*)::bigint as pairs from customer a join customer b on a.c_nationkey = b.c_nationkey and a.c_custkey < b.c_custkey and abs(a.c_acctbal - b.c_acctbal) <= 1.0 group by a.c_nationkey")
def join_theta_band(spark, d):
    """Customers of a nation whose balances are within 1: bands of width 1 make it an equi-join of neighbouring bands."""
    c = table(spark, d, "customer").select("c_custkey", "c_nationkey", "c_acctbal", F.floor("c_acctbal").alias("band"))
    b = c.select(C("c_custkey").alias("k"), C("c_nationkey").alias("nation"), C("c_acctbal").alias("x"), F.explode(F.array(C("band") - 1, C("band"), C("band") + 1)).alias("near"))
    x = c.join(b, (c.c_nationkey == b.nation) & (c.band == b.near)).where((C("c_custkey") < C("k")) & (F.abs(C("c_acctbal") - C("x")) <= 1.0))
    return x.groupBy("nation").agg(F.count(F.lit(1)).alias("pairs"))


@query("select a.event_id as first, b.event_id as second from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts > a.ts and b.ts <= a.ts + interval 1 hour")
def join_interval_events(spark, d):
    """Click, then purchase within an hour, by user and hour: an interval as an equi-join of an hour and the next."""
    e = table(spark, d, "events").select("event_id", "ts", "user_id", "event_type", F.floor(seconds("ts") / 3600).alias("hour"))
    a = e.where("event_type = 'click'").select(C("event_id").alias("first"), C("ts").alias("t"), "user_id", F.explode(F.array(C("hour"), C("hour") + 1)).alias("hour"))
    b = e.where("event_type = 'purchase'").select(C("event_id").alias("second"), "ts", "user_id", "hour")
    return a.join(b, ["user_id", "hour"]).where("ts > t and ts <= t + interval 1 hour").select("first", "second")


@query("select a.event_id, max_by(b.event_id, (b.ts, b.event_id)) as view_id from events a left join events b on b.user_id = a.user_id and b.event_type = 'view' and (b.ts < a.ts or b.ts = a.ts and b.event_id < a.event_id) where a.event_type = 'purchase' group by a.event_id")
def join_asof_events(spark, d):
    """Each purchase with the user's latest view before it: the last view carried along each user's events."""
    e = table(spark, d, "events").select("event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    x = e.withColumn("view_id", F.last(F.when(C("event_type") == "view", C("event_id")), ignorenulls=True).over(w))
    return x.where("event_type = 'purchase'").select("event_id", "view_id")


@query("select o_custkey, o_orderkey, k::int as place from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as k from orders) where k <= 3")
def join_lateral_topn(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(C("o_totalprice").desc(), "o_orderkey")
    return table(spark, d, "orders").withColumn("place", F.row_number().over(w)).where("place <= 3").select("o_custkey", "o_orderkey", "place")


@query(f"select src::bigint as src, dst::bigint as dst from (select 2 * o_custkey as src, 2 * l_partkey + 1 as dst from orders join lineitem on o_orderkey = l_orderkey union select 2 * l_partkey + 1, 2 * o_custkey from orders join lineitem on o_orderkey = l_orderkey)")
def set_symmetrize(spark, d):
    return Graph.load(spark, d, "basket").edges.select("src", "dst")


def _parts_of(spark, d, c):
    o = table(spark, d, "orders").where(C("o_custkey") == c)
    return o.join(table(spark, d, "lineitem"), C("o_orderkey") == C("l_orderkey")).select(C("l_partkey").alias("p"))


_PARTS = "select l_partkey as p from orders join lineitem on o_orderkey = l_orderkey where o_custkey = {}"


@query(f"{_PARTS.format(0)} intersect {_PARTS.format(1)}")
def set_intersect_neighbors(spark, d):
    return _parts_of(spark, d, 0).intersect(_parts_of(spark, d, 1))


@query(f"select p_partkey as p from part except {_PARTS.format(0)}")
def set_except_unbought(spark, d):
    return table(spark, d, "part").select(C("p_partkey").alias("p")).subtract(_parts_of(spark, d, 0))


@query(f"select 'both' as side, p from ({_PARTS.format(0)} intersect all {_PARTS.format(1)}) union all select 'first', p from ({_PARTS.format(0)} except all {_PARTS.format(1)})")
def set_all_variants(spark, d):
    a, b = _parts_of(spark, d, 0), _parts_of(spark, d, 1)
    return a.intersectAll(b).select(F.lit("both").alias("side"), "p").union(a.exceptAll(b).select(F.lit("first"), "p"))


@query(f"with e as ({og.edges('props')}), g as (select src, count(*) as deg from e group by src) select src::bigint as v, deg::bigint as deg from g where deg > (select avg(deg) from g)")
def sub_scalar_avgdeg(spark, d):
    e = Graph.load(spark, d, "props").edges.groupBy(C("src").alias("v")).agg(F.count(F.lit(1)).alias("deg"))
    return e.crossJoin(F.broadcast(e.agg(F.avg("deg").alias("mean")))).where("deg > mean").select("v", "deg")


_RETURNED = "select 1 from orders join lineitem on o_orderkey = l_orderkey where o_custkey = c_custkey and l_returnflag = 'R'"


def _views(spark, d):
    for t in ("customer", "orders", "lineitem", "nation"):
        table(spark, d, t).createOrReplaceTempView(f"walkpush_{t}")


@query(f"select c_custkey from customer where exists ({_RETURNED})")
def sub_exists(spark, d):
    _views(spark, d)
    return spark.sql("select c_custkey from walkpush_customer where exists (select 1 from walkpush_orders join walkpush_lineitem on o_orderkey = l_orderkey where o_custkey = c_custkey and l_returnflag = 'R')")


@query(f"select c_custkey from customer where not exists ({_RETURNED})")
def sub_not_exists(spark, d):
    _views(spark, d)
    return spark.sql("select c_custkey from walkpush_customer where not exists (select 1 from walkpush_orders join walkpush_lineitem on o_orderkey = l_orderkey where o_custkey = c_custkey and l_returnflag = 'R')")


@query("select c_custkey from customer where c_nationkey in (select n_nationkey from nation where n_regionkey = 1)")
def sub_in(spark, d):
    _views(spark, d)
    return spark.sql("select c_custkey from walkpush_customer where c_nationkey in (select n_nationkey from walkpush_nation where n_regionkey = 1)")


_HOPS = "with recursive r(v, hop) as (select 0::bigint, 0 union select e.dst, hop + 1 from r join ({}) e on e.src = r.v where hop < 3) select v, min(hop)::int as hop from r group by v"


@query(_HOPS.format(og.PAIRS["geo"]))
def cte_recursive_reach(spark, d):
    Graph.load(spark, d, "geo").edges.select("src", "dst").createOrReplaceTempView("walkpush_geo")
    return spark.sql("with recursive r(v, hop) as (select 0L, 0 union all select e.dst, hop + 1 from r join walkpush_geo e on e.src = r.v where hop < 3) select v, min(hop) as hop from r group by v")


@query(f"select dst::bigint as src, src::bigint as dst from ({og.PAIRS['cust2supp']})")
def graph_reverse(spark, d):
    return Graph.load(spark, d, "cust2supp").edges.select(C("dst").alias("src"), C("src").alias("dst"))


@query(f"select src::bigint as src, dst::bigint as dst from ({og.PAIRS['handoff']}) where src % 3 = 0 and dst % 3 = 0")
def graph_subgraph(spark, d):
    g = Graph.load(spark, d, "handoff")
    kept = g.vertices.where("v % 3 = 0").select("v")
    e = g.edges.join(kept.select(C("v").alias("src")), "src", "left_semi")
    return e.join(kept.select(C("v").alias("dst")), "dst", "left_semi").select("src", "dst")


@query(f"with recursive r(v, hop) as (select unnest([0, 2, 4])::bigint, 0 union select e.dst, hop + 1 from r join ({og.PAIRS['props']}) e on e.src = r.v where hop < 3) select hop::int as hop, count(*)::bigint as n from (select v, min(hop) as hop from r group by v) group by hop")
def graph_khop(spark, d):
    e = Graph.load(spark, d, "props").edges.select("src", "dst")
    seen = spark.createDataFrame([(0,), (2,), (4,)], "v long").withColumn("hop", F.lit(0))
    front = seen
    for i in range(1, 4):
        front = stored(e.join(front.select(C("v").alias("src")), "src", "left_semi").select(C("dst").alias("v")).distinct().join(seen, "v", "left_anti").withColumn("hop", F.lit(i)))
        seen = seen.union(front)
    return seen.groupBy("hop").agg(F.count(F.lit(1)).alias("n"))


_REACH = "with recursive e as materialized ({}), r(v, w) as (select src, src from e union select r.v, e.dst from r join e on e.src = r.w) select v::bigint as node, min(w)::bigint as component from r group by v"


@query(_REACH.format(og.PAIRS["activity"]))
def graph_components(spark, d):
    e = Graph.load(spark, d, "activity").edges
    return components(e.select(C("src").alias("a"), C("dst").alias("b")), stored)


@query(f"with u as materialized (select distinct least(src, dst) as a, greatest(src, dst) as b from ({og.PAIRS['handoff']}) where src <> dst) select count(*)::bigint as triangles from u x join u y on x.b = y.a join u z on z.a = x.a and z.b = y.b")
def graph_triangles(spark, d):
    """Edges point from lower to higher degree, so no vertex starts more wedges than about the root of the edges."""
    g = Graph.load(spark, d, "handoff")
    u = stored(g.edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct())
    deg = u.select(C("a").alias("v")).union(u.select("b")).groupBy("v").agg(F.count(F.lit(1)).alias("k"))
    a, b = deg.select(C("v").alias("a"), C("k").alias("ka")), deg.select(C("v").alias("b"), C("k").alias("kb"))
    first = F.struct("ka", "a") < F.struct("kb", "b")
    o = stored(u.join(a, "a").join(b, "b").select(F.when(first, C("a")).otherwise(C("b")).alias("x"), F.when(first, C("b")).otherwise(C("a")).alias("y")))
    wedges = o.join(o.select("x", C("y").alias("z")), "x").where("y <> z")
    closed = wedges.join(o.select(C("x").alias("y"), C("y").alias("z")), ["y", "z"], "left_semi")
    return closed.agg(F.count(F.lit(1)).alias("triangles"))
