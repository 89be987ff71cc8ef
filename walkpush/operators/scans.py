"""Scans, sources, sinks, projections, filters and scalar functions."""

from __future__ import annotations

from pyspark.sql import functions as F, types as T

from walkpush.functions import rounded, uniform
from walkpush.graph import Graph
from walkpush.operators.registry import query
from walkpush.plans import oracle_graphs as og, oracle_methods as om
from walkpush.session import shared, table
from walkpush.sources.graphs import two_cycle_on

C = F.col
_INDEX = f"{om.base('handoff')}, {om.walked()} select * from wk"


@query("select o_orderkey, o_custkey from orders where o_orderdate >= timestamp '2000-01-01'")
def scan_orders_pruned(spark, d):
    return table(spark, d, "orders").where("o_orderdate >= timestamp'2000-01-01'").select("o_orderkey", "o_custkey")


@query("select count(*)::bigint as n, sum(l_orderkey)::bigint as keys, round(sum(l_quantity), 6) as quantity, round(sum(l_extendedprice), 2) as price from lineitem")
def scan_columns_lineitem(spark, d):
    x = table(spark, d, "lineitem").select("l_orderkey", "l_quantity", "l_extendedprice")
    return x.agg(F.count(F.lit(1)).alias("n"), F.sum("l_orderkey").alias("keys"), F.round(F.sum("l_quantity"), 6).alias("quantity"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


@query(f"select src::bigint as src, dst::bigint as dst from ({og.PAIRS['basket']})")
def edge_list_roundtrip(spark, d):
    """Edges as tab-separated text and back under a fixed schema."""
    path = f"{shared(spark)}/edge_list_{abs(hash(d))}"
    Graph.load(spark, d, "basket").edges.select("src", "dst").write.mode("overwrite").csv(path, sep="\t")
    return spark.read.schema("src long, dst long").csv(path, sep="\t", mode="FAILFAST")


@query("select o_custkey, o_orderkey, round(o_totalprice, 2) as price from orders")
def json_lines_roundtrip(spark, d):
    path = f"{shared(spark)}/json_lines_{abs(hash(d))}"
    rows = table(spark, d, "orders").select("o_custkey", "o_orderkey", F.round("o_totalprice", 2).alias("price"))
    rows.write.mode("overwrite").json(path)
    return spark.read.schema(rows.schema).json(path).select("o_custkey", "o_orderkey", "price")


@query(f"select src % 8 as bucket, count(*)::bigint as n from ({og.PAIRS['basket']}) group by src % 8")
def sink_edges_partitioned(spark, d):
    """Edges in folders by bucket of their source; a filter on the bucket reads its folder only."""
    path = f"{shared(spark)}/edges_by_bucket_{abs(hash(d))}"
    Graph.load(spark, d, "basket").edges.select("src", "dst", F.pmod("src", F.lit(8)).alias("bucket")).write.mode("overwrite").partitionBy("bucket").parquet(path)
    return spark.read.schema("src long, dst long, bucket long").parquet(path).groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))


@query(f"with w as ({_INDEX}) select start::bigint as start, count(*)::bigint as walks, count(distinct \"end\")::bigint as ends from w group by start")
def sink_walks_bucketed(spark, d):
    """The walk index as a table bucketed by start, joined to the vertices without an exchange of the index."""
    from walkpush.methods import _index
    from walkpush.walks import WalkIndex

    g = Graph.load(spark, d, "handoff")
    index, name = _index(g), f"walks_{abs(hash(d))}"
    spark.sql(f"drop table if exists {name}")
    index.save(name, g.parts)
    walks = WalkIndex.load(spark, name, index.each).walks
    met = g.vertices.select("v", "salt").hint("shuffle_hash").join(walks, (C("v") == C("start")) & (C("salt") == C("start_salt")))
    return met.groupBy("start", "start_salt").agg(F.count(F.lit(1)).alias("walks"), F.countDistinct("end").alias("ends")).drop("start_salt")


_TWO = "select min(o_orderkey) as a, min(o_orderkey) filter (where o_orderkey > (select min(o_orderkey) from orders)) as b from orders"


@query(f"select distinct o_orderkey::bigint as src, (case when o_orderkey = b then a else b end)::bigint as dst from orders, ({_TWO})")
def source_range_graph(spark, d):
    """The graph of two_cycle on the keys of orders: the two least point at each other, all others at the second."""
    keys = table(spark, d, "orders").select("o_orderkey").distinct()
    a, b = (r[0] for r in keys.orderBy("o_orderkey").limit(2).collect())
    return two_cycle_on(keys.select(C("o_orderkey").cast("long").alias("id")), a, b)


@query("select distinct o_custkey as c, l_partkey as p from orders join lineitem on o_orderkey = l_orderkey where l_shipdate >= timestamp '2000-11-01'")
def filter_recent_edges(spark, d):
    lines = table(spark, d, "lineitem").where("l_shipdate >= timestamp'2000-11-01'").select("l_orderkey", "l_partkey")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return orders.join(lines, orders.o_orderkey == lines.l_orderkey).select(C("o_custkey").alias("c"), C("l_partkey").alias("p")).distinct()


@query("select d.doc_id, coalesce(quality, -1)::int as quality from documents d left join labels l on d.doc_id = l.doc_id where coalesce(quality, 1) = 1 and toxic is not distinct from 0")
def filter_quality_docs(spark, d):
    docs, labels = table(spark, d, "documents").select("doc_id"), table(spark, d, "labels")
    x = docs.join(labels, "doc_id", "left").where((F.coalesce("quality", F.lit(1)) == 1) & C("toxic").eqNullSafe(0))
    return x.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"))


@query("select c_custkey, case when c_acctbal < 0 then 'debt' when c_acctbal < 1000 then 'low' when c_acctbal < 5000 then 'mid' else 'high' end as class from customer")
def project_case_segment(spark, d):
    b = C("c_acctbal")
    return table(spark, d, "customer").select("c_custkey", F.when(b < 0, "debt").when(b < 1000, "low").when(b < 5000, "mid").otherwise("high").alias("class"))


@query("select page_id, (generate_subscripts(h, 1) - 1)::int as position, unnest(h) as href from (select page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) as h from pages)")
def fn_href_extract(spark, d):
    return table(spark, d, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("position", "href"))


@query("select page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) as host from pages")
def fn_url_host(spark, d):
    return table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"))


@query("select event_id, json_extract_string(props, '$.k')::bigint as k from events")
def fn_props_k(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("select event_id, json_extract_string(props, '$.k')::bigint as k from events")
def fn_variant_props(spark, d):
    return table(spark, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


@query("select event_id as i, ('0x' || substr(md5('42|test|' || event_id), 1, 13))::bigint / 4503599627370496.0 as u from events")
def fn_md5_uniform(spark, d):
    return table(spark, d, "events").select(C("event_id").alias("i"), uniform(42, "test", C("event_id")).alias("u"))


@query("select c_custkey, (c_custkey % 7)::int as part from customer")
def fn_pmod_placement(spark, d):
    return table(spark, d, "customer").select("c_custkey", F.pmod("c_custkey", F.lit(7)).cast("int").alias("part"))


@query("select strftime(o_orderdate, '%Y-%m') as month, count(*)::bigint as n from orders group by 1")
def fn_orders_by_month(spark, d):
    return table(spark, d, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"))


@query("select o_custkey as c, l_partkey as p, datediff('day', min(o_orderdate), max(o_orderdate))::int as days from orders join lineitem on o_orderkey = l_orderkey group by o_custkey, l_partkey")
def fn_edge_age(spark, d):
    orders, lines = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    return orders.join(lines, orders.o_orderkey == lines.l_orderkey).groupBy(C("o_custkey").alias("c"), C("l_partkey").alias("p")).agg(F.datediff(F.max("o_orderdate"), F.min("o_orderdate")).alias("days"))


@query(f"select src::bigint as v, array_to_string(list(dst order by dst), ',') as neighbours from ({og.edges('handoff')}) group by src")
def fn_adjacency_arrays(spark, d):
    e = Graph.load(spark, d, "handoff").edges
    return e.groupBy(C("src").alias("v")).agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list("dst")), lambda x: x.cast("string"))).alias("neighbours"))


@query(f"select src::bigint as v, rank as position, dst::bigint as neighbour from ({og.edges('handoff')})")
def fn_adj_explode(spark, d):
    e = Graph.load(spark, d, "handoff").edges
    return e.groupBy(C("src").alias("v")).agg(F.array_sort(F.collect_list("dst")).alias("a")).select("v", F.posexplode("a").alias("position", "neighbour"))


@query("select a.vec_id, round(list_cosine_similarity(a.embedding::double[], b.embedding::double[]), 6) as cosine from embeddings a, embeddings b where b.vec_id = 0")
def fn_cosine(spark, d):
    return _cosines(spark, d)


def _cosines(spark, d):
    v = table(spark, d, "embeddings").select("vec_id", C("embedding").cast("array<double>").alias("e"))
    zero = v.where("vec_id = 0").select(C("e").alias("z"))
    add = lambda a, x: a + x
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0.0), add)
    x = v.crossJoin(F.broadcast(zero))
    return x.select("vec_id", F.round(dot("e", "z") / F.sqrt(dot("e", "e") * dot("z", "z")), 6).alias("cosine"))


@query("select o_custkey, round(sum(abs(x)), 6) as l1, count(*) filter (where x >= 0.2)::bigint as large from (select o_custkey, n / sum(n) over (partition by o_custkey) as x from (select o_custkey, o_orderstatus, count(*) as n from orders group by all)) group by o_custkey")
def fn_sparse_vector_norm(spark, d):
    """A sparse vector as a map: its norm and its large entries."""
    n = table(spark, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    total = F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x)
    m = m.select("o_custkey", F.transform_values("m", lambda k, v: v / total).alias("x"))
    return m.select("o_custkey", F.round(F.aggregate(F.map_values("x"), F.lit(0.0), lambda a, v: a + F.abs(v)), 6).alias("l1"), F.size(F.map_filter("x", lambda k, v: v >= 0.2)).cast("long").alias("large"))


@query("select c_custkey, 'c' || c_custkey as label, 'c' as kind, c_custkey as key from customer")
def fn_string_kind(spark, d):
    x = table(spark, d, "customer").select("c_custkey", F.concat(F.lit("c"), C("c_custkey").cast("string")).alias("label"))
    return x.select("c_custkey", "label", F.substring("label", 1, 1).alias("kind"), F.expr("substring(label, 2)").cast("long").alias("key"))


@query("select n_nationkey, greatest(0, ceil(ln(1.0 / (n_nationkey + 2)) / ln(0.8)))::bigint as rounds from nation")
def fn_math_log_bounds(spark, d):
    return table(spark, d, "nation").select("n_nationkey", F.greatest(F.lit(0), F.ceil(F.log(1.0 / (C("n_nationkey") + 2)) / F.log(F.lit(0.8)))).alias("rounds"))


@query("select user_id, ('0x' || substr(md5('42|sample|' || user_id), 1, 13))::bigint / 4503599627370496.0 as u from (select distinct user_id from events) where ('0x' || substr(md5('42|sample|' || user_id), 1, 13))::bigint / 4503599627370496.0 < 0.1")
def sample_hash_vertices(spark, d):
    """A tenth of the vertices, the same ones always: the operator's own rate."""
    x = table(spark, d, "events").select("user_id").distinct().withColumn("u", uniform(42, "sample", C("user_id")))
    return x.where("u < 0.1")


@query("select event_id as i, ('0x' || substr(md5('42|test|' || event_id), 1, 13))::bigint / 4503599627370496.0 as u from events")
def udf_scalar_uniform(spark, d):
    """The uniforms by an Arrow-batched function."""
    import hashlib


    @F.pandas_udf("double")
    def u(i):
        return i.map(lambda x: int(hashlib.md5(f"42|test|{x}".encode()).hexdigest()[:13], 16) / (1 << 52))

    return table(spark, d, "events").select(C("event_id").alias("i"), u("event_id").alias("u"))


#: Order keys whose lines meet in one call of the aggregate function.
ORDERS_A_PIECE = 100_000


@query("select l_returnflag, round(sum(abs(l_discount - l_tax)), 6) as l1 from lineitem group by l_returnflag")
def udaf_weighted_l1(spark, d):
    """A sum of absolute differences by a grouped-aggregate function; a group falls into pieces by hash, so none grows with its key's share of the rows."""
    from pyspark.sql.pandas.functions import PandasUDFType

    @F.pandas_udf("double", PandasUDFType.GROUPED_AGG)
    def gap(a, b):
        return float((a - b).abs().sum())

    x = table(spark, d, "lineitem").select("l_returnflag", "l_discount", "l_tax", F.floor(F.col("l_orderkey") / ORDERS_A_PIECE).alias("piece"))
    parts = x.groupBy("l_returnflag", "piece").agg(gap("l_discount", "l_tax").alias("x"))
    return parts.groupBy("l_returnflag").agg(F.round(F.sum("x"), 6).alias("l1"))


@query(f"select src::bigint as v, dst::bigint as neighbour from ({og.edges('handoff')})")
def udtf_neighbors(spark, d):
    """Neighbours by a table function over saved lists, joined laterally."""
    return _neighbors(spark, Graph.load(spark, d, "handoff").edges, "walkpush_adjacency")


def _neighbors(spark, edges, view):
    from pyspark.sql.functions import udtf

    @udtf(returnType="neighbour: bigint")
    class Neighbours:
        def eval(self, listed):
            for x in listed or ():
                yield (x,)

    spark.udtf.register("walkpush_neighbours", Neighbours)
    edges.groupBy(C("src").alias("v")).agg(F.collect_list("dst").alias("listed")).createOrReplaceTempView(view)
    return spark.sql(f"select v, neighbour from {view}, lateral walkpush_neighbours(listed)")


@query("select n_nationkey, ceil((2 * 0.5 / 3 + 2) * ln(2 * (n_nationkey + 2)) / 0.25 * (n_nationkey + 2))::bigint as walks from nation")
def udf_sql_function(spark, d):
    spark.sql("create or replace temporary function walkpush_omega(eps double, n double) returns bigint return ceil((2 * eps / 3 + 2) * ln(2 * n) / (eps * eps) * n)")
    table(spark, d, "nation").createOrReplaceTempView("walkpush_nation")
    return spark.sql("select n_nationkey, walkpush_omega(0.5D, cast(n_nationkey + 2 as double)) as walks from walkpush_nation")
