"""The methods, baselines and measures as queries over the tables, each with its SQL."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from walkpush import batch_ids, measures, partition, params, topk, walks
from walkpush.baselines import monte_carlo as mc, power as pw, push_then_walk as ptw
from walkpush.functions import rounded
from walkpush.graph import Graph
from walkpush.plans import oracle_graphs as og, oracle_methods as om
from walkpush.push import sweeps
from walkpush.session import once, stored, table
from walkpush.single_source import batch, batch_sweeps, batches, push_for, single_source
from walkpush.sources.graphs import BUILDERS, two_cycle

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
ALPHA = 0.2
EVEN, THREES, PLAIN = [0, 2, 4], [0, 3, 6], [0, 1, 2]


def query(sql: str | None = None, name: str | None = None):
    """Registers a function under its name, with its SQL."""

    def add(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql
        return f

    return add


def answer(df: DataFrame) -> DataFrame:
    return df.select("s", "v", rounded(F.col("ppr")).alias("ppr"))


def flat(df: DataFrame) -> DataFrame:
    return df.select("v", rounded(F.col("ppr")).alias("ppr"))


# Graphs

for _name in BUILDERS:
    query(og.edges(_name), f"edges_{_name}")(lambda spark, d, n=_name: Graph.load(spark, d, n).edges.select("src", "dst", "rank", "deg"))


@query(om.base("basket") + " select dg.v, deg as out_deg, (select count(*) from e where dst = dg.v)::int as in_deg from dg")
def degree_basket(spark, d):
    return Graph.load(spark, d, "basket").vertices.select("v", "out_deg", "in_deg")


@query(" union all ".join(f"select * from ({om.base(n)} select '{n}' as graph, n::bigint as n, m::bigint as m, (select max(deg) from dg)::int as max_deg, round(m / n, 9) as avg_deg, w::bigint as w_p from gp)" for n in BUILDERS))
def graph_stats(spark, d):
    rows = []
    for n in BUILDERS:
        g = Graph.load(spark, d, n)
        rows.append((n, g.n, g.m, g.vertices.agg(F.max("out_deg")).first()[0], round(g.m / g.n, 9), g.guarantee().walks_each))
    return spark.createDataFrame(rows, "graph string, n long, m long, max_deg int, avg_deg double, w_p long")


@query(om.base("basket") + " select n::bigint as n, m::bigint as m, w::bigint as w_p, omega, round(stop, 15) as threshold, ceil(ln(0.5 / n) / ln(0.8) - 1e-9)::bigint as power_iters from gp")
def guarantee_params(spark, d):
    q = Graph.load(spark, d, "basket").guarantee()
    return spark.createDataFrame([(q.n, q.m, q.walks_each, q.omega, round(q.stop, 15), q.power_rounds)], "n long, m long, w_p long, omega long, threshold double, power_iters long")


_BOUNDS = " union all ".join(
    f"select * from ({om.base(n)} select '{n}' as graph, {gamma}::bigint as gamma, greatest(0, ceil(ln(({gamma} * w)::double / omega) / ln(0.8) - 1e-9))::bigint as bound_sweeps, ceil(ln(0.5 / n) / ln(0.8) - 1e-9)::bigint as power_iters, ceil(omega / greatest(1, floor(0.2 * m)) - 1e-9)::bigint as mc_rounds, round((1 + 4 * ln(w * n)) / 0.2, 9) as index_steps from gp)"
    for n in BUILDERS
    for gamma in (1, 10, 200)
)


@query(_BOUNDS)
def round_bounds(spark, d):
    rows = []
    for n in BUILDERS:
        g = Graph.load(spark, d, n)
        for gamma in (1, 10, 200):
            q = g.guarantee()
            bound = max(0, math.ceil(math.log(gamma * q.walks_each / q.omega) / math.log(0.8) - 1e-9))
            rows.append((n, gamma, bound, q.power_rounds, params.injection_rounds(q), round(params.walk_steps_bound(q), 9)))
    return spark.createDataFrame(rows, "graph string, gamma long, bound_sweeps long, power_iters long, mc_rounds long, index_steps double")


# Sweeps


def _basket(spark, d):
    return Graph.load(spark, d, "basket")


@query(f"{om.base('basket')}, {om.swept([0], 3)} select coalesce(a.v, b.v)::bigint as v, round(coalesce(r, 0), 9) as r, round(coalesce(p, 0), 9) as p from (select v, r from st where i = 3) a full join (select v, sum({om.A} * r) as p from st where i < 3 group by v) b on a.v = b.v")
def sweep_once(spark, d):
    return sweeps(_basket(spark, d), [0], ALPHA, 3).state.select("v", rounded(F.col("r")).alias("r"), rounded(F.col("p")).alias("p"))


@query(f"{om.base('basket')}, {om.swept(EVEN)}, {om.stopped()} select mx.s::bigint as s, mx.i::int as rounds, round(r_max, 9) as r_max, round(r_sum, 9) as r_sum, nnz::bigint as nnz from mx join fin on fin.s = mx.s and fin.i = mx.i")
def sweep_until(spark, d):
    g = _basket(spark, d)
    done = push_for(g, EVEN, g.guarantee())
    rows = [(s, i, round(x[0], 9), round(x[1], 9), x[2]) for s, i in done.ends.items() for x in [done.rounds[i].stats[s]]]
    return spark.createDataFrame(rows, "s long, rounds int, r_max double, r_sum double, nnz long")


_LOAD = f"{om.base('basket')}, {om.swept([0])}, {om.stopped()}, sh as (select st.i, src % 4 as a, dst % 4 as b, dst from st join fin on st.i < fin.i join e on e.src = st.v)"


def _swept_basket(spark, d):
    g = _basket(spark, d)
    return g, sweeps(g, [0], ALPHA, push_for(g, [0], g.guarantee()).ends[0], watch=False, keep=True)


@query(f"{_LOAD} select coalesce(x.i, y.i)::int as round, coalesce(a, b)::int as part, coalesce(sent, 0)::bigint as sent, coalesce(received, 0)::bigint as received from (select i, a, count(*) as sent from sh group by i, a) x full join (select i, b, count(*) as received from sh group by i, b) y on x.i = y.i and a = b")
def sweep_load(spark, d):
    return measures.sweep_load(*_swept_basket(spark, d), 4)


@query(f"{_LOAD} select i::int as round, sum(n)::bigint as shares, count(*)::bigint as records from (select i, a, dst, count(*) as n from sh group by i, a, dst) group by i")
def sweep_messages(spark, d):
    return measures.sweep_messages(*_swept_basket(spark, d), 4)


PARTS = 8


@query(f"""{om.base('docsrc')}, {om.placed(PARTS)}, {om.swept([0])}, {om.stopped()},
    sh as materialized (select st.i, x.part as a, y.part as b, e.dst from st join fin on st.i < fin.i join e on e.src = st.v cross join cp join asg x on x.v = e.src and x.chunk = (case when e.deg > cap then e.rank // cap else 0 end) join asg y on y.v = e.dst and y.chunk = 0)
    select coalesce(x.i, y.i)::int as round, coalesce(a, b)::int as part, coalesce(sent, 0)::bigint as sent, coalesce(received, 0)::bigint as received from (select i, a, count(*) as sent from sh group by i, a) x full join (select i, b, count(*) as received from (select distinct i, a, b, dst from sh) group by i, b) y on x.i = y.i and a = b""")
def sweep_load_placed(spark, d):
    """The load of the graph's own parts, hubs in chunks, as sweeps run over a graph with hubs."""
    g = Graph.load(spark, d, "docsrc", parts=PARTS, least=1)
    done = sweeps(g, [0], ALPHA, push_for(g, [0], g.guarantee()).ends[0], watch=False, keep=True)
    return measures.placed_load(g, done)


# Walks


def _index(g, gamma=1):
    q = g.guarantee(gamma=gamma)
    return walks.index_of(g, ALPHA, q.walks_each)


def _walks_sql(graph, last, gamma=1):
    return f"{om.base(graph, gamma=gamma)}, {om.walked()} {last}"


_WALKS = 'select start::bigint as start, walk_no::int as walk_no, "end"::bigint as "end" from wk'


@query(_walks_sql("basket", _WALKS))
def walk_index(spark, d):
    return _index(_basket(spark, d)).walks.select("start", "walk_no", "end")


@query(_walks_sql("handoff", _WALKS))
def walk_index_pipelined(spark, d):
    g = Graph.load(spark, d, "handoff")
    return walks.presample(g, ALPHA, g.guarantee().walks_each, waves=4, schedule="pipelined", overload=walks.Overload(g.m // g.parts)).walks.select("start", "walk_no", "end")


@query(_walks_sql("handoff", _WALKS))
def walk_index_flushed(spark, d):
    """The same walks where an overloaded round throws the youngest wave away and starts it again."""
    g = Graph.load(spark, d, "handoff")
    return walks.presample(g, ALPHA, g.guarantee().walks_each, waves=4, schedule="pipelined", overload=walks.Overload(g.m // (2 * g.parts), "flush")).walks.select("start", "walk_no", "end")


@query(_walks_sql("handoff", _WALKS, 4))
def walk_index_gamma(spark, d):
    g = Graph.load(spark, d, "handoff")
    base = _index(g)
    return walks.extend(g, base, g.guarantee(gamma=4).walks_each - base.each, ALPHA).walks.select("start", "walk_no", "end")


@query(_walks_sql("handoff", 'select start::bigint as start, "end"::bigint as "end", count(*)::bigint as cnt from wk group by start, "end"'))
def walk_endpoints(spark, d):
    return _index(Graph.load(spark, d, "handoff")).endpoints().select("start", "end", "cnt")


@query(_walks_sql("handoff", 'select start::bigint as start, "end"::bigint as "end", round(count(*) / (select w from gp), 9) as freq from wk group by start, "end"'))
def all_pairs_mc(spark, d):
    return mc.all_pairs(_index(Graph.load(spark, d, "handoff"))).select("start", "end", rounded(F.col("freq")).alias("freq"))


@query(_walks_sql("basket", "select steps::int as steps, count(*)::bigint as cnt from wk group by steps"))
def walk_lengths(spark, d):
    return walks.lengths(_index(_basket(spark, d)))


@query(_walks_sql("basket", "select (start % 4)::int as part, count(*)::bigint as cnt from wk group by start % 4"))
def walk_placement(spark, d):
    return walks.by_remainder(_index(_basket(spark, d)).walks, 4).groupBy("part").agg(F.count(F.lit(1)).alias("cnt"))


# Single source


def _two_cycle(spark):
    return once(spark, ("two_cycle",), lambda: Graph.of(two_cycle(spark, 1000)))


for _key, _rule, _draw in (("settle_guarantee", "guarantee", "prefix"), ("settle_ratio", "ratio", "prefix"), ("settle_all", "all", "prefix"), ("settle_replace", "guarantee", "replace")):
    query(om.single_source("basket", [0], rule=_rule, draw=_draw, last="select v::bigint as v, round(ppr, 9) as ppr from ans"), _key)(lambda spark, d, r=_rule, w=_draw: flat(single_source(_basket(spark, d), [0], rule=r, draw=w)))

query(om.single_source("basket", EVEN), "ppr_single_source")(lambda spark, d: answer(single_source(_basket(spark, d), EVEN)))
query(om.single_source(og.two_cycle(1000), [3]), "ppr_two_cycle")(lambda spark, d: answer(single_source(_two_cycle(spark), [3])))
query(om.single_source("supplychain", THREES), "ppr_single_source_directed")(lambda spark, d: answer(single_source(Graph.load(spark, d, "supplychain"), THREES)))
for _policy in ("absorb", "self_loop", "restart"):
    query(om.single_source("cust2supp", EVEN, _policy), f"ppr_dangling_{_policy.replace('_', '')}")(lambda spark, d, p=_policy: answer(single_source(Graph.load(spark, d, "cust2supp", p), EVEN)))
TEN = [2 * i * 150 for i in range(10)]


def _batch(spark, d):
    g = _basket(spark, d)
    return once(spark, ("batch", d), lambda: batch(g, batch_ids(g, 10), g.guarantee(gamma=10)))


def _ids_sql(count: int) -> str:
    """The same evenly spaced customers, whatever the size: positions floor(i c / count) of the sorted customer ids."""
    return f"(select 2 * c from (select o_custkey as c, row_number() over (order by o_custkey) - 1 as k, count(*) over () as t from (select distinct o_custkey from orders join lineitem on o_orderkey = l_orderkey)) where k in (select floor(i * t / {count}) from range({count}) r(i)))"


def _batch_sql(last: str) -> str:
    sql = om.batch("basket", [0], 10, last)
    return sql.replace("(values (0::bigint)) q(s)", f"(select * from {_ids_sql(10)} x(s)) q(s)")


query(_batch_sql(om.ANSWER), "ppr_batch")(lambda spark, d: answer(_batch(spark, d)[0]))


@query(_batch_sql("select mx.s::bigint as s, mx.i::int as rounds, round(r_max, 9) as r_max from mx join fin on fin.s = mx.s and fin.i = mx.i"))
def ppr_batch_rounds(spark, d):
    g = _basket(spark, d)  # the sweeps alone: no walks are needed
    done = batch_sweeps(g, batch_ids(g, 10), g.guarantee(gamma=10))
    return spark.createDataFrame([(s, i, round(done.rounds[i].stats[s][0], 9)) for s, i in done.ends.items()], "s long, rounds int, r_max double")


@query(f"select s::bigint as s, floor((row_number() over (order by s) - 1) / 10)::int as batch_no from {_ids_sql(200)} x(s)")
def query_batches(spark, d):
    g = _basket(spark, d)
    return batches(g.sources(batch_ids(g, 200)), 10)


# Top k

query(om.top_k("basket", EVEN, 10), "ppr_top_k")(lambda spark, d: topk.top_k(_basket(spark, d), EVEN, 10)[0])


def _top_k_batch(spark, d):
    g = _basket(spark, d)
    return topk.top_k(g, EVEN, 10, g.guarantee(gamma=10))[0]


query(om.top_k("basket", EVEN, 10, 10), "ppr_top_k_batch")(_top_k_batch)


@query(om.top_k("basket", [0], 10, last="select tr.i::int as round, round(r_max, 9) as r_max, round(delta_prime, 9) as delta_prime, cnt::bigint as cnt from tr join fin on tr.i <= fin.i cross join gp where r_max > stop + 1e-12"))
def top_k_trace(spark, d):
    trace = topk.top_k(_basket(spark, d), [0], 10)[1]
    return spark.createDataFrame([(i, round(r, 9), round(x, 9), c) for _, i, r, x, c in trace], "round int, r_max double, delta_prime double, cnt long")


query(om.single_source("basket", EVEN, last=om.ranked("ans", 10)), "top_k_naive")(lambda spark, d: topk.top_k_naive(_basket(spark, d), EVEN, 10))
query(om.probes("basket", EVEN, 10), "top_k_probe")(lambda spark, d: topk.top_k_probe(_basket(spark, d), EVEN, 10))


# Baselines


@query(f"{om.base('basket')}, {om.power('basket', [0], om.POWER_ROUNDS)} select s::bigint as s, v::bigint as v, round(ppr, 9) as ppr from pw")
def power_method(spark, d):
    g = _basket(spark, d)
    return answer(pw.power(g, [0], ALPHA, g.guarantee().power_rounds))


@query(f"{om.base('handoff')}, {om.power('handoff', PLAIN, om.POWER_ROUNDS)} select s::bigint as s, v::bigint as v, round(ppr, 9) as ppr from pw")
def power_batch(spark, d):
    g = Graph.load(spark, d, "handoff")
    return answer(pw.power(g, PLAIN, ALPHA, g.guarantee().power_rounds))


def _exact(spark, d):
    return once(spark, ("exact", d), lambda: pw.exact(Graph.load(spark, d, "handoff"), PLAIN, ALPHA).persist())


_EXACT = f"{om.base('handoff')}, {om.power('handoff', PLAIN, '124', 'zero')}"
query(f"{_EXACT} select s::bigint as s, v::bigint as v, round(ppr, 9) as ppr from pw", "ppr_exact")(lambda spark, d: answer(_exact(spark, d)))
_MC = f"{om.base('handoff')}, {om.walked('(select omega from gp)', where='v = 0')} select 0::bigint as s, \"end\"::bigint as v, round(count(*) / (select omega from gp), 9) as ppr from wk group by \"end\""


@query(_MC)
def monte_carlo(spark, d):
    g = Graph.load(spark, d, "handoff")
    return answer(mc.monte_carlo(g, [0], g.guarantee().omega, ALPHA))


@query(_MC)
def pipelined_mc(spark, d):
    g = Graph.load(spark, d, "handoff")
    return answer(mc.pipelined(g, [0], g.guarantee().omega, ALPHA))


@query(_MC)
def pipelined_mc_flushed(spark, d):
    """Overloaded rounds throw the youngest wave away and start it again: later, the same walks."""
    g = Graph.load(spark, d, "handoff")
    return answer(mc.pipelined(g, [0], g.guarantee().omega, ALPHA, overload=walks.Overload(g.m // 4, "flush")))


@query(f"""{om.base('handoff')}, {om.walked('(select omega from gp)', where='v = 0')}, wv as (select greatest(1, floor(0.2 * m))::bigint as inject from gp)
    select a.t::int as round, (a.n - coalesce(f.n, 0))::bigint as active, coalesce(f.n, 0)::bigint as finished from (select walk_no // inject + step as t, count(*) as n from act cross join wv group by 1) a left join (select walk_no // inject + steps as t, count(*) as n from wk cross join wv group by 1) f on a.t = f.t""")
def pipelined_mc_rounds(spark, d):
    """Walks on their way and walks that end, by round of the pipeline."""
    g = Graph.load(spark, d, "handoff")
    log = mc.injected(g, [0], g.guarantee().omega, ALPHA).log
    return spark.createDataFrame([(r[0], r[1], r[2]) for r in log], "round int, active long, finished long")


@query()
def hub_sampled_mc(spark, d):
    g = Graph.load(spark, d, "activity")
    omega = g.guarantee().omega
    return answer(mc.pipelined(g, [0], omega, ALPHA, inject=omega // 4, hub_sampling=True))


@query(f"{om.base('activity')} select v::bigint as v, 1000::bigint as dealt, (least(deg, 1000) >= 1)::int as ok from dg where deg > 0")
def udf_multinomial_split(spark, d):
    """A thousand walks of each vertex dealt to its edges: none is lost, no edge stands twice."""
    g = Graph.load(spark, d, "activity")
    x = g.vertices.where("out_deg > 0").select("v", "out_deg", mc.multinomial_split(7, F.lit(1000).cast("long"), F.col("out_deg"), F.col("v")).alias("x"))
    x = x.select("v", "out_deg", F.explode("x").alias("e")).groupBy("v", "out_deg").agg(F.sum("e.cnt").alias("dealt"), F.count(F.lit(1)).alias("n"), F.countDistinct("e.at").alias("k"), F.max("e.at").alias("top"))
    return x.select("v", "dealt", ((F.col("n") == F.col("k")) & (F.col("top") < F.col("out_deg"))).cast("int").alias("ok"))


@query()
def short_walks_mc(spark, d):
    g = Graph.load(spark, d, "geo")
    omega = g.guarantee().omega
    return answer(mc.pipelined(g, [0], omega, ALPHA, inject=omega // 2, short=walks.ShortWalks(mc.short_walks(g, 4, 3, 4), 4, 4)))


def _doubling_sql() -> str:
    pick = om.uniform("segment", "v", "k", "0")
    sql = f"{om.base('handoff')}, d0 as materialized (select v as start, k::int as walk_no, e.dst as \"end\" from dg cross join range(8) r(k) join e on e.src = v and e.rank = floor({pick} * dg.deg))"
    for j in range(3):
        sql += f""", h{j} as (select *, row_number() over (partition by "end" order by start, walk_no) as k from d{j} where walk_no % 2 = 0),
        t{j} as (select start as t, "end" as t_end, row_number() over (partition by start order by walk_no) as k from d{j} where walk_no % 2 = 1),
        d{j + 1} as materialized (select start, (row_number() over (partition by start order by walk_no) - 1)::int as walk_no, t_end as "end" from h{j} join t{j} on h{j}."end" = t and h{j}.k = t{j}.k)"""
    return sql + ' select start::bigint as start, walk_no, "end"::bigint as "end", 8::int as used from d3'


@query(_doubling_sql())
def doubling_walks(spark, d):
    return mc.doubled(Graph.load(spark, d, "handoff"), 8, 8)


_R_MAX = "(select 0.5 * sqrt(1.0 / n / (m * (1.0 / 3 + 2) * ln(2.0 * n))) from gp)"


@query(f"{om.base('basket')}, {om.threshold_push([0], _R_MAX)} select v::bigint as v, round(r, 9) as r, round(p, 9) as p from tp")
def threshold_push(spark, d):
    g = _basket(spark, d)
    return ptw.threshold_push(g, [0], ALPHA, g.guarantee().push_threshold)[0].select("v", rounded(F.col("r")).alias("r"), rounded(F.col("p")).alias("p"))


_PTW = f"""{om.base('handoff')}, {om.threshold_push([0], _R_MAX)}, need as materialized (select v, r, ceil(r * omega - 1e-9)::bigint as k from tp cross join gp where r > 0),
    {om.walked('(select max(k) from need)', seed=43)}, ans as materialized (select 0::bigint as s, v, sum(p) as ppr from (select v, p from tp where p > 0 union all select wk."end", r / k from need join wk on wk.start = need.v and walk_no < k) group by v)"""


@query(_PTW + " " + om.ANSWER)
def push_then_walk(spark, d):
    g = Graph.load(spark, d, "handoff")
    return answer(ptw.push_then_walk(g, 0, g.guarantee()))


@query(_PTW + " " + om.ANSWER)
def push_then_walk_indexed(spark, d):
    g = Graph.load(spark, d, "handoff")
    return answer(ptw.push_then_walk(g, 0, g.guarantee(), ptw.sufficient_index(g, g.guarantee())))


@query(_PTW + " " + om.ranked("ans", 10))
def push_then_walk_topk(spark, d):
    g = Graph.load(spark, d, "handoff")
    return topk.ranked(ptw.push_then_walk(g, 0, g.guarantee(), ptw.sufficient_index(g, g.guarantee())), 10)


@query()
def push_then_walk_topk_probes(spark, d):
    """The indexed method's own top-k: probes of falling thresholds."""
    g = Graph.load(spark, d, "handoff")
    return ptw.push_then_walk_top_k(g, PLAIN, 10, g.guarantee(), ptw.sufficient_index(g, g.guarantee()))


_HUBS = [2 * k + 1 for k in range(1, 6)]


@query(f"{om.base('activity')}, {om.power('activity', [0], '124', 'zero')} select 0::bigint as s, v::bigint as v, round(ppr, 9) as ppr from pw")
def hub_ppr(spark, d):
    return answer(ptw.hub_ppr(Graph.load(spark, d, "activity"), [0], _HUBS, ALPHA))


# Accuracy and cost

_EST = f"{om.swept(PLAIN)}, {om.stopped()}, {om.walked()}, {om.settled()}"
_BOTH = f"{om.base('handoff')}, {_EST}, ex(i, s, v, r) as (select 0, s, v, r from st where i = 0 union all select ex.i + 1, ex.s, e.dst, sum(0.8 * ex.r / e.deg) from ex join e on e.src = ex.v where ex.i < 124 group by ex.i + 1, ex.s, e.dst), tru as materialized (select s, v, sum(0.2 * r) as ppr from ex where i < 124 group by s, v), bo as materialized (select coalesce(a.s, t.s) as s, coalesce(a.v, t.v) as v, coalesce(a.ppr, 0) as est, coalesce(t.ppr, 0) as tru from ans a full join tru t on a.s = t.s and a.v = t.v)"


def _estimate(spark, d):
    return single_source(Graph.load(spark, d, "handoff"), PLAIN)


@query(f"{_BOTH} select s::bigint as s, round(coalesce(max(abs(est - tru) / tru) filter (where tru >= 1.0 / n), 0), 9) as worst_rel, round(coalesce(max(abs(est - tru) * n) filter (where tru < 1.0 / n), 0), 9) as worst_abs_over_delta, sum(case when tru >= 1.0 / n then abs(est - tru) > 0.5 * tru else abs(est - tru) > 0.5 / n end)::bigint as violations from bo cross join gp group by s".replace("sum(case when tru >= 1.0 / n then abs(est - tru) > 0.5 * tru else abs(est - tru) > 0.5 / n end)", "sum((case when tru >= 1.0 / n then abs(est - tru) > 0.5 * tru else abs(est - tru) > 0.5 / n end)::int)"))
def accuracy_single(spark, d):
    q = Graph.load(spark, d, "handoff").guarantee()
    x = measures.check_single(_estimate(spark, d), _exact(spark, d), q.eps, q.delta)
    return x.select("s", rounded(F.col("worst_rel")).alias("worst_rel"), rounded(F.col("worst_abs_over_delta")).alias("worst_abs_over_delta"), "violations")


@query(f"{_BOTH} select s::bigint as s, round(sum(abs(est - tru)), 9) as l1, round(max(abs(est - tru)), 9) as l_max from bo group by s")
def l1_error(spark, d):
    x = measures.errors(_estimate(spark, d), _exact(spark, d))
    return x.select("s", rounded(F.col("l1")).alias("l1"), rounded(F.col("l_max")).alias("l_max"))


_RANKS = "ra as (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from ans), rt as (select s, v, ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from tru)"


@query(f"{_BOTH}, {_RANKS} select ra.s::bigint as s, 10::int as k, round(count(rt.v) filter (where rt.rank <= 10) / 10, 9) as prec, round(sum(coalesce(rt.ppr, 0) / log2(ra.rank + 1)) / (select sum(x.ppr / log2(x.rank + 1)) from rt x where x.s = ra.s and x.rank <= 10), 9) as ndcg from ra left join rt on rt.s = ra.s and rt.v = ra.v where ra.rank <= 10 group by ra.s")
def precision_at_k(spark, d):
    x = measures.precision_at_k(topk.ranked(_estimate(spark, d), 10), _exact(spark, d), 10)
    return x.select("s", "k", rounded(F.col("prec")).alias("prec"), rounded(F.col("ndcg")).alias("ndcg"))


_TRUE = "ex(i, s, v, r) as (select 0, s, v, r from st where i = 0 union all select ex.i + 1, ex.s, e.dst, sum(0.8 * ex.r / e.deg) from ex join e on e.src = ex.v where ex.i < 124 group by ex.i + 1, ex.s, e.dst), tru as materialized (select s, v, sum(0.2 * r) as ppr from ex where i < 124 group by s, v)"


@query(om.top_k("handoff", PLAIN, 50, last=f", {_TRUE}, ra as (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from ans) select ra.s::bigint as s, ra.rank::int as rank, abs(ra.ppr - coalesce(t.ppr, 0)) <= 0.5 * coalesce(t.ppr, 0) as ok_estimate, coalesce(t.ppr, 0) >= 0.5 * k.ppr as ok_value from ra left join tru t on t.s = ra.s and t.v = ra.v join (select s, ppr, row_number() over (partition by s order by ppr desc, v) as rank from tru) k on k.s = ra.s and k.rank = ra.rank cross join gp where ra.rank <= 50 and k.ppr >= 1.0 / n"))
def accuracy_topk(spark, d):
    g = Graph.load(spark, d, "handoff")
    q = g.guarantee()
    return measures.check_top_k(topk.top_k(g, PLAIN, 50)[0], _exact(spark, d), q.eps, q.delta)


SEEDS = [42, 43, 44, 45, 46]


def _failure_sql() -> str:
    one = lambda seed: f"({_BOTH.replace(om.walked(), om.walked(seed=seed))} select {seed}::int as seed, s::bigint as s, sum((case when tru >= 1.0 / n then abs(est - tru) > 0.5 * tru else abs(est - tru) > 0.5 / n end)::int)::bigint as violations from bo cross join gp group by s)"
    return " union all ".join(f"select * from {one(seed)}" for seed in SEEDS)


@query(_failure_sql())
def failure_rate(spark, d):
    """Violations of the single-source bound by seed of the walks; the bound lets a share p_f of them have any."""
    g = Graph.load(spark, d, "handoff")
    return measures.failures(g, PLAIN, SEEDS, _exact(spark, d), g.guarantee())


# Placement


@query(f"{om.base('docsrc')} select src::bigint as src, floor(rank / (select ceil(m / 8.0) from gp))::int as chunk, count(*)::bigint as edges from e group by src, floor(rank / (select ceil(m / 8.0) from gp))")
def heavy_split(spark, d):
    g = Graph.load(spark, d, "docsrc")
    return partition.split_heavy(g, -(-g.m // 8)).groupBy("src", "chunk").agg(F.count(F.lit(1)).alias("edges"))


@query(f"{om.base('docsrc')} select (v % 8)::int as part, sum(deg + (select count(*) from e where dst = v))::bigint as edges from dg group by v % 8")
def hash_load(spark, d):
    return partition.balance(partition.hash_assign(Graph.load(spark, d, "docsrc"), 8))


@query(f"{om.base('docsrc')}, {om.placed(PARTS)} select part::int as part, sum(load)::bigint as edges from asg group by part")
def lpt_load(spark, d):
    return partition.balance(partition.lpt_assign(Graph.load(spark, d, "docsrc"), PARTS))


@query(f"{om.base('docsrc')}, {om.placed(PARTS)} select 'lpt' as placement, max(n)::bigint as largest, round(avg(n), 6) as mean from (select sum(load) as n from asg group by part) union all select 'hash', max(n)::bigint, round(sum(n) / {PARTS}, 6) from (select sum(deg + (select count(*) from e where dst = v)) as n from dg group by v % {PARTS})")
def partition_balance(spark, d):
    """The largest and the mean load of a part: longest first with hubs in chunks, and the remainder of ids."""
    g, rows = Graph.load(spark, d, "docsrc"), []
    for name, placed in (("lpt", partition.lpt_assign(g, PARTS)), ("hash", partition.hash_assign(g, PARTS))):
        top, total = partition.balance(placed).agg(F.max("edges"), F.sum("edges")).first()
        rows.append((name, top, round(total / PARTS, 6)))
    return spark.createDataFrame(rows, "placement string, largest long, mean double")


def _idle_sql() -> str:
    g = og.two_cycle(1000)
    return f"""{om.base(g)}, {om.swept([3], 20)}, {om.walked('200', where='v = 3')}
        select 'sweep' as method, st.i::int as round, count(distinct v % 8)::int as busy_parts from st where st.i < 20 group by st.i
        union all select 'walk', step::int, count(distinct cur % 8)::int from act where step < 20 group by step"""


@query(_idle_sql())
def idle_parts_two_cycle(spark, d):
    from walkpush.workloads import busy

    return busy(_two_cycle(spark), 3, 8, 20).select("method", "round", "busy_parts")


@query(f"{om.base('basket')}, {om.swept(EVEN)}, {om.stopped()} select 'sweep' as phase, (select max(i) from fin)::bigint as rounds, sum(dg.deg)::bigint as shares from st join fin on fin.s = st.s and st.i < fin.i join dg on dg.v = st.v")
def ledger_rounds(spark, d):
    from walkpush.ledger import Ledger

    g, book = _basket(spark, d), Ledger()
    push_for(g, EVEN, g.guarantee(), ledger=book)
    return book.frame(spark).groupBy("phase").agg(F.count(F.lit(1)).alias("rounds"), F.sum("shares").alias("shares"))


@query(f"{om.base('basket')}, {om.swept([0])}, {om.stopped()}, {om.walked()}, sp as (select 'edges' as object, m::bigint as rows from gp union all select 'vertices', n::bigint from gp union all select 'walks', count(*)::bigint from wk union all select 'state', count(distinct st.v)::bigint from st join fin on st.i <= fin.i) select object, rows, rows <= m + 4 * n as within from sp cross join gp")
def space_rows(spark, d):
    """Rows of what is held, and whether each is within m and a wave of walks a vertex: the bound O(m)."""
    g = _basket(spark, d)
    state = push_for(g, [0], g.guarantee()).state
    sizes = (("edges", g.edges), ("vertices", g.vertices), ("walks", _index(g).walks), ("state", state))
    return spark.createDataFrame([(name, n, n <= g.m + 4 * g.n) for name, x in sizes for n in (x.count(),)], "object string, rows long, within boolean")


@query(f"{om.base('basket')}, {om.swept(EVEN)}, {om.stopped()}, {om.walked()} select 'sweep_and_settle' as method, round(((select max(steps) + 1 from wk) + sum(i + 1)) / 3.0, 9) as rounds_per_query from fin")
def amortised_rounds(spark, d):
    from walkpush.ledger import amortised_rounds as per_query

    g = _basket(spark, d)
    longest = walks.lengths(_index(g)).agg(F.max("steps")).first()[0] + 1
    done = push_for(g, EVEN, g.guarantee())
    return spark.createDataFrame([("sweep_and_settle", round(per_query(longest, [i + 1 for i in done.ends.values()]), 9))], "method string, rounds_per_query double")


# Applications


def _sales_parts() -> str:
    return "(select distinct 2 * o_custkey as c, 2 * l_partkey + 1 as p from orders join lineitem on o_orderkey = l_orderkey)"


@query(om.single_source("basket", EVEN, last=f"select s::bigint as s, rank::int as rank, v::bigint as v, ppr from (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from ans where v % 2 = 1 and not exists (select 1 from {_sales_parts()} b where b.c = ans.s and b.p = ans.v)) where rank <= 10"))
def recommend_parts(spark, d):
    g = _basket(spark, d)
    bought = g.edges.select(F.col("src").alias("c"), F.col("dst").alias("p"))
    x = single_source(g, EVEN).where("v % 2 = 1")
    return topk.ranked(x.join(bought, (x.s == bought.c) & (x.v == bought.p), "left_anti"), 10)


@query(om.single_source("basket", EVEN, last="select s::bigint as s, rank::int as rank, v::bigint as v, ppr from (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from ans where v % 2 = 0 and v <> s) where rank <= 10"))
def similar_customers(spark, d):
    return topk.ranked(single_source(_basket(spark, d), EVEN).where("v % 2 = 0 and v <> s"), 10)


@query(om.single_source("docsrc", THREES, last="select s::bigint as s, rank::int as rank, v::bigint as v, ppr from (select s, v, round(ppr, 9) as ppr, row_number() over (partition by s order by round(ppr, 9) desc, v) as rank from ans where v % 3 = 0 and v <> s and v // 3 in (select doc_id from labels where quality = 1 and toxic = 0)) where rank <= 10"))
def related_documents(spark, d):
    good = table(spark, d, "labels").where("quality = 1 and toxic = 0").select((3 * F.col("doc_id")).alias("g"))
    x = single_source(Graph.load(spark, d, "docsrc"), THREES).where("v % 3 = 0 and v <> s")
    return topk.ranked(x.join(good, x.v == good.g, "left_semi"), 10)


@query(om.single_source("weblinks", EVEN, last=om.ranked("ans", 10)))
def page_importance(spark, d):
    return topk.ranked(single_source(Graph.load(spark, d, "weblinks"), EVEN), 10)


# Experiments and the SQL surface


@query()
def workload_methods(spark, d):
    from walkpush import workloads

    return workloads.compare_methods(spark, d)


KS, GAMMAS = (1, 10, 50, 100), (1, 4, 10, 50, 200)
SIX = ("basket", "supplychain", "handoff", "props", "docsrc", "activity")


@query(" union all ".join(f"select * from ({om.top_k_rounds(n, om.spaced(10), KS)})" for n in ("basket", "supplychain")))
def workload_top_k_rounds(spark, d):
    from walkpush import workloads

    return workloads.top_k_rounds(spark, d, ("basket", "supplychain"), KS)


def _omega(eps: str) -> str:
    return f"ceil((2 * {eps} / 3 + 2) * ln(2.0 * n) / ({eps} * {eps}) * n - 1e-9)"


def _gamma_sql() -> str:
    w = lambda x: f"({x} * 4 * ceil((m // n) / 4.0))"
    each = " union all ".join(f"select {x} as gamma, s, min(i) filter (where r_sum <= m / omega + 1e-12 and r_max <= {w(x)} / omega + 1e-12) as sweeps, any_value(greatest(0, ceil(ln({w(x)}::double / omega) / ln(0.8) - 1e-9))) as bound from mx cross join gp group by s" for x in GAMMAS)
    return f"{om.base('basket')}, {om.swept(om.spaced(200), 16)} select gamma::int as gamma, s::bigint as s, sweeps::int as sweeps, bound::int as bound from ({each})"


@query(_gamma_sql())
def workload_gamma(spark, d):
    from walkpush import workloads

    return workloads.gamma_rounds(spark, d, gammas=GAMMAS)


def _parameter_sql() -> str:
    out = []
    for n in SIX:
        for alpha in (0.1, 0.15, 0.2, 0.5):
            columns = lambda name, value, w, omega: f"select '{n}' as graph, '{name}' as parameter, {value}::double as value, s::bigint as s, min(i) filter (where r_max <= {w} / {omega} + 1e-12)::int as sweeps, any_value({w})::bigint as walks_each, any_value({omega})::bigint as omega from mx cross join gp group by s"  # noqa: B023, E731
            rows = [columns("alpha", alpha, "w", "omega")]
            if alpha == ALPHA:
                rows += [columns("eps", x, "w", _omega(str(x))) for x in (0.1, 0.3, 0.5, 1.0)]
                rows += [columns("gamma", x, f"({x} * 4 * ceil((m // n) / 4.0))", "omega") for x in GAMMAS]
            out.append(f"select * from ({om.base(n)}, {om.swept(om.spaced(10), 70 if alpha < 0.2 else 45, alpha=alpha)} {' union all '.join(rows)})")
    return " union all ".join(out)


@query(_parameter_sql())
def workload_parameters(spark, d):
    from walkpush import workloads

    return workloads.parameter_sensitivity(spark, d, SIX)


_SHAPES = {"two_cycle": (og.two_cycle(1000), 3), "pendant": (og.pendant(200), 2), "geo": ("geo", 0), "activity": ("activity", 0)}
query(" union all ".join(
    f"""select * from ({om.base(g)}, {om.swept([s], 10)}, {om.walked('200', where=f'v = {s}')}
    select '{n}' as graph, 'sweep' as method, i::int as round, count(*)::int as busy_parts, max(n)::bigint as busiest from (select i, v % 8 as p, count(*) as n from st where i < 10 group by i, v % 8) group by i
    union all select '{n}', 'walk', step::int, count(*)::int, max(n)::bigint from (select step, cur % 8 as p, count(*) as n from act where step < 10 group by step, cur % 8) group by step)"""
    for n, (g, s) in _SHAPES.items()
), "workload_adversarial")(lambda spark, d: __import__("walkpush.workloads", fromlist=["x"]).adversarial_load(spark, d))


def _part_load_sql() -> str:
    one = lambda n, p: f"select * from ({om.base(n)}, {om.placed(p)} select '{n}' as graph, {p}::int as parts, max(n)::bigint as largest, round(sum(n) / {p}, 6) as mean from (select sum(load) as n from asg group by part))"
    return " union all ".join(one(n, p) for n in SIX for p in (4, 8, 16, 32))


@query(_part_load_sql())
def workload_part_load(spark, d):
    from walkpush import workloads

    return workloads.part_load(spark, d, SIX)


_WAVES = 4


@query(" union all ".join(
    f"""select * from ({om.base(n)}, {om.walked()}, wv as materialized (select walk_no // (select ceil(w / {_WAVES}.0)::bigint from gp) as wave, max(steps) as top, count(*) as n from wk group by 1)
    select '{n}' as graph, 'rounds' as schedule, sum(top + 1)::bigint as rounds, sum(n)::bigint as walks from wv union all select '{n}', 'pipelined', max(wave + top + 1)::bigint, sum(n)::bigint from wv)"""
    for n in SIX
))
def workload_index_cost(spark, d):
    from walkpush import workloads

    return workloads.index_cost(spark, d, SIX, _WAVES)


@query(" union all ".join(f"select * from ({om.base(n)}, {om.swept(om.spaced(10), 45)}, {om.stopped()} select '{n}' as graph, any_value(n)::bigint as n, any_value(m)::bigint as m, any_value(w)::bigint as walks_each, max(i)::int as sweeps, any_value(greatest(0, ceil(ln(w::double / omega) / ln(0.8) - 1e-9)))::int as bound, any_value(ceil(ln(0.5 / n) / ln(0.8) - 1e-9))::int as power_rounds from fin cross join gp)" for n in SIX))
def workload_growth(spark, d):
    """Size and rounds of each graph at this scale; run on each folder it shows how rounds grow with the graph."""
    from walkpush import workloads

    return workloads.growth(spark, d, SIX)


def _delta_sql() -> str:
    return " union all ".join(f"select * from ({om.base('basket')}, {om.swept(om.spaced(10), 60)}, {om.counted(rule)} select '{rule}' as delta_rule, k::int as k, s::bigint as s, sweeps::int as sweeps from (" + " union all ".join(f"select {k} as k, tr.s, min(i) filter (where r_max <= stop + 1e-12 or cnt >= {k}) as sweeps from tr cross join gp group by tr.s" for k in (10, 50)) + "))" for rule in om.DELTA_RULES)


@query(_delta_sql())
def ablation_delta_rules(spark, d):
    """Sweeps of top-k under each rule for the reserve that counts."""
    from walkpush import workloads

    return workloads.delta_rules(spark, d, tuple(om.DELTA_RULES), (10, 50))


@query(f"{om.base('basket')}, {om.swept(om.spaced(10), 60)}, {om.counted()}, strict as (select w / ceil({om.HALF} * n - 1e-9) as level from gp) select x as exit_rule, s::bigint as s, sweeps::int as sweeps from (select 'printed' as x, tr.s, min(i) filter (where r_max <= stop + 1e-12 or cnt >= 100) as sweeps from tr cross join gp group by tr.s union all select 'strict', tr.s, min(i) filter (where r_max <= level + 1e-12 or cnt >= 100) from tr cross join strict group by tr.s)")
def ablation_exit_rules(spark, d):
    """Sweeps of top-100 where the loop may end as a single source does, and where the halved error must be met."""
    from walkpush import workloads

    return workloads.exit_rules(spark, d, 100)


@query(om.single_source("handoff", PLAIN, last=om.ranked("ans", 5)))
def udtf_ppr_topk(spark, d):
    """The k largest by a table function over saved answers, from SQL."""
    from walkpush import sql
    from walkpush.session import stored

    g = Graph.load(spark, d, "handoff")
    sql.register(spark, g, answer=stored(answer(single_source(g, PLAIN))))
    return spark.sql("with a as (select s, collect_list(struct(ppr, v)) as listed from walkpush_ppr group by s) select s, t.rank, t.v, t.ppr from a, lateral walkpush_top_k(5, listed) t")


@query(f"{om.base('handoff')}, {om.walked()} {_WALKS}")
def udf_map_in_arrow_walks(spark, d):
    """The same walks in fewer rounds: each goes on inside a part, whose edges meet its walks in one group, until it leaves it."""
    g = Graph.load(spark, d, "handoff")
    return walks.walk_within_parts(g, ALPHA, g.guarantee().walks_each)[0].select("start", "walk_no", "end")


@query(om.single_source("geo", [0], last=""", sc as materialized (select ans.v, deg, round(round(ppr, 9) / deg, 9) as score from ans join dg on dg.v = ans.v where deg > 0),
    od as materialized (select v, deg, row_number() over (order by score desc, v) - 1 as place from sc),
    bk as (select a.v, count(*) as back from e join od a on a.v = e.src join od b on b.v = e.dst and b.place < a.place group by a.v),
    rn as materialized (select place, od.v, sum(deg) over (order by place) as volume, sum(deg - 2 * coalesce(back, 0)) over (order by place) as cut from od left join bk on bk.v = od.v)
    select place::bigint as place, v::bigint as v, volume::bigint as volume, cut::bigint as cut, round(cut / nullif(least(volume, m - volume), 0), 9) as conductance from rn cross join gp"""))
def graph_conductance(spark, d):
    """The sweep cut of a community: volume, cut and conductance of every prefix of the vertices by answer over degree."""
    g = Graph.load(spark, d, "geo")
    return measures.sweep_cut(g, single_source(g, [0]))


@query(om.single_source("basket", EVEN, last="select (s % 8)::bigint as bucket, count(*)::bigint as n from ans where s = 2 group by 1"))
def sink_ppr_partitioned(spark, d):
    """Answers written by bucket of their source; a query for one source reads one folder."""
    from walkpush.session import shared

    path = f"{shared(spark)}/answers_{abs(hash(d))}"
    answer(single_source(_basket(spark, d), EVEN)).withColumn("bucket", F.pmod("s", F.lit(8))).write.mode("overwrite").partitionBy("bucket").parquet(path)
    rows = spark.read.schema("s long, v long, ppr double, bucket long").parquet(path)
    return rows.where("bucket = 2 and s = 2").groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
