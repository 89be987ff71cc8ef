"""Closed forms, invariants and bounds of the methods on small graphs."""

import pytest
from pyspark.sql import functions as F

from walkpush import measures, partition, walks
from walkpush.baselines import monte_carlo as mc, power as pw, push_then_walk as ptw
from walkpush.graph import Graph
from walkpush.ledger import Ledger, amortised_rounds
from walkpush.plans.components import components
from walkpush.push import sweeps
from walkpush.session import stored
from walkpush.single_source import batch, push_for, single_source
from walkpush.sources.graphs import pendant, two_cycle
from walkpush.topk import top_k, top_k_naive, top_k_probe

A = 0.2
TINY = [(1, 2), (1, 3), (2, 3), (3, 1), (4, 3)]
EXACT = {1: {1: 0.471698, 2: 0.188679, 3: 0.339623}, 2: {1: 0.301887, 2: 0.320755, 3: 0.377358}, 3: {1: 0.377358, 2: 0.150943, 3: 0.471698}, 4: {1: 0.301887, 2: 0.120755, 3: 0.377358, 4: 0.2}}


def graph(spark, pairs, dangling="absorb"):
    return Graph.of(spark.createDataFrame(pairs, "src long, dst long"), dangling)


@pytest.fixture(scope="module")
def tiny(spark):
    return graph(spark, TINY)


def answers(df):
    out = {}
    for r in df.collect():
        out.setdefault(r["s"], {})[r["v"]] = r["ppr"]
    return out


def truth(g, ids):
    """Exact answers by a dense solver; a vertex without out-edges keeps what reaches it."""
    import numpy as np

    at = {r["v"]: i for i, r in enumerate(g.vertices.orderBy("v").collect())}
    step = np.zeros((len(at), len(at)))
    for r in g.edges.collect():
        step[at[r["src"]], at[r["dst"]]] = 1 / r["deg"]
    stuck = step.sum(axis=1) == 0
    ends = np.linalg.inv(np.eye(len(at)) - (1 - A) * step) * np.where(stuck, 1, A)[None, :]
    return {s: {v: ends[at[s], j] for v, j in at.items() if ends[at[s], j] > 0} for s in ids}


def exactly(spark, g, ids):
    return spark.createDataFrame([(s, v, float(x)) for s, own in truth(g, ids).items() for v, x in own.items()], "s long, v long, ppr double")


def exactly_hubs(g):
    return exactly(g.light.sparkSession, g, [3]).select(F.col("s").alias("hub"), "v", F.col("ppr").alias("x"))


def close(a, b, tol):
    return all(abs(a.get(v, 0) - b.get(v, 0)) <= tol for v in {*a, *b})


def test_graph_numbers_neighbours_and_drops_repeats(spark):
    g = graph(spark, [*TINY, (1, 2), (5, 5), (1, None)])
    assert (g.n, g.m) == (5, 6)
    rows = {(r["src"], r["dst"]): (r["rank"], r["deg"], r["dst_deg"]) for r in g.edges.collect()}
    assert rows[1, 2] == (0, 2, 1) and rows[1, 3] == (1, 2, 1) and rows[5, 5] == (0, 1, 1)


def test_exact_answers(tiny):
    got = answers(pw.exact(tiny, [1, 2, 3, 4], A, 1e-7))
    assert all(close(got[s], EXACT[s], 1e-6) for s in EXACT)


def test_sweep_trace(tiny):
    done = sweeps(tiny, [1], A, 4)
    assert [round(x.r_max, 4) for x in done.rounds] == [1, 0.4, 0.32, 0.256, 0.2048]
    assert [round(x.stats[1][1], 4) for x in done.rounds] == [1, 0.8, 0.64, 0.512, 0.4096]
    reserve = {r["v"]: round(r["p"], 4) for r in done.reserve.collect()}
    assert reserve == {1: 0.3152, 2: 0.1056, 3: 0.1696}


def test_power_from_zero_is_the_reserve_and_its_error_is_bounded(tiny):
    zero = answers(pw.power(tiny, [1], A, 6, "zero"))[1]
    assert close(zero, {r["v"]: r["p"] for r in sweeps(tiny, [1], A, 6).reserve.collect()}, 1e-12)
    from_source = answers(pw.power(tiny, [1], A, 6))[1]
    assert max(abs(from_source.get(v, 0) - EXACT[1].get(v, 0)) for v in range(1, 5)) <= 0.8**7 + 1e-6


def test_two_cycle_closed_form(spark):
    g = Graph.of(two_cycle(spark, 50))
    got = answers(pw.exact(g, [1, 2, 7], A, 1e-7))
    assert close(got[1], {1: 0.555556, 2: 0.444444}, 1e-6) and close(got[2], {2: 0.555556, 1: 0.444444}, 1e-6)
    assert close(got[7], {7: 0.2, 2: 0.444444, 1: 0.355556}, 1e-6)


def test_cycle_complete_and_star(spark):
    n = 7
    cycle = answers(pw.exact(graph(spark, [(i, (i + 1) % n) for i in range(n)]), [0], A, 1e-6))[0]
    assert close(cycle, {d: A * 0.8**d / (1 - 0.8**n) for d in range(n)}, 1e-6)
    complete = truth(graph(spark, [(i, j) for i in range(n) for j in range(n) if i != j]), [0])[0]
    assert close(complete, {i: 0.294118 if i == 0 else 0.117647 for i in range(n)}, 1e-6)
    star = truth(graph(spark, [(0, i) for i in range(1, n)] + [(i, 0) for i in range(1, n)]), [0])[0]
    assert close(star, {i: 0.555556 if i == 0 else 0.074074 for i in range(n)}, 1e-6)


def test_index_has_its_walks_and_ends_near_the_truth(tiny):
    index = walks.presample(tiny, A, 400)
    assert index.walks.groupBy("start").count().where("count <> 400").isEmpty() and index.walks.count() == 1600
    freq = {(r["start"], r["end"]): r["freq"] for r in mc.all_pairs(index).collect()}
    assert all(abs(freq.get((s, v), 0) - EXACT[s].get(v, 0)) < 0.1 for s in EXACT for v in range(1, 5))


def test_schedules_give_the_same_walks(tiny):
    keys = ["start", "walk_no", "end", "steps"]
    a = sorted(map(tuple, walks.presample(tiny, A, 12, waves=3).walks.select(keys).collect()))
    b = sorted(map(tuple, walks.presample(tiny, A, 12, waves=4, schedule="pipelined", overload=walks.Overload(2)).walks.select(keys).collect()))
    c = sorted(map(tuple, walks.extend(tiny, walks.presample(tiny, A, 5), 7, A).walks.select(keys).collect()))
    d = sorted(map(tuple, walks.presample(tiny, A, 12, waves=4, schedule="pipelined", overload=walks.Overload(4, "flush")).walks.select(keys).collect()))
    e = sorted(map(tuple, walks.walk_within_parts(tiny, A, 12)[0].select(keys).collect()))
    assert a == b == c == d == e


@pytest.mark.parametrize("rule, draw", [("guarantee", "prefix"), ("guarantee", "replace"), ("ratio", "prefix"), ("all", "prefix")])
def test_estimates_sum_to_one(tiny, rule, draw):
    got = answers(single_source(tiny, [1, 4], rule=rule, draw=draw))
    assert all(abs(sum(x.values()) - 1) < 1e-9 for x in got.values())


def test_guarantee_holds(spark, small):
    g = Graph.load(spark, small, "handoff")
    q = g.guarantee()
    x = measures.check_single(single_source(g, [0, 1, 2]), exactly(spark, g, [0, 1, 2]), q.eps, q.delta)
    assert x.where("violations > 0").isEmpty()


def test_reserve_stays_below_the_truth(spark, small):
    g = Graph.load(spark, small, "handoff")
    low = {r["v"]: r["p"] for r in sweeps(g, [0], A, 3).reserve.collect()}
    true = truth(g, [0])[0]
    assert all(p <= true[v] + 1e-12 for v, p in low.items())


def test_batch_equals_singles_where_thresholds_do(tiny):
    q = tiny.guarantee()
    together, pushed = batch(tiny, [1, 2, 3], q)
    late, _ = batch(tiny, [1, 2, 3], q, emit="end")
    assert len(pushed.ends) == 3
    one = answers(together)
    assert {s: sum(x.values()) for s, x in one.items()} == pytest.approx({1: 1, 2: 1, 3: 1})
    assert answers(late).keys() == one.keys()


def test_larger_index_needs_fewer_sweeps(spark, small):
    g = Graph.load(spark, small, "basket")
    ends = [max(push_for(g, [0], g.guarantee(gamma=x)).ends.values()) for x in (1, 10)]
    assert ends[1] <= ends[0]


def test_top_k_takes_no_more_sweeps_and_meets_its_guarantee(spark, small):
    g = Graph.load(spark, small, "handoff")
    q = g.guarantee()
    got, trace = top_k(g, [0, 1], 5)
    assert len({r[1] for r in trace if r[0] == 0}) <= push_for(g, [0], q).ends[0] + 1
    x = measures.check_top_k(got, exactly(spark, g, [0, 1]), q.eps, q.delta)
    assert x.where("not ok_estimate or not ok_value").isEmpty()
    assert got.groupBy("s").count().where("count <> 5").isEmpty()
    assert top_k_naive(g, [0], 5).count() == 5 and top_k_probe(g, [0], 5).count() == 5


def test_top_k_with_few_reachable(spark):
    assert top_k(graph(spark, TINY), [1], 10)[0].count() == 3


@pytest.mark.parametrize("policy", ["absorb", "self_loop"])
def test_dangling_policies_agree(spark, policy):
    got = answers(pw.exact(graph(spark, [(1, 2), (1, 3), (3, 1)], policy), [1], A, 1e-6))[1]
    absorbed = truth(graph(spark, [(1, 2), (1, 3), (3, 1)]), [1])[1]
    assert close(got, absorbed, 1e-5) and abs(sum(got.values()) - 1) < 1e-5


def test_restart_sends_mass_home(spark):
    got = answers(pw.exact(graph(spark, [(1, 2)], "restart"), [1], A, 1e-6))[1]
    assert close(got, {1: 0.555556, 2: 0.444444}, 1e-5)
    with pytest.raises(ValueError):
        graph(spark, [(1, 2)], "reject")


def test_sources_are_checked(tiny):
    with pytest.raises(ValueError):
        tiny.sources([99])
    assert tiny.sources([1, 1]).count() == 1


def test_push_then_walk_and_hub_vectors(tiny):
    q = tiny.guarantee()
    fresh = answers(ptw.push_then_walk(tiny, 1, q))[1]
    indexed = answers(ptw.push_then_walk(tiny, 1, q, ptw.sufficient_index(tiny, q)))[1]
    assert close(fresh, indexed, 1e-12) and abs(sum(fresh.values()) - 1) < 1e-9
    hubs = answers(ptw.hub_ppr(tiny, [1, 2], [3], A, tol=1e-7, vectors=exactly_hubs(tiny)))
    assert close(hubs[1], EXACT[1], 1e-6) and close(hubs[2], EXACT[2], 1e-6)


def test_monte_carlo_family(tiny):
    plain = answers(mc.monte_carlo(tiny, [1], 600, A))[1]
    piped = answers(mc.pipelined(tiny, [1], 600, A, inject=100, overload=walks.Overload(60)))[1]
    assert plain == piped and close(plain, EXACT[1], 0.08)
    assert close(answers(mc.hub_sampled(tiny, [1], 4000, A))[1], EXACT[1], 0.05)
    assert mc.doubled(tiny, 4, 8).count() <= 16 and mc.short_walks(tiny, 1, 2, 3).count() == 9


def test_walks_along_stored_ones_all_end_once(tiny):
    short = walks.ShortWalks(mc.short_walks(tiny, 1, 2, 40), 1, 40)
    done = mc.injected(tiny, [1], 3000, A, inject=1500, short=short).finished
    assert done.count() == 3000 == done.select("start", "walk_no").distinct().count()
    assert close(answers(mc.frequencies(done, 3000))[1], EXACT[1], 0.05)


def test_lpt_is_balanced_and_heavy_vertices_split(spark, small):
    for g in (Graph.load(spark, small, "docsrc", parts=8, least=1), Graph.load(spark, small, "activity", parts=4, least=1), Graph.of(pendant(spark, 30), parts=4, least=1)):
        placed = partition.lpt_assign(g, g.parts)
        loads = [r["edges"] for r in partition.balance(placed).collect()]
        heaviest = placed.agg(F.max("load")).first()[0]
        assert max(loads) <= 1.5 * max(sum(loads) / g.parts, heaviest) and sum(loads) == 2 * g.m
        assert partition.lpt_assign(g, g.parts, heavy=10).select("v").distinct().count() == g.n
        cap = -(-g.m // g.parts)
        assert partition.split_heavy(g, cap).groupBy("src", "chunk").count().where(F.col("count") > cap).isEmpty()
        # sweeps run over that placement: a part sends and gets no more than a constant of m / p
        done = sweeps(g, [3], A, 4, keep=True)
        top = measures.placed_load(g, done).agg(F.max("sent"), F.max("received")).first()
        assert max(top) <= 4 * max(cap, g.n / g.parts) and g.light.rdd.getNumPartitions() == g.parts


@pytest.mark.parametrize("placement", ["lpt", "hash"])
def test_hubs_in_chunks_give_the_same_answers(spark, placement):
    pairs = [(0, i) for i in range(1, 40)] + [(i, 0) for i in range(1, 40)] + [(i, i + 1) for i in range(1, 39)]
    frame = spark.createDataFrame(pairs, "src long, dst long")
    split, whole = Graph.of(frame, parts=8, placement=placement, least=1), Graph.of(frame, parts=1)
    assert split.heavy is not None and whole.heavy is None and split.heavy.count() + split.light.count() == split.m
    edge_parts = split.light.withColumn("p", F.spark_partition_id()).join(split.vertices.select(F.col("v").alias("src"), "part"), "src")
    assert edge_parts.where("p <> part").isEmpty()
    for make in (lambda g: pw.power(g, [0, 5], A, 6, "zero"), lambda g: pw.power(g, [3], A, 6), lambda g: single_source(g, [0, 7]), lambda g: ptw.push_then_walk(g, 2, g.guarantee())):
        a, b = answers(make(split)), answers(make(whole))
        assert a.keys() == b.keys() and all(close(a[s], b[s], 1e-9) for s in a)
    keys = ["start", "walk_no", "end", "steps"]
    index = walks.index_of(split, A, 3)
    assert sorted(map(tuple, index.walks.select(keys).collect())) == sorted(map(tuple, walks.walk_within_parts(split, A, 3)[0].select(keys).collect())) == sorted(map(tuple, walks.index_of(whole, A, 3).walks.select(keys).collect()))
    law = answers(mc.pipelined(split, [0], 3000, A, hub_sampling=True))[0]
    assert close(law, truth(whole, [0])[0], 0.05) and abs(sum(law.values()) - 1) < 1e-9


def test_large_vertices_draw_by_groups(spark, monkeypatch):
    monkeypatch.setattr(mc, "GROUP", 7)
    g = graph(spark, [(0, i) for i in range(1, 31)] + [(i, 0) for i in range(1, 31)])
    law = answers(mc.pipelined(g, [0], 6000, A, inject=1000, hub_sampling=True))[0]
    assert close(law, truth(g, [0])[0], 0.03) and abs(sum(law.values()) - 1) < 1e-9


def test_one_exchange_a_sweep_and_no_sort(spark, tiny):
    from walkpush.push import placed, start, sweep
    from walkpush.session import cut, loop_settings

    with loop_settings(spark, tiny.parts):
        state = cut(placed(tiny, start(tiny.sources([1]))))
        plan = sweep(tiny, state, A, [1])._jdf.queryExecution().executedPlan().toString()
        several = sweep(tiny, cut(placed(tiny, start(tiny.sources([1, 2])))), A, [1, 2])._jdf.queryExecution().executedPlan().toString()
        step = walks.moved(tiny, cut(walks.arrived(tiny, walks.seeds(tiny.vertices, 0, 2), A, 1)).where("not over"))._jdf.queryExecution().executedPlan().toString()
    loop = lambda x: x.replace("InMemoryRelation", "")
    assert loop(plan).count("Exchange hashpartitioning") == 1 and "Sort " not in plan and "SortMerge" not in plan and "ArrowEval" not in plan
    assert several.count("Exchange hashpartitioning") <= 2 and "SortMerge" not in several
    assert step.count("Exchange hashpartitioning") == 1 and "SortMerge" not in step


def test_no_mass_is_lost_past_the_power_rounds(spark):
    g = Graph.of(two_cycle(spark, 1000))
    q = g.guarantee()
    got = answers(single_source(g, [3]))[3]
    assert push_for(g, [3], q).ends[3] > q.power_rounds and abs(sum(got.values()) - 1) < 1e-9
    short = answers(single_source(g, [3], most=5))[3]  # cut short by the caller: the bound is left, the mass is not
    assert abs(sum(short.values()) - 1) < 1e-9


def test_graphs_do_not_share_walks(spark):
    for i in range(4):
        g = graph(spark, [(1, 2 + i), (2 + i, 1)])
        assert {r["end"] for r in walks.index_of(g, A, 6).walks.select("end").collect()} <= {1, 2 + i}


def test_flushed_rounds_are_counted(tiny):
    book = Ledger()
    starts = [walks.seeds(tiny.vertices, i, 8) for i in range(0, 32, 8)]
    done = walks.walk(tiny, starts, A, 5, "pipelined", walks.Overload(9, "flush"), ledger=book)
    plain = walks.walk(tiny, starts, A, 5, "pipelined")
    assert book.rounds("redo") == sum(1 for r in done.log if r[4]) > 0 and done.rounds > plain.rounds
    assert sorted(map(tuple, done.finished.collect())) == sorted(map(tuple, plain.finished.collect()))


def test_probing_top_k_of_push_then_walk(spark, small):
    g = Graph.load(spark, small, "handoff")
    q = g.guarantee()
    got = ptw.push_then_walk_top_k(g, [0, 1], 5, q, ptw.sufficient_index(g, q))
    assert got.groupBy("s").count().where("count <> 5").isEmpty() and got.where("probes < 1").isEmpty()
    x = measures.check_top_k(got.drop("probes"), exactly(spark, g, [0, 1]), q.eps, q.delta)
    assert x.where("not ok_estimate or not ok_value").isEmpty()


def test_rounds_of_both_schedules_are_as_the_index_tells(spark, small):
    from walkpush import workloads

    g = Graph.load(spark, small, "handoff")
    each = g.guarantee().walks_each
    want = {r["schedule"]: r["rounds"] for r in workloads.index_cost(spark, small, ("handoff",), 4).collect()}
    assert walks.presample(g, A, each, 4).rounds == want["rounds"]
    assert walks.presample(g, A, each, 4, schedule="pipelined").rounds == want["pipelined"]


def test_load_relaxation():
    from walkpush.params import Guarantee

    q = Guarantee.of(1000, 30_000, p=4)
    wide, parts, load = q.scale_out(5)
    assert parts == 20 and load == q.load_cap() == 7500 and wide.walks_each == 5 * q.walks_each


def test_idle_parts_on_the_adversarial_graph(spark):
    g = Graph.of(two_cycle(spark, 200))
    from walkpush import workloads

    assert workloads.busy(g, 3, 8, 3, 50).where("busy_parts > 1").isEmpty()
    assert Graph.of(pendant(spark, 6)).vertices.where("v = 2 and out_deg = 1").count() == 1


def test_components_and_ledger(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (5, 6), (9, 9), (4, 3)], "a long, b long")
    assert {(r["node"], r["component"]) for r in components(e, stored).collect()} == {(1, 1), (2, 1), (3, 1), (4, 1), (5, 5), (6, 5)}
    assert components(e.where("a > 99"), stored).isEmpty()
    chain = spark.range(300).selectExpr("id as a", "id + 1 as b")
    assert components(chain, stored).where("component <> 0").isEmpty()
    book = Ledger()
    book.note("q", "sweep", 0)
    assert book.rounds("sweep") == 1 and book.frame(spark).count() == 1 and amortised_rounds(10, [4, 6]) == 10
