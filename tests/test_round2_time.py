"""The findings of the second round that were about time."""

from pyspark.sql import functions as F


def test_draws_over_arrays_are_the_draws_of_rows(spark):
    """F7 and others: md5 over arrays gives what the column function gives, for names of any length."""
    import numpy as np

    from walkpush.draws import Names
    from walkpush.functions import uniform

    rows = [(10**k + i, (7 * i) % 10**j, (i * i) % 130) for k in (0, 1, 4, 9, 10, 17) for j in (1, 3, 5) for i in range(200)] + [(-5, 1, 2)]
    names = Names(42, *(np.array(x) for x in zip(*[r[:2] for r in rows], strict=True)))
    got = names.draw("stop", np.arange(len(rows)), np.array([r[2] for r in rows]))
    frame = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i int, start long, walk_no long, step int")
    want = {r["i"]: r["u"] for r in frame.select("i", uniform(42, "stop", F.col("start"), F.col("walk_no"), F.col("step")).alias("u")).collect()}
    assert got.tolist() == [want[i] for i in range(len(rows))]
    assert names.draw("move", np.arange(900), 12).tolist() == names.draw("move", np.arange(900), np.full(900, 12)).tolist()


def test_sources_of_one_block_go_at_once(spark, small):
    """F10 and others: over a graph of one block the groups are tasks of one job, and give what one group gives."""
    from walkpush.blocks import blocks, groups_of, run
    from walkpush.graph import Graph
    from walkpush.push import sweeps, swept

    g = Graph.load(spark, small, "basket")
    ids = list(range(0, 40, 2))
    assert blocks(g).whole is not None and len(groups_of(g, ids)) > 1
    apart = sweeps(g, ids, 0.2, 4)
    (one,), rows = run(g, [(ids, 0.2)], lambda x: swept(x, None, 4, "early"))
    near = lambda x: tuple(round(y, 14) for y in x)  # noqa: E731  sums of one line and of several differ in their last bits
    assert apart.ends == one[1]
    assert [{k: near(v) for k, v in x.stats.items()} for x in apart.rounds] == [{k: near(v) for k, v in x.items()} for x in one[0]]
    key = lambda df: sorted(map(near, df.collect()))
    assert key(apart.state) == key(rows)


def test_a_batch_makes_the_walks_it_asks_for(spark, small):
    """F8: a batch's index, gamma times larger, grows with what is asked; answers are those of the whole one."""
    from walkpush import walks
    from walkpush.graph import Graph
    from walkpush.single_source import batch
    from walkpush.sources.graphs import BUILDERS

    g = Graph.of(BUILDERS["basket"](spark, small))
    q, near = g.guarantee(gamma=10), lambda df: sorted((r["s"], r["v"], round(r["ppr"], 12)) for r in df.collect())
    got = [near(batch(g, ids, q)[0]) for ids in ([0, 2], [0, 4], [4, 6])]
    made = walks.index_for(g, q.alpha, q.walks_each, 10).grown
    n = sum(x.count() for x in made.parts)
    assert 0 < n < g.n * q.walks_each and n == made.have.groupBy().sum("n").first()[0]
    whole = walks.index_of(g, q.alpha, q.walks_each)
    assert got == [near(batch(g, ids, q, whole)[0]) for ids in ([0, 2], [0, 4], [4, 6])]


def test_top_k_of_a_batch_makes_the_walks_it_asks_for(spark, small):
    """F11."""
    from walkpush import topk, walks
    from walkpush.graph import Graph

    g = Graph.load(spark, small, "handoff")
    q = g.guarantee(gamma=8)
    got = sorted(map(tuple, topk.top_k(g, [0, 1], 5, q)[0].collect()))
    assert ("grown", q.alpha, walks.SEED) in g.indexes
    assert got == sorted(map(tuple, topk.top_k(g, [0, 1], 5, q, walks.presample(g, q.alpha, q.walks_each))[0].collect()))


def test_counts_of_one_block_make_no_rounds(spark, small, monkeypatch):
    """over a graph of one block the pipeline of counts runs within tasks, and every walk ends once."""
    from walkpush.baselines import monte_carlo as mc, power as pw
    from walkpush.graph import Graph

    def none(*a, **k):
        raise AssertionError("a round was written")

    g = Graph.load(spark, small, "activity")
    exact = {(r["s"], r["v"]): r["ppr"] for r in pw.exact(g, [0, 2], 0.2).collect()}
    monkeypatch.setattr(mc, "cut", none)
    rows = mc.pipelined(g, [0, 2], 40_000, 0.2, inject=9_000, hub_sampling=True).collect()
    got = {(r["s"], r["v"]): r["ppr"] for r in rows}
    assert len(got) == len(rows) and all(abs(sum(p for (x, _), p in got.items() if x == s) - 1) < 1e-9 for s in (0, 2))
    assert max(abs(got.get(k, 0) - p) for k, p in exact.items()) < 0.01


def test_stored_walks_of_one_block_make_the_same_walks(spark, small, monkeypatch):
    """the rounds of a pipeline with stored walks, as arrays within a task: the same finished walks."""
    from walkpush import blocks as bl, walks
    from walkpush.baselines import monte_carlo as mc
    from walkpush.graph import Graph

    g = Graph.load(spark, small, "geo")
    short = walks.ShortWalks(mc.short_walks(g, 4, 3, 4), 4, 4)
    inside = walks.short_walks_inside(g, [0, 4], 60, 40, 0.5, walks.SEED, short)
    monkeypatch.setattr(bl, "EDGES_A_BLOCK", 0)
    rounds = mc.injected(g, [0, 4], 60, 0.5, 40, short=short).finished
    assert sorted(map(tuple, inside.collect())) == sorted(map(tuple, rounds.collect()))


def test_batches_within_tasks_are_batches(spark, small):
    """batches of a stream answered within tasks, the last one smaller: what `batch` gives to each."""
    from walkpush.graph import Graph
    from walkpush.single_source import batch, batches_inside

    g = Graph.load(spark, small, "handoff")
    users = [r["v"] for r in g.vertices.orderBy("v").limit(5).collect()]
    chunks = [users[:3], users[3:]]
    got = batches_inside(g, spark.createDataFrame([(i, s) for i, x in enumerate(chunks) for s in x], "batch_no long, s long"), 3)
    near = lambda df: sorted((r["s"], r["v"], round(r["ppr"], 12)) for r in df.collect())
    assert near(got) == sorted(x for own in chunks for x in near(batch(g, own, g.guarantee(gamma=len(own)))[0]))
