"""The findings of the third round, on size: what a query keeps on the driver, in a task or on disk does not grow with its rounds."""

from walkpush import catalog


def test_load_of_all_rounds_is_not_one_plan(spark, small, duck):
    """F7 sweep_load_placed: each round is a job of its own, the result reads a row a pair of parts; the SQL's rows come."""
    df = catalog.queries()["sweep_load_placed"](spark, small)
    columns = sorted(df.columns)
    got = sorted(map(tuple, df.select(*columns).collect()))
    assert got == sorted(duck.sql(f"select {', '.join(columns)} from ({catalog.oracles()['sweep_load_placed']})").fetchall())
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Relation") == 2 and "Union" not in plan


def test_edges_in_files_move_as_those_in_memory(spark, small, monkeypatch):
    """F8 workload_gamma, F2 workload_top_k_rounds, F4 workload_parameters: a graph beyond one block's edges is swept by tasks
    alone, over tiles in files, without a placement; dense rounds and those of few vertices give what a block in memory gives."""
    from walkpush import blocks as bl, session, workloads
    from walkpush.graph import Graph
    from walkpush.push import swept
    from walkpush.sources.graphs import BUILDERS

    def none(*a, **k):
        raise AssertionError("a placement was made")

    for name, dangling in (("handoff", "absorb"), ("cust2supp", "absorb"), ("cust2supp", "restart")):
        pairs = session.stored(BUILDERS[name](spark, small))
        out = []
        for edges in (bl.EDGES_A_BLOCK, 64):
            with monkeypatch.context() as x:
                x.setattr(bl, "EDGES_A_BLOCK", edges)
                x.setattr(bl, "IN_FILES", 1 << 20)
                x.setattr(Graph, "placed", property(none))
                g = Graph.of(pairs, dangling)
                ids = workloads.spaced(g, 5)
                got = bl.run(g, [(own, 0.2) for own in bl.groups_of(g, ids)], lambda x: (swept(x, None, 12, "early")[0], x.state.r.tolist(), x.state.p.tolist()), state=False)[0]
                assert (edges > 64 or bl.in_files(g)) and len(got) == len(ids)
                out.append((g.n, g.m, g.top, g.sinks, ids, [(s, [round(y, 12) for y in n]) for rounds, _, _ in got for one in rounds for s, n in one.items()], [[round(y, 12) for line in r + p for y in line] for _, r, p in got]))
        assert out[0] == out[1]
    with monkeypatch.context() as x:
        x.setattr(bl, "IN_FILES", 1 << 20)
        x.setattr(bl, "MOST_PLACES", 5)
        x.setattr(bl, "EDGES_A_BLOCK", 64)
        g = Graph.of(pairs)
        assert not bl.inside(g) and g.n == out[0][0]
