"""The findings of the second round about queries that are slow when they run alone: what they need no longer is not made."""

import random
from datetime import datetime, timedelta

import pytest

from walkpush import catalog, session, topk, walks
from walkpush.graph import Graph
from walkpush.single_source import single_source
from walkpush.sources.graphs import BUILDERS


@pytest.mark.parametrize("name", ("accuracy_topk", "l1_error", "precision_at_k", "accuracy_single"))
def test_accuracy_needs_no_placement(spark, small, duck, monkeypatch, name):
    """over a graph of one block neither a placement nor an index of rows is made, and the SQL's rows come."""

    def none(*a, **k):
        raise AssertionError("a placement or an index was made")

    monkeypatch.setattr(session, "_BUILT", {})
    monkeypatch.setattr(Graph, "placed", property(none))
    monkeypatch.setattr(walks, "presample", none)
    df = catalog.queries()[name](spark, small)
    columns = sorted(df.columns)
    got = sorted(map(tuple, df.select(*columns).collect()))
    assert got == sorted(duck.sql(f"select {', '.join(columns)} from ({catalog.oracles()[name]})").fetchall())


def test_answers_within_tasks_are_those_of_the_index(spark, small):
    """F4 top_k, F7 single_source: residues settled over ends held as an array give what the index of rows gives."""
    near = lambda df: sorted((r["s"], r["v"], round(r["ppr"], 12)) for r in df.collect())
    for name, dangling in (("handoff", "absorb"), ("cust2supp", "absorb"), ("cust2supp", "restart")):
        g = Graph.of(BUILDERS[name](spark, small), dangling)
        q, ids = g.guarantee(), [0, 2, 4]
        got, top = near(single_source(g, ids)), topk.top_k(g, ids, 10)
        assert ("ends", q.alpha, q.walks_each, walks.SEED) in g.indexes and (q.alpha, q.walks_each, walks.SEED) not in g.indexes
        index = walks.presample(g, q.alpha, q.walks_each)
        assert got == near(single_source(g, ids, index=index))
        want = topk.top_k(g, ids, 10, index=index)
        assert sorted(map(tuple, top[0].collect())) == sorted(map(tuple, want[0].collect())) and top[1] == want[1]


def test_unknown_sources_are_an_error_within_tasks(spark):
    g = Graph.of(spark.createDataFrame([(1, 2), (2, 1), (3, 1)], "src long, dst long"))
    for ids in ([4], [1, 4], [0]):
        with pytest.raises(ValueError, match="not a vertex"):
            single_source(g, ids)


def test_a_graph_without_edges_is_made(spark):
    g = Graph.of(spark.createDataFrame([], "src long, dst long"))
    assert (g.n, g.m, g.top, g.sinks) == (0, 0, 0, 0) and g.edges.count() == 0


def test_sizes_are_those_of_the_degrees(spark, small, monkeypatch):
    from walkpush import blocks as bl

    for name in ("cust2supp", "activity"):
        pairs = session.stored(BUILDERS[name](spark, small))
        one = Graph.of(pairs)
        sizes = one.n, one.m, one.top, one.sinks
        with monkeypatch.context() as x:
            x.setattr(bl, "EDGES_A_BLOCK", 1)
            several = Graph.of(pairs)
            assert sizes == (several.n, several.m, several.top, several.sinks)


def test_handoffs_are_leads_over_all_events(spark, tmp_path):
    """Ranges, ties and users that are null: a pair with null is none, as in SQL, and the next range's user does not step in."""
    import duckdb

    rng = random.Random(3)
    began = datetime(2024, 1, 1)
    for n in (0, 1, 3, 400):
        rows = [(i, began + timedelta(minutes=rng.randrange(1 + n // 3)), None if rng.random() < 0.2 else rng.randrange(9)) for i in range(n)]
        at = f"{tmp_path}/{n}/events.parquet"
        spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long").write.parquet(at)
        want = duckdb.sql(f"select distinct src, dst from (select user_id as src, lead(user_id) over (order by ts, event_id) as dst from '{at}/*.parquet') where src <> dst").fetchall()
        assert sorted(map(tuple, BUILDERS["handoff"](spark, f"{tmp_path}/{n}").collect())) == sorted(want)
