"""Queries do the whole job: inputs on which a shortened one would differ."""

import itertools
import random
from datetime import datetime, timedelta

from pyspark.sql import functions as F

from walkpush import partition, streaming, walks, workloads
from walkpush.baselines import monte_carlo as mc
from walkpush.graph import Graph
from walkpush.operators import joins, windows
from walkpush.sources.graphs import pendant

def test_every_user_of_the_stream_is_served(spark, tmp_path):
    began = datetime(2024, 1, 1)
    rows = [(i, began + timedelta(minutes=i), i * 7 % 60, "view", 1.0, "{}") for i in range(180)]
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").write.parquet(f"{tmp_path}/events.parquet")
    got = streaming.stream_ppr_queries(spark, str(tmp_path)).groupBy("s").agg(F.sum("ppr").alias("x"), F.countDistinct("v").alias("vs"), F.count("v").alias("n")).collect()
    assert sorted(r["s"] for r in got) == list(range(60))
    assert all(abs(r["x"] - 1) < 1e-6 and r["vs"] == r["n"] for r in got)


def test_batches_of_all_customers(spark, tmp_path):
    for n in (3, 403):
        spark.range(n).select((F.col("id") * 3).alias("c_custkey")).write.parquet(f"{tmp_path}/{n}/customer.parquet")
        got = [r["batch"] for r in windows.win_ntile_batches(spark, f"{tmp_path}/{n}").orderBy("c_custkey").collect()]
        assert got == sorted(i % 5 + 1 for i in range(n))


def test_copurchases_equal_brute_force(spark):
    held = {c: {p for p in range(12) if p == 0 or (c * 5 + p * 3) % 4 == 0} for c in range(25)}
    pairs = spark.createDataFrame([(c, p) for c, own in held.items() for p in own], "c long, p long")
    want = {(a, b, len(held[a] & held[b])) for a, b in itertools.combinations(held, 2) if len(held[a] & held[b]) >= 3}
    for block in (3, 1000):
        assert {tuple(r) for r in joins.copurchases(pairs, 3, block).collect()} == want


def test_loads_are_those_of_longest_first_at_any_size(spark):
    rng = random.Random(5)
    g = Graph.of(spark.createDataFrame(sorted({(0 if rng.random() < 0.4 else rng.randrange(60), i) for i in range(1, 400) for _ in range(3)}), "src long, dst long"))
    exact = sorted(tuple(r) for r in partition.balance(partition.lpt_assign(g, 5)).collect())
    for heavy in (1, 7, 100):
        got = partition.lpt_assign(g, 5, heavy)
        assert got.select("v").distinct().count() == g.n and got.count() > g.n and sorted(tuple(r) for r in partition.balance(got).collect()) == exact
    for _ in range(200):
        totals, size, count = [rng.randrange(30) for _ in range(4)], rng.randint(1, 6), rng.randint(1, 40)
        want, now = [0] * 4, list(totals)
        for _ in range(count):
            p = min(range(4), key=lambda i: (now[i], i))
            want[p], now[p] = want[p] + 1, now[p] + size
        assert partition.class_counts(totals, size, count) == want


def test_short_walks_carry_monte_carlo(spark):
    g = Graph.of(spark.createDataFrame([(1, 2), (1, 3), (2, 3), (3, 1), (4, 3)], "src long, dst long"))
    stored, alpha = mc.short_walks(g, 1, 3, 300, 0.5), 0.5
    plain = {r["v"]: r["ppr"] for r in mc.monte_carlo(g, [1], 600, alpha).collect()}
    got = {r["v"]: r["ppr"] for r in mc.pipelined(g, [1], 600, alpha, inject=600, short=walks.ShortWalks(stored, 1, 300)).collect()}
    assert abs(sum(got.values()) - 1) < 1e-9 and got != plain and set(got) == set(plain)
    assert all(abs(got[v] - plain[v]) < 0.1 for v in plain)
    # a stored walk begins with a move and leaves the stop of its last place to who takes it
    assert stored.where("not over and steps <> 3").isEmpty() and 0.58 < stored.where("over and steps = 1").count() / stored.where("over").count() < 0.75  # 0.5 / (1 - 0.5 ** 2) = 0.67


def test_workloads_cover_the_survey(spark, small):
    g = Graph.load(spark, small, "handoff")
    ids = workloads.spaced(g, 10)
    assert len(ids) == 10 and g.vertices.where(F.col("v").isin(ids) & (F.col("out_deg") > 0)).count() == 10
    rows = workloads.compare_methods(spark, small, ("handoff",), ids[:2]).collect()
    assert {r["method"] for r in rows} == {"sweep_and_settle", "power", "pipelined_mc", "monte_carlo", "push_then_walk", "push_then_walk_indexed"}
    assert all(r["violations"] == 0 for r in rows)
    assert {x[0] for x in workloads.batch_seconds(spark, small, "handoff", (1, 4), 4)} == {1, 4}
    assert {x[0] for x in workloads.index_seconds(spark, small, "handoff")} == {"rounds", "pipelined"}


def test_late_rows_are_dropped(spark, small):
    n = streaming.table(spark, small, "events").count()
    got = streaming.stream_late(spark, small).agg(F.sum("n")).first()[0]
    assert 0 < got < 0.6 * n
