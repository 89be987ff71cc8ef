"""The experiments, re-expressed on the given tables: which method wins, and how each measure moves with each parameter.

Rounds and errors are functions of the graph and the seed; seconds, the only values that differ between runs, are
`batch_seconds` and `index_seconds`, which the bench runs.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, functions as F

from walkpush import measures, params, partition, walks
from walkpush.baselines import monte_carlo as mc, power as pw, push_then_walk as ptw
from walkpush.blocks import Rounds, blocks, groups_of, inside, run
from walkpush.graph import Graph
from walkpush.push import SLACK, push_rounds, sweep_batch, swept
from walkpush.session import cut, evenly, once, stored
from walkpush.single_source import batch, single_source
from walkpush.sources.graphs import pendant, two_cycle

ALPHA = 0.2
GRAPHS = ("basket", "supplychain", "handoff", "props", "docsrc", "activity")


def spaced(g: Graph, count: int) -> list[int]:
    """`count` sources evenly spaced in id order among the vertices with out-edges, or all where there are fewer."""
    if inside(g):  # the block has its vertices in order; no placement is made for it
        part = blocks(g).whole.value
        own = part.v[part.deg > 0]
        return [int(own[i * len(own) // count]) for i in range(count)] if len(own) > count else own.tolist()
    return evenly(g.vertices.where("out_deg > 0").select("v"), count)


def traced(g: Graph, ids: list[int], levels: dict[float, tuple[float, float]]) -> dict[float, list[dict]]:
    """By alpha, for each round the (r_max, r_sum) of each source until they are at most the alpha's (stop, r_sum): what any
    looser rule needs. No state is kept; over a graph of one block all sources and alphas go at once."""
    most = {alpha: params.round_cap(g.guarantee(alpha=alpha), min(level)) for alpha, level in levels.items()}
    ids = sorted(set(ids))
    groups = [(own, alpha) for alpha in levels for own in groups_of(g, ids)]

    def loop(x: Rounds) -> list[dict]:
        stop, low = levels[x.alpha]
        return swept(x, lambda a, b: a <= stop + SLACK and b <= low + SLACK, most[x.alpha], "early")[0]

    out = {alpha: [] for alpha in levels}
    for (_, alpha), got in zip(groups, run(g, groups, loop, state=False)[0], strict=True):
        rounds = out[alpha]
        rounds += [{} for _ in got[len(rounds) :]]
        for mine, x in zip(rounds, got, strict=False):
            mine |= x
    return out


def first(rounds: list[dict], s: int, rule) -> int:
    """The first round at which rule(r_max, r_sum) holds for a source."""
    return next(i for i, x in enumerate(rounds) if rule(x[s][0], x[s][1]))


def compare_methods(spark: SparkSession, d: str, graphs: tuple[str, ...] = GRAPHS, ids: list[int] | None = None) -> DataFrame:
    """Single-source answers of all methods on each graph (10 spaced sources): rounds taken, worst relative error, violations.

    Plain and pipelined Monte-Carlo walk the same walks; the walks are made once, and the plain one's rounds are those of
    its longest walk.
    """
    rows = []
    for name in graphs:
        g = Graph.load(spark, d, name)
        q = g.guarantee()
        own = ids or spaced(g, 10)
        exact = stored(pw.exact(g, own, ALPHA))
        index, enough = walks.index_of(g, ALPHA, q.walks_each), ptw.sufficient_index(g, q)
        swept = sweep_batch(g, own, ALPHA, lambda a, b, q=q: a <= q.stop + SLACK, params.round_cap(q, q.stop))
        state, pushes = ptw.threshold_push(g, own, ALPHA, q.push_threshold)
        piped = mc.injected(g, own, q.omega, ALPHA)
        sampled = stored(mc.frequencies(piped.finished, q.omega))
        longest = piped.finished.agg(F.max("steps")).first()[0] + 1
        fresh = ptw.pushed_then_walked(g, state, q)
        methods = {
            "sweep_and_settle": (single_source(g, own, q, index), max(swept.ends.values()) + 1),
            "power": (pw.power(g, own, ALPHA, q.power_rounds), q.power_rounds),
            "pipelined_mc": (sampled, piped.rounds),
            "monte_carlo": (sampled, longest),
            "push_then_walk": (fresh, None),
            "push_then_walk_indexed": (ptw.pushed_then_walked(g, state, q, enough), pushes + 1),
        }
        for method, (df, rounds) in methods.items():
            x = measures.check_single(df, exact, q.eps, q.delta).agg(F.max("worst_rel"), F.sum("violations")).first()
            rows.append((name, method, rounds if rounds is not None else pushes + enough.rounds, round(float(x[0]), 9), int(x[1])))
    return spark.createDataFrame(rows, "graph string, method string, rounds int, worst_rel double, violations long")


def top_k_rounds(spark: SparkSession, d: str, graphs: tuple[str, ...] = ("basket",), ks: tuple[int, ...] = (1, 10, 50, 100), ids: list[int] | None = None) -> DataFrame:
    """Sweeps that top-k needs for each k beside the whole answer's, for each source."""
    rows = []
    for name in graphs:
        g = Graph.load(spark, d, name)
        own, stop = ids or spaced(g, 10), g.guarantee().stop
        whole, traces = counted(g, own, {"printed": ("printed", stop)})
        for k in ks:
            sweeps = top_k_sweeps(traces["printed"], own, k)
            for s in own:
                all_ = first(whole, s, lambda a, b, stop=stop: a <= stop + SLACK)
                rows.append((name, k, s, sweeps.get(s, all_), all_))
    return spark.createDataFrame(rows, "graph string, k int, s long, top_k_sweeps int, single_source_sweeps int")


def counted(g: Graph, ids: list[int], rules: dict[str, tuple[str, float]]) -> tuple[list[dict], dict[str, list[tuple]]]:
    """(numbers of each round, rows (s, round, r_max, delta_prime, count) by name): the traces of top-k under several (delta rule, stop).

    Neither k nor the rules move the sweeps, only where they end: one run until all have ended gives each of them.
    """
    q = g.guarantee(alpha=ALPHA)
    half, low = q.for_top_k(), min(stop for _, stop in rules.values())
    most = params.round_cap(q, low)

    def loop(x: Rounds) -> tuple[list[dict], list[tuple]]:
        rounds, noted = [], []
        for number in range(most + 1):
            now = x.stats()
            rounds.append(now)
            asked = [(name, s, n[0], params.delta_prime(half, n[0], rule)) for name, (rule, stop) in rules.items() for s, n in now.items() if n[0] > stop + SLACK]
            if not asked:
                break
            found = x.counts([(s, least - SLACK) for _, s, _, least in asked]) if number else [0] * len(asked)
            noted += [(name, s, number, top, least, n) for (name, s, top, least), n in zip(asked, found, strict=True)]
            x.step()
        return rounds, noted

    whole, traces = [], {name: [] for name in rules}
    for rounds, noted in run(g, [(own, ALPHA) for own in groups_of(g, ids)], loop, state=False)[0]:
        whole += [{} for _ in rounds[len(whole) :]]
        for own, x in zip(whole, rounds, strict=False):
            own |= x
        for name, *row in noted:
            traces[name].append(tuple(row))
    return whole, traces


def top_k_sweeps(trace: list[tuple], ids: list[int], k: int) -> dict[int, int]:
    """The round at which each source had k large reserves; none for a source that ended otherwise."""
    return {s: min(r[1] for r in trace if r[0] == s and r[4] >= k) for s in ids if any(r[0] == s and r[4] >= k for r in trace)}


def gamma_rounds(spark: SparkSession, d: str, name: str = "basket", gammas: tuple[int, ...] = (1, 4, 10, 50, 200), sources: int = 200) -> DataFrame:
    """Sweeps of a source as the cluster and the index grow gamma times; the bound beside them.

    The sweeps of a source do not depend on gamma, only where they end does: one run until the strictest rule holds.
    """
    g = Graph.load(spark, d, name)
    ids, rows = spaced(g, sources), []
    rules = {gamma: g.guarantee(gamma=gamma) for gamma in gammas}
    limit = g.m / g.guarantee().omega
    rounds = traced(g, ids, {ALPHA: (min(q.stop for q in rules.values()), limit)})[ALPHA]
    for gamma, q in rules.items():
        rows += [(gamma, s, first(rounds, s, lambda a, b, q=q: b <= limit + SLACK and a <= q.stop + SLACK), params.sweep_bound(q)) for s in ids]
    return spark.createDataFrame(rows, "gamma int, s long, sweeps int, bound int")


def parameter_sensitivity(spark: SparkSession, d: str, graphs: tuple[str, ...] = GRAPHS, count: int = 10) -> DataFrame:
    """Sweeps of each source and walks a vertex as eps, alpha and gamma move from their defaults; k is top_k_rounds'."""
    rows = []
    for name in graphs:
        g = Graph.load(spark, d, name)
        ids = spaced(g, count)
        moves = [("eps", v) for v in (0.1, 0.3, 0.5, 1.0)] + [("gamma", v) for v in (1, 4, 10, 50, 200)] + [("alpha", v) for v in (0.1, 0.15, 0.2, 0.5)]
        rules = [(label, v, g.guarantee(**{label: v})) for label, v in moves]
        alphas = sorted({q.alpha for _, _, q in rules})
        rounds = traced(g, ids, {alpha: (min(q.stop for _, _, q in rules if q.alpha == alpha), 1.0) for alpha in alphas})
        for alpha in alphas:
            own = [r for r in rules if r[2].alpha == alpha]
            rows += [(name, label, float(v), s, first(rounds[alpha], s, lambda a, b, q=q: a <= q.stop + SLACK), q.walks_each, q.omega) for label, v, q in own for s in ids]
    return spark.createDataFrame(rows, "graph string, parameter string, value double, s long, sweeps int, walks_each long, omega long")


def busy(g: Graph, source: int, parts: int, rounds: int, count: int = 200) -> DataFrame:
    """(method, round, busy_parts, busiest): parts of `v mod parts` at work on one source, by walks and by sweeps."""
    out = None
    for i, state in enumerate(push_rounds(g, [source], ALPHA, rounds)):
        one = state.select(F.lit("sweep").alias("method"), F.lit(i).alias("round"), F.pmod("v", F.lit(parts)).alias("part"))
        out = one if out is None else out.union(one)
    start = g.sources([source]).select(F.col("s").alias("v"), "salt", F.col("deg").alias("out_deg"))
    active = walks.arrived(g, walks.seeds(start, 0, count), ALPHA, walks.SEED)
    for i in range(rounds):
        active = cut(active)
        out = out.union(active.select(F.lit("walk"), F.lit(i), F.pmod("cur", F.lit(parts))))
        active = walks.arrived(g, walks.moved(g, active.where("not over")), ALPHA, walks.SEED)
    n = out.groupBy("method", "round", "part").agg(F.count(F.lit(1)).alias("n"))
    return n.groupBy("method", "round").agg(F.count(F.lit(1)).cast("int").alias("busy_parts"), F.max("n").alias("busiest"))


def adversarial_load(spark: SparkSession, d: str, parts: int = 8, rounds: int = 10) -> DataFrame:
    """Busy parts and the busiest part's share, walks against sweeps, on graphs whose walks crowd: all edges to two
    vertices, a pendant vertex, a tree of many leaves, five hubs."""
    shapes = {
        "two_cycle": (once(spark, ("two_cycle",), lambda: Graph.of(two_cycle(spark, 1000))), 3), "pendant": (once(spark, ("pendant",), lambda: Graph.of(pendant(spark, 200))), 2),
        "geo": (Graph.load(spark, d, "geo"), 0), "activity": (Graph.load(spark, d, "activity"), 0),
    }
    out = None
    for name, (g, source) in shapes.items():
        one = busy(g, source, parts, rounds).select(F.lit(name).alias("graph"), "method", "round", "busy_parts", "busiest")
        out = one if out is None else out.union(one)
    return out


def part_load(spark: SparkSession, d: str, graphs: tuple[str, ...] = GRAPHS, counts: tuple[int, ...] = (4, 8, 16, 32)) -> DataFrame:
    """The largest and the mean load of a part as the same graph is dealt to more, smaller parts, longest first."""
    rows = []
    for name in graphs:
        g = Graph.load(spark, d, name)
        for parts in counts:
            top, total = partition.balance(partition.lpt_assign(g, parts)).agg(F.max("edges"), F.sum("edges")).first()
            rows.append((name, parts, top, round(total / parts, 6)))
    return spark.createDataFrame(rows, "graph string, parts int, largest long, mean double")


def index_cost(spark: SparkSession, d: str, graphs: tuple[str, ...] = GRAPHS, waves: int = 4) -> DataFrame:
    """Rounds that the walk index costs in `waves` waves under each schedule: a wave takes as many as its longest walk
    has places; one after the other these add up, in a pipeline a wave starts a round after the one before."""
    rows = []
    for name in graphs:
        g = Graph.load(spark, d, name)
        each = g.guarantee().walks_each
        size = -(-each // waves)
        wave = F.floor(F.col("walk_no") / size).alias("wave")
        got = walks.index_of(g, ALPHA, each).walks.groupBy(wave).agg(F.max("steps").alias("top"), F.count(F.lit(1)).alias("n")).collect()
        total = sum(r["n"] for r in got)
        rows += [(name, "rounds", sum(r["top"] + 1 for r in got), total), (name, "pipelined", max(r["wave"] + r["top"] + 1 for r in got), total)]
    return spark.createDataFrame(rows, "graph string, schedule string, rounds long, walks long")


def growth(spark: SparkSession, d: str, graphs: tuple[str, ...] = GRAPHS) -> DataFrame:
    """Size, index, sweeps (the most of 10 sources), their bound and power iteration's rounds of each graph."""
    rows = []
    for name in graphs:
        g = Graph.load(spark, d, name)
        q, ids = g.guarantee(), spaced(g, 10)
        rounds = traced(g, ids, {ALPHA: (q.stop, 1.0)})[ALPHA]
        most = max(first(rounds, s, lambda a, b, q=q: a <= q.stop + SLACK) for s in ids)
        rows.append((name, g.n, g.m, q.walks_each, most, params.sweep_bound(q), q.power_rounds))
    return spark.createDataFrame(rows, "graph string, n long, m long, walks_each long, sweeps int, bound int, power_rounds int")


def delta_rules(spark: SparkSession, d: str, rules: tuple[str, ...], ks: tuple[int, ...], name: str = "basket") -> DataFrame:
    g, rows = Graph.load(spark, d, name), []
    ids, stop = spaced(g, 10), g.guarantee().stop
    whole, traces = counted(g, ids, {rule: (rule, stop) for rule in rules})
    for rule in rules:
        for k in ks:
            sweeps = top_k_sweeps(traces[rule], ids, k)
            rows += [(rule, k, s, sweeps.get(s, first(whole, s, lambda a, b: a <= stop + SLACK))) for s in ids]
    return spark.createDataFrame(rows, "delta_rule string, k int, s long, sweeps int")


def exit_rules(spark: SparkSession, d: str, k: int, name: str = "basket") -> DataFrame:
    g, rows = Graph.load(spark, d, name), []
    q, ids = g.guarantee(), spaced(g, 10)
    levels = {"printed": q.stop, "strict": q.for_top_k().stop}
    whole, traces = counted(g, ids, {rule: ("printed", level) for rule, level in levels.items()})
    for rule, level in levels.items():
        sweeps = top_k_sweeps(traces[rule], ids, k)
        rows += [(rule, s, sweeps.get(s, first(whole, s, lambda a, b, level=level: a <= level + SLACK))) for s in ids]
    return spark.createDataFrame(rows, "exit_rule string, s long, sweeps int")


def _timed(make) -> tuple[DataFrame, float]:
    began = time.time()
    df = make()
    df.write.format("noop").mode("overwrite").save()
    return df, round(time.time() - began, 3)


def batch_seconds(spark: SparkSession, d: str, name: str = "basket", gammas: tuple[int, ...] = (1, 4, 10, 50, 200), sources: int = 200) -> list[tuple[int, int, float]]:
    """(gamma, queries, seconds a query) as `sources` queries are answered in batches of gamma, over graphs of gamma times as many parts (within 16 times)."""
    rows = []
    for gamma in gammas:
        g = Graph.load(spark, d, name, parts=None if gamma == 1 else min(16, gamma) * Graph.load(spark, d, name).parts)
        ids, q, seconds = spaced(g, sources), g.guarantee(gamma=gamma), 0.0
        walks.index_of(g, ALPHA, q.walks_each)
        for i in range(0, len(ids), gamma):
            seconds += _timed(lambda own=ids[i : i + gamma], g=g, q=q: batch(g, own, q)[0])[1]
        rows.append((gamma, len(ids), round(seconds / len(ids), 3)))
    return rows


def index_seconds(spark: SparkSession, d: str, name: str = "basket", waves: int = 4) -> list[tuple[str, int, float]]:
    """(schedule, rounds, seconds) of building the walk index."""
    g, rows = Graph.load(spark, d, name), []
    for schedule in ("rounds", "pipelined"):
        began = time.time()
        index = walks.presample(g, ALPHA, g.guarantee().walks_each, waves, schedule=schedule)
        index.walks.count()
        rows.append((schedule, index.rounds, round(time.time() - began, 3)))
        index.walks.unpersist()
    return rows
