"""Top-k answers: sweeps end once k reserves are large enough, and walks are met once."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window, functions as F

from walkpush.combine import settle
from walkpush.blocks import Rounds, groups_of, run
from walkpush.graph import Graph
from walkpush.params import Guarantee, delta_prime, round_cap
from walkpush.push import SLACK, STATE, Pushed, kept, named, placed, start, sweep
from walkpush.session import cut, forget, loop_settings
from walkpush.walks import WalkIndex, index_for, index_of, settled_inside


def ranked(answer: DataFrame, k: int) -> DataFrame:
    """(s, rank, v, ppr): the k largest of each source at 9 digits, ties by id; each source's rows are cut to k before they meet."""
    rows = answer.withColumn("ppr", F.round("ppr", 9))
    own = Window.partitionBy("s").orderBy(F.col("ppr").desc(), "v")
    return rows.withColumn("rank", F.row_number().over(own)).where(F.col("rank") <= k).select("s", F.col("rank").cast("int").alias("rank"), "v", "ppr")


def top_k(g: Graph, ids: list[int], k: int, guarantee: Guarantee | None = None, index: WalkIndex | None = None, delta_rule: str = "printed", exit_rule: str = "printed", most: int | None = None) -> tuple[DataFrame, list[tuple]]:
    """((s, rank, v, ppr), trace rows (s, round, r_max, delta_prime, count)).

    Before each sweep the reserves of delta' or more are counted, a map-only count on the blocks; k of them end the
    source's sweeps. Its walks then number ceil(r w / r_max). Otherwise it ends as a single source does; under
    `strict` only where the halved error would also be met.
    """
    q = guarantee or g.guarantee()
    half = q.for_top_k()
    stop = half.stop if exit_rule == "strict" else q.stop
    most = most or round_cap(q, stop)
    ids = sorted(set(ids))

    def loop(x: Rounds) -> tuple[list[tuple], dict[int, float]]:
        trace, scale = [], {}
        for number in range(most + 1):
            now = {s: n for s, n in x.stats().items() if s not in scale}
            need = {s: delta_prime(half, n[0], delta_rule) for s, n in now.items() if n[0] > stop + SLACK}
            counts = x.count({s: n - SLACK for s, n in need.items()}) if number and need else {}
            for s, n in now.items():
                if s in need:
                    trace.append((s, number, n[0], need[s], counts.get(s, 0)))
                if s not in need or counts.get(s, 0) >= k or number == most:
                    scale[s] = q.walks_each / n[0] if s in need else float(q.omega)
            if len(scale) == len(x.ids):
                break
            x.step([s not in scale for s in x.ids])
        return trace, scale

    inside = None if index else settled_inside(g, q, lambda found: found[1])
    out, rows = run(g, [(x, q.alpha) for x in groups_of(g, ids)], loop, settled=inside)
    trace, ends = [x for noted, _ in out for x in noted], [x for _, scale in out for x in scale.items()]
    if inside is not None:
        return ranked(rows, k), trace
    pushed = Pushed(rows.join(named(g.spark, ends, "s long, scale double"), "s").select(*STATE, "scale"))
    answer = settle(pushed, index or index_for(g, q.alpha, q.walks_each, q.gamma), q, wanted=F.col("r") * F.col("scale"))
    return ranked(answer, k), trace


def top_k_naive(g: Graph, ids: list[int], k: int, guarantee: Guarantee | None = None) -> DataFrame:
    """The whole single-source answer at delta = 1 / n, then the k largest."""
    from walkpush.single_source import single_source

    return ranked(single_source(g, ids, guarantee), k)


def top_k_probe(g: Graph, ids: list[int], k: int, guarantee: Guarantee | None = None, index: WalkIndex | None = None) -> DataFrame:
    """Probe and check, a comparison: after each sweep settle, take the k largest, and stop once the k-th is at least (1 + eps) delta'.

    delta' is the threshold the residue meets with p_f / (n log n). (s, rank, v, ppr, rounds).
    """
    q = guarantee or g.guarantee()
    tight = Guarantee(q.n, q.m, q.alpha, q.eps, q.delta, q.p_f / (q.n * math.log(q.n)), q.p, q.gamma)
    index = index or index_of(g, q.alpha, q.walks_each)
    spark, done, ids = g.spark, [], sorted(set(ids))
    sources, most = g.sources(ids), round_cap(q, q.stop)
    with loop_settings(spark, g.parts):
        state, now = kept(placed(g, start(sources)), ids)
        for number in range(most + 1):
            top = {s: now.stats[s][0] for s in ids}
            scale = named(spark, [(s, q.walks_each / x if x > q.stop + SLACK else float(q.omega)) for s, x in top.items()], "s long, scale double")
            answer = cut(ranked(settle(Pushed(state.join(scale, "s")), index, q, wanted=F.col("r") * F.col("scale")), k))
            kth = {r["s"]: r["x"] for r in answer.where(F.col("rank") == k).select("s", F.col("ppr").alias("x")).collect()}
            out = [s for s, x in top.items() if x <= q.stop + SLACK or kth.get(s, 0.0) >= (1 + q.eps) * tight.factor * x / q.walks_each or number == most]
            old = state
            if out:
                gone = named(spark, [(s,) for s in out], "s long")
                done.append(answer.join(gone, "s", "left_semi").select("s", "rank", "v", "ppr", F.lit(number).alias("rounds")))
                state, ids = state.join(gone, "s", "left_anti").select(*STATE), [s for s in ids if s not in out]
            if not ids:
                break
            state, now = kept(sweep(g, state, q.alpha, ids, sources), ids)
            forget(old)
    return reduce(DataFrame.union, done)
