"""Single-source answers: sweep, then settle; one by one or in batches."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window, functions as F

from walkpush.blocks import WIDE, Inside, blocks, one_block
from walkpush.combine import settle
from walkpush.graph import Graph
from walkpush.ledger import Ledger
from walkpush.params import Guarantee, round_cap
from walkpush.push import SLACK, Pushed, sweep_batch, swept
from walkpush.session import ship
from walkpush.walks import MOST_ENDS, WalkIndex, ends_of, index_for, index_of, settled_inside, spread_over


def single_source(g: Graph, ids: list[int], guarantee: Guarantee | None = None, index: WalkIndex | None = None, rule: str = "guarantee", draw: str = "prefix", most: int | None = None, ledger: Ledger | None = None) -> DataFrame:
    """(s, v, ppr) for each source: sweeps until its largest residue needs no more walks than the index has, then settles."""
    q = guarantee or g.guarantee()
    if index is None and (rule, draw) == ("guarantee", "prefix") and (inside := settled_inside(g, q)) is not None:
        return push_for(g, ids, q, most, ledger, inside).state
    pushed = push_for(g, ids, q, most, ledger)
    return settle(pushed, index or index_of(g, q.alpha, q.walks_each), q, rule, draw)


def push_for(g: Graph, ids: list[int], q: Guarantee, most: int | None = None, ledger: Ledger | None = None, settled=None) -> Pushed:
    """Each source swept to its own stop; `most` ends it earlier, past the bound on sweeps none is needed. settled: as `run` has it."""
    return sweep_batch(g, ids, q.alpha, lambda r_max, r_sum: r_max <= q.stop + SLACK, most or round_cap(q, q.stop), ledger, settled=settled)


def batch(g: Graph, ids: list[int], guarantee: Guarantee, index: WalkIndex | None = None, most: int | None = None, emit: str = "early", ledger: Ledger | None = None) -> tuple[DataFrame, Pushed]:
    """((s, v, ppr), sweeps) for gamma sources at once over a gamma times larger index.

    A source is done when its residue's sum is at most m / omega and its maximum at most the stop. early: it leaves the
    state then; end: all stay until all are done.
    """
    q = guarantee
    pushed = batch_sweeps(g, ids, q, most, emit, ledger)
    return settle(pushed, index or index_for(g, q.alpha, q.walks_each, q.gamma), q), pushed


def batch_sweeps(g: Graph, ids: list[int], q: Guarantee, most: int | None = None, emit: str = "early", ledger: Ledger | None = None) -> Pushed:
    """The sweeps of a batch."""
    done, cap = batch_rule(q)
    return sweep_batch(g, ids, q.alpha, done, most or cap, ledger, emit=emit)


def batch_rule(q: Guarantee) -> tuple[Callable[[float, float], bool], int]:
    """(whether a source of a batch is done, the sweeps after which all are)."""
    limit = q.m / q.omega
    return lambda r_max, r_sum: r_sum <= limit + SLACK and r_max <= q.stop + SLACK, round_cap(q, min(q.stop, limit))


def batches_inside(g: Graph, sources: DataFrame, most: int) -> DataFrame | None:
    """(s, v, ppr) of what `batch` gives to each batch of sources (s, batch_no), at most `most` a batch and gamma its size, over
    a graph of one block: a task has the block and the ends of the walks and answers whole batches. None where these are
    more than a task can hold.
    """
    import numpy as np
    import pyarrow as pa

    q = g.guarantee(gamma=most)
    if not one_block(g) or g.n * q.walks_each > MOST_ENDS:
        return None
    ship(g.spark)
    each, restart, alpha, n, m = q.walks_each, g.dangling == "restart", q.alpha, g.n, g.m
    block, ends = blocks(g).whole, ends_of(g, alpha, each)

    def answered(table: pa.Table) -> pa.Table:
        ids = sorted(set(table.column("s").to_pylist()))
        q, none, out = Guarantee.of(n, m, gamma=len(ids), alpha=alpha), np.zeros(0, np.int64), []
        done, most = batch_rule(q)
        part, end = block.value, ends.value
        for i in range(0, len(ids), WIDE):
            x = Inside(ids[i : i + WIDE], alpha, 1.0, True, restart, none, none).begin(part)
            swept(x, done, most, "early")
            for s, r, p in zip(x.ids, x.state.r, x.state.p, strict=True):
                met, ppr = spread_over(r, p, float(q.omega), end, each, q.walks_each)
                out.append(pa.table({"s": pa.array(np.full(len(met), s, np.int64)), "v": pa.array(part.v[met]), "ppr": pa.array(ppr)}))
        return pa.concat_tables(out)

    tasks = 4 * g.spark.sparkContext.defaultParallelism  # named, lest few small rows become one task
    return sources.select("batch_no", "s").repartition(tasks, "batch_no").groupBy("batch_no").applyInArrow(answered, "s long, v long, ppr double")


def batches(sources: DataFrame, gamma: int) -> DataFrame:
    """(s, batch_no): sources in order of id, gamma at a time. The query set is the user's; its ids are one small window."""
    return sources.select("s", F.floor((F.row_number().over(Window.orderBy("s")) - 1) / gamma).cast("int").alias("batch_no"))
