"""Balanced placement: longest processing time first, splitting of heavy vertices, and hash placement to compare."""

from __future__ import annotations

import heapq
from typing import TYPE_CHECKING

from pyspark.sql import DataFrame, functions as F

from walkpush.session import in_order, stored

if TYPE_CHECKING:
    from walkpush.graph import Graph


def items(vertices: DataFrame, cap: int) -> DataFrame:
    """(v, chunk, load): what is placed. A vertex with more than `cap` out-edges falls into chunks of at most `cap`.

    The load of a chunk is its out-edges and an even share of the vertex's in-edges; of a whole vertex in + out degree.
    """
    chunks = F.greatest(F.lit(1), F.ceil(F.col("out_deg") / F.lit(float(cap)))).cast("int")
    rows = vertices.select("v", "out_deg", "in_deg", chunks.alias("chunks")).withColumn("chunk", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    out = F.least(F.lit(cap), F.col("out_deg") - F.col("chunk") * cap)
    inside = F.floor(F.col("in_deg") / F.col("chunks")) + (F.col("chunk") < F.col("in_deg") % F.col("chunks")).cast("int")
    return rows.select("v", "chunk", (out + inside).cast("int").alias("load"))


def longest_first(rows: DataFrame, parts: int, heavy: int = 4096) -> DataFrame:
    """(v, chunk, part, load): each item, the longest first, to the part with the least load so far, then the lowest.

    The `heavy` largest are placed one by one (a bounded list on the driver). The rest are placed by load class, for
    which the driver needs a count a class: the parts that the one-by-one rule gives to a class come round in a fixed
    order while no further part joins in, so a class is a few turns, and an item finds its part by its place in the class.
    """
    spark = rows.sparkSession
    top = rows.orderBy(F.col("load").desc(), "v", "chunk").limit(heavy).collect()
    heap = [(0, p) for p in range(parts)]
    placed = []
    for r in top:
        total, p = heapq.heappop(heap)
        placed.append((r["v"], r["chunk"], p, r["load"]))
        heapq.heappush(heap, (total + r["load"], p))
    head = spark.createDataFrame(placed, "v long, chunk int, part int, load int")
    if len(top) < heavy:
        return head
    known = F.broadcast(head.select("v", "chunk"))
    rest = stored(in_order(rows.join(known, ["v", "chunk"], "left_anti").select("v", "chunk", "load"), [F.col("load").desc(), F.col("v"), F.col("chunk")]))
    totals, first, ends = [total for total, _ in sorted(heap, key=lambda x: x[1])], 0, []
    for r in rest.groupBy("load").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("load").desc()).collect():
        got = turns(totals, r["load"], r["n"])
        for start, order in got:
            ends.append((r["load"], first + start, order))
        totals = [t + k * r["load"] for t, k in zip(totals, class_counts(totals, r["load"], r["n"]), strict=True)]
        first += r["n"]
    of_load: dict[int, list] = {}
    for load, start, order in ends:
        of_load.setdefault(load, []).append((start, order))
    classes = F.broadcast(spark.createDataFrame(list(of_load.items()), "load int, turns array<struct<start: bigint, parts: array<int>>>"))
    own = rest.join(classes, "load").withColumn("turn", F.element_at(F.filter("turns", lambda t: t["start"] <= F.col("position")), -1))
    part = F.expr("turn.parts[cast((position - turn.start) % size(turn.parts) as int)]")
    return head.union(own.select("v", "chunk", part.alias("part"), "load"))


def turns(totals: list[int], size: int, count: int) -> list[tuple[int, list[int]]]:
    """(first item, parts in turn) where `count` items of one size go one by one to the least total, then the lowest part.

    A part of total t joins in at turn t // size of the sizes; from then on it gets an item a turn, in order of (t mod size,
    part). A new list begins where a part joins.
    """
    size = max(1, size)
    joins = sorted({t // size for t in totals})
    out, first = [], 0
    for k, now in enumerate(joins):
        order = [p for _, p in sorted((t % size, p) for p, t in enumerate(totals) if t // size <= now)]
        out.append((first, order))
        if k + 1 < len(joins):
            first += len(order) * (joins[k + 1] - now)
        if first >= count:
            break
    return out


def class_counts(totals: list[int], size: int, count: int) -> list[int]:
    """How many of `count` items of one size each part gets where each goes to the least total, then the lowest part.

    The k-th item of a part with total t would go there at level t + k size; those at the `count` lowest levels do.
    """
    size = max(1, size)
    up_to = lambda level: [max(0, (level - t) // size + 1) for t in totals]
    low, high = min(totals) - 1, max(totals) + size * count
    while high - low > 1:  # the highest level whose items all fit
        middle = (low + high) // 2
        low, high = (middle, high) if sum(up_to(middle)) <= count else (low, middle)
    taken, left = up_to(low), count - sum(up_to(low))
    for p, more in enumerate(up_to(low + 1)):
        if left and more > taken[p]:
            taken[p], left = taken[p] + 1, left - 1
    return taken


def by_hash(rows: DataFrame, parts: int) -> DataFrame:
    """(v, chunk, part, load): the remainder of the id, chunks of a vertex one part after the other."""
    return rows.select("v", "chunk", F.pmod(F.col("v") + F.col("chunk"), F.lit(parts)).cast("int").alias("part"), "load")


#: What Graph.of takes as a placement.
PLACEMENTS = {"lpt": longest_first, "hash": by_hash}


def hash_assign(g: Graph, parts: int) -> DataFrame:
    """(v, part, load): the remainder of the id, no vertex split."""
    return g.vertices.select("v", F.pmod("v", F.lit(parts)).cast("int").alias("part"), (F.col("out_deg") + F.col("in_deg")).alias("load"))


def lpt_assign(g: Graph, parts: int, heavy: int = 4096) -> DataFrame:
    """(v, chunk, part, load): longest first over vertices and the chunks of those with more than m / parts out-edges."""
    return longest_first(items(g.vertices, max(1, -(-g.m // parts))), parts, heavy)


def split_heavy(g: Graph, cap: int) -> DataFrame:
    """(src, chunk, dst): edge lists of vertices with more than `cap` edges in chunks of at most `cap`."""
    return g.edges.select("src", F.floor(F.col("rank") / cap).cast("int").alias("chunk"), "dst")


def balance(assignment: DataFrame) -> DataFrame:
    """(part, edges): the load of each part."""
    return assignment.groupBy("part").agg(F.sum("load").cast("long").alias("edges"))
