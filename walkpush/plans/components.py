"""Connected components by alternating stars: no driver state beyond two numbers a round."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F


def _smallest(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("u").agg(F.min("v").alias("m"))


def components(edges: DataFrame, cut: Callable[[DataFrame], DataFrame], most_rounds: int = 60) -> DataFrame:
    """(node, component): each node of an edge (a, b) with the smallest node of its component.

    A round links every larger neighbour of u to the smallest neighbour (the large star), then every smaller
    neighbour of u, and u, to the smallest of them (the small star); O(log n) rounds in practice. Minima are
    pre-aggregated before they shuffle; the joins on a hub's id are plain equi-joins, which AQE may split.
    `cut` writes a frame to shared storage and reads it back. Loops and null ends are left out.
    """
    stars = cut(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    was = None
    for _ in range(most_rounds):
        now = stars.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0))).first()
        if tuple(now) == was or now[0] == 0:
            break
        was = tuple(now)
        both = stars.union(stars.select("v", "u"))
        least = _smallest(both).withColumn("m", F.least("m", "u"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = large.join(_smallest(large), "u")
        stars = cut(small.select(F.explode(F.array(F.struct(F.col("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*").where("u <> v").distinct())
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    found = stars.groupBy("u").agg(F.min("v").alias("v"))
    roots = found.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return found.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
