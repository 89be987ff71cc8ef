"""Settling: what was not pushed is handed out along pre-sampled walks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from walkpush.functions import guarded_ceil, uniform
from walkpush.params import Guarantee
from walkpush.push import Pushed
from walkpush.walks import SEED, GrowingIndex, WalkIndex, index_of

RULES = ("guarantee", "ratio", "all")


def settle(pushed: Pushed, index: WalkIndex | GrowingIndex, q: Guarantee, rule: str = "guarantee", draw: str = "prefix", wanted: Column | None = None, seed: int = SEED) -> DataFrame:
    """(s, v, ppr): reserves, and residues spread evenly over walks; each source's answer sums to 1.

    guarantee: ceil(r omega) walks at v, as the error bound needs. ratio: ceil(r w / r_sum), about w walks in all; kept
    for comparison, it does not meet the bound. all: every stored walk, over endpoint counts. `wanted` overrides the
    number. prefix takes a vertex's first walks (independent ones stay so); replace draws with repeats. A vertex that
    asks for more walks than the index has (its sweeps were cut short by the caller) spreads its residue over those
    there are: no mass is lost, but the error bound is left.
    """
    residue = pushed.residue
    if isinstance(index, GrowingIndex) and (draw != "prefix" or rule == "all" and wanted is None):
        index = index_of(index.g, index.alpha, index.each, index.seed)
    if rule == "all" and wanted is None:
        ends = index.endpoints()
        met = residue.join(ends, (residue.v == ends.start) & (residue.salt == ends.start_salt))
        out = met.select("s", F.col("end").alias("v"), (F.col("r") * F.col("cnt") / float(index.each)).alias("p"))
    else:
        if wanted is None:
            if rule == "ratio":
                total = residue.groupBy("s").agg(F.sum("r").alias("r_sum"))
                residue = residue.join(F.broadcast(total), "s")
                wanted = F.col("r") * float(index.each) / F.col("r_sum")
            elif rule == "guarantee":
                wanted = F.col("r") * float(q.omega)
            else:
                raise ValueError(f"unknown rule {rule!r}")
        number = F.least(F.greatest(guarded_ceil(wanted), F.lit(1)), F.lit(index.each))
        residue = residue.select("s", "v", "salt", "r", number.alias("w"))
        if isinstance(index, GrowingIndex):
            index = index.upto(residue.groupBy("v").agg(F.max("w").alias("w")))
        walks = index.walks.select("start", "start_salt", "walk_no", "end")
        if draw == "prefix":
            met = residue.hint("shuffle_hash").join(walks, (residue.v == walks.start) & (residue.salt == walks.start_salt) & (walks.walk_no < residue.w))
        elif draw == "replace":
            draws = residue.withColumn("j", F.explode(F.sequence(F.lit(0), F.col("w") - 1)))
            draws = draws.withColumn("pick", F.floor(uniform(seed, "draw", F.col("s"), F.col("v"), F.col("j")) * index.each).cast("int"))
            met = draws.join(walks, (draws.v == walks.start) & (draws.salt == walks.start_salt) & (draws.pick == walks.walk_no))
        else:
            raise ValueError(f"unknown draw {draw!r}")
        out = met.select("s", F.col("end").alias("v"), (F.col("r") / F.col("w")).alias("p"))
    return pushed.reserve.union(out).groupBy("s", "v").agg(F.sum("p").alias("ppr"))
