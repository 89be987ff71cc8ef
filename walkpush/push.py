"""Sweeps: every residue of a round gives a share alpha to its own reserve and the rest to its out-neighbours.

Rounds run over blocks (`walkpush.blocks`); what they leave, and each round where all are kept, are rows.
A row of the state is (s, v, salt, r, p, deg): residue and reserve of source s at vertex v, and v's out-degree. It is hash-partitioned
by (v, salt), as the edges are, so a sweep joins it to them where it lies (a hash join that sorts nothing), sums shares
and reserves by target on the way, and pays one exchange; several sources pay a second one, which lays their sums, made
by (s, v), beside the edges again. Vertices of more than m / parts out-edges keep their edges in chunks in several parts:
their residues, fewer than `parts` rows a source, are broadcast to these.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, functions as F

from walkpush.blocks import Rounds, groups_of, run
from walkpush.graph import Graph
from walkpush.ledger import Ledger
from walkpush.session import cut, forget, loop_settings

SLACK = 1e-12
STATE = ("s", "v", "salt", "r", "p", "deg")


@dataclass
class Round:
    """r_max, r_sum, nnz and shares of each source before a sweep; a handful of numbers a source, kept on the driver."""

    stats: dict[int, tuple[float, float, int, int]]

    @property
    def r_max(self) -> float:
        return max((x[0] for x in self.stats.values()), default=0.0)


@dataclass
class Pushed:
    """What sweeps leave: the state, the rounds' numbers, each source's last round, and (where kept) the residues before each sweep."""

    state: DataFrame
    rounds: list[Round] = field(default_factory=list)
    ends: dict[int, int] = field(default_factory=dict)
    past: list[DataFrame] = field(default_factory=list)

    @property
    def residue(self) -> DataFrame:
        return self.state.where("r > 0")

    @property
    def reserve(self) -> DataFrame:
        """(s, v, p)."""
        return self.state.where("p > 0").select("s", "v", "p")


def start(sources: DataFrame) -> DataFrame:
    """All of a source's mass on itself."""
    return sources.select("s", F.col("s").alias("v"), "salt", F.lit(1.0).alias("r"), F.lit(0.0).alias("p"), "deg")


def spread(g: Graph, rows: DataFrame, sources: int = 1) -> DataFrame:
    """Each row of a state (v, salt, deg and any others) once for each out-edge, with dst, dst_deg, dst_salt.

    The smaller side of a part is hashed: the state's rows, at most m / parts of them while there are fewer sources than
    neighbours a vertex, or else the edges, at most about m / parts by the placement.
    """
    at = ["src", "src_salt", "dst", "dst_deg", "dst_salt"]
    few = rows if g.heavy is None else rows.where(F.col("deg") <= g.cap)
    e = g.light.select(*at)
    a, b = (few.hint("shuffle_hash"), e) if sources * g.n <= g.m else (few, e.hint("shuffle_hash"))
    out = a.join(b, (F.col("v") == F.col("src")) & (F.col("salt") == F.col("src_salt"))).drop("src", "src_salt")
    if g.heavy is None:
        return out
    many = F.broadcast(rows.where(F.col("deg") > g.cap))
    hubs = g.heavy.select(*at).drop("src_salt").join(many, F.col("src") == F.col("v")).select(*out.columns)
    return out.union(hubs)


def sweep(g: Graph, state: DataFrame, alpha: float, ids: list[int], home: DataFrame | None = None) -> DataFrame:
    """The state after one round. A vertex without out-edges keeps its whole residue, or sends the rest home (s, salt, deg)."""
    share = alpha * F.col("r")
    gain = share if g.dangling == "restart" else F.when(F.col("deg") == 0, F.col("r")).otherwise(share)
    kept = state.select("s", "v", "salt", F.lit(0.0).alias("r"), (F.col("p") + gain).alias("p"), "deg")
    moved = spread(g, state.where("r > 0").select("s", "v", "salt", "r", "deg"), len(ids))
    rows = kept.union(moved.select("s", F.col("dst").alias("v"), F.col("dst_salt").alias("salt"), ((1 - alpha) * F.col("r") / F.col("deg")).alias("r"), F.lit(0.0).alias("p"), F.col("dst_deg").alias("deg")))
    if g.dangling == "restart":
        back = state.where("deg = 0").groupBy("s").agg(((1 - alpha) * F.sum("r")).alias("r"))
        rows = rows.union(back.join(F.broadcast(home), "s").select("s", F.col("s").alias("v"), "salt", "r", F.lit(0.0), "deg"))
    sums = (F.sum("r").alias("r"), F.sum("p").alias("p"), F.max("deg").alias("deg"))
    if len(ids) == 1:
        return rows.groupBy("v", "salt").agg(*sums).withColumn("s", F.lit(ids[0]).cast("long")).select(*STATE)
    return rows.groupBy("s", "v", "salt").agg(*sums).select(*STATE)


def kept(frame: DataFrame, ids: list[int], watch: bool = True) -> tuple[DataFrame, Round]:
    """A state written down, and its numbers; those of one source are taken on the way."""
    if not watch:
        return cut(frame), Round({})
    live = F.col("r") > 0
    sums = (F.max("r").alias("top"), F.sum("r").alias("whole"), F.count_if(live).alias("nnz"), F.sum(F.when(live, F.col("deg")).otherwise(0)).alias("shares"))
    if len(ids) == 1:
        seen = Observation()
        state = cut(frame.observe(seen, *sums))
        x = seen.get
        return state, Round({ids[0]: (x["top"] or 0.0, x["whole"] or 0.0, x["nnz"], x["shares"] or 0)})
    state = cut(frame)
    return state, Round({r["s"]: (r["top"], r["whole"], r["nnz"], r["shares"]) for r in state.groupBy("s").agg(*sums).collect()})


def placed(g: Graph, state: DataFrame) -> DataFrame:
    return state.repartition(g.parts, "v", "salt")


def named(spark, rows: list[tuple], schema: str) -> DataFrame:
    """A few rows, a source each, to be joined by broadcast."""
    return F.broadcast(spark.createDataFrame(rows, schema))


def sweeps(g: Graph, ids: list[int], alpha: float, rounds: int, ledger: Ledger | None = None, watch: bool = True, keep: bool = False) -> Pushed:
    """A fixed number of rounds, measured unless `watch` is off; `keep` holds the residues before each."""
    return sweep_batch(g, ids, alpha, None, rounds, ledger, watch=watch, keep=keep)


def sweep_batch(g: Graph, ids: list[int], alpha: float, finished, most: int, ledger: Ledger | None = None, query: str = "batch", emit: str = "early", watch: bool = True, keep: bool = False, state: bool = True, seated: bool = True, settled=None) -> Pushed:
    """Sweeps until finished(r_max, r_sum) holds for every source, or `most` rounds, over blocks.

    early: a source moves no more once it is done; end: all go on until all are done at once. Only the last state is
    written as rows, without those that are zero, and not at all where `state` is off; `seated` and `settled` as `run` has them.
    """
    ids = sorted(set(ids))
    if keep:
        return _kept_rounds(g, ids, alpha, most)
    done, groups = Pushed(None), [(x, alpha) for x in groups_of(g, ids)]
    if emit == "end" and len(groups) > 1:  # groups that end together: rounds that all need first
        most = max(len(rounds) - 1 for rounds, _ in run(g, groups, lambda x, f=finished, n=most: swept(x, f, n, emit), state=False)[0])
        finished = None
    out, done.state = run(g, groups, lambda x, f=finished, n=most: swept(x, f, n, emit), state=state, seated=seated, settled=settled)
    for rounds, ends in out:
        done.rounds += [Round({}) for _ in rounds[len(done.rounds) :]]
        for mine, x in zip(done.rounds, rounds, strict=False):
            mine.stats |= x
        done.ends |= ends
    if ledger is not None and watch:
        for number, x in enumerate(done.rounds):
            if own := [n for s, n in x.stats.items() if number < done.ends[s]]:
                ledger.note(query, "sweep", number, max(n[0] for n in own), sum(n[1] for n in own), sum(n[2] for n in own), sum(n[3] for n in own))
    return done


def swept(x: Rounds, finished, most: int, emit: str) -> tuple[list[dict], dict[int, int]]:
    """(numbers of each round, each source's last round) of sweeps over a state."""
    rounds, ends = [], {}
    for number in range(most + 1):
        now = {s: n for s, n in x.stats().items() if s not in ends}
        rounds.append(now)
        out = [s for s in now if number == most or finished is not None and finished(*now[s][:2])]
        if emit == "early" or len(out) == len(now):
            ends |= {s: number for s in out}
        if len(ends) == len(x.ids):
            break
        x.step([s not in ends for s in x.ids])
    return rounds, ends


def _kept_rounds(g: Graph, ids: list[int], alpha: float, rounds: int) -> Pushed:
    """A fixed number of rounds whose states are all kept as rows."""
    sources = g.sources(ids)
    with loop_settings(g.spark, g.parts):
        done = Pushed(cut(placed(g, start(sources))), ends={s: rounds for s in ids})
        for _ in range(rounds):
            done.past.append(done.state.where("r > 0"))
            done.state = cut(sweep(g, done.state, alpha, ids, sources))
    return done


def push_rounds(g: Graph, ids: list[int], alpha: float, rounds: int) -> list[DataFrame]:
    """The residue before each of a number of rounds."""
    return sweeps(g, ids, alpha, rounds, watch=False, keep=True).past
