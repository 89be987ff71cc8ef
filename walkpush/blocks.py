"""Sweeps over blocks: the state and the edges of a part as arrays, a round as one exchange of sums.

A part numbers its vertices; its state is an array of residues and one of reserves, a line a source, up to WIDE sources
side by side, so that sources share the edges they move over. A part's out-edges lie in tiles by the part they lead to,
sorted by target: a round adds up a tile's shares by target and sends each part the sums that are not zero. A block is a part, or several
parts together where the graph is small: it holds about n / blocks vertices and m / blocks edges by the placement, and a
graph of one block is swept within tasks, each with the block and some of the sources, without an exchange. Edges of vertices with more than m / parts of them lie in
chunks in several parts; the residues of these vertices, fewer than `parts` rows, come to the driver with the numbers of
the round and go out again with the next.

A larger graph whose vertices, not its edges, fit a task is one block as well where the shared folder is one of the file
system: its tiles and its edges by source lie there in files, written once by the tasks and mapped by those that sweep, which hold
a number a vertex and a source and no edges.
"""

from __future__ import annotations

import gc
import os
import pickle
import uuid
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast, RDD, StorageLevel
from pyspark.serializers import BatchedSerializer, CPickleSerializer
from pyspark.sql import DataFrame, Window, functions as F

from walkpush.session import shared, ship, stored

#: Sources that move side by side.
WIDE = 16
#: A block has about so many edges at least, but no more blocks are made than the graph has parts: 8 bytes an edge, so that
#: a block fits a Python worker beside its state.
EDGES_A_BLOCK = 1 << 23
#: Edges whose shares are added up at once: they stay in a core's cache.
EDGES_AT_ONCE = 1 << 16
#: A graph of up to so many times the edges that one block holds in memory, and of so many vertices, is one block in files.
IN_FILES, MOST_PLACES = 1 << 7, 1 << 24
#: Numbers that a task has in a line of its state for all sources side by side, where edges are in files.
NUMBERS_A_STATE = 1 << 22
#: Rounds between two checkpoints of the state; files of the exchanges before one are let go.
ROUNDS_A_CUT = 8
_ONE = BatchedSerializer(CPickleSerializer(), 1)


@dataclass
class Filed:
    """The tiles of a block in files, mapped as they are passed; out: (first, to), its edges by source, as `adjacency` has them."""

    folder: str
    names: list[str]
    m: int

    def _of(self, name: str) -> np.ndarray:
        return np.asarray(np.load(f"{self.folder}/{name}.npy", mmap_mode="r"))

    def __iter__(self):
        for x in self.names:
            yield 0, *[self._of(f"{x}_{kind}") for kind in ("at", "targets", "first")]

    def out(self) -> tuple[np.ndarray, np.ndarray]:
        return self._of("out_first"), self._of("out_to")


@dataclass
class Part:
    """v, salt, deg of a part's vertices in order of v (of a graph of one block without salt); tiles: (part, edge's place among vertices and then hubs, targets, first edge of each)."""

    v: np.ndarray
    salt: np.ndarray | None
    deg: np.ndarray
    tiles: list[tuple[int, np.ndarray, np.ndarray, np.ndarray]] | Filed


@dataclass
class State:
    """Residues and reserves of a part, a line a source."""

    r: np.ndarray
    p: np.ndarray


@dataclass
class Blocks:
    """parts: one Part a partition; hubs: the split vertices and their degrees, in order. A graph of one block has no parts but
    `whole`, the broadcast Part, with which any number of tasks run at once; in it a hub is a vertex like others. sizes: its
    vertices, the largest out-degree, vertices without out-edges."""

    parts: RDD | None
    count: int
    hubs: np.ndarray
    hub_deg: np.ndarray
    whole: Broadcast | None = None
    sizes: tuple[int, int, int] = (0, 0, 0)


@dataclass
class Numbers:
    """What a round leaves on the driver: r_max, r_sum, nnz and shares of each source, mass at vertices without out-edges, residues of hubs."""

    top: np.ndarray
    whole: np.ndarray
    nnz: np.ndarray
    shares: np.ndarray
    stuck: np.ndarray
    hubs: np.ndarray


def _placed_edges(g, block) -> DataFrame:
    """(part, src, of_hub, dst, dst_deg ...) of every edge, in the part that keeps it."""
    light = g.light.select(block("src", "src_salt"), "src", F.lit(False).alias("of_hub"), "dst")
    if g.heavy is None:
        return light
    return light.union(g.heavy.select(block("src", "chunk", "src_salt"), "src", F.lit(True), "dst"))


def blocks(g) -> Blocks:
    """The blocks of a graph, made once and kept with it."""
    if "blocks" not in g.indexes:
        g.indexes["blocks"] = _blocks(g)
    return g.indexes["blocks"]


def one_block(g) -> bool:
    """Whether all of a graph's edges are one block."""
    return g.m < 2 * EDGES_A_BLOCK


def files_of(spark) -> str | None:
    """The shared folder as a path of the file system, or None where it lies elsewhere."""
    base = shared(spark)
    return base.removeprefix("file://").removeprefix("file:") if base.startswith(("/", "file:/")) else None


def in_files(g) -> bool:
    """Whether a graph is one block in files, in tiles of EDGES_A_BLOCK // 8 edges: its vertices are numbered on the way."""
    if one_block(g) or EDGES_A_BLOCK < 8 or g.m >= 2 * IN_FILES * EDGES_A_BLOCK or files_of(g.spark) is None:
        return False
    if "places" not in g.indexes:
        g.indexes["places"] = _places(g)
    return g.indexes["places"] is not None


def inside(g) -> bool:
    """Whether tasks sweep a graph alone, as one block."""
    return one_block(g) or in_files(g)


def _united(kept: np.ndarray, some: list[np.ndarray]) -> np.ndarray:
    return np.unique(np.concatenate([kept, *some]))


def _places(g) -> np.ndarray | None:
    """All vertices in order, or None where they are more than MOST_PLACES."""
    ship(g.spark)

    def own(batches):
        kept, some, n = np.zeros(0, np.int64), [], 0
        for b in batches:
            some += [b.column(i).to_numpy() for i in (0, 1)]
            n += 2 * b.num_rows
            if n > 1 << 22:
                kept, some, n = _united(kept, some), [], 0
        kept = _united(kept, some)
        yield pa.RecordBatch.from_arrays([pa.array([np.diff(kept, prepend=0).tobytes()], pa.binary())], names=["data"])

    def merged(batches):
        kept, some = np.zeros(0, np.int64), []
        for b in batches:
            for x in b.column(0):
                some.append(np.cumsum(np.frombuffer(x.as_buffer(), np.int64)))
                if sum(map(len, some)) > 1 << 23:
                    kept, some = _united(kept, some)[: MOST_PLACES + 1], []
        yield pa.RecordBatch.from_arrays([pa.array([_united(kept, some)[: MOST_PLACES + 1].tobytes()], pa.binary())], names=["data"])

    rows = g.pairs.select("src", "dst").mapInArrow(own, "data binary").repartition(1).mapInArrow(merged, "data binary").toArrow()
    v = np.frombuffer(rows.column(0)[0].as_buffer(), np.int64)
    return v if len(v) <= MOST_PLACES else None


def _written(folder: str, name: str, x: np.ndarray) -> None:
    """Whole or not at all, also where a task is tried again."""
    own = f"{folder}/.{name}_{uuid.uuid4().hex}.npy"
    np.save(own, x)
    os.replace(own, f"{folder}/{name}.npy")


def _block_in_files(g) -> Blocks:
    """Tasks number the ends of their edges and send each tile its run, sorted; a task merges and writes a tile, and one puts
    the edges by source, tile after tile."""
    spark, m, folder = g.spark, g.m, f"{files_of(g.spark)}/block_{uuid.uuid4().hex}"
    os.makedirs(folder, exist_ok=True)
    count = -(-m // (EDGES_A_BLOCK // 8))
    places = spark.sparkContext.broadcast(g.indexes["places"])

    def runs(batches):
        v = places.value
        bounds = np.arange(1, count) * len(v) // count

        def cut_up(some):
            ends = [np.concatenate(x) for x in zip(*some, strict=True)]
            own = np.unique(np.concatenate(ends))
            where = np.searchsorted(v, own)
            at, to = (where[np.searchsorted(own, x)] for x in ends)
            keys = to << 32 | at
            keys.sort()
            cuts = [0, *np.searchsorted(keys, bounds << 32), len(keys)]
            met = [t for t in range(count) if cuts[t] < cuts[t + 1]]
            yield pa.RecordBatch.from_arrays([pa.array(met, pa.int32()), pa.array([keys[cuts[t] : cuts[t + 1]].tobytes() for t in met], pa.binary())], names=["tile", "data"])

        some, n = [], 0
        for b in batches:
            if b.num_rows:
                some.append([b.column(i).to_numpy() for i in (0, 1)])
                n += b.num_rows
            if n >= 1 << 21:
                yield from cut_up(some)
                some, n = [], 0
        if n:
            yield from cut_up(some)

    def tiles(batches):
        def write(tile, came):
            keys = np.concatenate(came)
            keys.sort(kind="stable")  # runs are met as they are
            to = (keys >> 32).astype(np.int32)
            first = np.flatnonzero(np.diff(to, prepend=-1))
            for kind, x in (("at", (keys & 0xFFFFFFFF).astype(np.int32)), ("targets", to[first]), ("first", first.astype(np.int64))):
                _written(folder, f"{tile:06d}_{kind}", x)
            return pa.RecordBatch.from_arrays([pa.array([tile], pa.int32())], names=["tile"])

        now, came = None, []
        for b in batches:
            for tile, x in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                if tile != now and came:
                    yield write(now, came)
                    came = []
                now = tile
                came.append(np.frombuffer(x.as_buffer(), np.int64))
        if came:
            yield write(now, came)

    rows = g.pairs.select("src", "dst").mapInArrow(runs, "tile int, data binary")
    dealt = rows.repartition(min(count, g.parts), "tile").sortWithinPartitions("tile")
    names = [f"{r[0]:06d}" for r in sorted(dealt.mapInArrow(tiles, "tile int").collect())]
    filed = Filed(folder, names, m)

    def by_source(_):
        deg = np.zeros(len(places.value), np.int32)
        for _, at, _, _ in filed:
            deg += np.bincount(at, minlength=len(deg)).astype(np.int32)
        first = np.zeros(len(deg) + 1, np.int64)
        np.cumsum(deg, out=first[1:])
        own = f"{folder}/.out_to_{uuid.uuid4().hex}.npy"
        to, cursor = np.lib.format.open_memmap(own, "w+", np.int32, (m,)), first[:-1].copy()
        for _, at, targets, begin in filed:  # in order of targets
            key = at.astype(np.int64) << 32 | np.repeat(targets, np.diff(begin, append=len(at)))
            key.sort()
            at = key >> 32
            start = np.flatnonzero(np.diff(at, prepend=-1))
            n = np.diff(start, append=len(at))
            to[np.repeat(cursor[at[start]] - start, n) + np.arange(len(at))] = (key & 0xFFFFFFFF).astype(np.int32)
            cursor[at[start]] += n
        to.flush()
        os.replace(own, f"{folder}/out_to.npy")
        _written(folder, "out_first", first)
        return [deg.tobytes()]

    deg = np.frombuffer(spark.sparkContext.parallelize([0], 1).flatMap(by_source).collect()[0], np.int32)
    none, v = np.zeros(0, np.int64), g.indexes["places"]
    sizes = len(v), int(deg.max(initial=0)), int((deg == 0).sum())
    return Blocks(None, 1, none, none, spark.sparkContext.broadcast(Part(v, None, deg, filed)), sizes)


def _run_of(batches):
    """A task's edges: (ids of their ends in order, edges as places among these, to << 32 | from, sorted)."""
    ends = [np.concatenate(x) for x in zip(*[[b.column(i).to_numpy() for i in (0, 1)] for b in batches], strict=True)]
    if ends:
        own = np.unique(np.concatenate([np.unique(x) for x in ends]))
        at, to = (np.searchsorted(own, x) for x in ends)
        keys = to << 32 | at
        keys.sort()
        yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (own, keys)], names=["ids", "data"])


def _merged(batches):
    """(v, degrees, edge's place, targets, first edge of each) of all runs: places are renumbered, which leaves a run sorted."""
    runs = [[np.frombuffer(b.column(i)[k].as_buffer(), np.int64) for i in (0, 1)] for b in batches for k in range(b.num_rows)]
    v, keys = np.zeros(0, np.int64), np.empty(sum(len(x) for _, x in runs), np.int64)
    for ids, _ in runs:
        v = np.union1d(v, ids)
    begin = 0
    for ids, data in runs:
        place, part = np.searchsorted(v, ids), keys[begin : begin + len(data)]
        np.left_shift(place[data >> 32], 32, out=part)
        part |= place[data & 0xFFFFFFFF]
        begin += len(data)
    keys.sort(kind="stable")  # runs are met as they are
    to, at = (keys >> 32).astype(np.int32), (keys & 0xFFFFFFFF).astype(np.int32)
    first = np.flatnonzero(np.diff(to, prepend=-1)).astype(np.int32)
    deg = np.bincount(at, minlength=len(v)).astype(np.int32)
    yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (v, deg, at, to[first], first)], names=["v", "deg", "at", "targets", "first"])


def _one_block(g) -> Blocks:
    """Edges come as sorted runs of 8 bytes each, made by the tasks that hold them, and one task merges these. Degrees as rows
    and a placement are not asked for."""
    none = np.zeros(0, np.int64)
    if not g.m:
        v, deg, at, targets, first = none, *[np.zeros(0, np.int32)] * 4
    else:
        runs = g.pairs.select("src", "dst").mapInArrow(_run_of, "ids binary, data binary").repartition(1)
        row = runs.mapInArrow(_merged, "v binary, deg binary, at binary, targets binary, first binary").toArrow()
        v, deg, at, targets, first = (np.frombuffer(row.column(i)[0].as_buffer(), np.int32 if i else np.int64) for i in range(5))
    sizes = len(v), int(deg.max(initial=0)), int((deg == 0).sum())
    return Blocks(None, 1, none, none, g.spark.sparkContext.broadcast(Part(v, None, deg, [(0, at, targets, first)] if g.m else [])), sizes)


def seats(g) -> Broadcast:
    """The salts of a graph of one block, in order of v: its placement is made for those who lay rows beside its edges or walks."""
    if "seats" not in g.indexes:
        own = g.vertices.select("v", "salt").toArrow()
        g.indexes["seats"] = g.spark.sparkContext.broadcast(own.column("salt").to_numpy()[np.argsort(own.column("v").to_numpy())])
    return g.indexes["seats"]


def _blocks(g) -> Blocks:
    spark = g.spark
    ship(spark)
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(shared(spark))
    if one_block(g):
        return _one_block(g)
    if in_files(g):
        return _block_in_files(g)
    count = max(1, min(g.parts, g.m // max(1, EDGES_A_BLOCK)))
    block = lambda *key: F.pmod(F.pmod(F.hash(*key), F.lit(g.parts)), F.lit(count)).alias("part")
    own = g.vertices.select("v", block("v", "salt"), "salt", F.col("out_deg").alias("deg"))
    own = stored(own.withColumn("at", F.row_number().over(Window.partitionBy("part").orderBy("v")) - 1))
    hubs, hub_deg = np.zeros(0, np.int64), np.zeros(0, np.int64)
    if g.hubs is not None:
        big = sorted((r["v"], r["deg"]) for r in own.where(F.col("deg") > g.cap).select("v", "deg").collect())
        hubs, hub_deg = (np.array(x, np.int64) for x in zip(*big, strict=True))
    goal = own.select(F.col("v").alias("dst"), F.col("part").alias("to"), F.col("at").alias("dst_at"))
    edges = _placed_edges(g, block).join(goal, "dst").select("part", "src", "of_hub", "to", "dst_at")

    def build(vertices: pa.Table, e: pa.Table) -> pa.Table:
        part = (vertices if len(vertices) else e).column("part")[0].as_py()
        order = np.argsort(vertices.column("at").to_numpy())
        v, salt, deg = (vertices.column(c).to_numpy()[order] for c in ("v", "salt", "deg"))
        src, of_hub = e.column("src").to_numpy(), e.column("of_hub").to_numpy()
        at = np.where(of_hub, len(v) + np.searchsorted(hubs, src), np.searchsorted(v, src)).astype(np.int32)
        to, dst = e.column("to").to_numpy(), e.column("dst_at").to_numpy()
        order = np.lexsort((dst, to))
        at, to, dst = at[order], to[order], dst[order]
        tiles = []
        for a, z in zip(bounds := np.flatnonzero(np.diff(to, prepend=-1)), [*bounds[1:], len(to)], strict=True):
            first = np.flatnonzero(np.diff(dst[a:z], prepend=-1))
            tiles.append((int(to[a]), at[a:z], dst[a:z][first].astype(np.int32), first.astype(np.int64)))
        return pa.table({"part": pa.array([part], pa.int32()), "data": pa.array([pickle.dumps(Part(v, salt, deg, tiles), 5)], pa.binary())})

    rows = stored(own.groupBy("part").cogroup(edges.groupBy("part")).applyInArrow(build, "part int, data binary"))
    empty = Part(np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int32), [])

    def one(found):
        got = [x for _, x in found]
        return [pickle.loads(got[0]) if got else empty]

    dealt = rows.rdd.map(lambda r: (r["part"], bytes(r["data"]))).partitionBy(count, int)
    parts = dealt.mapPartitions(one, True)._reserialize(_ONE).persist(StorageLevel.MEMORY_AND_DISK)
    return Blocks(parts, count, hubs, hub_deg)


def _numbers(pair: tuple[State, Part], hubs: np.ndarray) -> Numbers:
    state, part = pair
    live = state.r > 0
    at = np.searchsorted(part.v, hubs)
    mine = np.flatnonzero((at < len(part.v)) & (part.v[np.minimum(at, len(part.v) - 1)] == hubs)) if len(part.v) else np.zeros(0, int)
    held = np.zeros((len(state.r), len(hubs)))
    held[:, mine] = state.r[:, at[mine]]
    top = state.r.max(axis=1, initial=0.0)
    return Numbers(top, state.r.sum(axis=1), live.sum(axis=1), (live * part.deg.astype(np.int64)).sum(axis=1), state.r[:, part.deg == 0].sum(axis=1), held)


def _sums(part: Part, share: np.ndarray):
    """(part, (targets, sums)) of what each tile moves; share: what an edge of a vertex or hub moves, a line a source."""
    some = share.any(axis=0)
    if not some.any():
        return
    lines = np.flatnonzero(share.any(axis=1))
    few = some.mean() < 0.25
    for to, at, targets, first in part.tiles:
        if few:  # a small frontier: only its edges
            kept = np.flatnonzero(some[at])
            if not len(kept):
                continue
            group = np.searchsorted(first, kept, "right") - 1
            begin = np.flatnonzero(np.diff(group, prepend=-1))
            at, targets, first = at[kept], targets[group[begin]], begin
        out = np.zeros((len(share), len(targets)))
        cuts = np.unique(np.searchsorted(first, np.arange(0, len(at), EDGES_AT_ONCE)))
        for a, z in zip(cuts, [*cuts[1:], len(first)], strict=True):
            low, high = first[a], first[z] if z < len(first) else len(at)
            some_at, some_first = at[low:high], first[a:z] - low
            for i in lines:
                np.add.reduceat(share[i].take(some_at), some_first, out=out[i, a:z])
        met = out.any(axis=0)
        if met.all():
            yield to, (targets, out)
        elif met.any():
            yield to, (targets[met], out[:, met])


@dataclass
class Plan:
    """What all sources of a run have in common, with what the driver sends out before a round: who goes on, what an edge of a hub moves, what comes home."""

    wanted: np.ndarray
    alpha: float
    reserve: bool
    restart: bool
    on: np.ndarray
    ghost: np.ndarray
    home: np.ndarray


def _at_home(part: Part, wanted: np.ndarray):
    """(line, place) of the sources that lie in a part."""
    at = np.searchsorted(part.v, wanted)
    return [(i, k) for i, k in enumerate(at) if k < len(part.v) and part.v[k] == wanted[i]]


def _begin(part: Part, wanted: np.ndarray, first: float, reserve: bool) -> State:
    r = np.zeros((len(wanted), len(part.v)))
    for i, k in _at_home(part, wanted):
        r[i, k] = first
    return State(r, np.zeros_like(r) if reserve else r[:0])


def _send(index: int, state: State, part: Part, x: Plan):
    """(part, (None, what stays)), then (part, (targets, sums))."""
    sink = part.deg == 0
    push, kept, p = np.where(x.on & ~sink, state.r, 0.0), np.where(x.on, 0.0, state.r), state.p
    if x.reserve:
        p = p + np.where(x.on, np.where(sink & (not x.restart), state.r, x.alpha * state.r), 0.0)
    elif not x.restart:
        kept = kept + np.where(x.on & sink, (1 - x.alpha) * state.r, 0.0)
    if x.home.any():
        for i, k in _at_home(part, x.wanted):
            kept[i, k] += x.home[i]
    yield index, (None, State(kept, p))
    yield from _sums(part, np.concatenate([(1 - x.alpha) * push / np.maximum(part.deg, 1), x.ghost], axis=1))


def _gather(found) -> list[State]:
    own, came = None, []
    for _, (targets, x) in found:
        if targets is None:
            own = x
        else:
            came.append((targets, x))
    for targets, x in came:
        own.r[:, targets] += x
    return [own]


class Rounds:
    """Sources whose state rounds go over: `step` makes one, `stats` and `count` tell of the state as it is.

    first: each source's mass on itself; without `reserve` only residues move (power iteration).
    """

    def __init__(self, ids: list[int], alpha: float, first: float, reserve: bool, restart: bool, hubs: np.ndarray, hub_deg: np.ndarray):
        self.ids, self.alpha, self.first, self.reserve, self.restart, self.hubs, self.hub_deg = ids, alpha, first, reserve, restart, hubs, hub_deg
        self.wanted, self.number = np.array(ids, np.int64), 0
        self.numbers: Numbers

    def plan(self, going: list[bool] | None) -> Plan:
        on = np.array(going if going is not None else [True] * len(self.ids))
        ghost = np.where(on[:, None], (1 - self.alpha) * self.numbers.hubs / np.maximum(self.hub_deg, 1), 0.0)
        home = (1 - self.alpha) * self.numbers.stuck if self.restart else np.zeros(len(self.ids))
        if not self.reserve:
            home = home + self.alpha
        return Plan(self.wanted, self.alpha, self.reserve, self.restart, on[:, None], ghost, np.where(on, home, 0.0))

    def count(self, least: dict[int, float]) -> dict[int, int]:
        """How many reserves of each named source are at least so large; `counts` takes several levels a source."""
        return dict(zip(least, self.counts(list(least.items())), strict=True))

    def stats(self) -> dict[int, tuple[float, float, int, int]]:
        """r_max, r_sum, nnz and shares of each source."""
        n = self.numbers
        return {s: (float(n.top[i]), float(n.whole[i]), int(n.nnz[i]), int(n.shares[i])) for i, s in enumerate(self.ids)}


class Inside(Rounds):
    """Rounds over a graph of one block, within the task that has it: nothing is exchanged."""

    def begin(self, part: Part) -> "Inside":
        self.part, self.state = part, _begin(part, self.wanted, self.first, self.reserve)
        self.numbers = _numbers((self.state, part), self.hubs)
        return self

    def step(self, going: list[bool] | None = None) -> None:
        self.state = _gather(_send(0, self.state, self.part, self.plan(going)))[0]
        self.numbers = _numbers((self.state, self.part), self.hubs)

    def counts(self, least: list[tuple[int, float]]) -> list[int]:
        return [int((self.state.p[self.ids.index(s)] >= x).sum()) for s, x in least]


class Thin(Inside):
    """Rounds over a graph of one block in files: a source at a time, in place. While few vertices hold residue only these and
    their edges by source are touched; else all tiles are passed."""

    def begin(self, part: Part) -> "Thin":
        self.part, self.state, (self.first_edge, self.to) = part, _begin(part, self.wanted, self.first, self.reserve), part.tiles.out()
        self.met, self.sinks = np.zeros(len(part.v), bool), np.flatnonzero(part.deg == 0)
        self.home_at = dict(_at_home(part, self.wanted))
        self.live = [np.flatnonzero(r > 0) for r in self.state.r]
        none = np.zeros(len(self.ids))
        self.numbers = Numbers(none, none.copy(), none.astype(int), none.astype(int), none.copy(), np.zeros((len(self.ids), 0)))
        for i in range(len(self.ids)):
            self._count(i)
        return self

    def _count(self, i: int) -> None:
        n, live = self.numbers, self.live[i]
        x, deg = self.state.r[i][live], self.part.deg[live]
        n.top[i], n.whole[i], n.nnz[i], n.shares[i], n.stuck[i] = x.max(initial=0.0), x.sum(), len(live), deg.sum(dtype=np.int64), x[deg == 0].sum()

    def step(self, going: list[bool] | None = None) -> None:
        plan = self.plan(going)
        for i in np.flatnonzero(plan.on[:, 0]):
            few = int(self.numbers.shares[i]) < self.part.tiles.m // 8
            (self._along if few else self._over)(i, self.state.r[i], self.live[i], float(plan.home[i]))
            self._count(i)

    def _along(self, i: int, r: np.ndarray, live: np.ndarray, home: float) -> None:
        x, deg = r[live], self.part.deg[live]
        stuck, r[live] = deg == 0, 0.0
        if self.reserve:
            self.state.p[i][live] += np.where(stuck & (not self.restart), x, self.alpha * x)
        elif not self.restart:
            r[live[stuck]] = (1 - self.alpha) * x[stuck]
            self.met[live[stuck]] = True
        live, x, deg = live[~stuck], (1 - self.alpha) * x[~stuck] / deg[~stuck], deg[~stuck]
        size = np.cumsum(deg, dtype=np.int64)
        cuts = np.unique(np.searchsorted(size, np.arange(0, size[-1] if len(size) else 0, 1 << 20)))
        for a, z in zip(cuts, [*cuts[1:], len(live)][: len(cuts)], strict=True):
            n = deg[a:z]
            edge = np.repeat(self.first_edge[live[a:z]] - (size[a:z] - n), n) + np.arange(size[a] - n[0], size[z - 1])
            to = self.to[edge]
            np.add.at(r, to, np.repeat(x[a:z], n))
            self.met[to] = True
        if home:
            r[self.home_at[i]] += home
            self.met[self.home_at[i]] = True
        live = np.flatnonzero(self.met)
        self.met[live] = False
        self.live[i] = live[r[live] > 0]

    def _over(self, i: int, r: np.ndarray, live: np.ndarray, home: float) -> None:
        share, stuck = (1 - self.alpha) * r / np.maximum(self.part.deg, 1), r[self.sinks]
        if self.reserve:
            p = self.state.p[i]
            p += self.alpha * r
            if not self.restart:
                p[self.sinks] += stuck - self.alpha * stuck
        share[self.sinks], r[:] = 0.0, 0.0
        if not self.reserve and not self.restart:
            r[self.sinks] = (1 - self.alpha) * stuck
        for _, at, targets, first in self.part.tiles:
            cuts = np.unique(np.searchsorted(first, np.arange(0, len(at), EDGES_AT_ONCE)))
            for a, z in zip(cuts, [*cuts[1:], len(first)], strict=True):
                low, high = first[a], first[z] if z < len(first) else len(at)
                r[targets[a:z]] += np.add.reduceat(share.take(at[low:high]), first[a:z] - low)
        if home:
            r[self.home_at[i]] += home
        self.live[i] = np.flatnonzero(r > 0)


class Across(Rounds):
    """Rounds over several blocks: one exchange each."""

    def begin(self, b: Blocks) -> "Across":
        self.b, self.sc, self.old = b, b.parts.ctx, None
        wanted, first, reserve = self.wanted, self.first, self.reserve
        self.state = b.parts.map(lambda part: _begin(part, wanted, first, reserve))._reserialize(_ONE)
        self._settle()
        return self

    def _settle(self) -> None:
        """Makes the state, and takes its numbers on the way."""
        hubs = self.hubs
        self.state.persist(StorageLevel.MEMORY_AND_DISK)
        cut = self.number % ROUNDS_A_CUT == ROUNDS_A_CUT - 1
        if cut:
            self.state.checkpoint()
        got = self.state.zip(self.b.parts).map(lambda x: _numbers(x, hubs)).collect()
        total = lambda name: sum(getattr(x, name) for x in got)
        self.numbers = Numbers(np.max([x.top for x in got], axis=0), total("whole"), total("nnz"), total("shares"), total("stuck"), total("hubs"))
        if self.old is not None:
            self.old.unpersist()
        if cut:
            gc.collect()
            self.sc._jvm.System.gc()

    def step(self, going: list[bool] | None = None) -> None:
        plan, self.old = self.plan(going), self.state

        def send(index, found):
            for state, part in found:
                yield from _send(index, state, part, plan)

        moved = self.state.zip(self.b.parts).mapPartitionsWithIndex(send, True)
        self.state = moved.partitionBy(self.b.count, int).mapPartitions(_gather, True)._reserialize(_ONE)
        self.number += 1
        self._settle()

    def counts(self, least: list[tuple[int, float]]) -> list[int]:
        lines = [(self.ids.index(s), x) for s, x in least]
        return sum(self.state.map(lambda a: np.array([(a.p[i] >= x).sum() for i, x in lines])).collect()).tolist()


def groups_of(g, ids: list[int]) -> list[list[int]]:
    """Sources that move together: WIDE side by side, or fewer where a graph of one block lets groups run at once."""
    size = WIDE
    if inside(g):
        size = min(WIDE, max(1, -(-len(ids) // (4 * g.spark.sparkContext.defaultParallelism))))
    if in_files(g):
        size = min(size, max(1, NUMBERS_A_STATE // g.n))
    return [ids[i : i + size] for i in range(0, len(ids), size)]


#: Columns of a state's rows, and of those without seats.
_SEATED = "s long, v long, salt int, r double, p double, deg int"
_PLAIN = "s long, v long, r double, p double, deg int"
ANSWER = "s long, v long, ppr double"


def run(g, groups: list[tuple[list[int], float]], loop, first: float = 1.0, reserve: bool = True, state: bool = True, seated: bool = True, settled=None) -> tuple[list, DataFrame | None]:
    """(what loop(rounds) gives for each group (ids, alpha), the states they leave as rows); over one block each group is a
    task that takes its whole loop, and no round is exchanged.

    seated: rows have their salts, which takes the graph's placement. settled: over one block, settled(rounds, what the loop
    gave) yields (s, v, ppr), each v and ppr an array, and these are the rows.
    """
    b, spark, wanted = blocks(g), g.spark, sorted({s for ids, _ in groups for s in ids})
    unknown = ValueError("a source is not a vertex of the graph")
    if b.whole is None and g.degrees.where(F.col("v").isin(wanted)).count() < len(wanted):
        raise unknown
    restart, hubs, hub_deg = g.dangling == "restart", b.hubs, b.hub_deg
    if b.whole is None:
        out, rows = [], []
        for ids, alpha in groups:
            rounds = Across(ids, alpha, first, reserve, restart, hubs, hub_deg).begin(b)
            out.append(loop(rounds))
            if state:
                rows.append(_rows(spark, rounds.state.zip(b.parts).map(lambda x, ids=ids: (ids, *x)), reserve))
            rounds.state.unpersist()
        return out, reduce(DataFrame.union, rows) if state else None
    whole, salts = b.whole, seats(g) if state and seated and settled is None else None

    def rows_of(rounds, found):
        if not state:
            return []
        if settled is not None:
            return [(pickle.dumps(x, 5),) for x in settled(rounds, found)]
        return list(_packed((rounds.ids, rounds.state, whole.value), reserve, salts.value if salts is not None else None))

    def one(number):
        ids, alpha = groups[number]
        if len(_at_home(whole.value, np.array(ids, np.int64))) < len(ids):
            return b"", []
        kind = Thin if isinstance(whole.value.tiles, Filed) else Inside
        rounds = kind(ids, alpha, first, reserve, restart, hubs, hub_deg).begin(whole.value)
        found = loop(rounds)
        return pickle.dumps(found, 5), rows_of(rounds, found)

    done = spark.sparkContext.parallelize(range(len(groups)), len(groups)).map(one)._reserialize(_ONE)
    if state:
        done.persist(StorageLevel.MEMORY_AND_DISK)
    out = done.map(lambda x: x[0]).collect()
    if not all(out):
        raise unknown
    out = [pickle.loads(x) for x in out]
    if not state:
        return out, None
    rows = _opened(spark, done.flatMap(lambda x: x[1]), ANSWER if settled is not None else _PLAIN if salts is None else _SEATED)
    done.unpersist()
    return out, rows


def _packed(held: tuple[list[int], State, Part], reserve: bool, salt: np.ndarray | None):
    """What is not zero in the states of sources, as bytes; without salts where there are none."""
    ids, state, part = held
    for i, s in enumerate(ids):
        r, p = state.r[i], state.p[i] if reserve else np.zeros_like(state.r[i])
        met = np.flatnonzero((r > 0) | (p > 0))
        for a in range(0, len(met), 1 << 20):
            k = met[a : a + (1 << 20)]
            if len(k):
                yield (pickle.dumps((s, part.v[k], *([] if salt is None else [salt[k]]), r[k], p[k], part.deg[k]), 5),)


def _rows(spark, states: RDD, reserve: bool) -> DataFrame:
    return _opened(spark, states.flatMap(lambda x: _packed(x, reserve, x[2].salt)), _SEATED)


def _opened(spark, packed: RDD, schema: str) -> DataFrame:
    """Rows of packed columns (s, an array a column), in files."""
    names, kinds = zip(*[x.split() for x in schema.split(", ")], strict=True)
    kinds = [{"long": pa.int64(), "int": pa.int32(), "double": pa.float64()}[x] for x in kinds]

    def open_(batches):
        for batch in batches:
            for data in batch.column(0):
                s, *columns = pickle.loads(data.as_py())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(columns[0]), s), kinds[0]), *[pa.array(x, t) for x, t in zip(columns, kinds[1:], strict=True)]], names=list(names))

    rows = spark.createDataFrame(packed, "data binary", verifySchema=False)
    return stored(rows.mapInArrow(open_, schema))
