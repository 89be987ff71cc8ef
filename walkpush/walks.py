"""Random walks: the pre-sampled index and the step that all walk methods share.

A walk is named (start, walk_no); every choice it makes is a function of the seed, its name and its step, so the same walks
come out however rounds are scheduled, parts are cut or executors are lost.

A walk's row says where it stands and, drawn as it arrives, whether it ends there and which edge it takes next. A round
joins the rows that go on to the edges where these lie, one exchange of the rows and none of the edges, and writes the
walks that have arrived, those that are over and those that are not in folders of their own: the next round reads the
latter, and all that are over are read once at the end. Walks at a vertex of more than m / parts out-edges go to the
chunk that holds their edge, so a hub's walks are spread as its edges are. Over a graph of one block no walk is exchanged:
each task gets the block and takes its walks to their ends.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, Window, functions as F

from walkpush import blocks as bl
from walkpush.blocks import blocks
from walkpush.draws import Names
from walkpush.functions import uniform
from walkpush.graph import Graph
from walkpush.ledger import Ledger
from walkpush.session import bucketed, cut, loop_settings, shared, stored

SEED = 42
_WALK = "start long, walk_no int, cur long, salt int, deg int, step int, tag int, pick int"


@dataclass
class WalkIndex:
    """walks: start, start_salt, walk_no, end, steps, beside the edges of their start; `each` walks at every vertex."""

    walks: DataFrame
    each: int
    rounds: int

    def endpoints(self) -> DataFrame:
        """start, start_salt, end, cnt."""
        return self.walks.groupBy("start", "start_salt", "end").agg(F.count(F.lit(1)).alias("cnt"))

    def save(self, name: str, buckets: int) -> None:
        """A table bucketed by start and sorted by walk_no, so that settling reads it where it lies."""
        self.walks.write.bucketBy(buckets, "start", "start_salt").sortBy("walk_no").mode("overwrite").option("path", f"{shared(self.walks.sparkSession)}/{name}").saveAsTable(name)

    @staticmethod
    def load(spark, name: str, each: int, rounds: int = 0) -> "WalkIndex":
        return WalkIndex(spark.table(name), each, rounds)


@dataclass
class Overload:
    """What happens where a part would get more than `cap` walks in a round.

    drain: no wave starts while a part has more. flush: the youngest wave is thrown away, with what it has finished,
    and started again when the parts have room, the oldest wave always going on.
    """

    cap: int
    mode: str = "drain"


@dataclass
class Walked:
    """finished: start, walk_no, end, steps. rounds: how many; log: (round, active, finished, busiest part, redone walks)."""

    finished: DataFrame
    rounds: int
    log: list[tuple] = field(default_factory=list)


def seeds(vertices: DataFrame, first: int, count: int) -> DataFrame:
    """Walks first ... first + count - 1 of every vertex (v, salt, out_deg), at their start."""
    number = F.explode(F.sequence(F.lit(first), F.lit(first + count - 1))).alias("walk_no")
    return vertices.select(F.col("v").alias("start"), number, F.col("v").alias("cur"), "salt", F.col("out_deg").alias("deg"), F.lit(0).alias("step"))


def arrived(g: Graph, rows: DataFrame, alpha: float, seed: int, rng: str = "md5") -> DataFrame:
    """Walks (start, walk_no, cur, salt, deg, step ...) with what they do next: over, and pick, the rank of the edge they take."""
    key = (F.col("start"), F.col("walk_no"), F.col("step"))
    ends, stuck = uniform(seed, "stop", *key, rng=rng) < alpha, F.col("deg") == 0
    pick = F.floor(uniform(seed, "move", *key, rng=rng) * F.col("deg")).cast("int")
    return rows.withColumn("over", ends if g.dangling == "restart" else ends | stuck).withColumn("pick", pick)


def moved(g: Graph, going: DataFrame) -> DataFrame:
    """Walks that go on, one edge further: (start, walk_no, cur, salt, deg, step and any others)."""
    others = [c for c in going.columns if c not in ("cur", "salt", "deg", "step", "pick", "over")]
    at = [F.col("dst").alias("cur"), F.col("dst_salt").alias("salt"), F.col("dst_deg").alias("deg"), (F.col("step") + 1).alias("step")]
    light = going.where((F.col("deg") > 0) & (F.col("deg") <= g.cap)).drop("deg")
    e = g.light.select("src", "src_salt", "rank", "dst", "dst_deg", "dst_salt")
    out = light.hint("shuffle_hash").join(e, (F.col("cur") == F.col("src")) & (F.col("salt") == F.col("src_salt")) & (F.col("pick") == F.col("rank"))).select(*others, *at)
    if g.heavy is not None:
        many = going.where(F.col("deg") > g.cap).drop("deg", "salt").withColumn("chunk", F.floor(F.col("pick") / g.cap).cast("int"))
        seats = F.broadcast(g.hubs.select(F.col("v").alias("cur"), "chunk", "salt"))
        many = many.join(seats, ["cur", "chunk"])
        h = g.heavy.select("src", F.col("chunk").alias("part"), "src_salt", "rank", "dst", "dst_deg", "dst_salt")
        met = many.hint("shuffle_hash").join(h, (F.col("cur") == F.col("src")) & (F.col("chunk") == F.col("part")) & (F.col("salt") == F.col("src_salt")) & (F.col("pick") == F.col("rank")))
        out = out.union(met.select(*others, *at))
    if g.dangling == "restart":
        home = g.vertices.select(F.col("v").alias("h"), F.col("out_deg").alias("deg"), "salt")
        back = going.where("deg = 0").drop("deg", "salt").join(home, F.col("start") == F.col("h"))
        out = out.union(back.select(*others, F.col("start").alias("cur"), "salt", "deg", (F.col("step") + 1).alias("step")))
    return out


def part_of(g: Graph) -> Column:
    """The part in which a walk that goes on finds its edge; of hubs' chunks a part of its own."""
    light = F.pmod(F.hash("cur", "salt"), F.lit(g.parts))
    return light if g.heavy is None else F.when(F.col("deg") > g.cap, F.pmod(F.hash("cur", F.floor(F.col("pick") / g.cap)), F.lit(g.parts))).otherwise(light)


@dataclass
class ShortWalks:
    """rows: start, walk_no, end, steps, over, deg, salt; `each` for every vertex of 1 ... most_degree out-edges. One that is
    over drew its stop; another made its moves without and stands at `end`, which has `deg` out-edges.
    """

    rows: DataFrame
    most_degree: int
    each: int


def jump(active: DataFrame, short: ShortWalks, used: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(walks that took a stored one, walks left where they are, used): walks at vertices with short walks left take one each.

    A short walk is taken once, so walks stay independent; used (v, taken) says how many of a vertex's are gone. Only the
    first `each` walks at a vertex can get one: they are picked before the exchange, so a crowded vertex loads no task.
    """
    low = (F.col("deg") > 0) & (F.col("deg") <= short.most_degree)
    order = Window.partitionBy("cur").orderBy("start", "walk_no")
    first = active.where(low).withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= short.each)
    at = first.join(used, F.col("cur") == F.col("v"), "left").withColumn("k", F.coalesce("taken", F.lit(0)) + F.col("nth") - 1)
    rows = short.rows.select(F.col("start").alias("from"), F.col("walk_no").alias("no"), "end", "steps", F.col("over").alias("ended"), F.col("deg").alias("to_deg"), F.col("salt").alias("to_salt"))
    going = at.where(F.col("k") < short.each).select("start", "walk_no", "cur", F.col("salt").alias("seat"), "step", "tag", "k")
    met = cut(going.join(rows, (going.cur == rows["from"]) & (going.k == rows.no)))
    taken = met.groupBy(F.col("cur").alias("v")).agg(F.count(F.lit(1)).alias("taken"))
    jumped = met.select("start", "walk_no", F.col("end").alias("cur"), F.col("to_salt").alias("salt"), F.col("to_deg").alias("deg"), (F.col("step") + F.col("steps")).alias("step"), "tag", F.col("ended").alias("forced"))
    gone = met.select("cur", F.col("seat").alias("salt"), "start", "walk_no")
    left = active.join(gone, ["cur", "salt", "start", "walk_no"], "left_anti").select(*active.columns)
    return jumped, left, cut(used.union(taken).groupBy("v").agg(F.sum("taken").alias("taken")))


def _out_edges(part: bl.Part) -> tuple[np.ndarray, np.ndarray]:
    """(first, to) of a block that is a whole graph: to[first[i] + rank] is the place of that neighbour of v[i]."""
    first = np.zeros(len(part.v) + 1, np.int64)
    if not part.tiles:
        return first, np.zeros(0, np.int32)
    _, at, targets, begin = part.tiles[0]
    key = at.astype(np.int64) << 32 | np.repeat(targets, np.diff(begin, append=len(at)))
    key.sort()
    np.cumsum(np.bincount(at, minlength=len(part.v)), out=first[1:])
    return first, (key & 0xFFFFFFFF).astype(np.int32)


def adjacency(g: Graph):
    """Broadcasts: the one block of a graph, and (first, to) of its edges by source; made once and kept with the graph."""
    if "adjacency" not in g.indexes:
        sc, whole = g.spark.sparkContext, blocks(g).whole
        g.indexes["adjacency"] = sc.broadcast(sc.parallelize([0], 1).map(lambda _: _out_edges(whole.value)).first())
    return blocks(g).whole, g.indexes["adjacency"]


#: Walks that a task takes at once.
_AT_ONCE = 1 << 19


def walked(names: Names, home: np.ndarray, first: np.ndarray, to: np.ndarray, alpha: float, restart: bool) -> tuple[np.ndarray, np.ndarray]:
    """(places, steps) in which walks end that start at the places `home`."""
    cur, steps, going, step = home.copy(), np.zeros(len(home), np.int32), np.arange(len(home)), 0
    while len(going):
        steps[going] = step
        deg = first[cur[going] + 1] - first[cur[going]]
        if not restart:
            going, deg = going[deg > 0], deg[deg > 0]
        on = names.draw("stop", going, step) >= alpha
        going, deg = going[on], deg[on]
        back, going, deg = going[deg == 0], going[deg > 0], deg[deg > 0]
        pick = np.floor(names.draw("move", going, step) * deg).astype(np.int64)
        cur[going] = to[first[cur[going]] + pick]
        cur[back] = home[back]
        going, step = np.concatenate([going, back]), step + 1
    return cur, steps


def _walk_inside(g: Graph, waves: list[DataFrame], alpha: float, seed: int, schedule: str) -> Walked:
    """The same walks over a graph of one block: every task has its edges and takes its walks to their ends, none is exchanged."""
    restart = g.dangling == "restart"
    block, out = adjacency(g)

    def run(batches):
        v, (first, to) = block.value.v, out.value

        def ended(some):
            start, walk_no, wave = (np.concatenate([b.column(i).to_numpy() for b in some]) for i in range(3))
            cur, steps = walked(Names(seed, start, walk_no), np.searchsorted(v, start), first, to, alpha, restart)
            for i in range(0, len(start), 1 << 16):
                x = slice(i, i + (1 << 16))
                yield pa.RecordBatch.from_arrays([pa.array(start[x]), pa.array(walk_no[x]), pa.array(v[cur[x]]), pa.array(steps[x]), pa.array(wave[x])], names=["start", "walk_no", "end", "steps", "wave"])

        some, n = [], 0
        for batch in batches:
            some.append(batch)
            n += batch.num_rows
            if n >= _AT_ONCE:
                yield from ended(some)
                some, n = [], 0
        if n:
            yield from ended(some)

    rows = [x.select("start", "walk_no", F.lit(i).alias("wave")) for i, x in enumerate(waves)]
    rows = reduce(DataFrame.union, rows).repartition(g.parts, "start", "walk_no")
    done = stored(rows.mapInArrow(run, "start long, walk_no int, end long, steps int, wave int"))
    counts = {(r["wave"], r["steps"]): r["n"] for r in done.groupBy("wave", "steps").agg(F.count(F.lit(1)).alias("n")).collect()}
    longest = [max((k for i, k in counts if i == wave), default=0) for wave in range(len(waves))]
    begins = list(range(len(waves))) if schedule == "pipelined" else [sum(longest[:i]) + i for i in range(len(waves))]
    log = []
    for number in range(max((b + k + 1 for b, k in zip(begins, longest, strict=True)), default=0)):
        under_way = sum(n for (i, k), n in counts.items() if begins[i] <= number < begins[i] + k)
        log.append((number, under_way, sum(n for (i, k), n in counts.items() if begins[i] + k == number), 0, 0))
    return Walked(done.select("start", "walk_no", "end", "steps"), len(log), log)


def short_walks_inside(g: Graph, ids: list[int], walks: int, inject: int, alpha: float, seed: int, short: ShortWalks) -> DataFrame:
    """Finished walks (start, walk_no, end, steps) of the pipeline with stored walks over a graph of one block, `inject` a round
    from every source: one task has the block and the stored walks and makes the rounds that `walk` makes, each as arrays."""
    spark = g.spark
    block, out = adjacency(g)
    had = short.rows.select("start", "walk_no", "end", "steps", "over").toArrow()
    had = spark.sparkContext.broadcast([had.column(i).to_numpy() for i in range(5)])
    each, low = short.each, short.most_degree

    def run(batches):
        v, (first, to) = block.value.v, out.value
        deg = np.diff(first)
        start, number, end, steps, ended = had.value
        at = np.searchsorted(v, start) * each + number
        to_end, to_steps, to_over = np.full(len(v) * each, -1, np.int32), np.zeros(len(v) * each, np.int32), np.zeros(len(v) * each, bool)
        to_end[at], to_steps[at], to_over[at] = np.searchsorted(v, end), steps, ended
        taken = np.zeros(len(v), np.int32)
        sources = np.sort(np.concatenate([b.column(0).to_numpy() for b in batches]))
        names = Names(seed, np.repeat(sources, walks), np.tile(np.arange(walks, dtype=np.int32), len(sources)))
        cur, step = np.searchsorted(v, names.start).astype(np.int32), np.zeros(len(names.start), np.int32)
        active, begun = np.zeros(0, np.int64), 0
        while begun < walks or len(active):
            forced = np.zeros(0, bool)
            if len(active):
                here = cur[active]
                maybe = np.flatnonzero((deg[here] > 0) & (deg[here] <= low) & (taken[here] < each))
                maybe = maybe[np.lexsort((active[maybe], here[maybe]))]  # places go by (start, walk_no)
                at = here[maybe]
                begin = np.flatnonzero(np.diff(at, prepend=-1))
                k = taken[at] + np.arange(len(at)) - np.repeat(begin, np.diff(begin, append=len(at)))
                maybe, at, k = maybe[k < each], at[k < each], k[k < each]
                taken += np.bincount(at, minlength=len(v)).astype(np.int32)
                forced, stay = np.zeros(len(active), bool), np.ones(len(active), bool)
                stay[maybe] = False
                forced[maybe] = to_over[at * each + k]
                walker = active[maybe]
                cur[walker], step[walker] = to_end[at * each + k], step[walker] + to_steps[at * each + k]
                mover = active[stay]
                pick = np.floor(names.draw("move", mover, step[mover]) * deg[cur[mover]]).astype(np.int64)
                cur[mover], step[mover] = to[first[cur[mover]] + pick], step[mover] + 1
            if begun < walks:
                now = min(inject, walks - begun)
                fresh = (np.arange(len(sources))[:, None] * walks + np.arange(begun, begun + now)).ravel()
                active, forced, begun = np.concatenate([active, fresh]), np.concatenate([forced, np.zeros(len(fresh), bool)]), begun + now
            going = active[~forced & (deg[cur[active]] > 0)]
            active = going[names.draw("stop", going, step[going]) >= alpha]
        for i in range(0, len(cur), 1 << 16):
            x = slice(i, i + (1 << 16))
            yield pa.RecordBatch.from_arrays([pa.array(names.start[x]), pa.array(names.walk_no[x]), pa.array(v[cur[x]]), pa.array(step[x])], names=["start", "walk_no", "end", "steps"])

    return stored(g.sources(ids).select("s").coalesce(1).mapInArrow(run, "start long, walk_no int, end long, steps int"))


def walk(g: Graph, waves: list[DataFrame], alpha: float, seed: int, schedule: str = "rounds", overload: Overload | None = None, rng: str = "md5", ledger: Ledger | None = None, short: ShortWalks | None = None) -> Walked:
    """Waves of fresh walks, walked to their ends.

    rounds: a wave starts when the one before has ended. pipelined: a wave a round, as far as `overload` lets it. With
    short walks, a round takes a walk at a low-degree vertex along a stored one.
    """
    if waves and overload is None and ledger is None and short is None and rng == "md5" and bl.one_block(g):
        return _walk_inside(g, waves, alpha, seed, schedule)
    spark = g.spark
    folder, number, log, files = f"{shared(spark)}/walks_{uuid.uuid4().hex}", 0, [], []
    waiting = list(enumerate(waves))
    flying: list[tuple[int, int]] = []  # (wave, tag) of walks under way, oldest first
    valid: dict[int, int] = {}  # the tag under which a wave's walks count
    tags, active, count, busiest = 0, None, 0, 0
    used = spark.createDataFrame([], "v long, taken long") if short else None
    with loop_settings(spark, g.parts):
        while waiting or count:
            fresh = None
            if waiting and (not count or schedule == "pipelined" and (overload is None or busiest <= overload.cap)):
                wave, rows = waiting.pop(0)
                fresh = arrived(g, rows.withColumn("tag", F.lit(tags)), alpha, seed, rng).withColumn("forced", F.lit(False))
                valid[wave] = tags
                flying.append((wave, tags))
                tags += 1
            onward = None
            if count:
                if short is None:
                    onward = arrived(g, moved(g, active), alpha, seed, rng).withColumn("forced", F.lit(False))
                else:
                    jumped, left, used = jump(active, short, used)
                    onward = moved(g, left).withColumn("forced", F.lit(False)).unionByName(jumped)
                    onward = arrived(g, onward, alpha, seed, rng)
            rows = fresh if onward is None else onward if fresh is None else onward.unionByName(fresh)
            over = F.col("over") | F.col("forced")
            seen = Observation()
            out = rows.observe(seen, F.count_if(~over).alias("going"), F.count_if(over).alias("over"))
            out = out.select("start", "walk_no", "cur", "salt", "deg", "step", "tag", "pick", over.alias("over"))
            at = f"{folder}/round={number}"
            out.write.mode("overwrite").partitionBy("over").parquet(at)
            count, ended, redone = seen.get["going"], seen.get["over"], 0
            active = spark.read.schema(_WALK).parquet(f"{at}/over=false") if count else None
            if overload is not None and count:
                busiest, redone = _most(g, active), 0
                while overload.mode == "flush" and busiest > overload.cap and len(flying) > 1:
                    wave, tag = flying.pop()  # the youngest goes back to the queue
                    waiting.insert(0, (wave, waves[wave]))
                    del valid[wave]
                    gone = active.where(F.col("tag") == tag).count()
                    redone, count = redone + gone, count - gone
                    active = active.where(F.col("tag") != tag)
                    busiest = _most(g, active) if count else 0
            elif overload is not None:
                busiest = 0
            if not count:
                flying = []
            files += [f"{at}/over=true"] * bool(ended)
            log.append((number, count, ended, busiest, redone))
            if ledger is not None:
                ledger.note("walks", "redo" if redone else "walk", number, nnz=count)
            number += 1
    done = spark.read.schema(_WALK).parquet(*files) if files else spark.createDataFrame([], _WALK)
    if len(valid) < tags:
        done = done.join(F.broadcast(spark.createDataFrame([(t,) for t in valid.values()], "tag int")), "tag", "left_semi")
    return Walked(done.select("start", "walk_no", F.col("cur").alias("end"), F.col("step").alias("steps")), number, log)


def _most(g: Graph, active: DataFrame) -> int:
    return active.groupBy(part_of(g).alias("part")).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0


def presample(g: Graph, alpha: float, each: int, waves: int = 1, seed: int = SEED, schedule: str = "rounds", overload: Overload | None = None, first: int = 0, rng: str = "md5", ledger: Ledger | None = None) -> WalkIndex:
    """`each` walks from every vertex, in `waves` waves; the same walks under every schedule."""
    size = -(-each // waves)
    starts = [seeds(g.vertices, first + i, min(size, each - i)) for i in range(0, each, size)]
    done = walk(g, starts, alpha, seed, schedule, overload, rng, ledger)
    return WalkIndex(_kept(g, done.finished), each, done.rounds)


def _kept(g: Graph, finished: DataFrame) -> DataFrame:
    """Walks beside the edges of their start."""
    own = g.vertices.select(F.col("v").alias("start"), F.col("salt").alias("start_salt"))
    rows = finished.join(own, "start").select("start", "start_salt", "walk_no", "end", "steps")
    return bucketed(rows, g.parts, ["start", "start_salt"], ["start", "walk_no"]).persist()


def extend(g: Graph, index: WalkIndex, extra: int, alpha: float, seed: int = SEED) -> WalkIndex:
    """A larger index for more executors: walks are appended, those there stay."""
    more = presample(g, alpha, extra, seed=seed, first=index.each)
    columns = ["start", "walk_no", "end", "steps"]
    return WalkIndex(_kept(g, index.walks.select(columns).union(more.walks.select(columns))), index.each + extra, index.rounds + more.rounds)


def index_of(g: Graph, alpha: float, each: int, seed: int = SEED) -> WalkIndex:
    """The graph's index, built once for all its queries and kept with the graph."""
    key = (alpha, each, seed)
    if key not in g.indexes:
        g.indexes[key] = presample(g, alpha, each, seed=seed)
    return g.indexes[key]


@dataclass
class Grown:
    """Walks that batches have asked for: (v, n) says that a vertex's first n are there."""

    parts: list[DataFrame] = field(default_factory=list)
    have: DataFrame | None = None


@dataclass
class GrowingIndex:
    """The index of a batch, gamma times larger: of each vertex's `each` walks those are made that queries ask for, and kept with
    the graph, for indexes of every size. A walk is made once, and which walks there are changes no answer."""

    g: Graph
    alpha: float
    each: int
    seed: int
    grown: Grown

    def upto(self, need: DataFrame) -> WalkIndex:
        """The index with the first w walks at least of each vertex of need (v, w)."""
        g, x = self.g, self.grown
        need = need.select("v", F.col("w").cast("int").alias("w"), F.lit(0).alias("n"))
        if x.have is not None:
            need = need.drop("n").join(x.have, "v", "left").withColumn("n", F.coalesce("n", F.lit(0)))
        lack = stored(need.where("w > n").join(g.vertices.select("v", "salt", "out_deg"), "v"))
        if not x.parts or not lack.isEmpty():
            number = F.explode(F.sequence("n", F.col("w") - 1)).alias("walk_no")
            rows = lack.select(F.col("v").alias("start"), number, F.col("v").alias("cur"), "salt", F.col("out_deg").alias("deg"), F.lit(0).alias("step"))
            done = walk(g, [rows], self.alpha, self.seed).finished
            own = lack.select(F.col("v").alias("start"), F.col("salt").alias("start_salt"))
            x.parts.append(stored(done.join(own, "start").select("start", "start_salt", "walk_no", "end", "steps")))
            now = lack.select("v", F.col("w").alias("n"))
            x.have = stored(now if x.have is None else x.have.union(now).groupBy("v").agg(F.max("n").alias("n")))
        return WalkIndex(reduce(DataFrame.union, x.parts), self.each, 0)


def index_for(g: Graph, alpha: float, each: int, gamma: int, seed: int = SEED) -> WalkIndex | GrowingIndex:
    """The whole index where one source is answered at a time, or where it is there; for a batch one that grows."""
    if gamma == 1 or (alpha, each, seed) in g.indexes:
        return index_of(g, alpha, each, seed)
    return GrowingIndex(g, alpha, each, seed, g.indexes.setdefault(("grown", alpha, seed), Grown()))


#: Walks whose ends are held as an array: 4 bytes each.
MOST_ENDS = 1 << 26


def ends_of(g: Graph, alpha: float, each: int, seed: int = SEED):
    """Broadcast: the place of the end of each vertex's first `each` walks, vertex by vertex, of a graph of one block."""
    key = ("ends", alpha, each, seed)
    if key not in g.indexes:
        sc, restart = g.spark.sparkContext, g.dangling == "restart"
        block, out = adjacency(g)
        size = max(1, min(_AT_ONCE // each, -(-g.n // (2 * sc.defaultParallelism))))

        def some(i):
            v, (first, to) = block.value.v, out.value
            home = np.repeat(np.arange(i, min(i + size, len(v))), each)
            names = Names(seed, v[home], np.tile(np.arange(each, dtype=np.int32), len(home) // each))
            return walked(names, home, first, to, alpha, restart)[0].astype(np.int32)

        tasks = range(0, g.n, size)
        g.indexes[key] = sc.broadcast(np.concatenate(sc.parallelize(tasks, max(1, len(tasks))).map(some).collect()))
    return g.indexes[key]


def spread_over(r: np.ndarray, p: np.ndarray, scale: float, end: np.ndarray, each: int, most: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, values) of an answer: reserves p, and each residue spread evenly over its vertex's first ceil(r scale) walks, 1 to
    `most` of them; end: the ends of `each` walks of every vertex."""
    live = np.flatnonzero(r > 0)
    w = np.clip(np.ceil(r[live] * scale - 1e-9), 1, most).astype(np.int64)
    at = np.repeat(live * each - (np.cumsum(w) - w), w) + np.arange(w.sum())
    ppr = p + np.bincount(end[at], np.repeat(r[live] / w, w), minlength=len(p))
    met = np.flatnonzero(ppr > 0)
    return met, ppr[met]


def settled_inside(g: Graph, q: Guarantee, scales=lambda found: {}):
    """What `run` takes as settled: a task's sources settled over the ends of the walks, held as an array. scales(what a loop
    gave): the walks that a unit of a source's residue asks for, omega where it says nothing. None where the ends are more than
    a task can hold, the graph is several blocks, or the index is there as rows or is a batch's, which grows."""
    if q.gamma > 1 or (q.alpha, q.walks_each, SEED) in g.indexes or not bl.one_block(g) or g.n * q.walks_each > MOST_ENDS:
        return None
    ends, each, omega = ends_of(g, q.alpha, q.walks_each), q.walks_each, float(q.omega)

    def settled(x: bl.Inside, found):
        scale = scales(found)
        for s, r, p in zip(x.ids, x.state.r, x.state.p, strict=True):
            met, ppr = spread_over(r, p, scale.get(s, omega), ends.value, each, each)
            yield s, x.part.v[met], ppr

    return settled


def placement(g: Graph, index: WalkIndex) -> DataFrame:
    """Each walk with the part that keeps it: its start's."""
    return index.walks.withColumn("part", F.pmod(F.hash("start", "start_salt"), F.lit(g.parts)).cast("int"))


def by_remainder(walks: DataFrame, parts: int) -> DataFrame:
    """Each walk with the part of the plain rule: its start's remainder."""
    return walks.withColumn("part", F.pmod("start", F.lit(parts)).cast("int"))


def lengths(index: WalkIndex) -> DataFrame:
    """steps, cnt."""
    return index.walks.groupBy("steps").agg(F.count(F.lit(1)).alias("cnt"))


def walk_within_parts(g: Graph, alpha: float, each: int, seed: int = SEED) -> tuple[DataFrame, int]:
    """((start, walk_no, end, steps), rounds): the index's walks in fewer rounds, each going on inside a part until it leaves it.

    A round brings a part's walks and its edges (about m / parts by the placement) together in one group; a walk makes
    moves there as long as its next edge is the part's own. The choices are those of single steps, so are the walks.
    """
    import hashlib

    import numpy as np
    import pyarrow as pa

    if g.dangling == "restart":
        raise ValueError("a walk's way home may lead out of its part at any step; use presample")
    spark, parts, cap = g.spark, g.parts, g.cap
    sized = ["dst", "dst_deg", "dst_salt"]
    edges = g.light.select("src", "rank", *sized, F.pmod(F.hash("src", "src_salt"), F.lit(parts)).alias("part"))
    if g.heavy is not None:
        edges = edges.union(g.heavy.select("src", "rank", *sized, F.pmod(F.hash("src", "chunk", "src_salt"), F.lit(parts)).alias("part")))
    schema = "start long, walk_no int, cur long, salt int, deg int, step int, over boolean, pick int"

    def run(key, active: pa.Table, own: pa.Table) -> pa.Table:
        draw = lambda purpose, *name: int(hashlib.md5("|".join(map(str, (seed, purpose, *name))).encode()).hexdigest()[:13], 16) / (1 << 52)
        src, rank = own.column("src").to_numpy(), own.column("rank").to_numpy()
        order = np.lexsort((rank, src))
        src, rank = src[order], rank[order]
        dst, deg_, salt_ = (own.column(c).to_numpy()[order] for c in sized)
        heads, first = np.unique(src, return_index=True)
        at = {v: (a, z, lo) for v, a, z, lo in zip(heads.tolist(), first.tolist(), np.append(first[1:], len(src)).tolist(), rank[first].tolist(), strict=True)}
        out = []
        for s, w, cur, salt, deg, step, pick in zip(*[active.column(c).to_pylist() for c in ("start", "walk_no", "cur", "salt", "deg", "step", "pick")], strict=True):
            over = False
            while not over and (here := at.get(cur)) is not None and here[2] <= pick < here[2] + here[1] - here[0]:
                k = here[0] + pick - here[2]
                cur, deg, salt, step = int(dst[k]), int(deg_[k]), int(salt_[k]), step + 1
                over = deg == 0 or draw("stop", s, w, step) < alpha
                pick = 0 if over else int(draw("move", s, w, step) * deg)
            out.append((s, w, cur, salt, deg, step, over, pick))
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.bool_(), pa.int32())
        names = ("start", "walk_no", "cur", "salt", "deg", "step", "over", "pick")
        return pa.table({n: pa.array(c, t) for n, c, t in zip(names, zip(*out, strict=True) if out else [()] * 8, kinds, strict=True)})

    def seated(rows: DataFrame) -> DataFrame:
        light = F.pmod(F.hash("cur", "salt"), F.lit(parts))
        if g.heavy is None:
            return rows.withColumn("part", light)
        chunk = F.when(F.col("deg") > cap, F.floor(F.col("pick") / cap)).cast("int")
        seats = F.broadcast(g.hubs.select(F.col("v").alias("hub"), F.col("chunk").alias("piece"), F.col("salt").alias("seat")))
        met = rows.withColumn("chunk", chunk).join(seats, (F.col("cur") == F.col("hub")) & (F.col("chunk") == F.col("piece")), "left")
        return met.withColumn("part", F.when(F.col("seat").isNull(), light).otherwise(F.pmod(F.hash("cur", "chunk", "seat"), F.lit(parts)))).drop("hub", "piece", "seat", "chunk")

    done, rounds = [], 0
    with loop_settings(spark, parts):
        rows = cut(arrived(g, seeds(g.vertices, 0, each), alpha, seed))
        while True:
            done.append(rows.where("over").select("start", "walk_no", F.col("cur").alias("end"), F.col("step").alias("steps")))
            going = rows.where("not over")
            if going.isEmpty():
                break
            left, right = seated(going).groupBy("part"), edges.groupBy("part")
            rows = cut(left.cogroup(right).applyInArrow(run, schema))
            rounds += 1
    out = done[0]
    for x in done[1:]:
        out = out.union(x)
    return out, rounds
