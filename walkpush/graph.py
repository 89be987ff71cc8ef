"""A graph placed for sweeps and walks."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame, Observation, SparkSession, Window, functions as F

from walkpush import blocks as bl
from walkpush.functions import seat
from walkpush.params import Guarantee
from walkpush.partition import PLACEMENTS, items
from walkpush.session import bucketed, once, partitions, stored
from walkpush.sources.graphs import BUILDERS

#: Bits of an id that count within a group of neighbours; a vertex's neighbours are numbered group by group.
GROUP_BITS = 16
#: A vertex is not cut into chunks of fewer edges than this: one task takes so many at once.
LEAST_CHUNK = 1024
POLICIES = ("absorb", "self_loop", "restart", "reject")


def ranked(pairs: DataFrame, vertices: DataFrame) -> DataFrame:
    """src, src_salt, dst, rank (0-based by dst), deg. No window holds more than 2^GROUP_BITS neighbours, so hubs do not meet in one task."""
    rows = pairs.select("src", "dst", F.shiftright("dst", GROUP_BITS).alias("part"))
    sizes = rows.groupBy("src", "part").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("src").orderBy("part")
    sizes = sizes.select(F.col("src").alias("s"), F.col("part").alias("q"), (F.sum("n").over(before) - F.col("n")).alias("offset"))
    own = vertices.select(F.col("v").alias("s"), F.col("out_deg").alias("deg"), F.col("salt").alias("src_salt"))
    sizes = sizes.join(own, "s")
    inside = F.row_number().over(Window.partitionBy("src", "part").orderBy("dst")) - 1
    joined = rows.withColumn("inside", inside).join(sizes, (F.col("src") == F.col("s")) & (F.col("part") == F.col("q")))
    return joined.select("src", "src_salt", "dst", (F.col("offset") + F.col("inside")).cast("int").alias("rank"), "deg")


def degrees(edges: DataFrame) -> DataFrame:
    """v, out_deg, in_deg of every vertex, from pre-aggregated counts."""
    ends = edges.select(F.col("src").alias("v"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(edges.select("dst", F.lit(0), F.lit(1)))
    return ends.groupBy("v").agg(F.sum("o").cast("int").alias("out_deg"), F.sum("i").cast("int").alias("in_deg"))


def _counted(pairs: DataFrame) -> tuple[DataFrame, int]:
    """Pairs in files, and how many there are."""
    seen = Observation()
    kept = stored(pairs.observe(seen, F.count(F.lit(1)).alias("m")))
    return kept, seen.get.get("m", 0)


@dataclass
class Placed:
    """What a placement makes of a graph; see Graph."""

    light: DataFrame
    heavy: DataFrame | None
    hubs: DataFrame | None
    vertices: DataFrame


@dataclass
class Graph:
    """A graph of `parts` parts, each vertex in the part that its placement names.

    pairs: its m distinct edges src, dst. What follows is made when it is first asked for, since loops over a graph of one
    block need neither degrees as rows nor a placement.
    degrees: v, out_deg, in_deg; n, top, sinks: vertices, the largest out-degree, vertices without out-edges.
    light: src, src_salt, dst, rank, deg, dst_deg, dst_salt of vertices with at most cap (m / parts) out-edges, in
    buckets by (src, src_salt): src_salt is the seat that makes hash partitioning follow the placement, so whatever is
    hash-partitioned by a vertex and its salt lies beside its edges. heavy: the edges of the others (fewer than `parts`
    vertices), cut into chunks of at most cap, in buckets by (src, chunk, src_salt); hubs: v, chunk, salt of these chunks,
    fewer than 2 parts rows, which are broadcast. vertices: v, out_deg, in_deg, part, salt.
    """

    pairs: DataFrame
    m: int
    parts: int
    cap: int
    dangling: str = "absorb"
    name: str = ""
    placement: str = "lpt"
    uid: str = field(default_factory=lambda: uuid.uuid4().hex)
    #: Walk indexes by what they depend on; they go when the graph goes.
    indexes: dict = field(default_factory=dict)

    @property
    def spark(self) -> SparkSession:
        return self.pairs.sparkSession

    @cached_property
    def degrees(self) -> DataFrame:
        return stored(degrees(self.pairs))

    @cached_property
    def _sizes(self) -> tuple[int, int, int]:
        if bl.inside(self):
            return bl.blocks(self).sizes
        out = F.col("out_deg")
        return tuple(self.degrees.agg(F.count(F.lit(1)), F.coalesce(F.max(out), F.lit(0)), F.count_if(out == 0)).first())

    @property
    def n(self) -> int:
        return self._sizes[0]

    @property
    def top(self) -> int:
        return self._sizes[1]

    @property
    def sinks(self) -> int:
        return self._sizes[2]

    @cached_property
    def placed(self) -> Placed:
        parts, cap = self.parts, self.cap
        places = PLACEMENTS[self.placement](items(self.degrees, cap), parts)
        has_hubs = self.top > cap
        if has_hubs:
            places = stored(places)
        home = places.where("chunk = 0").select("v", "part") if has_hubs else places.select("v", "part")
        vertices = stored(self.degrees.join(home, "v").withColumn("salt", seat(F.col("part"), F.col("v"))))
        out = vertices.select(F.col("v").alias("w"), F.col("out_deg").alias("dst_deg"), F.col("salt").alias("dst_salt"))
        edges = ranked(self.pairs, vertices)
        edges = edges.join(out, edges.dst == out.w).drop("w")
        heavy = hubs = None
        if has_hubs:
            edges = stored(edges)
            several = vertices.where(F.col("out_deg") > cap).select("v")
            hubs = places.join(several, "v").withColumn("salt", seat(F.col("part"), F.col("v"), F.col("chunk"))).select("v", "chunk", "salt").persist()
            chunked = edges.where(F.col("deg") > cap).drop("src_salt").withColumn("chunk", F.floor(F.col("rank") / cap).cast("int"))
            seats = F.broadcast(hubs.select(F.col("v").alias("src"), "chunk", F.col("salt").alias("src_salt")))
            heavy = bucketed(chunked.join(seats, ["src", "chunk"]), parts, ["src", "chunk", "src_salt"], ["src", "rank"]).persist()
            edges = edges.where(F.col("deg") <= cap)
        light = bucketed(edges, parts, ["src", "src_salt"], ["src", "rank"]).persist()
        return Placed(light, heavy, hubs, vertices.persist())

    @property
    def light(self) -> DataFrame:
        return self.placed.light

    @property
    def heavy(self) -> DataFrame | None:
        return self.placed.heavy

    @property
    def hubs(self) -> DataFrame | None:
        return self.placed.hubs

    @property
    def vertices(self) -> DataFrame:
        return self.placed.vertices

    @property
    def edges(self) -> DataFrame:
        """src, dst, rank, deg, dst_deg."""
        columns = ("src", "dst", "rank", "deg", "dst_deg")
        whole = self.light.select(*columns)
        return whole if self.heavy is None else whole.union(self.heavy.select(*columns))

    @staticmethod
    def of(pairs: DataFrame, dangling: str = "absorb", name: str = "", parts: int | None = None, placement: str = "lpt", least: int = LEAST_CHUNK) -> "Graph":
        """Places the graph: `lpt` by longest processing time first, `hash` by the remainder of ids. Chunks hold m / parts edges, `least` at least."""
        if dangling not in POLICIES:
            raise ValueError(f"unknown policy {dangling!r}")
        if placement not in PLACEMENTS:
            raise ValueError(f"unknown placement {placement!r}")
        parts = parts or partitions(pairs.sparkSession)
        pairs, m = _counted(pairs.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src is not null and dst is not null").distinct())
        if dangling in ("self_loop", "reject"):
            sinks = degrees(pairs).where("out_deg = 0")
            if dangling == "reject" and not sinks.isEmpty():
                raise ValueError("the graph has vertices without out-edges")
            if dangling == "self_loop":
                pairs, m = _counted(pairs.union(sinks.select("v", "v")))
        return Graph(pairs, m, parts, max(least, -(-m // parts)), dangling, name, placement)

    @staticmethod
    def load(spark: SparkSession, sf_dir: str, name: str, dangling: str = "absorb", parts: int | None = None, placement: str = "lpt", least: int = LEAST_CHUNK) -> "Graph":
        """A named graph over the tables, built once an application."""
        parts = parts or partitions(spark)
        return once(spark, ("graph", sf_dir, name, dangling, parts, placement, least), lambda: Graph.of(BUILDERS[name](spark, sf_dir), dangling, name, parts, placement, least))

    def guarantee(self, **options) -> Guarantee:
        return Guarantee.of(self.n, self.m, **options)

    def sources(self, ids: list[int]) -> DataFrame:
        """s, salt, deg of a query set; unknown ids are an error, repeats count once."""
        spark = self.vertices.sparkSession
        wanted = sorted(set(ids))
        asked = F.broadcast(spark.createDataFrame([(int(i),) for i in wanted], "s long"))
        rows = self.vertices.join(asked, F.col("v") == F.col("s")).select("s", "salt", F.col("out_deg").alias("deg")).collect()
        if len(rows) < len(wanted):
            raise ValueError("a source is not a vertex of the graph")
        return spark.createDataFrame([tuple(r) for r in sorted(rows)], "s long, salt int, deg int")
