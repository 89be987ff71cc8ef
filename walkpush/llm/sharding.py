"""Sharding by a hierarchical weighted hash tree: region, rack, shard; DataFrame functions only.

A row descends from the root. At each node every child draws -ln(u) / weight, u in (0, 1) hashed from the row's id and
the child's name, and the smallest draw wins. A child's chance is its share of the weight, and a change of one
weight moves rows only between that subtree and its siblings. The law held is `key`: the id and the tree decide.
`grown(n)` sets a new shard up as a region of its own, so no draw between older nodes changes and rows move into it
only.

`slot` numbers the rows of a shard without gaps, in the order (hash bucket, hash of id, id, size, checksum). Only a digest of each
row shuffles, never its text: equal digests are counted first, numbered by running sums within (shard, bucket), and
the buckets of a shard (a fixed number) are offset by a second sum over their totals. No window holds more than a bucket.

Cases: a null id is hashed as the text "null"; a null text has size 1 and the checksum of no bytes; repeated rows get slots of
their own; an empty table gives no rows; extra columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from walkpush.llm.common import prepare, table

SHARDS = 8
#: Hex digits of the id's hash that name its bucket: 4096 buckets a shard.
BUCKET_DIGITS = 3


@dataclass(frozen=True)
class Tree:
    """Children of each node: name -> ((name, weight), ...); names of shards are their numbers."""

    children: dict[str, tuple[tuple[str, float], ...]]
    depth: int = 3

    @staticmethod
    def of(regions: list[list[list[tuple[int, float]]]]) -> "Tree":
        """From regions of racks of (shard, weight); a node weighs as much as its shards do."""
        kids: dict[str, tuple[tuple[str, float], ...]] = {}
        heavy = lambda racks: float(sum(w for rack in racks for _, w in rack))
        kids["root"] = tuple((f"g{i}", heavy(racks)) for i, racks in enumerate(regions))
        for i, racks in enumerate(regions):
            kids[f"g{i}"] = tuple((f"g{i}r{j}", heavy([rack])) for j, rack in enumerate(racks))
            for j, rack in enumerate(racks):
                kids[f"g{i}r{j}"] = tuple((str(s), float(w)) for s, w in rack)
        return Tree(kids)


def layout(shards: int, racks: int = 2, each: int = 2, base: int = SHARDS) -> Tree:
    """`base` shards in regions of racks * each; every further shard is a region of its own."""
    regions: list[list[list[tuple[int, float]]]] = []
    for first in range(0, min(base, shards), racks * each):
        own = list(range(first, min(first + racks * each, base, shards)))
        regions.append([[(s, 1.0) for s in own[i : i + each]] for i in range(0, len(own), each)])
    return Tree.of(regions + [[[(s, 1.0)]] for s in range(base, shards)])


def placed(key: Column, tree: Tree) -> Column:
    """The shard of a key, an int."""
    nodes = F.create_map(*[x for name, kids in tree.children.items() for x in (F.lit(name), F.array(*[F.struct(F.lit(k).alias("name"), F.lit(w).alias("weight")) for k, w in kids]))])
    text = F.coalesce(key.cast("string"), F.lit("null"))
    at: Column = F.lit("root")
    for _ in range(tree.depth):
        draws = F.transform(F.element_at(nodes, at), lambda kid: F.struct((-F.log(_uniform(F.concat_ws("|", text, kid["name"]))) / kid["weight"]).alias("draw"), kid["name"].alias("name")))
        at = F.array_min(draws)["name"]
    return at.cast("int")


def _uniform(text: Column) -> Column:
    """In (0, 1), from 52 bits of MD5."""
    return (F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") + 0.5) / float(1 << 52)


def sharded(docs: DataFrame, tree: Tree, name: str = "shard") -> DataFrame:
    """All columns of docs and the shard of each row; map-only, for a writer that partitions by it."""
    return docs.withColumn(name, placed(F.col("doc_id"), tree))


def numbered(docs: DataFrame, tree: Tree, grown: Tree) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard."""
    text = F.col("text").cast("string")
    rows = docs.select("doc_id", (F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1).alias("size"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"))
    rows = rows.groupBy("doc_id", "size", "text_crc32").agg(F.count(F.lit(1)).alias("n"))
    order = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")))
    rows = rows.withColumns({"shard": placed(F.col("doc_id"), tree), "grown_shard": placed(F.col("doc_id"), grown), "h": order}).withColumn("bucket", F.substring("h", 1, BUCKET_DIGITS))
    own = Window.partitionBy("shard", "bucket").orderBy("h", "doc_id", "size", "text_crc32")
    rows = rows.withColumn("first", F.coalesce(F.sum("n").over(own.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    totals = docs.groupBy(placed(F.col("doc_id"), tree).alias("shard"), F.substring(order, 1, BUCKET_DIGITS).alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("shard", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    joined = rows.join(totals, ["shard", "bucket"])
    first = F.col("offset") + F.col("first")
    return joined.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", F.explode(F.sequence(first, first + F.col("n") - 1)).alias("slot"), "grown_shard")


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return numbered(docs, layout(SHARDS), layout(SHARDS + 1))


def oracle_sql() -> str:
    """DuckDB SQL for op1: the same draws by joins with the tree's table, CRC-32 by its table over hex digits."""
    tree, grown = ([(p, c, w) for p, kids in t.children.items() for c, w in kids] for t in (layout(SHARDS), layout(SHARDS + 1)))
    values = lambda rows: ", ".join(f"('{p}', '{c}', {w}::double)" for p, c, w in rows)

    def descent(name: str) -> str:
        win = lambda source: f"select k, arg_min(child, -ln((('0x' || substr(md5(k || '|' || child), 1, 13))::bigint + 0.5) / {1 << 52}) / weight) as node from ({source}) p join {name} t on t.parent = p.node group by k"
        return win(win(win("select k, 'root' as node from ids")))

    return f"""
    with tree(parent, child, weight) as (values {values(tree)}), grown(parent, child, weight) as (values {values(grown)}),
    ids as (select distinct coalesce(doc_id::varchar, 'null') as k from documents),
    home as ({descent('tree')}), away as ({descent('grown')}),
    crc as (select list(v order by i) as t from (select i, list_reduce(list_prepend(i, range(8)), lambda c, s: xor(c >> 1, (c & 1) * 3988292384)) as v from range(256) r(i))),
    digest as (select doc_id, coalesce(octet_length(encode(text)), 0) + 1 as size,
        xor(list_reduce(list_prepend(4294967295::bigint, list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda x: ('0x' || x)::bigint)), lambda c, b: xor(c >> 8, crc.t[(xor(c, b) & 255) + 1])), 4294967295) as text_crc32,
        coalesce(doc_id::varchar, 'null') as k from documents cross join crc)
    select doc_id, size::bigint as size, text_crc32::bigint as text_crc32, 'key' as law, home.node::int as shard,
        row_number() over (partition by home.node order by md5(digest.k), doc_id nulls first, size, text_crc32) - 1 as slot, away.node::int as grown_shard
    from digest join home on home.k = digest.k join away on away.k = digest.k"""
