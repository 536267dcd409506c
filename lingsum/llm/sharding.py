"""Sharding by a hierarchical weighted hash tree: region, rack, shard.

At every level a child is drawn by a weighted hash race: child c with weight w gets
-ln(u) / w, where u in (0, 1) is a hash of the id and the child's name, and the smallest wins.
The race has the two properties wanted of placement: a child receives a share in proportion to
its weight, and when one weight grows rows only move into that child's subtree.  ``grown`` gives
the next shard a region of its own, so no other subtree changes and rows move only into it.

Defined cases: a null id is placed as the empty name; a null text has no bytes; rows that repeat an id
lie in one shard and get different slots; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lingsum.llm.common import lookup, saved

#: Hexadecimal digits of md5 that make a draw; 13 digits are 52 bits, exact in a double.
DIGITS = 13


@dataclass(frozen=True)
class Node:
    name: str
    weight: float
    children: tuple[Node, ...] = ()
    shard: int | None = None


def tree(shards: int = 24, per_rack: int = 4, racks: int = 2) -> tuple[Node, ...]:
    """Regions of ``racks`` racks of ``per_rack`` shards; shards beyond full regions stand alone."""
    size, regions = per_rack * racks, []
    whole = shards // size
    for r in range(whole):
        made = []
        for k in range(racks):
            leaves = tuple(Node(f"s{s}", 1.0, (), s) for s in range(r * size + k * per_rack, r * size + (k + 1) * per_rack))
            made.append(Node(f"r{r}k{k}", float(len(leaves)), leaves))
        regions.append(Node(f"r{r}", float(size), tuple(made)))
    out = tuple(regions)
    for s in range(whole * size, shards):
        out = grown(out, s)
    return out


def grown(regions: tuple[Node, ...], shard: int, weight: float = 1.0) -> tuple[Node, ...]:
    """The tree with one more shard, alone in a rack of a region of its own."""
    leaf = Node(f"s{shard}", weight, (), shard)
    return (*regions, Node(f"x{shard}", weight, (Node(f"x{shard}k0", weight, (leaf,)),)))


def draw(key: Column, node: Node) -> Column:
    digest = F.md5(F.concat_ws("/", F.coalesce(key.cast("string"), F.lit("")), F.lit(node.name)).cast("binary"))
    u = (F.conv(F.substring(digest, 1, DIGITS), 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(16**DIGITS))
    return -F.log(u) / F.lit(node.weight)


def descend(key: Column, nodes: tuple[Node, ...]) -> Column:
    """The shard at which ``key`` arrives; draws are made for the children of the path only."""
    if len(nodes) == 1:
        only = nodes[0]
        return F.lit(only.shard) if only.shard is not None else descend(key, only.children)
    races = F.array(*[F.struct(draw(key, n).alias("d"), F.lit(i).alias("i")) for i, n in enumerate(nodes)])
    won = F.array_min(races)["i"]
    if all(n.shard is not None for n in nodes):
        return F.element_at(F.array(*[F.lit(n.shard) for n in nodes]), won + 1)
    # the winner is bound once per row; every branch holds the races of its own children
    def follow(w):
        out = F.when(w == 0, descend(key, nodes[0].children) if nodes[0].shard is None else F.lit(nodes[0].shard))
        for i, n in enumerate(nodes[1:], 1):
            out = out.when(w == i, descend(key, n.children) if n.shard is None else F.lit(n.shard))
        return out

    return F.element_at(F.transform(F.array(won), follow), 1)


def place(df: DataFrame, doc_id: str = "doc_id", text: str = "text", shards: int = 24, regions: tuple[Node, ...] | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard for every row.

    Slots count the rows of a shard by id from 0 without gaps.  Rows are range-partitioned by id,
    counted per partition and shard, and each partition continues where the ones before it end, so
    no task holds a whole shard; a place number breaks ties, so even a repeated id is split.
    """
    regions = regions if regions is not None else tree(shards)
    more = grown(regions, shards)
    key = F.col(doc_id)
    body = F.coalesce(F.col(text), F.lit("")).cast("binary")
    rows = df.select(key.alias("doc_id"), (F.octet_length(body) + 8).cast("long").alias("size"), F.crc32(body).alias("text_crc32"), F.monotonically_increasing_id().alias("_at"))
    rows = rows.withColumn("shard", descend(F.col("doc_id"), regions).cast("int")).withColumn("grown_shard", descend(F.col("doc_id"), more).cast("int"))
    parts = max(rows.sparkSession.sparkContext.defaultParallelism, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = saved(rows.repartitionByRange(parts, F.col("doc_id").asc_nulls_first(), "text_crc32", "_at").withColumn("_part", F.spark_partition_id()))
    before = Window.partitionBy("shard").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy("shard", "_part").agg(F.count("*").alias("_n"))
    offsets = counts.select("shard", "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_from"))
    inside = Window.partitionBy("shard", "_part").orderBy(F.col("doc_id").asc_nulls_first(), "text_crc32", "_at")
    numbered = rows.withColumn("_k", F.row_number().over(inside) - 1)
    return lookup(numbered, offsets, ["shard", "_part"], rows=100_000).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("_from") + F.col("_k")).cast("long").alias("slot"), "grown_shard")
