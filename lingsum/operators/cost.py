"""Cost and space models, message sizes, the summary cache and comparison of trees."""

from __future__ import annotations

from collections import Counter, OrderedDict

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bytes: a summary at rest, a message's header, one attribute in a message (published values).
SUMMARY_KB, HEADER, PER_ATTRIBUTE = 3, 1000, 20


def incorporation(b: Column, leaves: Column, n: Column, k: int = 3, c0: float = 1.0) -> Column:
    """Evaluations to insert one candidate: levels times hypotheses times cost linear in width and attributes."""
    return F.log(leaves) / F.log(b) * (b + k) * (c0 * b * n)


def depth(b: Column, leaves: Column) -> Column:
    return F.log(leaves) / F.log(b)


def tree_nodes(b: Column, d: Column) -> Column:
    """Nodes of a full tree of fan-out b and depth d."""
    return (F.pow(b, d + 1) - 1) / (b - 1)


def space_kb(b: Column, d: Column, s: float = SUMMARY_KB) -> Column:
    return tree_nodes(b, d) * s


def message_bytes(n: Column) -> Column:
    return F.lit(HEADER) + F.lit(PER_ATTRIBUTE) * n


def cache_sim(trace: list[int], size: int, policy: str = "lru") -> dict[str, int]:
    """Replay accesses against a bounded cache of summaries; a summary is written when it is evicted."""
    held: OrderedDict[int, int] = OrderedDict()
    uses: Counter = Counter()
    out = {"hits": 0, "misses": 0, "evictions": 0}
    for x in trace:
        uses[x] += 1
        if x in held:
            out["hits"] += 1
            held.move_to_end(x)
            continue
        out["misses"] += 1
        if len(held) >= size:
            victim = next(iter(held)) if policy == "lru" else min(held, key=lambda y: (uses[y], y))
            del held[victim]
            out["evictions"] += 1
        held[x] = 1
    return out


def adjusted_rand(a: DataFrame, b: DataFrame) -> DataFrame:
    """Agreement of two assignments (cell_id, part): one row with the adjusted Rand index."""
    pairs = lambda c: c * (c - 1) / 2.0
    both = a.join(b.withColumnRenamed("part", "other"), "cell_id")
    table = both.groupBy("part", "other").agg(F.count("*").alias("n"))
    ij = table.agg(F.sum(pairs(F.col("n"))).alias("ij"), F.sum("n").alias("total"))
    rows = table.groupBy("part").agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("i"))
    columns = table.groupBy("other").agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n"))).alias("j"))
    all_ = ij.crossJoin(rows).crossJoin(columns)
    expected = F.col("i") * F.col("j") / pairs(F.col("total"))
    most = (F.col("i") + F.col("j")) / 2.0
    return all_.select(F.when(most == expected, 1.0).otherwise((F.col("ij") - expected) / (most - expected)).alias("adjusted_rand"))
