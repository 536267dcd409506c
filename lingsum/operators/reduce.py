"""The reduced relation: cuts of the hierarchy of any size, as tables in the original attributes."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import Vocabulary
from lingsum.operators.hierarchy import Hierarchy, keep, label_columns, ranked


def shrink(h: Hierarchy, size: int | None) -> DataFrame:
    """The largest cut of at most ``size`` summaries: least informative summaries give way to parents."""
    order = keep(ranked(h))
    if size is None:
        return h.leaves()
    leaves = h.nodes.where("is_leaf").count()
    if size >= leaves:
        return h.leaves()
    at = order.where(F.col("size_left") <= max(size, 1)).agg(F.min("at")).first()[0]
    known = h.nodes.join(order.select("node_id", "at"), "node_id", "left").withColumn("at", F.coalesce("at", F.lit(0)))
    up = order.select(F.col("node_id").alias("_p"), F.col("at").alias("up_at"))
    cut = known.join(up, F.col("parent_id") == F.col("_p"), "left").where((F.col("at") <= at) & (F.col("up_at").isNull() | (F.col("up_at") > at)))
    return cut.select(*h.nodes.columns)


def at_level(h: Hierarchy, level: int) -> DataFrame:
    return h.nodes.where((F.col("depth") == level) | (F.col("is_leaf") & (F.col("depth") < level)))


def at_sigma(h: Hierarchy, theta: float) -> DataFrame:
    """The highest nodes that are precise enough; leaves below none of them stay."""
    ok = h.nodes.where(F.col("sigma") >= theta).select(F.col("node_id").alias("_n"))
    marked = h.nodes.select(F.explode("path").alias("_n"), F.col("node_id").alias("_id")).join(ok, "_n").groupBy("_id").agg(F.count("*").alias("hits"))
    known = h.nodes.join(marked, F.col("node_id") == F.col("_id"), "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    return known.where(((F.col("sigma") >= theta) & (F.col("hits") == 1)) | (F.col("is_leaf") & (F.col("hits") == 0))).select(*h.nodes.columns)


def expand(h: Hierarchy, size: int) -> DataFrame:
    """From the root, open the summary of largest collapse score while the size allows; reads O(size) nodes."""
    spark = h.nodes.sparkSession
    fields = ["node_id", "parent_id", "is_leaf", "n_children", "collapse_score"]
    root = h.root().select(*fields).first()
    cut, heap = {root["node_id"]}, [(-(root["collapse_score"] or 0.0), root["node_id"], root["n_children"])] if not root["is_leaf"] else []
    while heap and len(cut) < size:
        score, node, n = heapq.heappop(heap)
        if len(cut) - 1 + n > size:
            continue
        cut.remove(node)
        for c in h.children(node).select(*fields).collect():
            cut.add(c["node_id"])
            if not c["is_leaf"]:
                heapq.heappush(heap, (-c["collapse_score"], c["node_id"], c["n_children"]))
    ids = spark.createDataFrame([(int(c),) for c in sorted(cut)], "node_id long")
    return h.nodes.join(F.broadcast(ids), "node_id", "left_semi")


def balanced(h: Hierarchy) -> DataFrame:
    """The level whose summaries have the best mean of cohesion and contrast to their siblings."""
    marks = h.quality_by_level().where("mean_quality is not null")
    best = marks.orderBy(F.abs(F.col("mean_typicality") - F.col("mean_contrast")), "depth").first()
    return at_level(h, int(best["depth"]) + 1 if best else 0)


def reduce(h: Hierarchy, size: int | None = None, how: str = "shrink", **options) -> DataFrame:
    if how == "shrink":
        return shrink(h, size)
    if how == "level":
        return at_level(h, options["level"])
    if how == "sigma":
        return at_sigma(h, options["theta"])
    if how == "expand":
        return expand(h, size)
    return balanced(h)


def rstar_table(h: Hierarchy, cut: DataFrame, fmt: str = "array") -> DataFrame:
    """R*: one row per summary; each attribute holds its label set, as array or as ``a or b``."""
    out = cut.select("node_id", *label_columns(h.bk), "weight", "sigma")
    if fmt == "text":
        out = out.withColumns({a: F.array_join(a, " or ") for a in h.bk})
    return out


def assign(rows: DataFrame, h: Hierarchy, cut: DataFrame) -> DataFrame:
    """Candidates with ``cell_id`` joined to the summary of the cut that holds them."""
    of = h.extension.join(h.nodes.select(F.col("node_id").alias("leaf_id"), "path"), "leaf_id").select("cell_id", F.explode("path").alias("node_id"))
    return rows.join(of.join(cut.select("node_id"), "node_id"), "cell_id")


def publish(h: Hierarchy, cut: DataFrame, least: float) -> DataFrame:
    """Only summaries of enough weight; lighter ones rise to their lowest heavy ancestor."""
    heavy = h.nodes.where(F.col("weight") >= least).select("node_id", F.col("depth").alias("_d"))
    rise = cut.select(F.col("node_id").alias("_from"), F.explode("path").alias("node_id")).join(heavy, "node_id")
    to = rise.groupBy("_from").agg(F.max_by("node_id", "_d").alias("node_id")).select("node_id").distinct()
    # where an ancestor is published, summaries below it are not
    picked = h.nodes.join(to, "node_id", "left_semi")
    ids = picked.select(F.col("node_id").alias("_n"))
    under = picked.select(F.col("node_id").alias("_x"), F.explode(F.slice("path", 1, F.size("path") - 1)).alias("_n")).join(ids, "_n").select("_x").distinct()
    return picked.join(under, F.col("node_id") == F.col("_x"), "left_anti")


def suppress(cut: DataFrame, least: float) -> tuple[DataFrame, DataFrame]:
    """The summaries of a cut that have enough weight, and the weight of all others as one row."""
    other = F.coalesce(F.sum(F.when(F.col("weight") < least, F.col("weight"))), F.lit(0.0))
    return cut.where(F.col("weight") >= least), cut.agg(other.alias("weight"))


def vocabulary_size(bk: Vocabulary) -> int:
    out = 1
    for v in bk.values():
        out *= len(v.labels)
    return out
