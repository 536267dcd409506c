"""A built hierarchy: node table, membership of cells in leaves, and the vocabulary they speak."""

from __future__ import annotations

import json
import os
import tempfile
from dataclasses import asdict, dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lingsum.functions import intent as I
from lingsum.functions.vocabulary import Vocabulary, from_json, to_json
from lingsum.operators.cuts import Cuts
from lingsum.operators.kernel import Options

NODE = "branch long, node_id long, parent_id long, depth long, path array<long>, lo long, hi long, is_leaf boolean, n_children long, weight double, n_cells long, intent array<long>, sigma double, contrast double, typicality double, quality double, collapse_score double"


#: The branch of a leaf: its trees are numbered by branch in the high half.
BRANCH_OF_LEAF = "shiftright(leaf_id, 32)"


@dataclass
class Hierarchy:
    nodes: DataFrame
    extension: DataFrame
    bk: Vocabulary
    options: Options = field(default_factory=Options)
    cuts: Cuts | None = None  # the ways to the branches of a parallel build

    @property
    def sizes(self) -> list[int]:
        return [len(v.labels) for v in self.bk.values()]

    def kept(self) -> Hierarchy:
        """Compute once: both tables come from the same task output."""
        return Hierarchy(keep(self.nodes), keep(self.extension), self.bk, self.options, self.cuts)

    def save(self, path: str, version: int = 0) -> None:
        """Nodes and cells by version and branch, so that a later load can read single branches; other versions stay."""
        spark = self.nodes.sparkSession
        extension = self.extension.withColumn("branch", F.expr(BRANCH_OF_LEAF))
        for name, table in (("nodes", self.nodes), ("extension", extension)):
            out = table.withColumn("version", F.lit(version)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic")
            out.partitionBy("version", "branch").parquet(f"{path}/{name}")
        options = {k: sorted(v) if isinstance(v, frozenset) else v for k, v in asdict(self.options).items()}
        about = [(to_json(self.bk),), (json.dumps(options),), (self.cuts.to_json() if self.cuts else "null",)]
        spark.createDataFrame(about, "value string").coalesce(1).write.mode("overwrite").text(f"{path}/about/version={version}")

    @staticmethod
    def load(spark: SparkSession, path: str, branches: list[int] | None = None, version: int | None = None) -> Hierarchy:
        """A stored version (the newest, if not named), whole or some branches; only their files are read."""
        nodes, extension = spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/extension")
        if version is None:
            version = nodes.agg(F.max("version")).first()[0]
        nodes, extension = nodes.where(F.col("version") == version), extension.where(F.col("version") == version)
        if branches is not None:
            nodes, extension = nodes.where(F.col("branch").isin(branches)), extension.where(F.col("branch").isin(branches))
        names = [x.split(" ")[0] for x in NODE.split(", ")]
        bk, options, cuts = (r[0] for r in spark.read.text(f"{path}/about/version={version}").collect())
        options = json.loads(options)
        options["operators"] = frozenset(options["operators"])
        return Hierarchy(nodes.withColumn("branch", F.col("branch").cast("long")).select(*names), extension.select("cell_id", "leaf_id"), from_json(bk), Options(**options), Cuts.from_json(cuts))

    def children(self, node_id: int) -> DataFrame:
        return self.nodes.where(F.col("parent_id") == node_id)

    def parent(self, node_id: int) -> DataFrame:
        up = self.nodes.where(F.col("node_id") == node_id).select(F.col("parent_id").alias("_p"))
        return self.nodes.join(up, F.col("node_id") == F.col("_p"), "left_semi")

    def root(self) -> DataFrame:
        return self.nodes.where("parent_id is null")

    def leaves(self) -> DataFrame:
        return self.nodes.where("is_leaf")

    def extension_of(self, node_id: int) -> DataFrame:
        """The cells below a node."""
        below = self.nodes.where(F.array_contains("path", F.lit(node_id)) & F.col("is_leaf")).select("node_id")
        return self.extension.join(below, F.col("leaf_id") == F.col("node_id"), "left_semi")

    def explain_tree(self, depth: int = 3) -> str:
        rows = self.nodes.where(F.col("depth") <= depth).select("depth", "path", "weight", "n_children", *label_columns(self.bk)).orderBy("path").limit(1000).collect()
        return "\n".join("  " * r["depth"] + f"{r['weight']:.1f} " + "; ".join("/".join(r[a]) for a in self.bk) for r in rows)

    def width_by_level(self) -> DataFrame:
        """Siblings per node at each level: depth, nodes, max_width, mean_width."""
        kids = self.nodes.where("parent_id is not null").groupBy("parent_id", "depth").agg(F.count("*").alias("width"))
        return kids.groupBy("depth").agg(F.sum("width").alias("nodes"), F.max("width").alias("max_width"), F.avg("width").alias("mean_width"))

    def quality_by_level(self) -> DataFrame:
        return self.nodes.groupBy("depth").agg(F.count("*").alias("nodes"), *[F.avg(c).alias(f"mean_{c}") for c in ("sigma", "typicality", "contrast", "quality")])

    def shape(self) -> DataFrame:
        leaf = F.when(F.col("is_leaf"), F.col("depth"))
        return self.nodes.agg(F.count("*").alias("nodes"), F.count_if("is_leaf").alias("leaves"), F.max(leaf).alias("max_depth"), F.avg(leaf).alias("mean_depth"), ((F.count("*") - 1) / F.count_if(~F.col("is_leaf"))).alias("mean_fanout"))

    def coverage(self, cut: DataFrame, cells: DataFrame) -> DataFrame:
        """Of a cut: weight, cells below no summary, cells below several."""
        of = self.extension.join(self.nodes.select(F.col("node_id").alias("leaf_id"), "path"), "leaf_id").select("cell_id", F.explode("path").alias("node_id"))
        hits = of.join(cut.select("node_id"), "node_id").groupBy("cell_id").agg(F.count("*").alias("times"))
        joined = cells.select("cell_id").join(hits, "cell_id", "left")
        return joined.agg(F.count_if(F.col("times").isNull()).alias("missing"), F.count_if(F.col("times") > 1).alias("twice")).crossJoin(cut.agg(F.sum("weight").alias("weight")))


def keep(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the folder that ``spark.checkpoint.dir`` names; a temporary one only where none is set."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        folder = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix=f"ckpt-{os.getpid()}-"))
    return df.checkpoint(eager=True)


def label_columns(bk: Vocabulary, masks: str = "intent") -> list[Column]:
    return [I.decode(F.get(F.col(masks), F.lit(i)), (*v.labels, "unknown", "incoherent")).alias(a) for i, (a, v) in enumerate(bk.items())]


def sibling_quality(nodes: DataFrame, sizes: list[int], dissim: str = "jaccard", aggregate: str = "mean", alpha: float = 0.5) -> DataFrame:
    """parent_id, typicality, contrast, quality of every set of siblings, by a self-join on the parent."""
    kids = nodes.where("parent_id is not null").select("parent_id", "node_id", "intent", "sigma")
    other = kids.select(F.col("parent_id").alias("_p"), F.col("node_id").alias("_n"), F.col("intent").alias("_i"))
    pairs = kids.join(other, (F.col("parent_id") == F.col("_p")) & (F.col("node_id") < F.col("_n")))
    contrast = pairs.groupBy("parent_id").agg(F.avg(I.dissimilarity(F.col("intent"), F.col("_i"), len(sizes), dissim)).alias("contrast"))
    typical = kids.groupBy("parent_id").agg(F.avg("sigma").alias("typicality"))
    both = typical.join(contrast, "parent_id", "left").withColumn("contrast", F.coalesce("contrast", F.lit(0.0)))
    return both.withColumn("quality", I.aggregate_quality(F.col("typicality"), F.col("contrast"), aggregate, alpha))


def sibling_pairs(nodes: DataFrame, n: int) -> DataFrame:
    """All pairs of siblings with their dissimilarity and whether their boxes meet."""
    kids = nodes.where("parent_id is not null").select("parent_id", "node_id", "intent")
    other = kids.select(F.col("parent_id").alias("_p"), F.col("node_id").alias("other_id"), F.col("intent").alias("_i"))
    pairs = kids.join(other, (F.col("parent_id") == F.col("_p")) & (F.col("node_id") < F.col("other_id")))
    return pairs.select("parent_id", "node_id", "other_id", I.dissimilarity(F.col("intent"), F.col("_i"), n).alias("d"), I.intersects(F.col("intent"), F.col("_i"), n).alias("meet"))


def label_table(h: Hierarchy, cells: DataFrame, grade: str = "max", support: str = "share") -> DataFrame:
    """node_id, attr, label, satisfaction, support for every node, from its cells.

    ``grade``: largest or mean degree over candidates; ``support``: share of rows, or candidates
    (for whole rows see ``row_support``).
    """
    from lingsum.operators.translate import label

    of = h.extension.join(h.nodes.select(F.col("node_id").alias("leaf_id"), "path"), "leaf_id")
    rows = F.array(*[F.struct(F.lit(a).alias("attr"), label(a, v).alias("label"), F.col("gmax")[i].alias("top"), F.col("gsum")[i].alias("sum")) for i, (a, v) in enumerate(h.bk.items())])
    flat = of.join(cells, "cell_id").select(F.explode("path").alias("node_id"), rows.alias("x"), "weight", "n_cand").select("node_id", F.explode("x").alias("x"), "weight", "n_cand")
    satisfaction = F.max("x.top") if grade == "max" else F.sum("x.sum") / F.sum("n_cand")
    held = F.sum("weight") if support == "share" else F.sum("n_cand").cast("double")
    return flat.groupBy("node_id", "x.attr", "x.label").agg(satisfaction.alias("satisfaction"), held.alias("support"))


def row_support(h: Hierarchy, df: DataFrame, **cooking) -> DataFrame:
    """node_id, attr, label, rows: the rows of ``df`` with at least one candidate of the label below the node.

    Rows of equal label sets are counted first, so what is expanded are signatures, not rows.
    """
    from lingsum.operators.translate import cell_id, cook, label

    places = [F.transform(f"g_{a}", lambda p: p["pos"]).alias(f"l_{a}") for a in h.bk]
    signs = cook(df, h.bk, **cooking).select(*places).groupBy(*[f"l_{a}" for a in h.bk]).agg(F.count("*").alias("rows"))
    signs = signs.withColumn("sign", F.to_json(F.struct(*[f"l_{a}" for a in h.bk])))
    for a in h.bk:
        signs = signs.withColumn(f"p_{a}", F.explode(f"l_{a}"))
    signs = signs.withColumn("cell_id", cell_id(h.bk))
    of = h.extension.join(h.nodes.select(F.col("node_id").alias("leaf_id"), "path"), "leaf_id").select("cell_id", "path")
    pairs = F.array(*[F.struct(F.lit(a).alias("attr"), label(a, v).alias("label")) for a, v in h.bk.items()])
    flat = signs.join(of, "cell_id").select("sign", "rows", F.explode("path").alias("node_id"), pairs.alias("x")).select("sign", "rows", "node_id", F.explode("x").alias("x"))
    return flat.select("sign", "rows", "node_id", "x.attr", "x.label").distinct().groupBy("node_id", "attr", "label").agg(F.sum("rows").alias("rows"))


def ranked(h: Hierarchy) -> DataFrame:
    """Internal nodes in collapse order with the size left after each: node_id, at, size_left.

    Order: score, deeper first, id; a node never collapses before the nodes below it.  Scores are
    first counted by coarse buckets, so the running sum is a window within buckets plus offsets.
    """
    inner = h.nodes.where(~F.col("is_leaf")).withColumn("bucket", F.floor(F.log2(F.col("collapse_score") + 1e-9) * 8))
    lost = F.col("n_children") - 1
    per = inner.groupBy("bucket").agg(F.sum(lost).alias("lost"), F.count("*").alias("n"))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per.select("bucket", F.coalesce(F.sum("lost").over(before), F.lit(0)).alias("lost_before"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n_before"))
    inside = Window.partitionBy("bucket").orderBy("collapse_score", F.desc("depth"), "node_id")
    upto = inside.rowsBetween(Window.unboundedPreceding, 0)
    leaves = h.nodes.agg(F.count_if("is_leaf").alias("leaves"))
    placed = inner.join(offsets, "bucket").withColumns({"at": F.row_number().over(inside) + F.col("n_before"), "gone": F.sum(lost).over(upto) + F.col("lost_before")})
    return placed.crossJoin(F.broadcast(leaves)).select("node_id", "at", (F.col("leaves") - F.col("gone")).alias("size_left"))
