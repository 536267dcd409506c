"""Insert, delete and update of rows, as deltas of cells: known cells change weight, novel ones learn."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import Vocabulary
from lingsum.operators.build import RESULT, Options, as_frame, prepared, sizes, split_result, stitched
from lingsum.operators.hierarchy import BRANCH_OF_LEAF, Hierarchy, keep
from lingsum.operators.kernel import Node, Tree
from lingsum.operators.translate import cell_id


def keyed(cells: DataFrame, bk: Vocabulary) -> DataFrame:
    return cells.withColumn("cell_id", cell_id(bk))


def split_delta(known: DataFrame, delta: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Cells of the delta that are known (classification only) and novel ones (learning)."""
    return delta.join(known.select("cell_id"), "cell_id", "left_semi"), delta.join(known.select("cell_id"), "cell_id", "left_anti")


def merge_cells(known: DataFrame, delta: DataFrame, bk: Vocabulary, sign: int = 1) -> DataFrame:
    """Cells after adding (or, with sign -1, removing) the delta; cells without candidates leave.

    Degrees' maxima cannot be taken back, so after a removal ``gmax`` is an upper bound until
    ``refresh_gmax`` recomputes the touched cells.
    """
    keys = [f"p_{a}" for a in bk]
    changed = delta.withColumns({"weight": F.col("weight") * sign, "n_cand": F.col("n_cand") * sign, "gsum": F.transform("gsum", lambda x: x * sign)})
    both = known.select(*keys, "weight", "n_cand", "gmax", "gsum").unionByName(changed.select(*keys, "weight", "n_cand", "gmax", "gsum"))
    n = len(keys)
    out = both.groupBy(*keys).agg(
        F.sum("weight").alias("weight"), F.sum("n_cand").alias("n_cand"),
        F.array(*[F.max(F.get("gmax", F.lit(i))) for i in range(n)]).alias("gmax"), F.array(*[F.sum(F.get("gsum", F.lit(i))) for i in range(n)]).alias("gsum"),
    )
    return out.where("n_cand > 0")


def refresh_gmax(cells: DataFrame, touched: DataFrame, remaining: DataFrame, bk: Vocabulary) -> DataFrame:
    """Largest degrees of touched cells recomputed from the remaining candidates."""
    keys = [f"p_{a}" for a in bk]
    from lingsum.operators.translate import cells as aggregate

    some = aggregate(remaining.join(touched.select(*keys), keys, "left_semi"), bk).select(*keys, F.col("gmax").alias("_g"))
    return cells.join(some, keys, "left").withColumn("gmax", F.coalesce("_g", "gmax")).drop("_g")


def rebuild_tree(nodes: list[dict], where: list[tuple[int, int, np.ndarray, float, np.ndarray]], size: list[int], options: Options) -> Tree:
    """A kernel tree from stored rows of one branch: its nodes, and (cell, leaf, masks, weight, degrees) of its cells."""
    tree = Tree(size, options)
    made: dict[int, Node] = {}
    for r in sorted(nodes, key=lambda r: len(r["path"])):
        node = tree._node(np.asarray(r["intent"], dtype=np.int64), r["weight"])
        made[r["node_id"]] = node
        if tree.root is None:
            tree.root = node
        else:
            made[r["parent_id"]].children.append(node)
    for cell, leaf, masks, weight, grades in where:
        node, masks = made[leaf], np.asarray(masks, dtype=np.int64)
        tree.masks_of[cell], tree.weight_of[cell] = masks, weight
        node.cells.append(cell)
        node.size += 1
        vec = tree.vector(masks, weight, grades)
        if vec is not None:
            node.vec = vec if node.vec is None else np.maximum(node.vec, vec) if tree._graded else node.vec + vec
    for node in reversed(made.values()):  # children come after parents
        if node.children:
            node.size = sum(c.size for c in node.children)
            if tree._vectors:
                vecs = [c.vec for c in node.children]
                node.vec = np.max(vecs, axis=0) if tree._graded else np.sum(vecs, axis=0)
            tree._refresh(node)
    return tree


def apply_delta(h: Hierarchy, before: DataFrame, after: DataFrame, options: Options | None = None) -> Hierarchy:
    """The hierarchy moved from the cells ``before`` to the cells ``after`` (both keyed and masked by ``prepared``).

    Changed cells follow the hierarchy's cuts to their branches; only branches that they touch are
    read into tasks, one each, and all other rows stay as they are.  In a branch, known cells change
    weights, vanished ones are removed from leaf to root, and new ones are inserted top down.
    """
    options, size = options or h.options, sizes(h.bk)
    old = before.select("cell_id", "masks", F.col("weight").alias("old_weight"), F.col("grades").alias("old_grades"))
    new = after.select("cell_id", "masks", F.col("weight").alias("new_weight"), "grades", "rank")
    delta = old.join(new, ["cell_id", "masks"], "full").withColumn("change", F.coalesce("new_weight", F.lit(0.0)) - F.coalesce("old_weight", F.lit(0.0)))
    delta = delta.where("old_weight is null or new_weight is null or abs(change) > 1e-12")
    delta = keep(delta.withColumn("branch", h.cuts.route(F.col("masks")) if h.cuts else F.lit(0).cast("long")))
    touched = delta.select("branch").distinct()
    stored = h.nodes.where("branch > 0" if h.cuts else "true").join(touched, "branch", "left_semi")
    stored = stored.select("branch", "node_id", "parent_id", F.expr("filter(path, x -> shiftright(x, 32) = branch)").alias("path"), "intent", "weight")
    none = {"cell_id": F.lit(None).cast("long"), "masks": F.lit(None).cast("array<long>"), "grades": F.lit(None).cast("array<double>")}
    extension = h.extension.withColumn("branch", F.expr(BRANCH_OF_LEAF))
    cells = extension.join(touched, "branch", "left_semi").join(old, "cell_id")
    cells = cells.select("branch", F.col("leaf_id").alias("node_id"), F.lit(None).cast("long").alias("parent_id"), F.lit(None).cast("array<long>").alias("path"), F.lit(None).cast("array<long>").alias("intent"), F.col("old_weight").alias("weight"), "cell_id", "masks", F.col("old_grades").alias("grades"))
    frame = stored.withColumns(none).unionByName(cells)

    def run(key: tuple, stored: pd.DataFrame, moves: pd.DataFrame) -> pd.DataFrame:
        is_cell = stored["cell_id"].notna()
        nodes = [{"node_id": int(r.node_id), "parent_id": None if pd.isna(r.parent_id) else int(r.parent_id), "path": list(r.path), "intent": list(r.intent), "weight": float(r.weight)} for r in stored[~is_cell].itertuples()]
        held = stored[is_cell].sort_values("cell_id")
        where = [(int(r.cell_id), int(r.node_id), r.masks, float(r.weight), r.grades) for r in held.itertuples()]
        tree = rebuild_tree(nodes, where, size, options)
        moves = moves.sort_values("cell_id")
        for r in moves[moves["new_weight"].isna()].itertuples():
            tree.remove(int(r.cell_id), np.asarray(r.masks), float(r.old_weight), whole=True)
        for r in moves[moves["new_weight"].notna() & moves["old_weight"].notna()].itertuples():
            tree.remove(int(r.cell_id), np.asarray(r.masks), -float(r.change), whole=False)
        for r in moves[moves["old_weight"].isna()].sort_values(["rank", "cell_id"]).itertuples():
            tree.insert(int(r.cell_id), np.asarray(r.masks), float(r.new_weight), r.grades)
        return as_frame(tree, int(key[0]))

    result = frame.groupBy("branch").cogroup(delta.groupBy("branch")).applyInPandas(run, RESULT)
    if h.cuts is None:
        return split_result(keep(result), h.bk, options)
    # untouched branches keep their rows; paths are put together again below the cuts
    same = h.nodes.where("branch > 0").join(touched, "branch", "left_anti")
    root = F.col("node_id") == F.shiftleft("branch", 32)
    same = same.withColumns({"path": F.expr("filter(path, x -> shiftright(x, 32) = branch)"), "parent_id": F.when(~root, F.col("parent_id"))}).withColumn("depth", F.size("path").cast("long") - 1)
    kept = extension.join(touched, "branch", "left_anti").select("cell_id", "leaf_id")
    result = result.unionByName(same.withColumn("kind", F.lit("node")), allowMissingColumns=True).unionByName(kept.withColumn("kind", F.lit("cell")), allowMissingColumns=True)
    return stitched(keep(result), h.bk, options, h.cuts)


def _moved(h: Hierarchy, cells: DataFrame, after: DataFrame, options: Options | None) -> tuple[Hierarchy, DataFrame]:
    return apply_delta(h, prepared(cells, h.bk), prepared(after, h.bk), options), after


def insert_batch(h: Hierarchy, cells: DataFrame, delta: DataFrame, options: Options | None = None) -> tuple[Hierarchy, DataFrame]:
    return _moved(h, cells, keep(merge_cells(cells, delta, h.bk)), options)


def delete(h: Hierarchy, cells: DataFrame, delta: DataFrame, options: Options | None = None, remaining: DataFrame | None = None) -> tuple[Hierarchy, DataFrame]:
    """With the ``remaining`` candidates, the largest degrees of the touched cells are found anew."""
    after = merge_cells(cells, delta, h.bk, -1)
    return _moved(h, cells, keep(after if remaining is None else refresh_gmax(after, delta, remaining, h.bk)), options)


def update(h: Hierarchy, cells: DataFrame, old: DataFrame, new: DataFrame, options: Options | None = None, remaining: DataFrame | None = None) -> tuple[Hierarchy, DataFrame]:
    """``remaining``: the candidates without the old rows (and without the new ones)."""
    less = merge_cells(cells, old, h.bk, -1)
    less = less if remaining is None else refresh_gmax(less, old, remaining, h.bk)
    return _moved(h, cells, keep(merge_cells(less, new, h.bk)), options)
