"""Building hierarchies from cells: in one task, branch-parallel, or one per group.

Branch-parallel: a bounded, deterministic sample of cells is cut along attributes into disjoint
label boxes (``cuts.py``); every cell follows the cuts by a Column expression; branches grow in
separate tasks; the few nodes above the branches are made from the branches' roots.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import Vocabulary
from lingsum.operators.cuts import Cuts, plan_cuts
from lingsum.operators.hierarchy import NODE, Hierarchy, keep
from lingsum.operators.kernel import Options, Tree
from lingsum.operators.translate import cell_id, cells_of, with_masks

#: Cells of the sample that cuts are planned on; cells a single branch may hold before it is cut on.
SAMPLE, BRANCH_CAP = 20_000, 200_000
RESULT = f"kind string, {NODE}, vec array<double>, cell_id long, leaf_id long"
NODE_NAMES = [x.split(" ")[0] for x in NODE.split(", ")]


def sizes(bk: Vocabulary) -> list[int]:
    return [len(v.labels) for v in bk.values()]


def prepared(cells: DataFrame, bk: Vocabulary, order: str = "first_seen") -> DataFrame:
    """cell_id, masks, weight, degrees and an insertion rank that is total: arrival, sorted, shuffled or weight."""
    rows = with_masks(cells, bk).withColumn("cell_id", cell_id(bk))
    rank = {"shuffled": F.xxhash64("cell_id"), "sorted": F.col("cell_id"), "weight": -F.col("weight")}.get(order)
    if rank is None:
        rank = F.col(order) if order in cells.columns else F.col("cell_id")
    return rows.select("cell_id", "masks", "weight", F.col("gmax").alias("grades"), rank.cast("double").alias("rank"))


def in_order(frame: pd.DataFrame):
    frame = frame.sort_values(["rank", "cell_id"], kind="stable")
    return zip(frame["cell_id"].tolist(), frame["masks"], frame["weight"].tolist(), frame["grades"], frame["rank"].tolist(), strict=True)


def grow(frame: pd.DataFrame, size: list[int], options: Options, by_rows: bool = False) -> Tree:
    """Insert all cells; ``by_rows``: the rank is a place among the rows, by which operators are counted."""
    tree = Tree(size, options)
    for cell, masks, weight, grades, rank in in_order(frame):
        tree.insert(cell, np.asarray(masks, dtype=np.int64), weight, grades, int(rank) if by_rows else None)
    return tree


def as_frame(tree: Tree, branch: int = 0) -> pd.DataFrame:
    nodes, where = tree.rows()
    shift = branch << 32
    for r in nodes:
        r["kind"], r["branch"], r["vec"] = "node", branch, None
        r["node_id"] += shift
        r["parent_id"] = None if r["parent_id"] is None else r["parent_id"] + shift
        r["path"] = [p + shift for p in r["path"]]
        r["lo"], r["hi"] = r["lo"] + shift, r["hi"] + shift
    if nodes and tree.root.vec is not None:
        nodes[0]["vec"] = tree.root.vec.tolist()
    rows = nodes + [{"kind": "cell", "cell_id": c, "leaf_id": leaf + shift, "path": [], "intent": [], "vec": None} for c, leaf in where]
    names = ["kind", *NODE_NAMES, "vec", "cell_id", "leaf_id"]
    out = pd.DataFrame(rows, columns=names)
    for c in ("node_id", "parent_id", "lo", "hi", "cell_id", "leaf_id", "branch", "depth", "n_children", "n_cells"):
        out[c] = out[c].astype("Int64")
    out["is_leaf"] = out["is_leaf"].astype("boolean")
    return out


def split_result(result: DataFrame, bk: Vocabulary, options: Options) -> Hierarchy:
    nodes = result.where("kind = 'node'").select(*NODE_NAMES)
    return Hierarchy(nodes, result.where("kind = 'cell'").select("cell_id", "leaf_id"), bk, options)


def build_cells(cells: DataFrame, bk: Vocabulary, options: Options | None = None, order: str = "first_seen") -> Hierarchy:
    """Sequential mode: all cells in one task, in order.  For cells in the range of a task's memory."""
    options, size = options or Options(), sizes(bk)

    def run(_: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        return as_frame(grow(frame, size, options))

    rows = prepared(cells, bk, order).withColumn("one", F.lit(0))
    return split_result(keep(rows.groupBy("one").applyInPandas(run, RESULT)), bk, options)


COUNTERS = ("distances", "distances_naive", "visits", "shortcuts", "regroups", "dissolved", "forced_wide", "sigma_bits")


def kernel_runs(cells: DataFrame, bk: Vocabulary, runs: dict[str, Options], order: str = "first_seen") -> DataFrame:
    """Counters of sequential builds with different options, one task each: run, name, batch, value.

    Batches are of rows where the order is a place among the rows, else of cells.
    """
    size, by_rows, names = sizes(bk), order in cells.columns, list(runs)

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        tree = grow(frame, size, runs[names[key[0]]], by_rows)
        log, rows = tree.log, []
        rows += [(f"evaluations_{k}", 0, float(v)) for k, v in log.evaluations.items()]
        rows += [(f"operator_{k}", b, float(v)) for b, ops in sorted(log.operators.items()) for k, v in ops.items()]
        rows += [(n, 0, float(getattr(log, n))) for n in COUNTERS]
        rows += [(k, 0, float(v)) for k, v in tree.shape().items()]
        rows += [("access", i, float(a)) for i, a in enumerate(log.accesses)]
        out = pd.DataFrame(rows, columns=["name", "batch", "value"])
        out.insert(0, "run", names[key[0]])
        return out

    rows = prepared(cells, bk, order).withColumn("at", F.explode(F.array(*[F.lit(i) for i in range(len(names))])))
    # a task per run: small partitions of long work are not to be put together
    return rows.repartitionByRange(len(names), "at").groupBy("at").applyInPandas(run, "run string, name string, batch long, value double")


def kernel_logs(cells: DataFrame, bk: Vocabulary, options: Options | None = None, order: str = "first_seen") -> DataFrame:
    """Counters of one sequential build: name, batch, value."""
    return kernel_runs(cells, bk, {"": options or Options()}, order).drop("run")


def snapshots(cells: DataFrame, bk: Vocabulary, step: int, options: Options | None = None, order: str = "first_seen", every: bool = True) -> DataFrame:
    """The tree after every ``step`` rows: seen, leaves, nodes, widest, max_depth, mean_depth, seconds of inserting.

    Rows are counted by the cells' places of first occurrence (without such an order, by cells).
    ``every=False`` leaves out the steps in which no new cell came.
    """
    options, size = options or Options(), sizes(bk)
    by_rows = order in cells.columns

    def run(_: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        tree, out, spent, now = Tree(size, options), [], 0.0, 0

        def tell(seen: int) -> None:
            s = tree.shape()
            out.append((seen, s["leaves"], s["nodes"], s["widest"], s["max_depth"], s["mean_depth"], spent))

        for i, (cell, masks, weight, grades, rank) in enumerate(in_order(frame)):
            at = int(rank) if by_rows else i
            while at // step > now:
                now += 1
                tell(now * step)
                if not every:
                    now = at // step
            start = time.perf_counter()
            tree.insert(cell, np.asarray(masks, dtype=np.int64), weight, grades, at)
            spent += time.perf_counter() - start
        if tree.root is not None:
            tell((now + 1) * step)
        return pd.DataFrame(out, columns=["seen", "leaves", "nodes", "widest", "max_depth", "mean_depth", "seconds"])

    rows = prepared(cells, bk, order).withColumn("one", F.lit(0))
    return rows.groupBy("one").applyInPandas(run, "seen long, leaves long, nodes long, widest long, max_depth long, mean_depth double, seconds double")


def build_many(df: DataFrame, by: str, bk: Vocabulary, options: Options | None = None) -> DataFrame:
    """One hierarchy per value of ``by`` in a single job; nodes with the extra column ``hid``."""
    options, size = options or Options(), sizes(bk)
    from lingsum.operators.translate import candidates, cook

    cand = candidates(cook(df, bk), bk)
    top = F.array(*[F.max(f"d_{a}") for a in bk])
    groups = cand.groupBy(by, *[f"p_{a}" for a in bk]).agg(F.sum("share").alias("weight"), top.alias("grades"))
    rows = with_masks(groups, bk).select(F.col(by).cast("string").alias("hid"), cell_id(bk).alias("cell_id"), "masks", "weight", "grades").withColumn("rank", F.col("cell_id").cast("double"))

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        out = as_frame(grow(frame, size, options))
        out = out[out["kind"] == "node"][NODE_NAMES]
        out.insert(0, "hid", key[0])
        return out

    return rows.groupBy("hid").applyInPandas(run, f"hid string, {NODE}")


def sampled(rows: DataFrame, sample: int) -> DataFrame:
    """A bounded sample of cells: the heaviest half and a hash-drawn half."""
    heavy = rows.orderBy(F.desc("weight"), "cell_id").limit(sample // 2)
    drawn = rows.orderBy(F.xxhash64("cell_id"), "cell_id").limit(sample // 2)
    return heavy.union(drawn).dropDuplicates(["cell_id"])


def plan(rows: DataFrame, size: list[int], options: Options, branches: int, sample: int = SAMPLE, cap: int = BRANCH_CAP) -> tuple[Cuts, dict[int, int]]:
    """Cuts into about ``branches`` boxes, and on until no box that can be cut holds more than ``cap`` cells; and the cells of each."""

    def planned(d: DataFrame, wanted: int) -> list[dict]:
        def run(_: tuple, frame: pd.DataFrame) -> pd.DataFrame:
            masks = np.array(frame.sort_values("cell_id")["masks"].tolist(), dtype=np.int64)
            found = plan_cuts(masks, size, options, wanted).nodes
            return pd.DataFrame([(i, n["parent"], n["attr"], n["groups"], n["kids"]) for i, n in enumerate(found)], columns=["id", "parent", "attr", "groups", "kids"])

        got = sampled(d, sample).withColumn("one", F.lit(0)).groupBy("one").applyInPandas(run, "id long, parent long, attr int, groups array<long>, kids array<long>")
        return [r.asDict() for r in got.orderBy("id").collect()]  # a row per cut

    cuts = Cuts(planned(rows, branches), size)
    while True:
        loads = {r["branch"]: r["count"] for r in rows.groupBy(cuts.route(F.col("masks")).alias("branch")).count().collect()}  # a row per branch
        grown = False
        for b in sorted(loads):
            if loads[b] > cap:
                grown |= cuts.graft(int(b), planned(rows.where(cuts.route(F.col("masks")) == b), max(2, 2 * loads[b] // cap)))
        if not grown:
            return cuts, loads


def packed(loads: dict[int, int], workers: int) -> dict[int, int]:
    """A task for each branch: the largest branches first, each to the task of least load."""
    held, to = [0] * min(workers, max(len(loads), 1)), {}
    for b in sorted(loads, key=lambda b: (-loads[b], b)):
        at = held.index(min(held))
        held[at] += loads[b]
        to[b] = at
    return to


def build_parallel(cells: DataFrame, bk: Vocabulary, options: Options | None = None, branches: int | None = None, sample: int = SAMPLE, cap: int = BRANCH_CAP, order: str = "first_seen") -> Hierarchy:
    """Branch-parallel mode; branches above ``cap`` cells are cut further before they are built."""
    options, size = options or Options(), sizes(bk)
    spark = cells.sparkSession
    workers = 4 * spark.sparkContext.defaultParallelism
    rows = keep(prepared(cells, bk, order))
    cuts, loads = plan(rows, size, options, branches or workers, sample, cap)
    if len(cuts.nodes) < 2:
        return build_cells(cells, bk, options, order)
    to = packed(loads, workers)
    place = F.broadcast(spark.createDataFrame(sorted(to.items()), "branch long, worker int"))
    routed = rows.withColumn("branch", cuts.route(F.col("masks"))).join(place, "branch")

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        return as_frame(grow(frame, size, options), int(key[1]))

    # dealt out by load, so that small partitions of long work are not put together
    dealt = routed.repartitionByRange(max(to.values()) + 1, "worker")
    result = keep(dealt.groupBy("worker", "branch").applyInPandas(run, RESULT))
    return stitched(result, bk, options, cuts)


def stitched(result: DataFrame, bk: Vocabulary, options: Options, cuts: Cuts) -> Hierarchy:
    """Branch trees (kind, node columns, vec; paths within the branch) below the nodes of the cuts.

    The nodes above are made from the branches' roots, one row per branch, with the kernel's measures.
    """
    spark = result.sparkSession
    roots = result.where("kind = 'node' and parent_id is null").select("branch", "intent", "weight", "n_cells", "sigma", "collapse_score", "vec").collect()
    upper, paths = cuts.upper_nodes([r.asDict() for r in roots], Tree(cuts.sizes, options))
    above = F.broadcast(spark.createDataFrame([(int(b), list(p)) for b, p in sorted(paths.items())], "branch long, above array<long>"))
    low = result.where("kind = 'node'").select(*NODE_NAMES).join(above, "branch")
    low = low.withColumns({"path": F.concat("above", "path"), "depth": F.col("depth") + F.size("above"), "parent_id": F.coalesce("parent_id", F.try_element_at("above", F.lit(-1)))}).select(*NODE_NAMES)
    if upper:
        low = low.unionByName(spark.createDataFrame([tuple(r[c] for c in NODE_NAMES) for r in upper], NODE))
    return Hierarchy(keep(low), result.where("kind = 'cell'").select("cell_id", "leaf_id"), bk, options, cuts)


def balance(h: Hierarchy, workers: int) -> DataFrame:
    """Branches packed on workers, largest first round the workers: branch, weight, cells, worker."""
    from pyspark.sql import Window

    loads = h.nodes.where("is_leaf").groupBy("branch").agg(F.sum("weight").alias("weight"), F.sum("n_cells").alias("cells"))
    place = F.row_number().over(Window.orderBy(F.desc("cells"), "branch")) - 1
    lap, at = F.floor(place / workers), place % workers
    return loads.withColumn("worker", F.when(lap % 2 == 0, at).otherwise(workers - 1 - at).cast("int"))


def build(df: DataFrame, bk: Vocabulary, mode: str = "branch_parallel", options: Options | None = None, order: str | None = None, **cooking) -> Hierarchy:
    cells = cells_of(df, bk, order, **cooking)
    rank = "first_seen" if order else "cell_id"
    return build_cells(cells, bk, options, rank) if mode == "sequential" else build_parallel(cells, bk, options, order=rank)


__all__ = ["Options", "balance", "build", "build_cells", "build_many", "build_parallel", "kernel_logs", "kernel_runs", "snapshots"]
