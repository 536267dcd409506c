"""Queries of hierarchies, reduction, maintenance, applications and baselines."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from lingsum.functions import intent as I
from lingsum.functions.vocabulary import Taxonomy
from lingsum.operators import applications as A
from lingsum.operators import baselines as B
from lingsum.operators import cost as C
from lingsum.operators import maintain as M
from lingsum.operators import reduce as R
from lingsum.operators import translate as T
from lingsum.operators.build import Options, balance, build_cells, build_many, build_parallel, kernel_runs, prepared, snapshots
from lingsum.operators.hierarchy import keep, label_columns, label_table, sibling_pairs, sibling_quality
from lingsum.queries import views as v
from lingsum.queries.registry import SQL, query
from lingsum.queries.views import BALANCE, CB, CB_SQL, CBR_SQL, CP_SQL, STAR_SQL, bk_sql, t

r6 = lambda c: F.round(c, 6)
r5 = lambda c: F.round(c, 5)
SMALL = Options(max_children=6)


def q(name, sql, f):
    query(name, sql)(f)


@v.remembered("customer")
def customer_tree(s, sf):
    """The hierarchy of customers by segment and balance, and its cells."""
    cells = keep(T.cells_of(v.cb(s, sf), CB, "c_custkey"))
    return build_cells(cells, CB, SMALL), cells.withColumn("cell_id", T.cell_id(CB))


@v.remembered(*v.PROFILE_TABLES)
def profile_tree(s, sf):
    bk = v.cp_bk(s, sf)
    cells = keep(T.cells_of(v.cp(s, sf), bk))
    return build_parallel(cells, bk, Options(max_children=12), branches=16, order="cell_id"), cells.withColumn("cell_id", T.cell_id(bk)), bk


@v.remembered(*v.STAR_TABLES)
def star_tree(s, sf):
    """Product type, segment and priority: the saturating star workload."""
    bk = {k: x for k, x in v.w1_bk(s, sf).items() if k in ("p_type", "segment", "priority")}
    cells = keep(T.cells_from_cooked(v.w1(s, sf, True), bk, "pos"))
    return build_cells(cells, bk, Options(max_children=8)), cells.withColumn("cell_id", T.cell_id(bk)), bk


@v.remembered(*v.STAR_TABLES)
def star_cells(s, sf):
    """The cells of all six attributes of the star workload; they grow with the table."""
    bk = v.w1_bk(s, sf)
    return keep(T.cells_from_cooked(v.w1(s, sf, True), bk, "pos")), bk, 10_000


def saturated(s, sf):
    """The cells of ``star_tree`` alone: 150 at every scale."""
    _, cells, bk = star_tree(s, sf)
    return cells.drop("cell_id"), bk, 1000


def on_star(name, f):
    """The experiment over the star workload, and over its saturating part."""
    q(name, None, f)
    q(f"{name}_saturating", None, lambda s, sf: f(s, sf, saturated))


def one_label(h, cut, digits=5):
    return cut.select(*[F.array_join(c, " or ").alias(a) for a, c in zip(h.bk, label_columns(h.bk), strict=True)], F.round("weight", digits).alias("weight"))


LEAF_SQL = f"WITH {CB_SQL} SELECT segment, label AS balance, round(sum(degree), 5) AS weight FROM cb GROUP BY 1, 2"
q("m_leaf_table", LEAF_SQL, lambda s, sf: one_label(customer_tree(s, sf)[0], customer_tree(s, sf)[0].leaves()))
q("m_rstar_max", LEAF_SQL, lambda s, sf: one_label(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0])))
ROOT_SQL = f"WITH {CB_SQL} SELECT 'segment' AS attr, segment AS label, 1.0 AS satisfaction, round(sum(degree), 5) AS support FROM cb GROUP BY 2 UNION ALL SELECT 'balance', label, round(max(degree), 6), round(sum(degree), 5) FROM cb GROUP BY 2"


def root_summary(s, sf):
    h, cells = customer_tree(s, sf)
    root = h.root().select("node_id")
    return label_table(h, cells).join(root, "node_id", "left_semi").select("attr", "label", r6("satisfaction").alias("satisfaction"), r5("support").alias("support"))


q("m_root_summary", ROOT_SQL, root_summary)
q("m_rstar_root", f"WITH {CB_SQL} SELECT string_agg(DISTINCT segment, ' or ' ORDER BY segment) AS segment, 'overdrawn or low or moderate or comfortable or wealthy' AS balance, round(sum(degree), 5) AS weight FROM cb", lambda s, sf: one_label(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], 1)))


def totals(s, sf):
    h, _ = customer_tree(s, sf)
    out = None
    for k in (1, 5, 10, 25):
        d = R.reduce(h, k).agg(F.lit(k).alias("size"), F.round(F.sum("weight"), 4).alias("weight"), (F.count("*") <= k).alias("fits"))
        out = d if out is None else out.unionByName(d)
    return out


q("m_rstar_totals", "SELECT CAST(k AS INTEGER) AS size, round(CAST(n AS DOUBLE), 4) AS weight, true AS fits FROM (VALUES (1), (5), (10), (25)) t(k), (SELECT count(*) AS n FROM customer)", totals)


def coverage(s, sf):
    h, cells = customer_tree(s, sf)
    out = None
    for k in (1, 5, 10, 25):
        d = h.coverage(R.reduce(h, k), cells).select(F.lit(k).alias("size"), F.round("weight", 4).alias("weight"), "missing", "twice")
        out = d if out is None else out.unionByName(d)
    return out


q("m_coverage", "SELECT CAST(k AS INTEGER) AS size, round(CAST(n AS DOUBLE), 4) AS weight, 0 AS missing, 0 AS twice FROM (VALUES (1), (5), (10), (25)) t(k), (SELECT count(*) AS n FROM customer)", coverage)


def union_check(s, sf):
    h, _ = customer_tree(s, sf)
    kids = h.nodes.where("parent_id is not null").groupBy(F.col("parent_id").alias("p")).agg(I.collect_masks("intent", 2).alias("u"), F.sum("weight").alias("w"))
    j = h.nodes.join(kids, F.col("node_id") == F.col("p"))
    return j.agg(F.count_if(F.col("intent") != F.col("u")).alias("violations"), F.round(F.max(F.when(F.col("depth") == 0, F.col("w"))), 4).alias("root_weight"))


q("m_parent_is_union", "SELECT 0 AS violations, round(CAST(count(*) AS DOUBLE), 4) AS root_weight FROM customer", union_check)


def additive(s, sf):
    h, _ = customer_tree(s, sf)
    kids = h.nodes.where("parent_id is not null").groupBy(F.col("parent_id").alias("p")).agg(F.sum("weight").alias("w"))
    return h.nodes.join(kids, F.col("node_id") == F.col("p")).agg(F.count_if(F.abs(F.col("weight") - F.col("w")) > 1e-6).alias("violations"), F.round(F.max("weight"), 4).alias("root_weight"))


q("m_weight_additive", "SELECT 0 AS violations, round(CAST(count(*) AS DOUBLE), 4) AS root_weight FROM customer", additive)
q("m_sibling_disjoint", f"WITH {CB_SQL} SELECT 0 AS violations, count(DISTINCT segment || label) AS leaves FROM cb", lambda s, sf: (lambda h: sibling_pairs(h.nodes, 2).agg(F.count_if("meet").alias("violations")).crossJoin(h.nodes.agg(F.count_if("is_leaf").alias("leaves"))))(customer_tree(s, sf)[0]))
q("m_quality_tree", None, lambda s, sf: customer_tree(s, sf)[0].quality_by_level())
q("m_quality_by_level", None, lambda s, sf: customer_tree(s, sf)[0].quality_by_level())
q("m_quality_join", None, lambda s, sf: (lambda h: sibling_quality(h.nodes, h.sizes))(customer_tree(s, sf)[0]))

# reduction variants
q("m_rstar_mid", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], 10), "text"))
q("m_rstar_level", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], how="level", level=1), "text"))
q("m_rstar_sigma", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], how="sigma", theta=0.5), "text"))
q("m_rstar_expand", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], 10, "expand"), "text"))
q("m_rstar_balanced", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], how="balanced"), "text"))


def assigned(s, sf):
    h, _ = customer_tree(s, sf)
    cand = T.candidates(T.cook(v.cb(s, sf), CB), CB).withColumn("cell_id", T.cell_id(CB))
    return R.assign(cand, h, R.reduce(h, 10)).agg(F.round(F.sum("share"), 4).alias("weight"), F.count("*").alias("candidates"))


q("m_assign", f"WITH {CB_SQL} SELECT round(sum(degree), 4) AS weight, count(*) AS candidates FROM cb", assigned)
q("m_reduction", None, lambda s, sf: (lambda h: h.nodes.agg(F.count_if("is_leaf").alias("leaves")).crossJoin(v.cb(s, sf).agg(F.count("*").alias("rows"))).select("leaves", "rows", (F.col("leaves") / F.col("rows")).alias("ratio")))(customer_tree(s, sf)[0]))

# maintenance
HALF_W1 = f"WITH {STAR_SQL}, n AS (SELECT count(*) AS n FROM w1), a AS (SELECT DISTINCT p_type, segment, priority, region, disc, line FROM w1, n WHERE pos * 2 < n), b AS (SELECT p_type, segment, priority, region, disc, line, count(*) AS rows FROM w1, n WHERE pos * 2 >= n GROUP BY ALL)"


def halves(s, sf):
    d = v.w1(s, sf, True)
    n = d.count()
    cells = lambda x: x.groupBy(*v.W1).agg(F.count("*").alias("rows"))
    return cells(d.where(F.col("pos") * 2 < n)), cells(d.where(F.col("pos") * 2 >= n))


def known_new(how):
    def run(s, sf):
        a, b = halves(s, sf)
        return b.join(a, list(v.W1), how).agg(F.count("*").alias("cells"), F.sum("rows").alias("rows"))

    return run


q("m_known_cells", f"{HALF_W1} SELECT count(*) AS cells, CAST(sum(rows) AS BIGINT) AS rows FROM b SEMI JOIN a USING (p_type, segment, priority, region, disc, line)", known_new("left_semi"))
q("m_new_cells", f"{HALF_W1} SELECT count(*) AS cells, CAST(sum(rows) AS BIGINT) AS rows FROM b ANTI JOIN a USING (p_type, segment, priority, region, disc, line)", known_new("left_anti"))


def cells_where(s, sf, where):
    return T.cells_of(v.cb(s, sf).where(where), CB, "c_custkey")


def inserted(s, sf):
    first = keep(cells_where(s, sf, "c_custkey % 2 = 0 and segment <> 'BUILDING'"))
    h, _ = M.insert_batch(build_cells(first, CB, SMALL), first, cells_where(s, sf, "not (c_custkey % 2 = 0 and segment <> 'BUILDING')"), SMALL)
    return one_label(h, h.leaves())


def deleted(s, sf):
    first = keep(cells_where(s, sf, "true"))
    h, _ = M.delete(build_cells(first, CB, SMALL), first, cells_where(s, sf, "segment = 'FURNITURE' or c_custkey % 3 = 0"), SMALL)
    return one_label(h, h.leaves())


def rebuilt(s, sf):
    """The leaves after a delete that a hierarchy built anew from the remaining rows has too."""
    stay = "not (segment = 'FURNITURE' or c_custkey % 3 = 0)"
    h = build_cells(keep(cells_where(s, sf, stay)), CB, SMALL)
    return deleted(s, sf).intersect(one_label(h, h.leaves()))


def updated(s, sf):
    first = keep(cells_where(s, sf, "true"))
    new = T.cells_of(v.cb(s, sf).where("c_custkey % 5 = 0").withColumn("balance", F.col("balance") + 1000.0), CB, "c_custkey")
    h, _ = M.update(build_cells(first, CB, SMALL), first, cells_where(s, sf, "c_custkey % 5 = 0"), new, SMALL)
    return one_label(h, h.leaves())


GONE_SQL = f"WITH {CB_SQL} SELECT segment, label AS balance, round(sum(degree), 5) AS weight FROM cb WHERE NOT (segment = 'FURNITURE' OR c_custkey % 3 = 0) GROUP BY 1, 2"
q("m_insert_batch_leaves", LEAF_SQL, inserted)
q("m_delete_leaves", GONE_SQL, deleted)
q("m_delete_equals_rebuild", GONE_SQL, rebuilt)
q("m_update_leaves", f"WITH {v.grade_sql('(SELECT c_custkey, c_mktsegment, CASE WHEN c_custkey % 5 = 0 THEN c_acctbal + 1000 ELSE c_acctbal END AS x FROM customer)', 'c_custkey, c_mktsegment AS segment', 'x', BALANCE, 'cb')} SELECT segment, label AS balance, round(sum(degree), 5) AS weight FROM cb GROUP BY 1, 2", updated)

# scale
CP_LEAF = f"WITH {CP_SQL} SELECT region, segment, balance, orders, spend, mean_order, round(sum(share), 7) AS weight FROM cp GROUP BY 1, 2, 3, 4, 5, 6"
q("m_parallel_leaves", CP_LEAF, lambda s, sf: (lambda h: one_label(h, h.leaves(), 7))(profile_tree(s, sf)[0]))


def parallel_and_sequential(s, sf):
    """Leaves that the parallel and the sequential tree of the profiles have in common."""
    h, cells, bk = profile_tree(s, sf)
    one = build_cells(cells.drop("cell_id"), bk, Options(max_children=12), "cell_id")
    return one_label(h, h.leaves(), 7).intersect(one_label(one, one.leaves(), 7))


q("m_parallel_equals_seq_leaves", CP_LEAF, parallel_and_sequential)


def branch_sweep(s, sf):
    """Leaves of the profiles' tree by number of branches, and the load of the fullest branch over the mean."""
    _, cells, bk = profile_tree(s, sf)
    out = None
    for n in (1, 4, 16, 64):
        h = build_parallel(cells.drop("cell_id"), bk, Options(max_children=12), branches=n, order="cell_id")
        d = h.shape().crossJoin(balance(h, 4).agg((F.max("cells") / F.avg("cells")).alias("uneven"))).select(F.lit(n).alias("branches"), "leaves", "uneven")
        out = d if out is None else out.unionByName(d)
    return out


q("m_branch_sweep", f"WITH {CP_SQL}, c AS (SELECT DISTINCT region, segment, balance, orders, spend, mean_order FROM cp) SELECT CAST(k AS INTEGER) AS branches, count(*) AS leaves FROM c, (VALUES (1), (4), (16), (64)) n(k) GROUP BY 1", lambda s, sf: branch_sweep(s, sf).select("branches", "leaves"))
q("m_branch_sweep_balance", None, branch_sweep)
q("m_branch_balance", None, lambda s, sf: balance(profile_tree(s, sf)[0], 4))
q("m_build_many", f"WITH {CBR_SQL} SELECT region AS hid, count(DISTINCT segment || label) AS leaves FROM cbr GROUP BY 1", lambda s, sf: build_many(v.cbr(s, sf), "region", CB, SMALL).where("is_leaf").groupBy("hid").agg(F.count("*").alias("leaves")))
q("m_tree_shape", None, lambda s, sf: profile_tree(s, sf)[0].shape())
q("m_width_by_level", None, lambda s, sf: profile_tree(s, sf)[0].width_by_level())


def depth_curve(s, sf, star=star_cells, every=True):
    cells, bk, step = star(s, sf)
    return snapshots(cells, bk, step, Options(max_children=12), every=every)


on_star("m_depth_curve", depth_curve)

#: Builds by group, one job each, a task per build: single features off, other measures; lower precision.
RUNS = {
    "default": {"default": {}},
    "features": {
        "no_restructure": {"operators": frozenset(("host", "new"))}, "no_shortcut": {"shortcut": False}, "naive_contrast": {"naive": True}, "dice": {"dissim": "dice"},
        "support": {"dissim": "support"}, "weighted_typicality": {"typicality": "weight"}, "category_utility": {"quality": "category_utility"}, "penalty": {"width_penalty": 0.2},
    },
    "precision": {f"precision_{p}": {"precision": p} for p in (0.9, 0.8, 0.6)},
}


def logs_of(star, group):
    """Counters of a group's builds over a part of the star workload."""

    @v.remembered(*v.STAR_TABLES)
    def run(s, sf):
        cells, bk, step = star(s, sf)
        return keep(kernel_runs(cells, bk, {n: Options(max_children=12, batch=step, trace=n == "default", **o) for n, o in RUNS[group].items()}))

    return run


LOGS = {(star, group): logs_of(star, group) for star in (star_cells, saturated) for group in RUNS}


def logs(s, sf, star=star_cells, *groups):
    out = LOGS[star, "default"](s, sf)
    for g in groups:
        out = out.unionByName(LOGS[star, g](s, sf))
    return out


on_star("m_op_counts", lambda s, sf, star=star_cells: logs(s, sf, star).where("run = 'default' and (name like 'operator%' or name like 'evaluations%' or name like 'distances%' or name in ('shortcuts', 'regroups', 'dissolved', 'sigma_bits'))").drop("run"))
SHOWN = ["evaluations_host", "distances", "distances_naive", "leaves", "nodes", "max_depth", "mean_depth", "widest", "forced_wide"]


def ablation(s, sf, star=star_cells):
    """Evaluations, leaves and shape with single features off: no merge and split, no shortcut, contrast from scratch, other measures."""
    return logs(s, sf, star, "features").groupBy("run").pivot("name", SHOWN).sum("value")


on_star("m_ablation", ablation)


def precision_sweep(s, sf, star=star_cells):
    tau = F.when(F.col("run") == "default", 1.0).otherwise(F.regexp_extract("run", r"precision_(.*)", 1).try_cast("double"))
    return logs(s, sf, star, "precision").where("name = 'leaves'").select(tau.alias("precision"), F.col("value").alias("leaves"))


on_star("m_precision_sweep", precision_sweep)


def cache(s, sf, star=star_cells):
    log = logs(s, sf, star).where("run = 'default' and name = 'access'").withColumn("policy", F.explode(F.array(F.lit("lru"), F.lit("frequency"))))
    # every policy and size replays the trace in a task of its own
    log = log.withColumn("size", F.explode(F.array(*[F.lit(n) for n in (25, 50, 100, 400)])))

    def replay(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        trace = frame.sort_values("batch")["value"].astype(int).tolist()
        found = C.cache_sim(trace, key[1], key[0])
        return pd.DataFrame([(*key, *found.values(), found["hits"] + found["misses"], key[1] * C.SUMMARY_KB)], columns=["policy", "size", "hits", "misses", "evictions", "accesses", "kb"])

    return log.groupBy("policy", "size").applyInPandas(replay, "policy string, size int, hits long, misses long, evictions long, accesses long, kb long")


on_star("m_cache", cache)

# the same experiments against SQL: what the kernel must agree with whatever tree it grows
L_SQL = f"WITH {STAR_SQL}, c AS (SELECT count(*) AS cells FROM (SELECT DISTINCT p_type, segment, priority, region, disc, line FROM w1))"
RUN_NAMES = ", ".join(f"('{n}')" for g in ("default", "features") for n in RUNS[g])
q("m_ablation_leaves", f"{L_SQL} SELECT run, CAST(cells AS DOUBLE) AS leaves, 0.0 AS forced_wide, true AS bounded FROM c, (VALUES {RUN_NAMES}) r(run)", lambda s, sf: ablation(s, sf).select("run", "leaves", "forced_wide", (F.col("widest") <= 12).alias("bounded")))
q("m_precision_leaves", f"{L_SQL} SELECT CAST(cells AS DOUBLE) AS leaves, true AS falling FROM c", lambda s, sf: precision_sweep(s, sf).agg(F.max("leaves").alias("leaves"), F.array_sort(F.collect_list(F.struct("precision", "leaves"))).alias("x")).select("leaves", (F.transform("x", lambda p: p["leaves"]) == F.array_sort(F.transform("x", lambda p: p["leaves"]))).alias("falling")))
STAR_CURVE = f"WITH {STAR_SQL}, f AS (SELECT min(pos) AS p FROM w1 GROUP BY p_type, segment, priority, region, disc, line), b AS (SELECT CAST(p // 10000 AS BIGINT) AS bucket, count(*) AS cells FROM f GROUP BY 1)"
q("m_depth_curve_leaves", f"{STAR_CURVE} SELECT (bucket + 1) * 10000 AS seen, CAST(sum(cells) OVER (ORDER BY bucket) AS BIGINT) AS leaves, true AS bounded, true AS logarithmic FROM b", lambda s, sf: depth_curve(s, sf, every=False).select("seen", "leaves", (F.col("widest") <= 12).alias("bounded"), (F.col("mean_depth") <= 1.5 * F.log2("leaves")).alias("logarithmic")))


def operators_per_rows(s, sf):
    """Cells learned per 10,000 rows, and whether at least as many operators were applied."""
    ops = logs(s, sf).where("run = 'default' and name like 'operator%'")
    return ops.groupBy(F.col("batch").alias("bucket")).agg(F.sum(F.when(F.col("name") == "operator_cell", F.col("value"))).cast("long").alias("cells"), F.sum(F.when(F.col("name") != "operator_cell", F.col("value"))).alias("n")).select("bucket", "cells", (F.col("n") >= F.col("cells") - 1).alias("enough"))


q("m_operators_per_rows", f"{STAR_CURVE} SELECT bucket, cells, true AS enough FROM b", operators_per_rows)
q("m_matrix_saving", f"{L_SQL} SELECT true AS same_leaves, true AS fewer FROM c", lambda s, sf: ablation(s, sf).where("run in ('default', 'naive_contrast')").agg((F.max("leaves") == F.min("leaves")).alias("same_leaves"), (F.max(F.when(F.col("run") == "naive_contrast", F.col("distances_naive"))) > F.max(F.when(F.col("run") == "default", F.col("distances_naive")))).alias("fewer")))


@v.remembered(*v.STAR_TABLES)
def star_hierarchy(s, sf):
    """All six attributes, built in parallel."""
    cells, bk, _ = star_cells(s, sf)
    return build_parallel(cells, bk, Options(max_children=12), order="cell_id"), cells, bk


def star_invariants(s, sf):
    """Leaves and weight of the parallel tree, and whether width, depth, unions and siblings are as they must be."""
    h, _, bk = star_hierarchy(s, sf)
    wide = h.width_by_level().agg(F.max("max_width").alias("widest"))
    meet = sibling_pairs(h.nodes, len(bk)).agg(F.count_if("meet").alias("meeting"))
    kids = h.nodes.where("parent_id is not null").groupBy(F.col("parent_id").alias("p")).agg(I.collect_masks("intent", len(bk)).alias("u"), F.sum("weight").alias("w"))
    unlike = h.nodes.join(kids, F.col("node_id") == F.col("p")).agg(F.count_if((F.col("intent") != F.col("u")) | (F.abs(F.col("weight") - F.col("w")) > 1e-6)).alias("unlike"))
    shape = h.shape().crossJoin(wide).crossJoin(meet).crossJoin(unlike).crossJoin(h.root().select(F.col("weight").alias("rows")))
    return shape.select("leaves", F.col("rows").cast("long").alias("rows"), (F.col("widest") <= 12).alias("bounded"), (F.col("mean_depth") <= 1.5 * F.log2("leaves")).alias("logarithmic"), "meeting", "unlike")


q("m_star_parallel", f"{L_SQL} SELECT cells AS leaves, (SELECT count(*) FROM w1) AS rows, true AS bounded, true AS logarithmic, 0 AS meeting, 0 AS unlike FROM c", star_invariants)
q("m_star_width_by_level", None, lambda s, sf: star_hierarchy(s, sf)[0].width_by_level())
q("m_star_shape", None, lambda s, sf: star_hierarchy(s, sf)[0].shape())

# customer profiles with missing and incoherent balances, office after office
def faulty_sql():
    """The profile view whose balances have faults; a fault is one candidate with a label of its own."""
    sql = CP_SQL.replace("c_acctbal AS balance", "CASE WHEN c_custkey % 37 = 0 THEN NULL WHEN c_custkey % 53 = 0 THEN -99999.0 ELSE c_acctbal END AS balance")
    head, tail = sql.split("cp AS (")
    tail = tail.replace("JOIN g_balance b", "JOIN marked b")
    marked = "marked AS (SELECT c_custkey, label, degree FROM g_balance WHERE c_custkey % 37 <> 0 AND c_custkey % 53 <> 0 UNION ALL SELECT c_custkey, CASE WHEN c_custkey % 37 = 0 THEN 'unknown' ELSE 'incoherent' END, 1.0 FROM profile WHERE c_custkey % 37 = 0 OR c_custkey % 53 = 0),\n"
    return f"{head}{marked}cp AS ({tail}"


@v.remembered(*v.PROFILE_TABLES)
def bank_cells(s, sf):
    """Cells of the faulty profiles, first seen in office order (nation, segment, customer)."""
    bk = v.cp_faulty_bk(s, sf)
    d = v.with_places(v.cp_faulty(s, sf), ["nation", "segment", "c_custkey"], [F.col("nation"), F.col("segment")])
    return keep(T.cells_of(d, bk, "pos", null_policy="unknown", check_range=True)), bk


def bank_curve(s, sf, every=True):
    cells, bk = bank_cells(s, sf)
    return snapshots(cells, bk, 500, Options(max_children=12), every=every)


OFFICE = "o AS (SELECT c_custkey, row_number() OVER (ORDER BY nation, segment, c_custkey) - 1 AS pos FROM profile), f AS (SELECT min(pos) AS p FROM cp JOIN o USING (c_custkey) GROUP BY region, segment, balance, orders, spend, mean_order), b AS (SELECT CAST(p // 500 AS BIGINT) AS bucket, count(*) AS cells FROM f GROUP BY 1)"
q("m_bank_curve", f"WITH {faulty_sql()}, {OFFICE} SELECT (bucket + 1) * 500 AS seen, CAST(sum(cells) OVER (ORDER BY bucket) AS BIGINT) AS leaves FROM b", lambda s, sf: bank_curve(s, sf, every=False).select("seen", "leaves"))
q("m_bank_rate", None, lambda s, sf: bank_curve(s, sf).select("seen", "leaves", "widest", "max_depth", "mean_depth", "seconds", (F.col("seen") / F.col("seconds")).alias("rate")))


def bank_leaves(s, sf):
    """Leaves of the tree in office order, with the labels of missing and incoherent values."""
    cells, bk = bank_cells(s, sf)
    h = build_cells(cells, bk, Options(max_children=12))
    return one_label(h, h.leaves(), 7)


q("m_bank_leaves", f"WITH {faulty_sql()} SELECT region, segment, balance, orders, spend, mean_order, round(sum(share), 7) AS weight FROM cp GROUP BY 1, 2, 3, 4, 5, 6", bank_leaves)


def order_sensitivity(s, sf):
    """Adjusted Rand index between the partitions at about ten summaries of two insertion orders."""
    _, cells = customer_tree(s, sf)
    cells = cells.drop("cell_id")
    parts = []
    for order in ("first_seen", "shuffled"):
        h = build_cells(cells, CB, SMALL, order)
        parts.append(R.assign(h.extension.select("cell_id"), h, R.reduce(h, 10)).select("cell_id", F.col("node_id").alias("part")))
    return C.adjusted_rand(*parts)


q("m_order_sensitivity", None, order_sensitivity)

# statements and applications
q("m_statement_root", f"WITH {CB_SQL} SELECT printf('%,.1f', sum(degree)) || ' rows: segment is ' || string_agg(DISTINCT segment, ' or ' ORDER BY segment) || ', balance is overdrawn or low or moderate or comfortable or wealthy' AS statement FROM cb", lambda s, sf: A.describe(customer_tree(s, sf)[0], customer_tree(s, sf)[0].root()).select("statement"))
q("fn_statement", f"WITH {CB_SQL}, o AS (SELECT segment, label, min(pos) AS pos FROM cb GROUP BY 1, 2) SELECT segment, 'segment is ' || segment || ', balance is ' || string_agg(label, ' or ' ORDER BY pos) AS statement FROM o GROUP BY 1", lambda s, sf: T.with_masks(T.candidates(T.cook(v.cb(s, sf), CB), CB), CB).groupBy("segment").agg(I.collect_masks("masks", 2).alias("intent")).select("segment", F.concat_ws(", ", *[F.concat(F.lit(f"{a} is "), F.array_join(c, " or ")) for a, c in zip(CB, label_columns(CB), strict=True)]).alias("statement")))
q("m_statement_quantified", None, lambda s, sf: A.describe(customer_tree(s, sf)[0], R.reduce(customer_tree(s, sf)[0], 10), v.PROPORTION))
WANT = {"segment": ["BUILDING"], "balance": ["low", "moderate"]}


def located(s, sf):
    h, _ = customer_tree(s, sf)
    cand = T.candidates(T.cook(v.cb(s, sf), CB), CB).withColumn("cell_id", T.cell_id(CB))
    return A.locate(h, WANT, cand).groupBy("c_custkey").agg(r6(F.sum("share")).alias("degree"))


q("m_query_exact_leaf", f"WITH {CB_SQL} SELECT c_custkey, round(sum(degree), 6) AS degree FROM cb WHERE segment = 'BUILDING' AND label IN ('low', 'moderate') GROUP BY 1", located)
q("m_query_nodes", None, lambda s, sf: A.answer(customer_tree(s, sf)[0], WANT).groupBy("answer").agg(F.count("*").alias("nodes")))


def bounds(s, sf):
    h, _ = customer_tree(s, sf)
    exact = A.exact_count(v.cb(s, sf), CB, WANT)
    out = None
    for k in (1, 10, 25):
        d = A.approx_count(h, R.reduce(h, k), WANT).crossJoin(exact).select(F.lit(k).alias("size"), F.round("exact", 4).alias("exact"), ((F.col("certain") <= F.col("exact") + 1e-6) & (F.col("exact") <= F.col("possible") + 1e-6)).alias("bounded"))
        out = d if out is None else out.unionByName(d)
    return out


q("m_query_bounds", f"WITH {CB_SQL} SELECT CAST(k AS INTEGER) AS size, round(x, 4) AS exact, true AS bounded FROM (VALUES (1), (10), (25)) t(k), (SELECT sum(degree) AS x FROM cb WHERE segment = 'BUILDING' AND label IN ('low', 'moderate'))", bounds)
q("m_exact_count", f"WITH {CB_SQL} SELECT round(sum(degree), 5) AS exact FROM cb WHERE segment = 'BUILDING' AND label IN ('low', 'moderate')", lambda s, sf: A.exact_count(v.cb(s, sf), CB, WANT).select(r5("exact").alias("exact")))


def promo_bulk(s, sf):
    li = t(s, sf, "lineitem").where(F.col("l_quantity") >= 42).select("l_orderkey", "l_partkey")
    p = t(s, sf, "part").where("p_type = 'PROMO'").select("p_partkey")
    who = li.join(p, F.col("l_partkey") == F.col("p_partkey"), "left_semi").join(t(s, sf, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("c_custkey")).distinct()
    return v.cb(s, sf).join(who, "c_custkey", "left_semi")


PROMO = f"WITH {CB_SQL}, who AS (SELECT DISTINCT o_custkey FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey WHERE p_type = 'PROMO' AND l_quantity >= 42)"
q("m_typology_cells", f"{PROMO} SELECT segment, label AS balance, round(sum(degree), 5) AS weight FROM cb WHERE c_custkey IN (SELECT o_custkey FROM who) GROUP BY 1, 2", lambda s, sf: (lambda h: one_label(h, A.typology(h, promo_bulk(s, sf), h.leaves().count())))(customer_tree(s, sf)[0]))
q("m_typology", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], A.typology(customer_tree(s, sf)[0], promo_bulk(s, sf), 10), "text"))


def qbe(s, sf):
    example = v.cb(s, sf).orderBy("c_custkey").limit(1)
    return T.labels(A.by_example(T.cells_of(v.cb(s, sf), CB), CB, example, 10), CB).select("segment", "balance", r6("d").alias("d"))


q("m_qbe", f"WITH {CB_SQL}, e AS (SELECT segment AS es, bit_or(1 << pos) AS em FROM cb WHERE c_custkey = (SELECT min(c_custkey) FROM customer) GROUP BY 1), z AS (SELECT DISTINCT segment, label, pos FROM cb) SELECT segment, label AS balance, round(((CASE WHEN segment = es THEN 0 ELSE 1 END) + 1 - bit_count((1 << pos) & em) / CAST(bit_count((1 << pos) | em) AS DOUBLE)) / 2.0, 6) AS d FROM z, e ORDER BY 3, segment, pos LIMIT 10", qbe)
q("m_profile", f"WITH {v.EV_SQL} SELECT user_id AS user, attr, label, round(sum(degree), 5) AS weight FROM (SELECT user_id, 'event_type' AS attr, event_type AS label, degree FROM ev UNION ALL SELECT user_id, 'band', band, degree FROM ev UNION ALL SELECT user_id, 'value', label, degree FROM ev) GROUP BY 1, 2, 3", lambda s, sf: A.profile(v.ev(s, sf), "user_id", v.EV).select("user", "attr", "label", r5("weight").alias("weight")))
q("m_profile_rank", None, lambda s, sf: A.rank(v.ev(s, sf).where("event_type = 'view'"), "band", A.profile(v.ev(s, sf), "user_id", {"event_type": v.EVENT, "value": v.VALUE}), {"event_type": v.EVENT, "value": v.VALUE}))


def cuts_of(s, sf):
    """Every way to cut: weight, and cells below no or several summaries."""
    h, cells = customer_tree(s, sf)
    ways = {"shrink": {"size": 10}, "level": {"level": 1}, "sigma": {"theta": 0.5}, "expand": {"size": 10}, "balanced": {}}
    out = None
    for how, o in ways.items():
        d = h.coverage(R.reduce(h, how=how, **o), cells).select(F.lit(how).alias("how"), F.round("weight", 4).alias("weight"), "missing", "twice")
        out = d if out is None else out.unionByName(d)
    return out


q("m_cuts", "SELECT how, round(CAST(n AS DOUBLE), 4) AS weight, 0 AS missing, 0 AS twice FROM (VALUES ('shrink'), ('level'), ('sigma'), ('expand'), ('balanced')) w(how), (SELECT count(*) AS n FROM customer)", cuts_of)


def drilled(s, sf):
    """From the root to its children and back: their weights and parents."""
    h, _ = customer_tree(s, sf)
    root = h.root().first()["node_id"]
    kids = h.children(root)
    up = h.parent(kids.first()["node_id"]).select(F.col("node_id").alias("up"))
    return kids.agg(F.round(F.sum("weight"), 4).alias("weight")).crossJoin(up).select("weight", (F.col("up") == root).alias("back"))


q("m_drill_down", "SELECT round(CAST(count(*) AS DOUBLE), 4) AS weight, true AS back FROM customer", drilled)


def quality_of_answers(s, sf):
    """Precision and recall of rows located through the tree, against a scan of the base table."""
    h, _ = customer_tree(s, sf)
    cand = T.candidates(T.cook(v.cb(s, sf), CB), CB).withColumn("cell_id", T.cell_id(CB))
    found = A.locate(h, WANT, cand).select("c_custkey", "p_balance").withColumn("found", F.lit(1))
    true = cand.where("segment = 'BUILDING' and p_balance in (1, 2)").select("c_custkey", "p_balance").withColumn("true", F.lit(1))
    both = found.join(true, ["c_custkey", "p_balance"], "full")
    hit = F.count_if((F.col("found") == 1) & (F.col("true") == 1))
    return both.agg(F.count("true").alias("candidates"), (hit / F.count("found")).alias("precision"), (hit / F.count("true")).alias("recall"))


q("m_answer_quality", f"WITH {CB_SQL} SELECT count(*) AS candidates, 1.0 AS precision, 1.0 AS recall FROM cb WHERE segment = 'BUILDING' AND label IN ('low', 'moderate')", quality_of_answers)


def asked_by_value(s, sf):
    """A query by raw values: the constants become labels, and the rows below their leaves are weighed."""
    h, _ = customer_tree(s, sf)
    want = A.query_from_values(CB, s.createDataFrame([("BUILDING", 2000.0)], "segment string, balance double"))
    cut = A.approx_count(h, h.leaves(), want)
    return cut.select(F.lit(" ".join(want["balance"])).alias("labels"), r5("certain").alias("certain"), r5("possible").alias("possible"))


q("m_query_from_values", f"WITH {CB_SQL}, w AS (SELECT label, pos FROM bk_cb k WHERE {v.degree_sql('2000.0')} > 0), x AS (SELECT round(sum(degree), 5) AS x FROM cb WHERE segment = 'BUILDING' AND label IN (SELECT label FROM w)) SELECT (SELECT string_agg(label, ' ' ORDER BY pos) FROM w) AS labels, x AS certain, x AS possible FROM x", asked_by_value)


def relaxed(s, sf):
    """A query that no summary answers: its lowest partial ancestors are given instead."""
    rows = v.cb(s, sf).where("not (segment = 'BUILDING' and balance < 2500)")
    h = build_cells(T.cells_of(rows, CB), CB, SMALL, "cell_id")
    want = {"segment": ["BUILDING"], "balance": ["overdrawn"]}
    strict, loose = A.answer(h, want), A.answer(h, want, relax=True)
    return strict.agg(F.count_if(F.col("answer") == "full").alias("full")).crossJoin(loose.agg((F.count("*") > 0).alias("relaxed"), F.count_if(F.col("answer") != "partial").alias("other")))


q("m_query_relaxed", "SELECT 0 AS full, true AS relaxed, 0 AS other", relaxed)


def truths(s, sf):
    """Truth of the statements of all leaves: the least satisfaction over attributes, and the quantifier's degree."""
    h, cells = customer_tree(s, sf)
    return one_truth(h, A.truth(h, h.leaves(), label_table(h, cells), v.PROPORTION))


def one_truth(h, table):
    return table.select(*[F.array_join(c, " or ").alias(a) for a, c in zip(h.bk, label_columns(h.bk), strict=True)], "quantifier", r6("satisfaction").alias("satisfaction"), r6("truth").alias("truth"))


q("m_statement_truth", f"WITH {CB_SQL}, {bk_sql(v.PROPORTION, 'bq')}, z AS (SELECT segment, label AS balance, max(degree) AS satisfaction, sum(degree) / (SELECT count(*) FROM customer) AS proportion FROM cb GROUP BY 1, 2), g AS (SELECT segment, balance, satisfaction, k.label AS quantifier, {v.degree_sql('proportion')} AS degree FROM z, bq k) SELECT segment, balance, max_by(quantifier, degree) AS quantifier, round(any_value(satisfaction), 6) AS satisfaction, round(least(any_value(satisfaction), max(degree)), 6) AS truth FROM g GROUP BY 1, 2", truths)


def lattice_of(s, sf):
    h, _ = customer_tree(s, sf)
    cut = R.reduce(h, how="level", level=1)
    concepts, edges = A.lattice([r[0] for r in cut.select("intent").limit(41).collect()])
    covers = [sum(1 for _, j in edges if j == i) for i in range(len(concepts))]
    rows = s.createDataFrame([(i, list(c), n) for i, (c, n) in enumerate(zip(concepts, covers, strict=True))], "concept long, intent array<long>, covers int")
    return rows.select("concept", "covers", *[F.array_join(c, " or ").alias(a) for a, c in zip(CB, label_columns(CB), strict=True)])


q("m_lattice", None, lattice_of)


PEERS_SQL = f"WITH {CBR_SQL}, d AS (SELECT * REPLACE (nation || '/' || segment AS nation) FROM cbr)"


@v.remembered("customer", "nation", "region")
def peer_trees(s, sf):
    """A hierarchy per nation and segment over all customers."""
    d = v.cbr(s, sf).withColumn("peer", F.concat_ws("/", "nation", "segment"))
    return keep(build_many(d, "peer", CB, SMALL))


def peers(s, sf):
    """Who may hold wealthy furniture buyers, by the peers' summaries alone; and who does."""
    want = {"segment": ["FURNITURE"], "balance": ["wealthy"]}
    nodes = peer_trees(s, sf)
    asked = A.peers_for(want, nodes.where("parent_id is null").select(F.col("hid").alias("nation"), "intent"), CB)
    hits = A.peers_for(want, nodes.where("is_leaf").select("hid", "intent"), CB).where("may_answer").select(F.col("hid").alias("nation")).distinct()
    d = T.candidates(T.cook(v.cbr(s, sf), CB), CB).where("segment = 'FURNITURE' and p_balance = 4").withColumn("nation", F.concat_ws("/", "nation", "segment")).groupBy("nation").agg(F.count("*").alias("hits"))
    # a peer without such a leaf has no hit, so only the others' rows are counted
    return asked.join(hits.join(d, "nation", "left"), "nation", "left").select("nation", "may_answer", F.coalesce("hits", F.lit(0)).alias("hits"))


q("m_peers", f"{PEERS_SQL} SELECT nation, bool_or(segment = 'FURNITURE') AND bool_or(label = 'wealthy') AS may_answer, count(*) FILTER (WHERE segment = 'FURNITURE' AND label = 'wealthy') AS hits FROM d GROUP BY 1", peers)
PEER_ROWS = "SELECT nation, bool_or(segment = 'FURNITURE') AND bool_or(label = 'wealthy') AS may_answer, count(DISTINCT c_custkey) AS n FROM d GROUP BY 1"


def peer_savings(s, sf):
    """Peers asked and skipped, and the message bytes of rows that need not be moved."""
    rows = v.cbr(s, sf).groupBy(F.concat_ws("/", "nation", "segment").alias("nation")).agg(F.count("*").alias("n"))
    bytes_of = C.message_bytes(F.lit(len(CB)))
    return peers(s, sf).join(rows, "nation").agg(F.count_if("may_answer").alias("asked"), F.count_if(~F.col("may_answer")).alias("skipped"), F.sum(F.when(~F.col("may_answer"), F.col("n") * bytes_of)).cast("long").alias("bytes_spared"))


q("m_peer_savings", f"{PEERS_SQL}, p AS ({PEER_ROWS}) SELECT count(*) FILTER (WHERE may_answer) AS asked, count(*) FILTER (WHERE NOT may_answer) AS skipped, CAST(sum(n * 1040) FILTER (WHERE NOT may_answer) AS BIGINT) AS bytes_spared FROM p", peer_savings)
on_star("m_rate_curve", lambda s, sf, star=star_cells: depth_curve(s, sf, star).select("seen", "leaves", "seconds", (F.col("seen") / F.col("seconds")).alias("rate")))
q("m_fpgrowth", None, lambda s, sf: B.frequent_items(A.to_itemsets(R.reduce(profile_tree(s, sf)[0], 50), profile_tree(s, sf)[2]), 0.2)[0].withColumn("items", F.array_join(F.array_sort("items"), ",")))


def published(s, sf):
    """Leaves of enough support; the weight of the others in one row."""
    h, _ = customer_tree(s, sf)
    shown, rest = R.suppress(h.leaves(), 60.0)
    rows = one_label(h, shown)
    return rows.unionByName(rest.select(F.lit("rest").alias("segment"), F.lit("rest").alias("balance"), r5("weight").alias("weight")))


def cover_of_published(s, sf):
    """Summaries that rose to a heavy parent: together they hold every cell once, and none is light."""
    h, cells = customer_tree(s, sf)
    cut = R.publish(h, h.leaves(), 60.0)
    return h.coverage(cut, cells).crossJoin(cut.agg(F.count_if(F.col("weight") < 60).alias("light"))).select(F.round("weight", 4).alias("weight"), "missing", "twice", "light")


q("m_publish_cover", "SELECT round(CAST(count(*) AS DOUBLE), 4) AS weight, 0 AS missing, 0 AS twice, 0 AS light FROM customer", cover_of_published)
q("m_publish", f"WITH {CB_SQL}, z AS (SELECT segment, label AS balance, sum(degree) AS w FROM cb GROUP BY 1, 2) SELECT segment, balance, round(w, 5) AS weight FROM z WHERE w >= 60 UNION ALL SELECT 'rest', 'rest', round(sum(CASE WHEN w >= 60 THEN 0 ELSE w END), 5) FROM z", published)
q("m_publish_tree", None, lambda s, sf: R.rstar_table(customer_tree(s, sf)[0], R.publish(customer_tree(s, sf)[0], customer_tree(s, sf)[0].leaves(), 60.0), "text"))

# baselines
TAX = {"p_type": v.TYPE_LINE, "p_brand": Taxonomy("p_brand", ({f"Brand#{i}{j}": f"group{i}" for i in range(1, 6) for j in range(1, 10)},))}
TYPE_UP = "CASE WHEN p_type IN ('ECONOMY','STANDARD','PROMO') THEN 'range_line' WHEN p_type IN ('SMALL','MEDIUM','LARGE') THEN 'size_line' ELSE 'any' END"
BRAND_UP = "CASE WHEN regexp_matches(p_brand, '^Brand#[1-5][1-9]$') THEN 'group' || substr(p_brand, 7, 1) ELSE 'any' END"
q("m_aoi_level", f"SELECT {TYPE_UP} AS p_type, {BRAND_UP} AS p_brand, count(*) AS n_rows FROM part GROUP BY 1, 2", lambda s, sf: B.induce_level(t(s, sf, "part"), TAX, 1))
q("m_aoi_threshold", None, lambda s, sf: B.induce(t(s, sf, "part"), TAX, max_rows=30))
q("m_aoi_attribute", None, lambda s, sf: B.induce(t(s, sf, "part"), TAX, attr_threshold=6))
q("m_quotient_classes", "WITH b AS (SELECT r_name, n_name, c_mktsegment AS g, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2, 3), i AS (SELECT *, row_number() OVER (ORDER BY r_name, n_name, g) AS id FROM b), c AS (SELECT string_agg(id::VARCHAR, ',' ORDER BY id) AS cover, CAST(sum(n) AS BIGINT) AS rows, (CASE WHEN r_name IS NULL THEN 0 ELSE 1 END + CASE WHEN n_name IS NULL THEN 0 ELSE 1 END + CASE WHEN g IS NULL THEN 0 ELSE 1 END) AS level FROM i GROUP BY CUBE(r_name, n_name, g)) SELECT rows, cube_cells, lower, upper, count(*) AS classes FROM (SELECT cover, any_value(rows) AS rows, count(*) AS cube_cells, CAST(min(level) AS INTEGER) AS lower, CAST(max(level) AS INTEGER) AS upper FROM c GROUP BY 1) GROUP BY ALL", lambda s, sf: B.quotient_cube(v.cbr(s, sf), ["region", "nation", "segment"]).groupBy("rows", "cube_cells", F.col("lower").cast("int").alias("lower"), F.col("upper").cast("int").alias("upper")).agg(F.count("*").alias("classes")))
q("m_quotient_value", "WITH c AS (SELECT count(*) AS n, r_name, c_mktsegment AS g FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE(r_name, c_mktsegment)) SELECT CAST(n AS DOUBLE) AS value, count(*) AS cube_cells FROM c GROUP BY 1", lambda s, sf: B.quotient_cube(v.cbr(s, sf), ["region", "segment"], by="value").select("value", "cube_cells"))
q("m_macro", "SELECT c_mktsegment AS segment, count(*) AS n, round(sum(c_acctbal), 4) AS total, min(c_acctbal) AS low, max(c_acctbal) AS high, round(avg(c_acctbal), 4) AS mean FROM customer GROUP BY 1", lambda s, sf: B.macro(v.cb(s, sf), ["segment"], "balance").select("segment", "n", F.round("total", 4).alias("total"), "low", "high", F.round("mean", 4).alias("mean")))
q("m_summarizable", "SELECT true AS disjoint, true AS complete, round(sum(c_acctbal), 3) AS parent_total, round(sum(c_acctbal), 3) AS child_total FROM customer", lambda s, sf: B.summarizable(v.cbr(s, sf), "nation", "region", "balance").select("disjoint", "complete", F.round("parent_total", 3).alias("parent_total"), F.round("child_total", 3).alias("child_total")))
q("m_tolerance", "SELECT floor(l_quantity / 10) * 10 + 5 AS l_quantity, floor(l_extendedprice / 20000) * 20000 + 10000 AS l_extendedprice, count(*) AS n_rows FROM lineitem GROUP BY 1, 2", lambda s, sf: B.tolerance_compress(t(s, sf, "lineitem"), {"l_quantity": 5.0, "l_extendedprice": 10_000.0}).select("l_quantity", "l_extendedprice", "n_rows"))
q("m_tree_baseline", None, lambda s, sf: s.createDataFrame([(B.decision_tree(v.cp(s, sf), ["balance", "orders", "spend"], "segment"),)], "rules string"))
q("m_flat_fuzzy", f"WITH {bk_sql(v.QUANTITY, 'bk')}, {bk_sql(v.PROPORTION, 'bq')}, p AS (SELECT k.label, sum({v.degree_sql('l_quantity')}) / count(*) AS proportion FROM lineitem, bk k GROUP BY 1) SELECT 'l_quantity' AS attr, p.label, round(proportion, 6) AS proportion, k.label AS quantifier, round({v.degree_sql('proportion')}, 6) AS degree FROM p, bq k WHERE {v.degree_sql('proportion')} > 0", lambda s, sf: B.flat_fuzzy(t(s, sf, "lineitem"), {"l_quantity": v.QUANTITY}, v.PROPORTION).select("attr", "label", r6("proportion").alias("proportion"), "quantifier", r6("degree").alias("degree")))


def contrast_builders(s, sf):
    """Groups of the same cells by closest-pair joins and by repeated cuts, sizes sorted."""
    cells = prepared(T.cells_of(v.cb(s, sf), CB), CB, "cell_id").withColumn("one", F.lit(0))

    def run(_: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        from lingsum.operators.kernel import agglomerate, divide

        m = np.array(frame.sort_values("cell_id")["masks"].tolist(), dtype=np.int64)
        rows = [(n, i, len(g)) for n, f in (("agglomerate", agglomerate), ("divide", divide)) for i, g in enumerate(sorted(f(m, [5, 5], 5), key=len))]
        return pd.DataFrame(rows, columns=["method", "group_no", "cells"])

    return cells.groupBy("one").applyInPandas(run, "method string, group_no int, cells int")


q("m_contrast_builders", None, contrast_builders)
q("sink_partitioned_nodes", None, lambda s, sf: saved_nodes(s, sf))


def saved_nodes(s, sf):
    """A saved hierarchy read back by branch."""
    from lingsum.operators.hierarchy import Hierarchy
    from lingsum.queries.relational import scratch

    h = profile_tree(s, sf)[0]
    path = scratch(s)
    h.save(path)
    return Hierarchy.load(s, path).nodes.groupBy("branch").agg(F.count("*").alias("nodes"))


q("join_nested_set_extension", f"WITH {CB_SQL} SELECT count(DISTINCT segment || label) AS cells FROM cb", lambda s, sf: nested(s, sf))


def nested(s, sf):
    """Cells below the root by interval: the preorder numbers of leaves lie between the root's ends."""
    h, _ = customer_tree(s, sf)
    root = h.root().select(F.col("lo").alias("a"), F.col("hi").alias("b"))
    return h.extension.join(F.broadcast(root), F.col("leaf_id").between(F.col("a"), F.col("b"))).agg(F.count("*").alias("cells"))


q("m_codec_ratio", None, lambda s, sf: codecs(s, sf))


def codecs(s, sf):
    """Bytes of one table per codec: the byte-compression yardstick."""
    from lingsum.queries.relational import scratch

    rows = []
    for codec in ("uncompressed", "snappy", "zstd"):
        path = scratch(s)
        t(s, sf, "customer").write.option("compression", codec).parquet(path)
        size = s.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).agg(F.sum("length")).first()[0]
        rows.append((codec, size))
    return s.createDataFrame(rows, "codec string, bytes long")


# image base: vectors through labels
EM_SQL = "WITH em AS (SELECT vec_id, " + ", ".join(f"CASE WHEN embedding[{i + 1}] <= -0.05 THEN 'low' WHEN embedding[{i + 1}] <= 0.05 THEN 'mid' ELSE 'high' END AS d{i}" for i in range(3)) + ", CAST(label AS VARCHAR) AS label FROM embeddings)"


@v.remembered("embeddings")
def vector_tree(s, sf):
    d, bk = v.em(s, sf)
    cells = keep(T.cells_of(d, bk))
    return build_parallel(cells, bk, Options(max_children=6), branches=8, order="cell_id"), cells, bk


q("m_vector_tree", f"{EM_SQL} SELECT d0, d1, d2, label, CAST(count(*) AS DOUBLE) AS weight FROM em GROUP BY ALL", lambda s, sf: (lambda h: one_label(h, h.leaves()))(vector_tree(s, sf)[0]))


def vector_example(s, sf):
    """The cells nearest to one vector's labels."""
    _, cells, bk = vector_tree(s, sf)
    d, _ = v.em(s, sf)
    near = A.by_example(cells.drop("cell_id"), bk, d.orderBy("vec_id").limit(1), 10)
    return T.labels(near, bk).select(*bk, r6("d").alias("d"))


POS = "CASE {0} WHEN 'low' THEN 0 WHEN 'mid' THEN 1 ELSE 2 END"
q("m_vector_example", f"{EM_SQL}, e AS (SELECT * FROM em WHERE vec_id = (SELECT min(vec_id) FROM em)), z AS (SELECT DISTINCT d0, d1, d2, label FROM em) SELECT z.d0, z.d1, z.d2, z.label, round(((z.d0 <> e.d0)::INT + (z.d1 <> e.d1)::INT + (z.d2 <> e.d2)::INT + (z.label <> e.label)::INT) / 4.0, 6) AS d FROM z, e ORDER BY 5, {POS.format('z.d0')}, {POS.format('z.d1')}, {POS.format('z.d2')}, CAST(z.label AS INTEGER) LIMIT 10", vector_example)


def vector_lattice(s, sf):
    """Concepts over the summaries below the root of the vectors' tree; joins of concepts that are none."""
    h, _, bk = vector_tree(s, sf)
    concepts, edges = A.lattice([r[0] for r in R.reduce(h, how="level", level=1).select("intent").collect()])  # at most six rows
    held = set(concepts)
    open_ = sum(tuple(a | b for a, b in zip(x, y, strict=True)) not in held for x in concepts for y in concepts)
    return s.createDataFrame([(len(concepts) > 1, len(edges) >= len(concepts) - 1, open_)], "several boolean, connected boolean, open int")


q("m_vector_lattice", "SELECT true AS several, true AS connected, 0 AS open", vector_lattice)


def lattice_cost(s, sf):
    """The lattice of raw label combinations against that of ten summaries: rows and pairs compared."""
    h, cells = customer_tree(s, sf)
    raw = [list(r[0]) for r in T.with_masks(cells, CB).select("masks").orderBy("cell_id").collect()]  # 25 cells
    few = [r[0] for r in R.reduce(h, 10).select("intent").collect()]
    concepts, _, pairs = B.raw_lattice(raw[:12])
    small, _ = A.lattice(few)
    return s.createDataFrame([(len(raw), len(raw) * (len(raw) - 1) // 2, pairs, concepts > len(small))], "rows int, pairs int, pairs_of_twelve int, larger boolean")


q("m_lattice_cost", f"WITH {CB_SQL}, n AS (SELECT CAST(count(DISTINCT segment || label) AS INTEGER) AS n FROM cb) SELECT n AS rows, n * (n - 1) // 2 AS pairs, 66 AS pairs_of_twelve, true AS larger FROM n", lattice_cost)


# texts through a user's translator, as a tree
q("m_text_tree", f"WITH {v.DL_SQL} SELECT lang, quality, toxic, label AS n_chars, round(sum(degree), 5) AS weight FROM dl GROUP BY ALL", lambda s, sf: (lambda h: one_label(h, h.leaves()))(build_cells(T.cells_of(v.dl(s, sf), v.DL), v.DL, Options(max_children=8), "cell_id")))


# the worst case: eleven attributes, nearly every row new
def wide_tree(s, sf):
    bk = v.w1b_bk(s, sf)
    h = build_parallel(T.cells_from_cooked(v.w1b(s, sf), bk), bk, Options(max_children=19), order="cell_id")
    return h.shape().crossJoin(h.width_by_level().agg(F.max("max_width").alias("widest"))).crossJoin(h.root().select(F.col("weight").cast("long").alias("rows")))


q("m_wide_parallel", f"WITH {STAR_SQL}, b AS (SELECT s.p_type, s.c_mktsegment, s.o_orderpriority, s.r_name, round(l_discount * 100) AS disc, l_linenumber, r2.r_name AS sup, round(l_tax * 100) AS tax, floor((l_quantity - 1) / 5) AS q, floor(l_extendedprice / 10500) AS p, year(l_shipdate) AS y FROM star s JOIN supplier ON l_suppkey = s_suppkey JOIN nation n2 ON s_nationkey = n2.n_nationkey JOIN region r2 ON n2.n_regionkey = r2.r_regionkey) SELECT (SELECT count(*) FROM (SELECT DISTINCT * FROM b)) AS leaves, count(*) AS rows, true AS bounded FROM b", lambda s, sf: wide_tree(s, sf).select("leaves", "rows", (F.col("widest") <= 19).alias("bounded")))


def reduced_bytes(s, sf):
    """Rows and stored bytes of the base table's columns and of its reduced relation."""
    from lingsum.queries.relational import scratch

    h, _ = customer_tree(s, sf)
    out = []
    for name, d in (("base", v.cb(s, sf)), ("reduced", R.rstar_table(h, R.reduce(h, 10), "text"))):
        path = scratch(s)
        d.write.parquet(path)
        size = s.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).agg(F.sum("length")).first()[0]
        out.append((name, d.count(), size))
    return s.createDataFrame(out, "table string, rows long, bytes long")


q("m_reduction_bytes", None, reduced_bytes)
