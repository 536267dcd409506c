"""Hierarchies on realistic cells: width, parallel builds, maintenance by branch, versions, options."""

import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from lingsum.operators import maintain as M
from lingsum.operators import translate as T
from lingsum.operators.build import build_cells, build_parallel, plan, prepared, sizes
from lingsum.operators.hierarchy import Hierarchy, keep, label_table, row_support, sibling_pairs
from lingsum.operators.kernel import Options, Tree
from lingsum.queries import views as v

STAR = (6, 5, 5, 5, 11, 7)


def star_cells(n, seed=0):
    code = np.random.default_rng(seed).permutation(math.prod(STAR))[:n]
    cells = []
    for c in code.tolist():
        masks = []
        for s in STAR:
            masks.append(1 << c % s)
            c //= s
        cells.append(np.array(masks))
    return cells


def checked(tree, cells):
    """All nodes: width, unions, weights, disjoint siblings; leaves: one cell each."""
    stack, leaves = [tree.root], Counter()
    while stack:
        z = stack.pop()
        leaves.update(z.cells)
        if not z.children:
            continue
        assert 2 <= len(z.children) <= tree.o.max_children
        assert (z.masks == np.bitwise_or.reduce([c.masks for c in z.children])).all()
        assert z.weight == pytest.approx(sum(c.weight for c in z.children)) and z.size == sum(c.size for c in z.children)
        assert (z.kid_masks == np.stack([c.masks for c in z.children])).all()
        assert z.kid_sigma == pytest.approx(tree.sigma(z.kid_masks)) and z.kid_weight == pytest.approx([c.weight for c in z.children])
        assert z.apart == pytest.approx(tree.dissim(z.kid_feat[:, None], z.kid_feat[None]))
        meet = ((z.kid_masks[:, None] & z.kid_masks[None]) != 0).all(-1)
        assert meet.sum() == len(z.children)  # each with itself alone
        stack += z.children
    assert leaves == Counter(range(len(cells)))


@pytest.mark.parametrize("width", [5, 12, 20])
def test_independent_attributes_give_a_bounded_tree(width):
    cells = star_cells(1500)
    tree = Tree(list(STAR), Options(max_children=width))
    costs = []
    for i, m in enumerate(cells):
        before = tree.log.distances + tree.log.visits
        tree.insert(i, m, 1.0)
        costs.append(tree.log.distances + tree.log.visits - before)
    checked(tree, cells)
    shape = tree.shape()
    assert shape["widest"] <= width and tree.log.forced_wide == 0 and shape["nodes"] == tree.n_nodes
    assert shape["mean_depth"] <= 1.5 * math.log2(len(cells))
    assert np.mean(costs[-300:]) <= 3 * np.mean(costs[300:600])  # grows like the depth, not like the tree


@pytest.mark.parametrize("option", [{"dissim": "support"}, {"dissim": "graded"}, {"quality": "category_utility"}, {"typicality": "weight"}, {"precision": 0.8}, {"weighted": False}])
def test_options_keep_the_invariants(option):
    cells = star_cells(400, 1)
    tree = Tree(list(STAR), Options(max_children=8, **option))
    for i, m in enumerate(cells):
        tree.insert(i, m, 1.0 + i % 3, np.full(6, 0.5 + 0.5 * (i % 2)))
    checked(tree, cells)
    assert tree.root.weight == pytest.approx(400 if option.get("weighted") is False else sum(1.0 + i % 3 for i in range(400)))


def test_unknown_options_are_refused():
    for bad in ({"dissim": "cosine"}, {"quality": "gini"}, {"aggregate": "max"}, {"overlap_rule": "loose"}):
        with pytest.raises(ValueError):
            Options(**bad)


@pytest.mark.parametrize("dissim", ["jaccard", "support", "graded"])
def test_removal_and_return(dissim):
    cells = star_cells(300, 2)
    tree = Tree(list(STAR), Options(max_children=8, dissim=dissim))
    for i, m in enumerate(cells):
        tree.insert(i, m, 2.0)
    for i in range(0, 300, 3):
        tree.remove(i, cells[i], 2.0, whole=True)
    for i in range(0, 300, 3):
        tree.insert(i, cells[i], 2.0)
    if dissim != "graded":
        checked(tree, cells)
    assert tree.root.weight == pytest.approx(600) and tree.shape()["leaves"] == 300


def test_incremental_cohesion_equals_recomputed():
    rng, tree = np.random.default_rng(0), Tree([5, 3, 1, 7])
    for _ in range(200):
        a, b = (np.array([int(rng.integers(1, 1 << s)) for s in (5, 3, 1, 7)]) for _ in range(2))
        assert tree.sigma_delta(float(tree.sigma(a)), a, b) == pytest.approx(float(tree.sigma(a | b)))


def test_labels_outside_the_vocabulary_keep_cohesion_in_range():
    tree = Tree([2, 2])
    for i, m in enumerate(((1, 1), (2, 2), (4, 1), (8, 2))):
        tree.insert(i, np.array(m), 1.0)
    assert all(0 <= r["sigma"] <= 1 for r in tree.rows()[0]) and tree.rows()[0][0]["sigma"] == 0


@pytest.fixture(scope="module")
def star(spark, sf):
    bk = v.w1_bk(spark, sf)
    rows = v.w1(spark, sf)
    return keep(T.cells_from_cooked(rows, bk)), bk


def test_parallel_tree_of_the_star(spark, star):
    cells, bk = star
    options = Options(max_children=12)
    h = build_parallel(cells, bk, options, branches=8, order="cell_id")
    n = cells.count()
    s = h.shape().first()
    assert n == 5648 and s["leaves"] == n and s["mean_depth"] <= 1.5 * math.log2(n)
    assert h.width_by_level().agg(F.max("max_width")).first()[0] <= 12
    assert sibling_pairs(h.nodes, 6).where("meet").isEmpty()
    kids = h.nodes.where("parent_id is not null").groupBy("parent_id").agg(F.sum("weight").alias("w"), F.sum("n_cells").alias("c"), F.avg("sigma").alias("t"), *[F.bit_or(F.get("intent", F.lit(i))).alias(f"i{i}") for i in range(6)])
    bad = h.nodes.join(kids.withColumnRenamed("parent_id", "k"), F.col("node_id") == F.col("k"), "left")
    unlike = (F.abs(F.col("weight") - F.col("w")) > 1e-6) | (F.col("n_cells") != F.col("c")) | (F.abs(F.col("typicality") - F.col("t")) > 1e-9) | (F.array(*[F.col(f"i{i}") for i in range(6)]) != F.col("intent"))
    assert bad.where(~F.col("is_leaf") & unlike).isEmpty() and bad.where("is_leaf <> (k is null)").isEmpty()
    assert h.nodes.where("path[size(path) - 1] <> node_id or depth <> size(path) - 1 or (depth > 0 and path[size(path) - 2] <> parent_id)").isEmpty()
    order = h.nodes.select("node_id", "collapse_score").alias("a").join(h.nodes.select("parent_id", F.col("collapse_score").alias("low")).where("low is not null").alias("b"), F.col("a.node_id") == F.col("b.parent_id"))
    assert order.where("collapse_score < low - 1e-9").isEmpty()


def test_branches_above_the_cap_are_cut_on(spark, star):
    cells, bk = star
    rows = keep(prepared(cells, bk, "cell_id"))
    cuts, _ = plan(rows, sizes(bk), Options(max_children=6), 2, sample=500, cap=300)
    loads = rows.groupBy(cuts.route(F.col("masks")).alias("b")).count().collect()
    assert max(r["count"] for r in loads) <= 300 and sum(r["count"] for r in loads) == 5648
    some = rows.limit(50).collect()
    routed = {r["cell_id"]: r["b"] for r in rows.withColumn("b", cuts.route(F.col("masks"))).collect()}
    assert all(cuts.follow(r["masks"]) == routed[r["cell_id"]] for r in some)


def leaves(h):
    return sorted((tuple(r["intent"]), round(r["weight"], 6)) for r in h.leaves().select("intent", "weight").collect())


def test_maintenance_reads_only_its_branches(spark, sf, star):
    cells, bk = star
    options = Options(max_children=12)
    few = "p_p_type = 2 and p_segment = 1"
    first, delta = keep(cells.where(f"not ({few} and p_disc > 4)")), keep(cells.where(f"{few} and p_disc > 4"))
    h = build_parallel(first, bk, options, branches=12, order="cell_id")
    g, after = M.insert_batch(h, first, delta)
    assert leaves(g) == leaves(build_cells(cells, bk, options, "cell_id"))
    moved = prepared(delta, bk).select(h.cuts.route(F.col("masks")).alias("branch")).distinct()
    assert moved.count() < h.nodes.select("branch").distinct().count() - 1
    rest = lambda x: x.nodes.where("branch > 0").join(moved, "branch", "left_anti")
    assert not rest(h).isEmpty() and rest(h).exceptAll(rest(g)).isEmpty() and rest(g).exceptAll(rest(h)).isEmpty()
    assert sibling_pairs(g.nodes, 6).where("meet").isEmpty()
    back, remains = M.delete(g, after, delta)
    assert leaves(back) == leaves(h) and remains.count() == first.count()


def test_new_and_emptied_branches(spark, star):
    cells, bk = star
    h = build_parallel(cells, bk, Options(max_children=12), branches=6, order="cell_id")
    one = h.nodes.where("branch > 0").agg(F.min("branch")).first()[0]
    branch = prepared(cells, bk, "cell_id").where(h.cuts.route(F.col("masks")) == one).select("cell_id")
    part = keep(cells.withColumn("cell_id", T.cell_id(bk)).join(branch, "cell_id", "left_semi").drop("cell_id"))
    less, left = M.delete(h, cells, part)
    assert less.nodes.where(F.col("branch") == one).isEmpty() and less.shape().first()["leaves"] == left.count()
    full, _ = M.insert_batch(less, left, part)
    assert leaves(full) == leaves(h)


def test_largest_degrees_after_a_delete(spark, sf):
    cand = T.candidates(T.cook(v.cb(spark, sf), v.CB), v.CB)
    gone, stay = cand.where("c_custkey % 2 = 0"), cand.where("c_custkey % 2 = 1")
    cells = keep(T.cells(cand, v.CB))
    h = build_cells(cells, v.CB, Options(max_children=6), "cell_id")
    _, after = M.delete(h, cells, T.cells(gone, v.CB), remaining=stay)
    rows = lambda d: sorted((r["p_segment"], r["p_balance"], [round(g, 9) for g in r["gmax"]]) for r in d.collect())
    assert rows(after) == rows(T.cells(stay, v.CB))


def test_versions_and_branches_of_a_saved_hierarchy(spark, star, tmp_path):
    cells, bk = star
    h = build_parallel(cells, bk, Options(max_children=12, alpha=0.4), branches=6, order="cell_id")
    h.save(str(tmp_path), 1)
    g, _ = M.delete(h, cells, cells.where("p_p_type = 0"))
    g.save(str(tmp_path), 2)
    assert leaves(Hierarchy.load(spark, str(tmp_path), version=1)) == leaves(h)
    newest = Hierarchy.load(spark, str(tmp_path))
    assert leaves(newest) == leaves(g) and newest.options == h.options and newest.cuts.nodes == h.cuts.nodes
    one = h.nodes.where("branch > 0").agg(F.max("branch")).first()[0]
    part = Hierarchy.load(spark, str(tmp_path), branches=[one], version=1)
    assert part.nodes.count() == h.nodes.where(F.col("branch") == one).count()
    assert part.extension.count() == part.nodes.where("is_leaf").count()


def test_unknown_and_incoherent_values_in_the_tree(spark, sf):
    odd = v.cb(spark, sf).withColumn("balance", F.when(F.col("c_custkey") % 37 == 0, F.lit(None)).when(F.col("c_custkey") % 53 == 0, F.lit(-99999.0)).otherwise(F.col("balance")))
    from dataclasses import replace

    bk = {"segment": v.SEGMENT, "balance": replace(v.BALANCE, low=-1000.0, high=10000.0)}
    cells = keep(T.cells_of(odd, bk, null_policy="unknown", check_range=True))
    h = build_cells(cells, bk, Options(max_children=6), "cell_id")
    from lingsum.operators.hierarchy import label_columns

    seen = {x for r in h.leaves().select(*label_columns(bk)).collect() for x in r["balance"]}
    assert {"unknown", "incoherent"} <= seen
    assert h.nodes.where("sigma < 0 or sigma > 1").isEmpty() and h.nodes.where("is_leaf and sigma < 1").isEmpty()
    root = label_table(h, cells.withColumn("cell_id", T.cell_id(bk))).join(h.root().select("node_id"), "node_id").where("attr = 'balance'")
    assert {"unknown", "incoherent"} <= {r["label"] for r in root.collect()}


def test_support_in_rows_per_node(spark, sf):
    cells = keep(T.cells_of(v.cb(spark, sf), v.CB))
    h = build_cells(cells, v.CB, Options(max_children=6), "cell_id")
    got = {(r["node_id"], r["attr"], r["label"]): r["rows"] for r in row_support(h, v.cb(spark, sf)).collect()}
    cand = T.candidates(T.cook(v.cb(spark, sf), v.CB), v.CB).withColumn("cell_id", T.cell_id(v.CB))
    of = h.extension.join(h.nodes.select(F.col("node_id").alias("leaf_id"), "path"), "leaf_id").select("cell_id", F.explode("path").alias("node_id"))
    want = {}
    for r in cand.join(of, "cell_id").select("node_id", "c_custkey", "p_segment", "p_balance").collect():
        for a, x, names in (("segment", r["p_segment"], v.SEGMENT.labels), ("balance", r["p_balance"], v.BALANCE.labels)):
            want.setdefault((r["node_id"], a, names[x]), set()).add(r["c_custkey"])
    assert got == {k: len(x) for k, x in want.items()}


def test_a_query_reads_only_branches_that_can_answer(spark, star):
    from lingsum.operators import applications as A

    cells, bk = star
    h = build_parallel(cells, bk, Options(max_children=12), branches=16, order="cell_id")
    want = {"p_type": ["PROMO"], "disc": ["0", "1"], "line": ["2"]}
    found = A.answer(h, want)
    whole = A.answer(Hierarchy(h.nodes, h.extension, bk), want)
    hits = lambda d: sorted(r["node_id"] for r in d.where("answer = 'full'").select("node_id").collect())
    assert hits(found) == hits(whole) and hits(found)
    masks = A.query_masks(bk, want)
    assert len(h.cuts.reached(masks)) < h.nodes.where("branch > 0").select("branch").distinct().count()
    weight = cells.where("p_p_type = 3 and p_disc in (0, 1) and p_line = 1").agg(F.sum("weight")).first()[0]
    assert A.approx_count(h, h.leaves(), want).first()["certain"] == pytest.approx(weight)
