import numpy as np
import pytest

from lingsum.operators.cost import cache_sim
from lingsum.operators.kernel import Options, Tree, agglomerate, divide


def feed(cells, sizes, **options):
    tree = Tree(sizes, Options(**options))
    for i, (m, w) in enumerate(cells):
        tree.insert(i, np.array(m), w)
    return tree


# the three-record example: (artist, miserable), (jobless, none), (retired, none .6 / miserable .4)
EXAMPLE = [((1, 2), 1.0), ((2, 1), 1.0), ((4, 1), 0.6), ((4, 2), 0.4)]


def test_worked_example():
    nodes, where = feed(EXAMPLE, [3, 5]).rows()
    assert len(nodes) == 6 and sum(n["is_leaf"] for n in nodes) == 4
    root = nodes[0]
    assert root["sigma"] == pytest.approx(0.375) and root["collapse_score"] == pytest.approx(1.625)
    inner = next(n for n in nodes if not n["is_leaf"] and n["parent_id"] == 0)
    assert inner["intent"] == [6, 1] and inner["sigma"] == pytest.approx(0.75) and inner["collapse_score"] == pytest.approx(0.40)
    assert root["quality"] == pytest.approx(0.833333, abs=1e-6)
    assert len(where) == 4


def random_cells(seed, n=60):
    rng = np.random.default_rng(seed)
    sizes = [int(x) for x in rng.integers(2, 7, int(rng.integers(2, 5)))]
    seen = {}
    for _ in range(n):
        m = tuple(1 << int(rng.integers(s)) for s in sizes)
        seen[m] = seen.get(m, 0.0) + float(rng.integers(1, 5))
    return list(seen.items()), sizes


@pytest.mark.parametrize("seed", range(20))
def test_invariants(seed):
    cells, sizes = random_cells(seed)
    tree = feed(cells, sizes, max_children=6)
    nodes, where = tree.rows()
    by = {n["node_id"]: n for n in nodes}
    kids = {}
    for n in nodes:
        kids.setdefault(n["parent_id"], []).append(n)
    for n in nodes:
        below = kids.get(n["node_id"], [])
        assert 0 <= n["sigma"] <= 1
        if below:
            assert n["intent"] == [int(np.bitwise_or.reduce([c["intent"][a] for c in below])) for a in range(len(sizes))]
            assert n["weight"] == pytest.approx(sum(c["weight"] for c in below))
            for i, a in enumerate(below):
                assert a["sigma"] >= n["sigma"] - 1e-9
                for b in below[:i]:
                    assert any(x & y == 0 for x, y in zip(a["intent"], b["intent"], strict=True))  # siblings are disjoint
    assert sorted(c for c, _ in where) == list(range(len(cells)))
    for c, leaf in where:
        assert by[leaf]["intent"] == list(cells[c][0])


@pytest.mark.parametrize("seed", range(8))
def test_kept_matrix_equals_contrast_from_scratch(seed):
    cells, sizes = random_cells(seed, 40)
    fast, slow = feed(cells, sizes), feed(cells, sizes, naive=True)
    strip = lambda t: [(n["path"], n["intent"]) for n in t.rows()[0]]
    assert strip(fast) == strip(slow)
    assert fast.log.distances_naive <= slow.log.distances_naive


def test_known_cells_are_only_classified():
    cells, sizes = random_cells(3)
    tree = feed(cells, sizes)
    before = tree.shape()
    for i, (m, _) in enumerate(cells):
        tree.insert(i, np.array(m), 1.0)
    assert tree.shape() == before


def test_lower_precision_gives_fewer_leaves():
    cells, sizes = random_cells(5, 120)
    leaves = [feed(cells, sizes, precision=t).shape()["leaves"] for t in (1.0, 0.8, 0.6, 0.3)]
    assert leaves == sorted(leaves, reverse=True)


@pytest.mark.parametrize("seed", range(6))
def test_removal(seed):
    cells, sizes = random_cells(seed)
    tree = feed(cells, sizes, max_children=6)
    for i, (m, w) in enumerate(cells):
        if i % 3 == 0:
            tree.remove(i, np.array(m), w, whole=True)
    nodes, where = tree.rows()
    assert sorted(c for c, _ in where) == [i for i in range(len(cells)) if i % 3]
    assert sum(n["weight"] for n in nodes if n["is_leaf"]) == pytest.approx(sum(w for i, (_, w) in enumerate(cells) if i % 3))
    assert len(nodes) == tree.n_nodes


@pytest.mark.parametrize("option", [{"dissim": "dice"}, {"dissim": "overlap"}, {"aggregate": "product"}, {"aggregate": "min"}, {"aggregate": "harmonic"}, {"quality": "category_utility"}, {"overlap_rule": "off"}, {"overlap_rule": "subsume"}, {"width_penalty": 0.2}, {"operators": frozenset(("host", "new"))}])
def test_variants_build(option):
    cells, sizes = random_cells(1)
    nodes, where = feed(cells, sizes, **option).rows()
    assert len({c for c, _ in where}) == len(cells) and nodes


def test_small_baselines():
    m = np.array([c for c, _ in random_cells(2)[0]])
    sizes = random_cells(2)[1]
    for f in (agglomerate, divide):
        groups = f(m, sizes, 4)
        assert len(groups) == 4 and sorted(x for g in groups for x in g) == list(range(len(m)))


def test_cache():
    assert cache_sim([1, 2, 1, 3, 1], 2) == {"hits": 2, "misses": 3, "evictions": 1}
    assert cache_sim([1, 1, 2, 3, 1], 2, "frequency")["hits"] == 2


def test_empty_tree():
    assert Tree([2, 2]).rows() == ([], [])


def test_labels_in_common_are_counted_once_per_step(monkeypatch):
    """The default step needs no second pass over pairs of children to know who may take a cell in."""
    from lingsum.operators import kernel as K

    cells = np.int64(1) << np.random.default_rng(3).integers(0, 4, (150, 5))
    calls = []
    plain = K.Tree._admissible

    def counted(tree, z, hosted):
        calls.append(1)
        return plain(tree, z, hosted)

    monkeypatch.setattr(K.Tree, "_admissible", counted)
    tree = K.Tree([4] * 5, K.Options(max_children=6))
    for i, masks in enumerate(cells):
        tree.insert(i, masks, 1.0)
    stack = [tree.root]
    while stack:
        z = stack.pop()
        for i, c in enumerate(z.children):
            assert all(((c.masks & o.masks) == 0).any() for o in z.children[i + 1 :])
        stack += z.children
    assert tree.shape()["widest"] <= 6 and not calls


def test_cells_are_scored_by_the_nodes_tables(monkeypatch):
    """No step measures all pairs of hosts and siblings anew; trees and counters are those of steps that do."""
    from lingsum.operators import kernel as K

    measured = []
    plain = K.Tree._jaccard
    monkeypatch.setattr(K.Tree, "_jaccard", staticmethod(lambda both, either: measured.append(both.ndim) or plain(both, either)))
    monkeypatch.setattr(K, "TABLES", 5)  # tables are dropped and made again
    for seed, options in enumerate([{"max_children": 6}, {"max_children": 19}, {"aggregate": "harmonic"}, {"precision": 0.8}, {"width_penalty": 0.2}, {"shortcut": False}, {"max_children": 3}]):
        rng = np.random.default_rng(seed)
        sizes = [4, 5, 1, 6, 3, 7]
        cells = np.int64(1) << np.stack([rng.integers(0, n + (n == 3), 250) for n in sizes], 1)  # a label beyond the vocabulary too
        made, names = [], {}
        for by_tables in (True, False):
            tree = K.Tree(sizes, K.Options(**options))
            tree._by_tables &= by_tables
            measured.clear()
            for masks in cells:
                tree.insert(names.setdefault(masks.tobytes(), len(names)), masks, 1.0)
            assert (3 in measured) != by_tables
            nodes, where = tree.rows()
            made.append(([(x["path"], x["intent"], x["weight"], round(x["quality"] or 0, 8)) for x in nodes], where, dict(tree.log.evaluations), tree.log.operators, tree.log.distances, tree.log.distances_naive))
        assert made[0] == made[1]
