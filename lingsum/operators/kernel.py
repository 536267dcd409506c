"""The clustering kernel: one tree of label-set summaries, fed one cell at a time, top down.

A node keeps the masks of its children in one array and their pairwise dissimilarities in one
matrix, so every hypothesis of a step (host in child i, create, merge the two best, split the best)
is scored with array arithmetic.  The kernel knows nothing of Spark; builders run it in tasks.
"""

from __future__ import annotations

from collections import Counter, defaultdict, deque
from dataclasses import dataclass, field
from functools import lru_cache
from itertools import accumulate

import numpy as np

HOST, NEW, MERGE, SPLIT = "host", "new", "merge", "split"


#: Dissimilarities of label sets, and of label vectors (degrees, weights).
SETS, VECTORS = ("jaccard", "dice", "overlap"), ("graded", "support")


@dataclass
class Options:
    precision: float = 1.0
    dissim: str = "jaccard"  # dice, overlap, graded (by degrees) or support (by weights)
    aggregate: str = "mean"
    alpha: float = 0.5
    typicality: str = "plain"  # or weight: mean cohesion by the children's weights
    overlap_rule: str = "disjoint"  # disjoint, subsume or off
    shortcut: bool = True
    max_children: int = 20
    width_penalty: float = 0.0
    max_restructure: int = 2
    operators: frozenset[str] = frozenset((HOST, NEW, MERGE, SPLIT))
    quality: str = "partition"  # or category_utility
    weighted: bool = True  # else every insert counts 1
    naive: bool = False  # score contrasts from scratch instead of by the kept matrix
    batch: int = 10_000
    trace: bool = False

    def __post_init__(self):
        known = {"dissim": SETS + VECTORS, "aggregate": ("mean", "product", "min", "harmonic"), "typicality": ("plain", "weight"), "overlap_rule": ("disjoint", "subsume", "off"), "quality": ("partition", "category_utility")}
        for name, names in known.items():
            if getattr(self, name) not in names:
                raise ValueError(f"{name} is one of {', '.join(names)}")


@lru_cache(maxsize=256)
def all_pairs(k: int) -> tuple[np.ndarray, np.ndarray]:
    return np.triu_indices(k, 1)


def without(x: np.ndarray, i: int) -> np.ndarray:
    """An array less one of its rows."""
    return np.concatenate([x[:i], x[i + 1 :]])


#: Nodes whose tables are kept; those of other nodes are made again when a cell comes to be scored there.
TABLES = 256


class Tables:
    """What a cell, a label per attribute, changes in the likeness of a node's children.

    ``has``: a row per label, whether a child has it.  ``like``: likeness of a child to its siblings, over
    attributes and siblings.  ``base``: what it gains in an attribute by a label that no sibling has.  ``more``:
    what it gains beyond that for a sibling that has it.  ``terms``: by attribute, what a label less costs in
    intra-similarity, likeness of a label set to one of its labels, and what of this is lost by a label more;
    ``next`` is the second less the third.  ``sigma`` and ``far``: intra-similarity of a child and its distance
    to all siblings.  Arrays have a place per child, up to the widest node; places without a child hold zeros.
    """

    __slots__ = ("has", "like", "base", "more", "terms", "next", "sigma", "far", "scored")

    def __init__(self, labels: int, attrs: int, width: int):
        self.has, self.like, self.base = np.zeros((labels, width)), np.zeros(width), np.zeros((attrs, width))
        self.more, self.terms, self.next = np.zeros((attrs, width, width)), np.zeros((3, attrs, width)), np.zeros((attrs, width))
        self.sigma: list[float] = []
        self.far: list[float] = []
        self.scored: tuple[np.ndarray, np.ndarray] | None = None  # of the last cell: likeness to each child, terms lost


class Node:
    __slots__ = ("masks", "weight", "cells", "children", "kid_masks", "kid_feat", "kid_sigma", "kid_weight", "apart", "ident", "vec", "size", "tables")

    def __init__(self, masks: np.ndarray, weight: float = 0.0, cells: list[int] | None = None, vec: np.ndarray | None = None):
        self.masks, self.weight, self.vec = masks, weight, vec
        self.cells: list[int] = cells or []
        self.size = len(self.cells)  # cells below
        self.children: list[Node] = []
        self.kid_masks = self.kid_feat = self.kid_sigma = self.kid_weight = self.apart = self.tables = None
        self.ident = -1


@dataclass
class Log:
    evaluations: Counter = field(default_factory=Counter)
    operators: dict[int, Counter] = field(default_factory=lambda: defaultdict(Counter))
    distances: int = 0
    distances_naive: int = 0
    visits: int = 0
    shortcuts: int = 0
    regroups: int = 0
    dissolved: int = 0
    forced_wide: int = 0
    sigma_bits: int = 0  # labels by which kept intra-similarities changed
    accesses: list[int] = field(default_factory=list)


class Tree:
    def __init__(self, sizes: list[int], options: Options | None = None):
        self.sizes = np.asarray(sizes, dtype=np.float64)
        self.used = self.sizes > 1
        self._any_used = bool(self.used.any())
        self.o = options or Options()
        self.root: Node | None = None
        self.log = Log()
        self.n = 0
        self.n_nodes = 0
        self._ids = 0
        self.masks_of: dict[int, np.ndarray] = {}
        self.weight_of: dict[int, float] = {}
        # the label vector has two more places per attribute: unknown and incoherent
        self._share = np.where(self.used, 1.0 / np.maximum(self.sizes - 1, 1), 0.0) / max(int(self.used.sum()), 1)
        self._starts = np.concatenate([[0], np.cumsum(self.sizes.astype(int) + 2)])
        self._vectors = self.o.dissim in VECTORS or self.o.quality == "category_utility"
        self._graded = self.o.dissim == "graded"
        self._by_tables = (self.o.dissim, self.o.overlap_rule, self.o.typicality, self.o.quality, self.o.naive) == ("jaccard", "disjoint", "plain", "partition", False)
        self._tabled: deque[Node] = deque()
        self._one = float(self.sigma(np.ones(len(sizes), dtype=np.int64)))
        places = [(a, 1 << p) for a, n in enumerate(self.sizes.astype(int).tolist()) for p in range(n + 2)]
        self._first, self._one_each = self._starts[:-1], [1] * len(sizes)
        self._label_attr, self._label_bit = np.array([a for a, _ in places], dtype=np.int64), np.array([[b] for _, b in places], dtype=np.int64)
        self._leaf_terms = np.stack([self._share * (self.sizes > 1), np.ones(len(sizes)), np.full(len(sizes), 0.5)])

    # measures

    def sigma(self, masks: np.ndarray) -> np.ndarray:
        """Intra-similarity of one intent or of an array of intents."""
        if not self._any_used:
            return np.ones(masks.shape[:-1])
        return np.maximum(self.sizes - np.bitwise_count(masks), 0.0) @ self._share

    def sigma_delta(self, old: float, masks: np.ndarray, more: np.ndarray) -> float:
        """Intra-similarity once the labels ``more`` join ``masks``, from its old value."""
        fresh = np.bitwise_count(more & ~masks).astype(np.float64)
        self.log.sigma_bits += int(fresh.sum())
        if not self._any_used:
            return old
        if (np.bitwise_count(masks) + fresh > self.sizes).any():  # labels outside the vocabulary
            return float(self.sigma(masks | more))
        return old - float(fresh @ self._share)

    def vector(self, masks: np.ndarray, weight: float, grades=None) -> np.ndarray | None:
        """Weight (or degree) of each label of a cell."""
        if not self._vectors:
            return None
        out = np.zeros(self._starts[-1])
        for a, m in enumerate(masks.tolist()):
            while m:
                bit = m & -m
                out[self._starts[a] + bit.bit_length() - 1] = (grades[a] if grades is not None else 1.0) if self._graded else weight
                m ^= bit
        return out

    def joined(self, a, b):
        """The feature that dissimilarities are taken of, of two summaries together."""
        if self.o.dissim in SETS:
            return a | b
        return np.maximum(a, b) if self._graded else a + b

    def _feat(self, z: Node) -> np.ndarray:
        return z.masks if self.o.dissim in SETS else z.vec

    def dissim(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        if self.o.dissim in VECTORS:
            return 1.0 - np.minimum(a, b).sum(axis=-1) / np.maximum(np.maximum(a, b).sum(axis=-1), 1e-300)
        both = np.bitwise_count(a & b)
        if self.o.dissim == "jaccard":
            return self._jaccard(both, np.bitwise_count(a | b))
        both = both.astype(np.float64)
        if self.o.dissim == "dice":
            like = 2.0 * both / (np.bitwise_count(a).astype(np.float64) + np.bitwise_count(b))
        else:
            like = both / np.minimum(np.bitwise_count(a), np.bitwise_count(b))
        return 1.0 - like.sum(axis=-1) / like.shape[-1]

    @staticmethod
    def _jaccard(both: np.ndarray, either: np.ndarray) -> np.ndarray:
        return 1.0 - np.add.reduce(both / either, axis=-1) / both.shape[-1]

    def combine(self, t, c, k):
        how = self.o.aggregate
        if how == "product":
            q = t * c
        elif how == "min":
            q = np.minimum(t, c)
        elif how == "harmonic":
            q = np.where(t + c > 0, 2 * t * c / np.maximum(t + c, 1e-300), 0.0)
        else:
            q = self.o.alpha * t + (1 - self.o.alpha) * c
        return q / (1 + self.o.width_penalty * np.log(max(k, 1))) if self.o.width_penalty else q

    def contrast(self, feats: np.ndarray) -> float:
        """Mean dissimilarity of all pairs, from scratch."""
        k = len(feats)
        self.log.distances_naive += k * (k - 1) // 2
        if k < 2:
            return 0.0
        i, j = all_pairs(k)
        return float(self.dissim(feats[i], feats[j]).mean())

    def typical(self, sigmas: np.ndarray, weights: np.ndarray | None = None) -> float:
        if self.o.typicality == "plain" or weights is None or not weights.sum():
            return float(sigmas.mean())
        return float((sigmas * weights).sum() / weights.sum())

    def partition(self, masks: np.ndarray, feats: np.ndarray | None = None, weights: np.ndarray | None = None) -> tuple[float, float, float]:
        """Typicality, contrast and quality of a set of children."""
        t, c = self.typical(self.sigma(masks), weights), self.contrast(masks if feats is None else feats)
        return t, c, float(self.combine(t, c, len(masks)))

    # structure

    def _refresh(self, z: Node, soon: bool = False) -> None:
        """``soon``: a cell is to be scored at the node next."""
        z.tables = None
        z.kid_masks = np.array([c.masks for c in z.children])
        z.kid_feat = z.kid_masks if self.o.dissim in SETS else np.stack([c.vec for c in z.children])
        z.kid_sigma = self.sigma(z.kid_masks)
        z.kid_weight = np.array([c.weight for c in z.children])
        if self._by_tables:
            common, either, _ = self._common(z)
            like = common / either
            z.apart = 1.0 - np.add.reduce(like, axis=0) / len(like)
            if soon:
                self._tables(z, common, either, like)
        else:
            z.apart = self.dissim(z.kid_feat[:, None, :], z.kid_feat[None, :, :])
        z.apart.flat[:: len(z.children) + 1] = 0.0

    @staticmethod
    def _common(z: Node) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Labels in common, labels of either, of every attribute and pair of children; and those of each."""
        m = np.ascontiguousarray(z.kid_masks.T)
        common, count = np.bitwise_count(m[:, :, None] & m[:, None, :]), np.bitwise_count(m)
        return common, count[:, :, None] + count[:, None, :] - common, count

    def _tables(self, z: Node, common: np.ndarray, either: np.ndarray, like: np.ndarray) -> Tables:
        m, k = z.kid_masks.T, len(z.children)
        count = np.bitwise_count(m).astype(np.float64)
        if len(self._tabled) >= TABLES:
            self._tabled.popleft().tables = None
        self._tabled.append(z)
        t = z.tables = Tables(len(self._label_attr), len(m), max(k, self.o.max_children))
        t.has[:, :k] = (m[self._label_attr] & self._label_bit) != 0
        alone = common / (either + 1.0)
        t.more[:, :k, :k] = (common + 1.0) / either - alone
        t.more.reshape(len(m), -1)[:, :: t.more.shape[2] + 1] = 0.0
        alone -= like
        own = 1.0 / (count + 1.0)
        t.base[:, :k] = np.add.reduce(alone, axis=2) + (1.0 - count * own)  # less the pair of a child with itself
        t.like[:k] = np.add.reduce(np.add.reduce(like, axis=2), axis=0) - len(m)
        t.terms[0, :, :k], t.terms[1, :, :k], t.next[:, :k] = self._share[:, None] * (count < self.sizes[:, None]), 1.0 / count, own
        t.terms[2, :, :k] = t.terms[1, :, :k] - own
        t.sigma, t.far = z.kid_sigma.tolist(), (k - 1 - t.like[:k] / len(m)).tolist()
        return t

    def _new_in_tables(self, t: Tables, k: int, at: np.ndarray, row: np.ndarray) -> None:
        """The cell scored last, of the labels ``at``, is the k-th child, at the distances ``row``."""
        alike, lost = t.scored
        more = (t.next + 2.0 * lost)[:, :k]
        t.more[:, :k, k] = t.more[:, k, :k] = more
        t.base -= lost
        t.base[:, k] = -np.add.reduce(lost, axis=1)
        t.like += alike
        t.like[k] = np.add.reduce(alike)
        t.terms[:, :, k], t.next[:, k], t.has[at, k] = self._leaf_terms, 0.5, 1.0
        row = row.tolist()
        t.far = [x + y for x, y in zip(t.far, row, strict=True)]
        t.far.append(sum(row))
        t.sigma.append(self._one)
        t.scored = None

    def _changed(self, z: Node, i: int) -> None:
        child = z.children[i]
        z.kid_weight[i] = child.weight
        if self.o.dissim in SETS:
            if (z.kid_masks[i] == child.masks).all():
                return
            z.tables = None
            z.kid_sigma[i] = self.sigma_delta(z.kid_sigma[i], z.kid_masks[i], child.masks)
            z.kid_masks[i] = child.masks
        else:
            z.kid_sigma[i] = self.sigma_delta(z.kid_sigma[i], z.kid_masks[i], child.masks)
            z.kid_masks[i], z.kid_feat[i] = child.masks, child.vec
        row = self.dissim(z.kid_feat[i], z.kid_feat)
        row[i] = 0.0
        z.apart[i], z.apart[:, i] = row, row
        self.log.distances += len(row) - 1

    def _node(self, masks: np.ndarray, weight: float, cells: list[int] | None = None, vec: np.ndarray | None = None) -> Node:
        node = Node(masks.copy(), weight, cells, None if vec is None else vec.copy())
        node.ident, self._ids = self._ids, self._ids + 1
        self.n_nodes += 1
        return node

    def _above(self, members: list[Node]) -> Node:
        """A new node over the given ones."""
        vec = None
        if self._vectors:
            vec = members[0].vec
            for m in members[1:]:
                vec = np.maximum(vec, m.vec) if self._graded else vec + m.vec
        node = self._node(np.bitwise_or.reduce([m.masks for m in members]), sum(m.weight for m in members), vec=vec)
        node.children, node.size = list(members), sum(m.size for m in members)
        if self.o.precision < 1 and self.sigma(node.masks) >= self.o.precision:  # precise enough: a leaf
            stack = list(members)
            while stack:
                m = stack.pop()
                self.n_nodes -= 1
                node.cells += m.cells
                stack += m.children
            node.children = []
        elif len(members) <= self.o.max_children:
            self._refresh(node)
        return node

    def _leaf(self, cells: list[int]) -> Node:
        """A new leaf of known cells."""
        masks, weights = [self.masks_of[x] for x in cells], [self.weight_of[x] for x in cells]
        vec = None
        if self._vectors:
            vecs = [self.vector(m, w) for m, w in zip(masks, weights, strict=True)]
            vec = np.max(vecs, axis=0) if self._graded else np.sum(vecs, axis=0)
        return self._node(np.bitwise_or.reduce(masks), sum(weights), cells, vec)

    def _absorb(self, z: Node, masks: np.ndarray, weight: float, vec: np.ndarray | None, fresh: bool) -> None:
        z.masks = z.masks | masks
        z.weight += weight
        z.size += fresh
        if vec is not None:
            z.vec = np.maximum(z.vec, vec) if self._graded else z.vec + vec

    def insert(self, cell: int, masks: np.ndarray, weight: float, grades=None, at: int | None = None) -> None:
        """Take a cell in; ``at`` is its place among the rows, by which operators are counted."""
        masks = np.asarray(masks, dtype=np.int64)
        weight = weight if self.o.weighted else 1.0
        ops = self.log.operators[(self.n if at is None else int(at)) // self.o.batch]
        self.n += 1
        vec, fresh = self.vector(masks, weight, grades), cell not in self.masks_of
        ops["cell"] += fresh
        self.masks_of[cell] = masks
        self.weight_of[cell] = self.weight_of.get(cell, 0.0) + weight
        if self.root is None:
            self.root = self._node(masks, weight, [cell], vec)
        elif not fresh and self.o.overlap_rule != "disjoint":  # several children may cover it
            above = None
            for z in self._path_to(cell, masks):
                self._absorb(z, masks, weight, vec, False)
                if above is not None:
                    self._changed(above, next(i for i, c in enumerate(above.children) if c is z))
                above = z
        else:
            self._descend(self.root, cell, masks, weight, vec, fresh, ops)

    def _descend(self, z: Node, cell: int, masks: np.ndarray, weight: float, vec, fresh: bool, ops: Counter) -> None:
        above, at = None, self._places(masks)
        while True:
            self.log.visits += 1
            if self.o.trace:
                self.log.accesses.append(z.ident)
            if not z.children:
                covered = not (masks & ~z.masks).any()
                if covered or self.sigma(z.masks | masks) >= self.o.precision:
                    if fresh:
                        z.cells.append(cell)
                    self._absorb(z, masks, weight, vec, fresh)
                else:
                    old = self._node(z.masks, z.weight, z.cells, z.vec)
                    z.cells = []
                    self._absorb(z, masks, weight, vec, fresh)
                    z.children = [old, self._node(masks, weight, [cell], vec)]
                    self._refresh(z)
                    ops["grow"] += 1
                self._tell(above, z)
                return
            self._absorb(z, masks, weight, vec, fresh)
            self._tell(above, z)
            restructured = 0
            while True:
                if at is not None:
                    inside = np.logical_and.reduce(masks & z.kid_masks, axis=1).nonzero()[0]
                else:
                    inside = np.nonzero(((masks & ~z.kid_masks) == 0).all(axis=1))[0]
                if self.o.shortcut and len(inside) == 1:
                    self.log.shortcuts += 1
                    pick = int(inside[0])
                    break
                again = restructured < self.o.max_restructure
                what, pick = self._choose_by_tables(z, masks, at, again) if at is not None else self._choose(z, masks, vec, weight, again)
                ops[what] += 1
                if what == NEW:
                    z.children.append(self._node(masks, weight, [cell], vec))
                    if len(z.children) > self.o.max_children:
                        self._regroup(z, ops)
                    else:
                        self._grow_arrays(z, at)
                    return
                if what == SPLIT:
                    gone = z.children.pop(pick)
                    z.children += gone.children
                    self.n_nodes -= 1
                    self._refresh(z, True)
                    restructured += 1
                    continue
                if what == MERGE:
                    pick = self._merge(z, *pick)
                break
            above, z = (z, pick), z.children[pick]

    def _tell(self, above, z: Node) -> None:
        if above is not None:
            parent, i = above
            self._changed(parent, i)

    def _places(self, masks: np.ndarray) -> np.ndarray | None:
        """The labels of a cell as rows of the tables; None where they do not apply."""
        if not self._by_tables or np.bitwise_count(masks).tolist() != self._one_each:  # a label per attribute
            return None
        return self._first + np.bitwise_count(masks - 1)

    def _grow_arrays(self, z: Node, at: np.ndarray | None = None) -> None:
        child, k, t = z.children[-1], len(z.kid_masks), z.tables
        if at is not None:
            row = 1.0 - t.scored[0][:k] / len(at)
            self._new_in_tables(t, k, at, row)
            sigma = self._one
        else:
            row, sigma, z.tables = self.dissim(self._feat(child), z.kid_feat), self.sigma(child.masks), None
        apart = np.zeros((k + 1, k + 1))
        apart[:k, :k], apart[k, :k], apart[:k, k] = z.apart, row, row
        z.apart = apart
        z.kid_masks = np.concatenate([z.kid_masks, child.masks[None]])
        z.kid_feat = z.kid_masks if self.o.dissim in SETS else np.concatenate([z.kid_feat, child.vec[None]])
        z.kid_sigma = np.concatenate([z.kid_sigma, [sigma]])
        z.kid_weight = np.concatenate([z.kid_weight, [child.weight]])
        self.log.distances += k

    def _merge(self, z: Node, i: int, j: int) -> int:
        both = self._above([z.children[i], z.children[j]])
        z.children = [c for k, c in enumerate(z.children) if k not in (i, j)] + [both]
        self._refresh(z)
        return len(z.children) - 1

    # width: a node with too many children is cut along one attribute

    def _regroup(self, z: Node, ops: Counter) -> None:
        """Group the children of a node that has too many, by disjoint label sets of one attribute.

        The attribute is the one whose groups are the best partition, where groups of even size count
        more.  Where children tie all labels of every attribute together, those that cross the
        cheapest cut give way to their own children (or a leaf to two).  So siblings stay without a
        common combination, and the width is bounded whatever the data.
        """
        self.log.regroups += 1
        ops["regroup"] += 1
        groups = self._clean_groups(z.children) or self._cut_groups(z.children)
        z.children = [self._as_one(g, ops) for g in groups]
        self._refresh(z)

    def _clean_groups(self, kids: list[Node]) -> list[list[Node]] | None:
        most, sizes = max(2, self.o.max_children // 2), [float(c.size) for c in kids]
        masks, found = np.array([c.masks for c in kids]), []
        for column in masks.T.tolist():
            parts: list[tuple[int, list[int], float]] = []
            seen, same = 0, defaultdict(list)
            for i, mask in enumerate(column):
                same[mask].append(i)
            for mask, members in same.items():
                load = sum([sizes[i] for i in members])
                if mask & seen:
                    apart = []
                    for p in parts:
                        if p[0] & mask:
                            mask, members, load = mask | p[0], p[1] + members, load + p[2]
                        else:
                            apart.append(p)
                    parts = apart
                seen |= mask
                parts.append((mask, members, load))
            if len(parts) < 2:
                continue
            parts.sort(key=lambda p: (-p[2], p[0]))
            groups, loads = [p[1] for p in parts[:most]], [p[2] for p in parts[:most]]
            for _, members, load in parts[most:]:
                at = loads.index(min(loads))
                groups[at] = groups[at] + members
                loads[at] += load
            found.append((groups, loads))
        best: tuple[float, list[list[Node]] | None] = (-1.0, None)
        for (groups, _), quality in zip(found, self._qualities(kids, masks, found), strict=True):
            score = round(quality * (1.0 - sum((len(g) / len(kids)) ** 2 for g in groups)), 10)
            if score > best[0]:
                best = (score, [[kids[i] for i in sorted(g)] for g in groups])
        return best[1]

    def _qualities(self, kids: list[Node], masks: np.ndarray, found: list[tuple[list[list[int]], list[float]]]) -> list[float]:
        """Quality of every grouping of the children, all pairs of all groupings measured at once."""
        if not found:
            return []
        members = [g for groups, _ in found for g in groups]
        boxes = np.bitwise_or.reduceat(masks[[i for g in members for i in g]], [0, *accumulate(map(len, members[:-1]))], axis=0)
        ends = list(accumulate(len(groups) for groups, _ in found))
        starts = [0, *ends[:-1]]
        if self.o.dissim in VECTORS:
            feats = np.stack([(np.max if self._graded else np.sum)([kids[i].vec for i in g], axis=0) for g in members])
            return [self.partition(boxes[a:b], feats[a:b], np.array(loads))[2] for a, b, (_, loads) in zip(starts, ends, found, strict=True)]
        sigmas = self.sigma(boxes)
        left, right = (np.concatenate([all_pairs(b - a)[side] + a for a, b in zip(starts, ends, strict=True)]) for side in (0, 1))
        counts = [(b - a) * (b - a - 1) // 2 for a, b in zip(starts, ends, strict=True)]
        self.log.distances_naive += sum(counts)
        sums = np.add.reduceat(self.dissim(boxes[left], boxes[right]), [0, *accumulate(counts[:-1])]).tolist()
        typical = [self.typical(sigmas[a:b], np.array(loads)) for a, b, (_, loads) in zip(starts, ends, found, strict=True)]
        return [float(self.combine(t, x / n, b - a)) for t, x, n, a, b in zip(typical, sums, counts, starts, ends, strict=True)]

    def _cut_groups(self, kids: list[Node]) -> list[list[Node]]:
        masks, sizes = np.stack([c.masks for c in kids]), np.array([c.size for c in kids], dtype=np.float64)
        best = None
        for a in range(masks.shape[1]):
            every = int(np.bitwise_or.reduce(masks[:, a]))
            bits = [1 << i for i in range(every.bit_length()) if every >> i & 1]
            low = list(accumulate(bits, int.__or__))[:-1]
            for side in dict.fromkeys(low + bits if len(bits) > 2 else low):
                left, right = (masks[:, a] & side) != 0, (masks[:, a] & ~side) != 0
                lost = sizes[left & right].sum()
                uneven = abs(sizes[left & ~right].sum() - sizes[right & ~left].sum())
                key = (lost, uneven, a, side)
                if best is None or key < best:
                    best = key
        _, _, a, side = best
        sides: tuple[list[Node], list[Node]] = ([], [])
        todo = list(kids)
        while todo:
            c = todo.pop()
            inside, outside = int(c.masks[a]) & side, int(c.masks[a]) & ~side
            if not (inside and outside):
                sides[0 if inside else 1].append(c)
                continue
            self.n_nodes -= 1
            self.log.dissolved += 1
            todo += c.children
            if not c.children:  # a leaf that holds several cells
                for hit in (True, False):
                    own = [x for x in c.cells if bool(int(self.masks_of[x][a]) & side) == hit]
                    part = self._leaf(own)
                    sides[0 if hit else 1].append(part)
        return [sorted(s, key=lambda c: c.ident) for s in sides]

    def _as_one(self, members: list[Node], ops: Counter) -> Node:
        """One node for a group: light members are inserted into a heavy one, else a node is put over all."""
        if len(members) == 1:
            return members[0]
        heavy = max(members, key=lambda c: (c.size, -c.ident))
        light = sum(c.size for c in members) - heavy.size
        if heavy.children and 2 * light <= heavy.size and not self._graded:
            for m in members:
                if m is not heavy:
                    self._pour(m, heavy, ops)
            return heavy
        node = self._above(members)
        if len(node.children) > self.o.max_children:
            self._regroup(node, ops)
        return node

    def _pour(self, m: Node, into: Node, ops: Counter) -> None:
        """Insert the cells below ``m`` below ``into``."""
        stack = [m]
        while stack:
            c = stack.pop()
            self.n_nodes -= 1
            stack += reversed(c.children)
            for x in c.cells:
                w = self.weight_of[x]
                self._descend(into, x, self.masks_of[x], w, self.vector(self.masks_of[x], w), True, ops)

    def _clashes(self, kids: np.ndarray, box: np.ndarray, but: tuple[int, ...]) -> bool:
        if self.o.overlap_rule == "off":
            return False
        if self.o.overlap_rule == "disjoint":
            meets = ((kids & box) != 0).all(1)
            meets[list(but)] = False
            return bool(meets.any())
        rest = np.delete(kids, but, axis=0)
        if self.o.overlap_rule == "subsume":
            return bool((((rest & ~box) == 0).all(1) | ((box & ~rest) == 0).all(1)).any())
        raise ValueError(self.o.overlap_rule)

    def _admissible(self, z: Node, hosted: np.ndarray) -> np.ndarray:
        """Which children may take the candidate in without meeting a sibling."""
        m, k = z.kid_masks, len(z.children)
        if self.o.overlap_rule == "disjoint":
            meets = ((hosted[:, None, :] & m[None, :, :]) != 0).all(-1)
        elif self.o.overlap_rule == "subsume":
            meets = ((m[None] & ~hosted[:, None]) == 0).all(-1) | ((hosted[:, None] & ~m[None]) == 0).all(-1)
        else:
            return np.ones(k, bool)
        np.fill_diagonal(meets, False)
        return ~meets.any(1)

    # hypotheses

    def _choose(self, z: Node, c: np.ndarray, vec, weight: float, restructure: bool):
        m, s, d, k = z.kid_masks, z.kid_sigma, z.apart, len(z.children)
        hosted = m | c
        if self.o.quality == "category_utility":
            return self._choose_utility(z, c, vec, weight, self._admissible(z, hosted), restructure)
        feat, own = z.kid_feat, c if self.o.dissim in SETS else vec
        pairs = k * (k - 1) / 2
        host_sigma = self.sigma(hosted)
        host_feat = hosted if self.o.dissim in SETS else self.joined(feat, own)
        if self.o.dissim == "jaccard" and self.o.overlap_rule == "disjoint":  # labels in common are counted once for both
            both = np.bitwise_count(hosted[:, None, :] & m)
            host_d = self._jaccard(both, np.bitwise_count(hosted[:, None, :] | m))
            meets = np.logical_and.reduce(both, axis=-1)
            meets.flat[:: k + 1] = False
            allowed = ~np.logical_or.reduce(meets, axis=1)
        else:
            host_d, allowed = self.dissim(host_feat[:, None, :], feat[None, :, :]), self._admissible(z, hosted)
        host_d.flat[:: k + 1] = 0.0
        plain, add = self.o.typicality == "plain", np.add.reduce
        w, ws = (None, s) if plain else (z.kid_weight, z.kid_weight * s)
        total, mass, d_total = add(ws), k if plain else w.sum(), add(d, axis=None) / 2
        self.log.evaluations[HOST] += k
        self.log.distances += k * (k - 1)
        t = (total - s + host_sigma) / k if plain else (total - ws + (w + weight) * host_sigma) / (mass + weight)
        if self.o.naive:
            cs = np.array([self.contrast(np.concatenate([feat[:i], host_feat[i : i + 1], feat[i + 1 :]])) for i in range(k)])
        else:
            cs = (d_total - add(d, axis=1) + add(host_d, axis=1)) / pairs
        host_q = np.round(np.asarray(self.combine(t, cs, k), dtype=np.float64), 10)  # so that ties are ties
        ranked = np.argsort(-host_q, kind="stable").tolist()
        fit = next((i for i in ranked if allowed[i]), None)
        options: list[tuple[float, int, str, object]] = []
        if fit is not None and HOST in self.o.operators:
            options.append((host_q[fit], 0, HOST, fit))
        new_d = self.dissim(own, feat)
        self.log.evaluations[NEW] += 1
        self.log.distances += k
        one = 1.0 if plain else weight
        t_new = (total + one * float(self.sigma(c))) / (mass + one)
        c_new = (d_total + add(new_d)) / (pairs + k)
        options.append((round(float(self.combine(t_new, c_new, k + 1)), 10), 1, NEW, None))
        if restructure and MERGE in self.o.operators and k > 2:
            i, j = sorted(ranked[:2])
            box = m[i] | m[j] | c
            self.log.evaluations[MERGE] += 1
            if not self._clashes(m, box, (i, j)):
                rest = [x for x in range(k) if x not in (i, j)]
                far = self.dissim(box if self.o.dissim in SETS else self.joined(self.joined(feat[i], feat[j]), own), feat[rest])
                self.log.distances += len(rest)
                w_m = 1.0 if plain else w[i] + w[j] + weight
                t_m = (add(ws[rest]) + w_m * float(self.sigma(box))) / ((k - 2 if plain else w[rest].sum()) + w_m)
                pairs_m = (k - 1) * (k - 2) / 2
                c_m = (add(d[rest][:, rest], axis=None) / 2 + add(far)) / pairs_m
                options.append((round(float(self.combine(t_m, c_m, k - 1)), 10), 2, MERGE, (i, j)))
        best = ranked[0]
        if restructure and SPLIT in self.o.operators and self._can_split(z, best):
            inner = z.children[best]
            self.log.evaluations[SPLIT] += 1
            kids = np.concatenate([m[:best], m[best + 1 :], inner.kid_masks])
            feats = kids if self.o.dissim in SETS else np.concatenate([without(feat, best), inner.kid_feat])
            weights = np.concatenate([without(z.kid_weight, best), inner.kid_weight])
            near = k - 1 + int(np.argmin(self.dissim(own, inner.kid_feat)))
            kids[near] |= c
            if feats is not kids:
                feats[near] = self.joined(feats[near], own)
            weights[near] += weight
            options.append((round(self.partition(kids, feats, weights)[2], 10), 3, SPLIT, best))
        top = max(o[0] for o in options)
        q, _, what, pick = min((o for o in options if o[0] >= top - 1e-12), key=lambda o: o[1])
        return what, pick

    def _choose_by_tables(self, z: Node, c: np.ndarray, at: np.ndarray, restructure: bool):
        """``_choose`` for a cell of a label per attribute, Jaccard on disjoint siblings, by the node's tables.

        ``at``: the cell's labels as rows of the tables.  The same hypotheses are scored and counted; a host
        is tried for admission only if it is no worse than a new child.
        """
        m, k, n, add, log, t = z.kid_masks, len(z.children), len(c), np.add.reduce, self.log, z.tables
        if t is None:
            common, either, _ = self._common(z)
            t = self._tables(z, common, either, common / either)
        pairs, s, far = k * (k - 1) / 2, t.sigma, t.far
        has = t.has.take(at, axis=0)
        gain = np.matmul(t.more, has[:, :, None])[:, :, 0]
        gain += t.base
        gain -= has * gain
        like = (t.like + add(gain, axis=0)).tolist()
        terms = t.terms * has
        kept, alike = add(terms[:2], axis=1)
        t.scored = alike, terms[2]
        least = add(t.terms[0], axis=0) - kept
        total, d_total = sum(s), sum(far) / 2
        log.evaluations[HOST] += k
        log.evaluations[NEW] += 1
        log.distances += k * k
        combine = self.combine
        if self.o.aggregate == "mean" and not self.o.width_penalty:  # so that ties are ties, here and below
            a, b, c_most = self.o.alpha / k, (1 - self.o.alpha) / pairs, d_total + k - 1
            host_q = [round(a * (total - x) + b * (c_most - y - w / n), 10) for x, y, w in zip(least.tolist(), far, like, strict=False)]
        else:
            host_q = [round(float(combine((total - x) / k, (d_total + k - 1 - y - w / n) / pairs, k)), 10) for x, y, w in zip(least.tolist(), far, like, strict=False)]
        ranked = sorted(range(k), key=host_q.__getitem__, reverse=True)  # stable: the first of equals is first
        new_q = round(float(combine((total + self._one) / (k + 1), (d_total + k - float(add(alike)) / n) / (pairs + k), k + 1)), 10)
        options: list[tuple[float, int, str, object]] = [(new_q, 1, NEW, None)]
        if HOST in self.o.operators:
            for i in ranked:
                if host_q[i] < new_q - 1e-12:
                    break
                if not self._clashes(m, m[i] | c, (i,)):
                    options.append((host_q[i], 0, HOST, i))
                    break
        if restructure and MERGE in self.o.operators and k > 2:
            i, j = sorted(ranked[:2])
            box = m[i] | m[j] | c
            log.evaluations[MERGE] += 1
            common = np.bitwise_count(m & box)
            clash = np.logical_and.reduce(common, axis=1).tolist()
            if sum(clash) == 2:  # the two themselves
                log.distances += k - 2
                near = add(common / np.bitwise_count(m | box), axis=1).tolist()
                t_m = (total - s[i] - s[j] + float(self.sigma(box))) / (k - 1)
                c_m = (d_total - far[i] - far[j] + float(z.apart[i, j]) + k - 2 - (sum(near) - near[i] - near[j]) / n) / ((k - 1) * (k - 2) / 2)
                options.append((round(float(combine(t_m, c_m, k - 1)), 10), 2, MERGE, (i, j)))
        best = ranked[0]
        if restructure and SPLIT in self.o.operators and self._can_split(z, best):
            inner = z.children[best]
            log.evaluations[SPLIT] += 1
            q = self._split_quality(m, inner, c, best, total - s[best], d_total - far[best])
            options.append((round(float(q), 10), 3, SPLIT, best))
        top = max(o[0] for o in options)
        _, _, what, pick = min((o for o in options if o[0] >= top - 1e-12), key=lambda o: o[1])
        return what, pick

    def _split_quality(self, m: np.ndarray, inner: Node, c: np.ndarray, best: int, total: float, d_total: float) -> float:
        """Quality of a node's children with those of its child ``best`` in its place, the nearest of them taking the cell in.

        ``total`` and ``d_total`` are the sums of intra-similarities and distances of the others; those among the
        inner children are kept as well, so only pairs of the two sides and of the nearest one are measured.
        """
        w, add = inner.kid_masks, np.add.reduce
        common = np.bitwise_count(w & c)
        near = int((1.0 - add(common / np.bitwise_count(w | c), axis=1) / len(c)).argmin())
        host, rest = w[near] | c, without(w, near)
        others = np.concatenate([m[:best], m[best + 1 :], rest])
        k, size = len(others) + 1, len(m) - 1
        like = float(add(np.bitwise_count(others & host) / np.bitwise_count(others | host), axis=None))
        if size and len(rest):
            left, right = others[:size].T[:, :, None], rest.T[:, None, :]
            like += float(add(np.bitwise_count(left & right) / np.bitwise_count(left | right), axis=None))
        within = inner.apart
        measured = len(others) + size * len(rest)
        c_sum = d_total + float(add(within, axis=None)) / 2 - float(add(within[near])) + measured - like / len(c)
        t_sum = total + float(add(inner.kid_sigma)) - float(inner.kid_sigma[near]) + float(self.sigma(host))
        pairs = k * (k - 1) // 2
        self.log.distances_naive += pairs
        return self.combine(t_sum / k, c_sum / pairs if pairs else 0.0, k)

    def _can_split(self, z: Node, i: int) -> bool:
        inner = z.children[i]
        return bool(inner.children) and len(z.children) - 1 + len(inner.children) <= self.o.max_children

    def _choose_utility(self, z: Node, c: np.ndarray, vec, weight: float, allowed: np.ndarray, restructure: bool):
        """The operator whose partition has the best category utility, divided by the number of children."""
        k, weight = len(z.children), max(weight, 1e-12)
        w, laws = z.kid_weight, np.stack([x.vec for x in z.children])
        every, mass = laws.sum(0) + vec, float(w.sum()) + weight
        base = float(((every / mass) ** 2).sum())
        held = (laws**2).sum(1) / np.maximum(w, 1e-300)
        term = lambda law, n: float((law**2).sum()) / max(n, 1e-300)
        value = lambda terms, n: round((terms / mass - base) / n, 10)
        total = float(held.sum())
        host = [value(total - held[i] + term(laws[i] + vec, w[i] + weight), k) for i in range(k)]
        self.log.evaluations[HOST] += k
        ranked = sorted(range(k), key=lambda i: (-host[i], i))
        fit = [i for i in ranked if allowed[i]]
        options: list[tuple[float, int, str, object]] = [(host[fit[0]], 0, HOST, fit[0])] if fit and HOST in self.o.operators else []
        self.log.evaluations[NEW] += 1
        options.append((value(total + term(vec, weight), k + 1), 1, NEW, None))
        if restructure and MERGE in self.o.operators and k > 2:
            i, j = sorted(ranked[:2])
            self.log.evaluations[MERGE] += 1
            if not self._clashes(z.kid_masks, z.kid_masks[i] | z.kid_masks[j] | c, (i, j)):
                options.append((value(total - held[i] - held[j] + term(laws[i] + laws[j] + vec, w[i] + w[j] + weight), k - 1), 2, MERGE, (i, j)))
        best = ranked[0]
        if restructure and SPLIT in self.o.operators and self._can_split(z, best):
            inner = z.children[best].children
            self.log.evaluations[SPLIT] += 1
            own = [term(x.vec, x.weight) for x in inner]
            gain = max(term(x.vec + vec, x.weight + weight) - o for x, o in zip(inner, own, strict=True))
            options.append((value(total - held[best] + sum(own) + gain, k - 1 + len(inner)), 3, SPLIT, best))
        top = max(o[0] for o in options)
        _, _, what, pick = min((o for o in options if o[0] >= top - 1e-12), key=lambda o: o[1])
        return what, pick

    # removal

    def remove(self, cell: int, masks: np.ndarray, weight: float, whole: bool) -> None:
        """Take weight of a known cell out; ``whole`` removes the cell, and its leaf if that was the last."""
        masks = np.asarray(masks, dtype=np.int64)
        path, vec = self._path_to(cell, masks), None if self._graded else self.vector(masks, weight)
        for z in path:
            z.weight -= weight
            z.size -= whole
            if vec is not None:
                z.vec = z.vec - vec
        leaf = path[-1]
        if whole:
            leaf.cells.remove(cell)
            self.masks_of.pop(cell, None)
            self.weight_of.pop(cell, None)
        else:
            self.weight_of[cell] = self.weight_of.get(cell, 0.0) - weight
        if not whole or leaf.cells:  # a leaf of lower precision keeps its intent
            for z in path[:-1]:
                z.kid_weight = np.array([c.weight for c in z.children])
                if vec is not None and self.o.dissim not in SETS:
                    self._refresh(z)
            return
        for depth in range(len(path) - 1, 0, -1):
            node, parent = path[depth], path[depth - 1]
            if not node.children and not node.cells:
                parent.children.remove(node)
                self.n_nodes -= 1
            if len(parent.children) == 1:
                only = parent.children[0]
                parent.children, parent.cells, parent.masks, parent.vec = only.children, only.cells, only.masks, only.vec
                self.n_nodes -= 1
            if parent.children:
                parent.masks = np.bitwise_or.reduce([c.masks for c in parent.children])
                self._refresh(parent)
        if not self.root.children and not self.root.cells:
            self.root, self.n_nodes = None, 0

    def _path_to(self, cell: int, masks: np.ndarray) -> list[Node]:
        stack = [[self.root]]
        while stack:
            path = stack.pop()
            z = path[-1]
            if not z.children:
                if cell in z.cells:
                    return path
                continue
            for c in z.children:
                if not (masks & ~c.masks).any():
                    stack.append([*path, c])
        raise KeyError(cell)

    # results

    def rows(self) -> tuple[list[dict], list[tuple[int, int]]]:
        """Nodes in preorder, and (cell, leaf) pairs."""
        if self.root is None:
            return [], []
        nodes, where, stack = [], [], [(self.root, None, [])]
        own: dict[int, float] = {}
        while stack:
            z, parent, path = stack.pop()
            ident = len(nodes)
            here = [*path, ident]
            t = c = q = None
            sig = float(self.sigma(z.masks))
            score = None
            if z.children:
                t = self.typical(z.kid_sigma, z.kid_weight)
                k = len(z.children)
                c = float(z.apart.sum() / (k * (k - 1)))
                q = float(self.combine(t, c, k))
                score = z.weight * (t - sig)
            own[ident] = score
            nodes.append({"node_id": ident, "parent_id": parent, "depth": len(path), "path": here, "lo": ident, "hi": ident, "is_leaf": not z.children, "n_children": len(z.children), "weight": float(z.weight), "n_cells": len(z.cells), "intent": z.masks.tolist(), "sigma": sig, "contrast": c, "typicality": t, "quality": q, "collapse_score": score})
            where += [(cell, ident) for cell in z.cells]
            stack += [(k, ident, here) for k in reversed(z.children)]
        for row in reversed(nodes):  # children come after parents
            if row["parent_id"] is not None:
                up = nodes[row["parent_id"]]
                up["hi"] = max(up["hi"], row["hi"])
                up["n_cells"] += row["n_cells"]
                if row["collapse_score"] is not None:
                    up["collapse_score"] = max(up["collapse_score"], row["collapse_score"])
        return nodes, where

    def shape(self) -> dict:
        leaves, widest, nodes, stack = [], 0, 0, [(self.root, 0)] if self.root else []
        while stack:
            z, depth = stack.pop()
            nodes += 1
            widest = max(widest, len(z.children))
            if not z.children:
                leaves.append(depth)
            stack += [(c, depth + 1) for c in z.children]
        return {"nodes": nodes, "leaves": len(leaves), "max_depth": max(leaves, default=0), "mean_depth": float(np.mean(leaves)) if leaves else 0.0, "widest": widest}


def agglomerate(masks: np.ndarray, sizes: list[int], k: int) -> list[list[int]]:
    """Baseline: join the closest two groups until k are left (small inputs only)."""
    tree = Tree(sizes)
    groups, boxes = [[i] for i in range(len(masks))], [m.copy() for m in masks]
    while len(groups) > max(k, 1):
        m = np.stack(boxes)
        d = tree.dissim(m[:, None], m[None])
        np.fill_diagonal(d, np.inf)
        i, j = sorted(divmod(int(d.argmin()), len(groups)))
        groups[i] += groups.pop(j)
        boxes[i] = boxes[i] | boxes.pop(j)
    return groups


def divide(masks: np.ndarray, sizes: list[int], k: int) -> list[list[int]]:
    """Baseline: cut the widest group in two around its most distant pair until there are k."""
    tree = Tree(sizes)
    groups = [list(range(len(masks)))]
    while len(groups) < k:
        spread = [float(tree.sigma(np.bitwise_or.reduce(masks[g]))) if len(g) > 1 else 2.0 for g in groups]
        at = int(np.argmin(spread))
        if spread[at] > 1.5:
            break
        g = groups.pop(at)
        d = tree.dissim(masks[g][:, None], masks[g][None])
        i, j = divmod(int(d.argmax()), len(g))
        left = [x for x, a, b in zip(g, d[i], d[j], strict=True) if a <= b]
        right = [x for x in g if x not in set(left)]
        groups += [left, right or [left.pop()]]
    return groups
