"""Cuts of the space of label combinations into disjoint boxes, one attribute at a time.

Every cut sends the label sets of one attribute to different children, so a cell's way is a function
of the cell alone, boxes never meet, and any cell, known or new, belongs to exactly one branch.
"""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from lingsum.operators.kernel import Options, Tree


class Cuts:
    """nodes: parent, attr, groups (a label mask per child) and kids (a number per child); tips have no kids."""

    def __init__(self, nodes: list[dict], sizes: list[int]):
        self.nodes, self.sizes = [dict(n) for n in nodes], list(sizes)

    def tips(self) -> list[int]:
        return [i for i, n in enumerate(self.nodes) if not n["kids"]]

    def child(self, node: int, position: int) -> int:
        """Where a label goes; labels in no group are dealt out by their position."""
        n = self.nodes[node]
        for group, kid in zip(n["groups"], n["kids"], strict=True):
            if group >> position & 1:
                return kid
        return n["kids"][position % len(n["kids"])]

    def follow(self, masks) -> int:
        node = 0
        while self.nodes[node]["kids"]:
            node = self.child(node, int(masks[self.nodes[node]["attr"]]).bit_length() - 1)
        return node

    def reached(self, masks: list[int]) -> list[int]:
        """The tips that can hold a cell of the given label sets."""
        out, todo = [], [0]
        while todo:
            node = todo.pop()
            n = self.nodes[node]
            if not n["kids"]:
                out.append(node)
                continue
            positions = [p for p in range(masks[n["attr"]].bit_length()) if masks[n["attr"]] >> p & 1]
            todo += sorted({self.child(node, p) for p in positions})
        return sorted(out)

    def route(self, masks: Column) -> Column:
        """The tip of a cell, by table lookups inside one expression."""
        width = max(self.sizes) + 2
        table = [self.child(i, p) if n["kids"] else i for i, n in enumerate(self.nodes) for p in range(width)]
        deep = [0] * len(self.nodes)
        for i, n in enumerate(self.nodes):
            for k in n["kids"]:
                deep[k] = deep[i] + 1
        numbers = lambda xs: F.array(*[F.lit(int(x)) for x in xs])
        to, attr = numbers(table), numbers([n["attr"] if n["kids"] else 0 for n in self.nodes])
        at = lambda node: F.bit_count(F.get(masks, F.get(attr, node)) - 1)
        steps = numbers(range(max(deep, default=0)))
        return F.aggregate(steps, F.lit(0), lambda node, _: F.get(to, node * width + at(node))).cast("long")

    def graft(self, tip: int, more: list[dict]) -> bool:
        """Put further cuts in place of a tip; their node 0 is the tip."""
        if len(more) < 2:
            return False
        shift = len(self.nodes) - 1
        to = lambda i: tip if i == 0 else i + shift
        for i, n in enumerate(more):
            moved = {"parent": self.nodes[tip]["parent"] if i == 0 else to(n["parent"]), "attr": n["attr"], "groups": list(n["groups"]), "kids": [to(k) for k in n["kids"]]}
            if i == 0:
                self.nodes[tip] = moved
            else:
                self.nodes.append(moved)
        return True

    def upper_nodes(self, roots: list[dict], tree: Tree) -> tuple[list[dict], dict[int, list[int]]]:
        """Rows of the nodes above the branches' roots, and the path above each branch.

        Cuts with a single branch that holds cells are left out, so every node has children.
        """
        held = {r["branch"]: r for r in roots}
        rows: list[dict] = []
        paths: dict[int, list[int]] = {}

        filled: set[int] = set()
        for i in held:
            while i is not None and i not in filled:
                filled.add(i)
                i = self.nodes[i]["parent"]

        def make(i: int, path: list[int]) -> dict:
            if not self.nodes[i]["kids"]:
                paths[i] = path
                return held[i]
            kids = [k for k in self.nodes[i]["kids"] if k in filled]
            if len(kids) == 1:
                return make(kids[0], path)
            own = {"branch": 0, "node_id": i, "parent_id": path[-1] if path else None, "depth": len(path), "path": [*path, i], "lo": i, "hi": i, "is_leaf": False, "n_children": len(kids)}
            rows.append(own)
            got = [make(k, own["path"]) for k in kids]
            masks = np.array([g["intent"] for g in got], dtype=np.int64)
            weights = np.array([g["weight"] for g in got])
            feats = masks
            if got[0].get("vec") is not None:
                vecs = np.array([g["vec"] for g in got])
                own["vec"] = (vecs.max(0) if tree.o.dissim == "graded" else vecs.sum(0)).tolist()
                feats = vecs if tree.o.dissim in ("graded", "support") else masks
            own["intent"] = np.bitwise_or.reduce(masks).tolist()
            own["weight"], own["n_cells"] = float(weights.sum()), int(sum(g["n_cells"] for g in got))
            own["sigma"] = float(tree.sigma(np.array(own["intent"], dtype=np.int64)))
            own["typicality"], own["contrast"], own["quality"] = tree.partition(masks, feats, weights)
            scores = [own["weight"] * (own["typicality"] - own["sigma"]), *(g["collapse_score"] for g in got if g["collapse_score"] is not None)]
            own["collapse_score"] = float(max(scores))
            return own

        if held:
            make(0, [])
        return rows, paths

    def to_json(self) -> str:
        return json.dumps({"nodes": self.nodes, "sizes": self.sizes})

    @staticmethod
    def from_json(text: str) -> Cuts | None:
        found = json.loads(text)
        return Cuts(found["nodes"], found["sizes"]) if found else None


def plan_cuts(masks: np.ndarray, sizes: list[int], options: Options, branches: int) -> Cuts:
    """Cut the box of most cells, along the attribute of best partition quality, until there are enough boxes."""
    tree, most = Tree(sizes, Options(aggregate=options.aggregate, alpha=options.alpha)), max(2, options.max_children)
    nodes: list[dict] = [{"parent": None, "attr": 0, "groups": [], "kids": []}]
    rows = {0: np.arange(len(masks))}
    while rows and len(nodes) - sum(bool(n["kids"]) for n in nodes) < branches:
        i = max(rows, key=lambda k: (len(rows[k]), -k))
        own = rows.pop(i)
        best = (0.0, None)
        for a in range(masks.shape[1] if len(own) else 0):
            labels, back, counts = np.unique(masks[own, a], return_inverse=True, return_counts=True)
            if len(labels) < 2:
                continue
            groups, loads = [0] * min(len(labels), most), [0] * min(len(labels), most)
            for j in np.lexsort((labels, -counts)).tolist():
                at = int(np.argmin(loads))
                groups[at] |= int(labels[j])
                loads[at] += int(counts[j])
            parts = [own[(masks[own, a] & g) != 0] for g in groups]
            share = np.array([len(p) for p in parts]) / len(own)
            score = round(tree.partition(np.stack([np.bitwise_or.reduce(masks[p]) for p in parts]))[2] * (1.0 - (share**2).sum()), 10)
            if score > best[0]:
                best = (score, (a, groups, parts))
        if best[1] is None:
            continue
        a, groups, parts = best[1]
        kids = list(range(len(nodes), len(nodes) + len(groups)))
        nodes[i] |= {"attr": a, "groups": groups, "kids": kids}
        for k, p in zip(kids, parts, strict=True):
            nodes.append({"parent": i, "attr": 0, "groups": [], "kids": []})
            rows[k] = p
    return Cuts(nodes, sizes)
