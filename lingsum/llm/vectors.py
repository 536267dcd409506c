"""Blocked searches of a query set against all vectors: exact inner products and nearest neighbours.

Queries and base rows are dealt over a grid of cells (base group x query group).  A cell first
receives its queries, which are few and stay in memory, and then streams its base rows in Arrow
batches through matrix products, so memory depends on the query group only.  Each cell gives one
short list per query; lists are merged in a tree.

Defined cases: rows whose id or vector is null, or whose vector holds a null or non-finite
component, take no part (nearest neighbours: zero vectors neither); vectors of different length
are never compared; rows that repeat an id are separate rows, and a query meets no row of its own
id; an empty table gives no rows.  Further columns of the table are ignored.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Queries held by one cell, and base rows meant for one cell.
QUERY_GROUP, BASE_GROUP = 4096, 65_536
#: Base rows per matrix product.
TILE = 2048
EXACT = float(2**53)


def usable(df: DataFrame, id_col: str, vec_col: str, zero_ok: bool) -> DataFrame:
    finite = ~F.exists(vec_col, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    ok = F.col(id_col).isNotNull() & F.col(vec_col).isNotNull() & finite
    if not zero_ok:
        ok = ok & F.exists(vec_col, lambda x: x != 0)
    return df.where(ok).select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v"))


def matrix(column: pa.Array) -> np.ndarray:
    flat = np.asarray(column.flatten().to_numpy(zero_copy_only=False), dtype=np.float64)
    return flat.reshape(len(column), -1)


class Products:
    """Largest integer inner products of floor(64 x), ties to the smaller id."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int):
        self.ids, self.k = ids, k
        self.codes = np.floor(64.0 * vectors)
        self.best = np.full((len(ids), 0), 0, dtype=np.int64)
        self.who = np.full((len(ids), 0), 0, dtype=np.int64)
        self.have = np.zeros((len(ids), 0), dtype=bool)

    def add(self, ids: np.ndarray, vectors: np.ndarray) -> None:
        order = np.argsort(ids, kind="stable")
        ids, codes = ids[order], np.floor(64.0 * vectors[order])
        width, m = codes.shape[1], len(ids)
        top = max(np.abs(self.codes).max(initial=0), 1.0) * max(np.abs(codes).max(initial=0), 1.0) * max(width, 1)
        if top * m >= EXACT:
            scores = self._wide(codes)
            own = self.ids[:, None] == ids[None, :]
            picked = np.lexsort((~scores, own), axis=1)[:, : self.k]  # stable: the smaller id wins a tie
        else:
            kind = np.float32 if top < 2**24 else np.float64
            scores = (self.codes.astype(kind) @ codes.astype(kind).T).astype(np.float64)
            mixed = scores * m - np.arange(m)  # exact: the earlier position, the smaller id, wins a tie
            mixed[self.ids[:, None] == ids[None, :]] = -np.inf
            picked = np.argpartition(-mixed, self.k - 1, axis=1)[:, : self.k] if m > self.k else np.tile(np.arange(m), (len(self.ids), 1))
        score = np.take_along_axis(scores, picked, 1).astype(np.int64)
        who = ids[picked]
        self._merge(score, who, who != self.ids[:, None])

    def _wide(self, codes: np.ndarray) -> np.ndarray:
        as_int = lambda a: np.array([[int(x) for x in row] for row in a], dtype=object).reshape(a.shape)
        exact = as_int(self.codes) @ as_int(codes).T
        low, high = -(2**63), 2**63 - 1
        return np.array([[min(max(int(x), low), high) for x in row] for row in exact], dtype=np.int64).reshape(exact.shape)

    def _merge(self, score, who, have) -> None:
        score, who, have = (np.concatenate(x, axis=1) for x in ((self.best, score), (self.who, who), (self.have, have)))
        order = np.lexsort((who, ~score, ~have), axis=1)[:, : self.k]
        self.best, self.who, self.have = (np.take_along_axis(x, order, 1) for x in (score, who, have))

    def lists(self) -> Iterator[tuple[list, list]]:
        for s, w, h in zip(self.best, self.who, self.have, strict=True):
            yield s[h].tolist(), w[h].tolist()


class Neighbours:
    """Nearest vectors: int8 products bound each distance, survivors are measured again in double."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int):
        self.ids, self.vectors, self.k = ids, vectors, k
        self.quant = quantise(vectors)
        self.heaps: list[list[tuple[float, int]]] = [[] for _ in ids]  # (-distance, -id), worst on top
        self.limit = np.full(len(ids), np.inf)

    def add(self, ids: np.ndarray, vectors: np.ndarray) -> None:
        codes, scale, norm, slip = self.quant
        b_codes, b_scale, b_norm, b_slip = quantise(vectors)
        kind = np.float32 if codes.shape[1] * 127 * 127 < 2**24 else np.float64
        inner = (codes.astype(kind) @ b_codes.astype(kind).T).astype(np.float64)
        size = (norm + 0.0)[:, None] + b_norm[None, :]
        with np.errstate(over="ignore", invalid="ignore"):
            rough = np.sqrt(np.maximum(size - 2.0 * inner * scale[:, None] * b_scale[None, :], 0.0))
            # both quantisation residuals, and rounding of the terms above under the root
            width = slip[:, None] + b_slip[None, :] + 1e-7 * np.sqrt(size)
            low, high = rough - width, rough + width
        low[np.isnan(low)], high[np.isnan(high)] = -np.inf, np.inf  # squares beyond a double bound nothing
        own = self.ids[:, None] == ids[None, :]
        high[own] = np.inf
        limit = self.limit
        if len(ids) >= self.k:
            limit = np.minimum(limit, np.partition(high, self.k - 1, axis=1)[:, self.k - 1])
        q, b = np.nonzero((low <= limit[:, None]) & ~own)
        total = np.zeros(len(q))
        with np.errstate(over="ignore"):
            for i in range(vectors.shape[1]):
                gap = self.vectors[q, i] - vectors[b, i]
                total += gap * gap
        for i, d, w in zip(q.tolist(), np.sqrt(total).tolist(), ids[b].tolist(), strict=True):
            heap = self.heaps[i]
            if len(heap) < self.k:
                heapq.heappush(heap, (-d, -w))
            elif (-d, -w) > heap[0]:
                heapq.heapreplace(heap, (-d, -w))
        for i in set(q.tolist()):
            if len(self.heaps[i]) == self.k:
                self.limit[i] = -self.heaps[i][0][0]

    def lists(self) -> Iterator[tuple[list, list]]:
        for heap in self.heaps:
            near = sorted((-d, -w) for d, w in heap)
            yield [d for d, _ in near], [w for _, w in near]


def quantise(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """int8 codes, scale, squared length of the coded vector and length of what coding lost."""
    scale = np.maximum(np.abs(x).max(axis=1, initial=0.0) / 127.0, np.finfo(np.float64).tiny)
    codes = np.rint(x / scale[:, None]).astype(np.int8)
    coded = codes * scale[:, None]
    with np.errstate(over="ignore"):
        return codes, scale, (coded**2).sum(axis=1), np.sqrt(((x - coded) ** 2).sum(axis=1)) * (1 + 1e-9)


def search_cells(batches: Iterator[pa.RecordBatch], method: type, k: int, real: bool) -> Iterator[pa.RecordBatch]:
    """Rows arrive ordered by cell, queries before base rows."""
    cell, queries, state = None, [], None
    kind = pa.float64() if real else pa.int64()

    def flush():
        if cell is None or not queries:
            return
        found = state if state is not None else method(*joined(queries), k)
        rows = np.concatenate([r for r, _, _ in queries])
        ids = np.concatenate([i for _, i, _ in queries])
        scores, who = zip(*found.lists(), strict=True)
        for lo in range(0, len(ids), 2048):
            cut = slice(lo, lo + 2048)
            yield pa.RecordBatch.from_arrays(
                [pa.array(rows[cut]), pa.array(ids[cut]), pa.array([cell[2]] * len(ids[cut]), pa.int32()), pa.array(scores[cut], pa.list_(kind)), pa.array(who[cut], pa.list_(pa.int64()))],
                names=["row", "query_id", "leaf", "scores", "ids"],
            )

    def joined(parts):
        return np.concatenate([i for _, i, _ in parts]), np.concatenate([v for _, _, v in parts])

    for batch in batches:
        if not batch.num_rows:
            continue
        width, group, leaf, role, row, ids = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(6))
        edge = np.nonzero(np.diff(width) | np.diff(group) | np.diff(leaf) | np.diff(role))[0] + 1
        for lo, hi in zip([0, *edge], [*edge, batch.num_rows], strict=True):
            here = (int(width[lo]), int(group[lo]), int(leaf[lo]))
            if here != cell:
                yield from flush()
                cell, queries, state = here, [], None
            vectors = matrix(batch.column(6).slice(lo, hi - lo))
            if role[lo] == 0:
                queries.append((row[lo:hi], ids[lo:hi], vectors))
            elif queries:
                state = state or method(*joined(queries), k)
                for at in range(0, hi - lo, TILE):
                    state.add(ids[lo + at : min(lo + at + TILE, hi)], vectors[at : at + TILE])
    yield from flush()


def search(df: DataFrame, every: int, k: int, method: type, id_col: str = "vec_id", vec_col: str = "embedding", base_group: int = BASE_GROUP, query_group: int = QUERY_GROUP, fan_in: int = 8) -> DataFrame:
    """The k best rows of ``df`` for each row whose id ``every`` divides: query_id, rank, vec_id, score."""
    real = method is Neighbours
    rows = usable(df, id_col, vec_col, zero_ok=not real)
    n, n_query = rows.agg(F.count("*"), F.count_if(F.col("id") % every == 0)).first()
    leaves, groups = max(16, -(-n // base_group)), max(1, -(-n_query // query_group))
    spread = lambda parts: F.pmod(F.xxhash64("row"), F.lit(parts)).cast("int")
    rows = rows.withColumn("row", F.monotonically_increasing_id()).withColumn("width", F.size("v"))
    each = lambda parts: F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    asked = rows.where(F.col("id") % every == 0).withColumn("group", spread(groups)).withColumn("leaf", each(leaves)).withColumn("role", F.lit(0))
    base = rows.withColumn("leaf", spread(leaves)).withColumn("group", each(groups)).withColumn("role", F.lit(1))
    columns = ["width", "group", "leaf", "role", "row", "id", "v"]
    dealt = asked.select(columns).unionByName(base.select(columns))
    dealt = dealt.repartition("width", "group", "leaf").sortWithinPartitions("width", "group", "leaf", "role")
    kind = "double" if real else "long"
    lists = dealt.mapInArrow(lambda it: search_cells(it, method, k, real), f"row long, query_id long, leaf int, scores array<{kind}>, ids array<long>")
    turn = (lambda c: c) if real else F.bitwise_not  # the complement turns the order of longs without overflow
    lists = lists.select("row", "query_id", "leaf", F.arrays_zip(F.transform("scores", lambda s: turn(s)).alias("s"), F.col("ids").alias("i")).alias("top"))
    while leaves > 1:  # a tree of merges, each of a few short lists
        leaves = -(-leaves // fan_in)
        lists = lists.groupBy("row", "query_id", F.expr(f"leaf div {fan_in}").cast("int").alias("leaf")).agg(F.slice(F.array_sort(F.flatten(F.collect_list("top"))), 1, k).alias("top"))
    out = lists.select("query_id", F.posexplode("top").alias("at", "hit"))
    return out.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("hit.i").alias("vec_id"), turn(F.col("hit.s")).alias("score"))


def exact_top(df: DataFrame, every: int = 20, k: int = 20, **names) -> DataFrame:
    """Exact top-k by integer inner product of floor(64 x); see the module for defined cases.

    A product beyond the range of a long is held at that range's end.
    """
    return search(df, every, k, Products, **names)


def nearest(df: DataFrame, every: int = 100, k: int = 10, **names) -> DataFrame:
    """Nearest neighbours by Euclidean distance, found through int8 products with error bounds.

    The bounds are safe, so the result is exact (recall 1); see the module for defined cases.
    """
    return search(df, every, k, Neighbours, **names)
