"""Near duplicates of whole texts by b-bit MinHash, confirmed on the full shingle sets.

1. Every text becomes its set of distinct word shingles, a digest of the set, ``BANDS`` keys over
   ``ROWS`` minima each, and the low ``BITS`` bits of all minima, packed.
2. Texts with equal sets are one class; only the class's smallest id goes on, so thousands of
   copies cost no more than one.
3. In each band bucket one member, the one met most often over all buckets, is compared with the
   others: first by the packed bits (corrected for chance agreement), then by the full sets.
   Confirmed links give components.
4. Buckets whose members are still in different components are compared block by block on packed
   bits.  Pairs that pass span families; each family is compared once, in blocks, on the full sets.
   Pairs inside one component cannot change the result and are never looked at, and blocks give
   only links that join components, so nothing grows with the square of a group.

A link at the threshold escapes all bands with probability (1 - 0.8**ROWS)**BANDS, about 1e-7.

Defined cases: a null text or one without words has no shingles and is linked with nothing; rows
with a null id are returned with null component and kept; rows that repeat an id are each judged by
their own text, and where such texts are classes' smallest ids they stand for one node; an empty
table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lingsum.llm.common import HOT, by_bytes, by_class, lean, saved
from lingsum.llm.shingles import mix, shingle_sets

ROWS, BANDS, BITS = 5, 40, 4
LANES = -(-ROWS * BANDS * BITS // 64)
#: Estimates this far below the threshold are dropped: five standard errors of ROWS * BANDS minima.
MARGIN = 5 * (0.16 / (ROWS * BANDS)) ** 0.5
#: Members per block of a large bucket.
BLOCK = 1024
#: Edges (16 bytes each) that one task may join into components.
FEW = 1 << 20
_seeds = mix(np.arange(1, 2 * ROWS * BANDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
TIMES = (_seeds[::2] >> np.uint64(32)).astype(np.uint32)[:, None] | np.uint32(1)
FLIPS = (_seeds[1::2] >> np.uint64(32)).astype(np.uint32)[:, None]
BAND_NO = mix(np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407))


def sketch(members: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Band keys and packed low bits of a non-empty set's minima."""
    short = (members >> np.uint64(32)).astype(np.uint32)
    low = np.empty((ROWS * BANDS, 1), np.uint32)
    for at in range(0, len(short), 4096):
        part = ((short[None, at : at + 4096] ^ FLIPS) * TIMES).min(axis=1, keepdims=True)
        low = part if at == 0 else np.minimum(low, part)
    low = low[:, 0]
    keys = BAND_NO.copy()
    for row in low.reshape(BANDS, ROWS).T:
        keys = mix(keys * np.uint64(0x9FB21C651E98DF25) + row)
    packed = np.zeros(LANES, np.uint64)
    per = 64 // BITS
    nibble = low.astype(np.uint64) & np.uint64((1 << BITS) - 1)
    for i in range(LANES):
        lane = nibble[i * per : (i + 1) * per]
        packed[i] = np.bitwise_or.reduce(lane << (np.arange(len(lane), dtype=np.uint64) * np.uint64(BITS)))
    return keys, packed


def sketches(docs: DataFrame, width: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in by_bytes(whole, "text"):
                n, d1, d2, keys, bits = [], [], [], [], []
                for members in shingle_sets(batch.column("text"), width):
                    n.append(len(members))
                    d1.append(int(mix(members).sum(dtype=np.uint64).view(np.int64)))
                    d2.append(int(mix(members ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64).view(np.int64)))
                    k, b = sketch(members) if len(members) else (np.zeros(0, np.uint64), np.zeros(0, np.uint64))
                    keys.append(k.view(np.int64))
                    bits.append(b.view(np.int64))
                longs = pa.list_(pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(d1, pa.int64()), pa.array(d2, pa.int64()), pa.array(keys, longs), pa.array(bits, longs)], names=["doc_id", "n", "d1", "d2", "keys", "bits"])

    return docs.mapInArrow(lean(run), "doc_id long, n long, d1 long, d2 long, keys array<long>, bits array<long>")


def full_sets(docs: DataFrame, width: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in by_bytes(whole, "text", 500):
                members = [m.view(np.int64) for m in shingle_sets(batch.column("text"), width)]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(members, pa.list_(pa.int64()))], names=["node", "members"])

    return docs.mapInArrow(lean(run), "node long, members array<long>")


def agreement(a: Column, b: Column) -> Column:
    """Similarity estimated from packed low bits, corrected for agreement by chance."""
    low = F.lit(0x1111111111111111)

    def differing(x: Column) -> Column:
        folded = x.bitwiseOR(F.shiftright(x, 1))
        folded = folded.bitwiseOR(F.shiftright(folded, 2))
        return F.bit_count(folded.bitwiseAND(low))

    other = F.aggregate(F.zip_with(a, b, lambda x, y: x.bitwiseXOR(y)), F.lit(0), lambda acc, x: acc + differing(x))
    chance = 1.0 / (1 << BITS)
    return (1.0 - other / float(ROWS * BANDS) - chance) / (1.0 - chance)


def sizes_fit(a: Column, b: Column, percent: int) -> Column:
    return 100 * F.least(a, b) >= percent * F.greatest(a, b)


def with_hubs(pairs: DataFrame, side: DataFrame) -> DataFrame:
    """Join pairs (node, hub, crowd) with ``side`` (node, ...) for both ends; columns of the hub get ``hub_``.

    ``crowd`` bounds how many pairs of the hub are alike; the hub's row is repeated so that no task
    gets more than about HOT of them.
    """
    salt = lambda c: F.ceil(c / float(HOT)).cast("int")
    hubs = pairs.groupBy("hub").agg(F.max(salt(F.col("crowd"))).alias("_n"))
    named = side.select(*[F.col(c).alias("hub" if c == "node" else f"hub_{c}") for c in side.columns])
    hubs = hubs.join(named, "hub").withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("_n") - 1))).drop("_n")
    salted = pairs.withColumn("salt", F.pmod(F.xxhash64("node"), salt(F.col("crowd"))).cast("int"))
    return salted.join(side, "node").join(hubs, ["hub", "salt"]).drop("salt")


def confirm(pairs: DataFrame, docs: DataFrame, width: int, percent: int) -> DataFrame:
    """The pairs (node, hub, crowd) whose full sets are similar enough."""
    needed = pairs.select("node").union(pairs.select("hub")).distinct()
    texts = docs.join(needed.withColumnRenamed("node", "doc_id"), "doc_id", "left_semi")
    members = saved(full_sets(texts, width))
    both = F.size(F.array_intersect("members", "hub_members"))
    union = F.size("members") + F.size("hub_members") - both
    return with_hubs(pairs, members).where(100 * both >= percent * union).select("node", "hub").distinct()


def roots(a: np.ndarray, b: np.ndarray, rank: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of the edges (a, b) and each one's component's node of least rank (of a's and then b's nodes), or least id."""
    node, first, at = np.unique(np.concatenate([a, b]), return_index=True, return_inverse=True)
    order = np.arange(len(node)) if rank is None else np.argsort(rank[first], kind="stable")
    label = np.empty(len(node), np.int64)
    label[order] = np.arange(len(node))
    x, y = at[: len(a)], at[len(a) :]
    while True:
        new = label.copy()
        np.minimum.at(new, x, label[y])
        np.minimum.at(new, y, label[x])
        new = new[order[new]]
        if (new == label).all():
            return node, node[order[label]]
        label = new


def local_stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The edges (a, b, hash of a, hash of b) of one partition as stars around each local component's node of least hash."""
    rows = [b for b in batches if b.num_rows]
    if rows:
        a, b, ha, hb = (np.concatenate([r.column(i).to_numpy() for r in rows]) for i in range(4))
        node, root = roots(a, b, np.concatenate([ha, hb]))
        keep = root != node
        yield pa.RecordBatch.from_arrays([pa.array(node[keep]), pa.array(root[keep])], names=["a", "b"])


def joined_alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """node, component (its smallest node) of all edges (a, b), which were counted to be few."""
    rows = [b for b in batches if b.num_rows]
    if rows:
        node, root = roots(*(np.concatenate([r.column(i).to_numpy() for r in rows]) for i in range(2)))
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(root)], names=["node", "component"])


def components(edges: DataFrame, few: int = FEW) -> DataFrame:
    """node, component (its smallest node) for all nodes of the edges (a, b).

    Each partition first turns its edges into stars.  Are then at most ``few`` edges left, as counted,
    one task joins them.  Else every round points each node at the one of least hash among itself and
    its neighbours and replaces the nodes of all edges by what they point at, until no edge is left.
    In hash order a chain shrinks by a constant factor a round, and a star is done in two rounds.
    """
    hashed = edges.where("a != b").select("a", "b", F.xxhash64("a"), F.xxhash64("b"))
    stars = saved(hashed.distinct().mapInArrow(local_stars, "a long, b long"))
    if stars.count() <= few:
        return saved(stars.coalesce(1).mapInArrow(joined_alone, "node long, component long"))
    edges = saved(stars.union(stars.select(F.col("b"), F.col("a"))).distinct())
    found = edges.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct()
    rank = lambda c: F.struct(F.xxhash64(F.col(c)).alias("hash"), F.col(c).alias("to"))
    while not edges.isEmpty():
        point = saved(edges.groupBy("a").agg(F.min(rank("b")).alias("best"), F.count("*").alias("degree")).select("a", F.least(rank("a"), "best")["to"].alias("to"), "degree"))
        held = found.groupBy("component").count()
        step = held.join(point.select(F.col("a").alias("component"), "to"), "component", "left").withColumn("to", F.coalesce("to", "component"))
        found = saved(by_class(found, saved(step), ["component"], "count").select("node", F.col("to").alias("component")))
        moved = by_class(edges, point, ["a"], "degree").select(F.col("to").alias("x"), F.col("b").alias("a"))
        moved = by_class(moved, point, ["a"], "degree").select(F.col("x").alias("a"), F.col("to").alias("b"))
        edges = saved(moved.where("a != b").distinct())
    names = saved(found.groupBy("component").agg(F.min("node").alias("smallest"), F.count("*").alias("members")))
    return by_class(found, names, ["component"], "members").select("node", F.col("smallest").alias("component"))


def likely_partners(i: int, others: np.ndarray, comp, n, bits, least: float, percent: int) -> np.ndarray:
    """Which of ``others`` lie in another component and may be similar to ``i`` by sizes and packed bits."""
    ok = (comp[others] != comp[i]) & (100 * np.minimum(n[others], n[i]) >= percent * np.maximum(n[others], n[i]))
    at = np.nonzero(ok)[0]
    x = bits[others[at]] ^ bits[i]
    x |= x >> np.uint64(1)
    x |= x >> np.uint64(2)
    chance, total = 1.0 / (1 << BITS), float(ROWS * BANDS)
    most = total * (1.0 - (least * (1.0 - chance) + chance))
    ok[at] = np.bitwise_count(x & np.uint64(0x1111111111111111)).sum(axis=1, dtype=np.int64) <= most
    return ok


def join_labels(label: np.ndarray, i: int, others: np.ndarray) -> np.ndarray:
    """Give ``i``'s label to all that carry a label of ``others``; returns one member of ``others`` per label."""
    labels, first = np.unique(label[others], return_index=True)
    label[np.isin(label, labels)] = label[i]
    return others[first]


def alike_blocks(batches: Iterator[pa.RecordBatch], least: float, percent: int) -> Iterator[pa.RecordBatch]:
    """Of blocks that arrive together: a spanning forest of the pairs of different components whose
    packed bits agree and whose sizes fit; no more edges than members."""
    key, held = None, []

    def compare() -> Iterator[pa.RecordBatch]:
        side, node, comp, n = (np.concatenate([h[i] for h in held]) for i in range(4))
        bits = np.concatenate([h[4] for h in held])
        diagonal = key[1] == key[2]
        left = np.arange(len(node)) if diagonal else np.nonzero(side == key[1])[0]
        right = left if diagonal else np.nonzero(side == key[2])[0]
        label, a_out, b_out = np.arange(len(node)), [], []
        for at, i in enumerate(left):
            others = right[at + 1 :] if diagonal else right
            others = others[label[others] != label[i]]
            near = others[likely_partners(i, others, comp, n, bits, least, percent)]
            if len(near):
                met = join_labels(label, i, near)
                a_out += [node[i]] * len(met)
                b_out += node[met].tolist()
        if a_out:
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a_out, b_out)), pa.array(np.maximum(a_out, b_out))], names=["a", "b"])

    for batch in batches:
        if not batch.num_rows:
            continue
        k, t1, t2, side, node, comp, n = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(7))
        bits = batch.column(7).flatten().to_numpy().view(np.uint64).reshape(batch.num_rows, LANES)
        edge = np.nonzero((np.diff(k) != 0) | (np.diff(t1) != 0) | (np.diff(t2) != 0))[0] + 1
        for lo, hi in zip([0, *edge], [*edge, batch.num_rows], strict=True):
            here = (k[lo], t1[lo], t2[lo])
            if here != key:
                if held:
                    yield from compare()
                key, held = here, []
            held.append((side[lo:hi], node[lo:hi], comp[lo:hi], n[lo:hi], bits[lo:hi]))
    if held:
        yield from compare()


def linked_blocks(batches: Iterator[pa.RecordBatch], least: float, percent: int) -> Iterator[pa.RecordBatch]:
    """Of blocks of a family that arrive together with their full sets: links between components that
    the sets confirm, as many as join components and no more."""
    key, held = None, []

    def compare() -> Iterator[pa.RecordBatch]:
        side, node, comp, n, crowd = (np.concatenate([h[i] for h in held]) for i in range(5))
        bits = np.concatenate([h[5] for h in held])
        sets = [m for h in held for m in h[6]]
        # members of small components first: then large ones are met as partners only
        order = np.lexsort((node, comp, crowd))
        _, label = np.unique(comp[order], return_inverse=True)
        universe, flat = np.unique(np.concatenate([sets[i] for i in order]), return_inverse=True)
        ends = np.cumsum([len(sets[i]) for i in order])
        starts = ends - np.array([len(sets[i]) for i in order])
        place, mark = np.arange(len(order)), np.zeros(len(universe), bool)
        side, node, comp, n, bits = side[order], node[order], comp[order], n[order], bits[order]
        diagonal, a_out, b_out = key[1] == key[2], [], []
        for i in place.tolist():
            others = place[i + 1 :] if diagonal else place[i + 1 :][side[i + 1 :] != side[i]]
            others = others[label[others] != label[i]]
            others = others[likely_partners(i, others, comp, n, bits, least, percent)]
            if not len(others):
                continue
            own = flat[starts[i] : ends[i]]
            mark[own] = True
            both = np.add.reduceat(mark[flat], starts, dtype=np.int64)[others]
            mark[own] = False
            linked = others[100 * both >= percent * (n[i] + n[others] - both)]
            if len(linked):
                met = join_labels(label, i, linked)
                a_out += [node[i]] * len(met)
                b_out += node[met].tolist()
        if a_out:
            yield pa.RecordBatch.from_arrays([pa.array(np.asarray(a_out)), pa.array(np.asarray(b_out))], names=["a", "b"])

    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            batch = whole.slice(at, 512)
            k, t1, t2, side, node, comp, n, crowd = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(8))
            bits = batch.column(8).flatten().to_numpy().view(np.uint64).reshape(batch.num_rows, LANES)
            sizes = np.cumsum([0, *(len(x) for x in batch.column(9))])
            values = batch.column(9).flatten().to_numpy()
            edge = np.nonzero((np.diff(k) != 0) | (np.diff(t1) != 0) | (np.diff(t2) != 0))[0] + 1
            for lo, hi in zip([0, *edge], [*edge, batch.num_rows], strict=True):
                here = (k[lo], t1[lo], t2[lo])
                if here != key:
                    if held:
                        yield from compare()
                    key, held = here, []
                held.append((side[lo:hi], node[lo:hi], comp[lo:hi], n[lo:hi], crowd[lo:hi], bits[lo:hi], [values[sizes[i] : sizes[i + 1]] for i in range(lo, hi)]))
    if held:
        yield from compare()


def within_families(families: DataFrame, grouped: DataFrame, bits: DataFrame, docs: DataFrame, width: int, percent: int, least: float) -> DataFrame:
    """Links (a, b) between components inside families (node, component as the family's name).

    Every family is compared once, in blocks of its members: a sixteenth of a large family, and no
    more set members than a task can hold.
    """
    named = families.select("node", F.col("component").alias("family")).join(grouped, "node", "left").withColumn("component", F.coalesce("component", "node"))
    named = named.join(bits, "node")
    size = named.groupBy("family").agg(F.count("*").alias("heads"), F.sum("n").alias("load"))
    crowd = named.groupBy("component").agg(F.count("*").alias("crowd"))
    size = size.withColumn("blocks", F.greatest(F.least(F.ceil(F.col("heads") / 128.0), F.lit(16)), F.ceil(F.col("heads") / 4096.0), F.ceil(F.col("load") / 1e6)).cast("int"))
    named = by_class(named, saved(size), ["family"], "heads")
    named = saved(by_class(named, saved(crowd.withColumn("_c", F.col("crowd"))), ["component"], "_c"))
    texts = docs.join(named.select(F.col("node").alias("doc_id")).distinct(), "doc_id", "left_semi")
    whole = named.join(full_sets(texts, width), "node")
    whole = whole.withColumn("side", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tiles = whole.select("family", F.least("side", "other").alias("t1"), F.greatest("side", "other").alias("t2"), "side", "node", "component", "n", "crowd", "bits", "members")
    tiles = tiles.repartition("family", "t1", "t2").sortWithinPartitions("family", "t1", "t2")
    return tiles.mapInArrow(lean(lambda it: linked_blocks(it, least, percent)), "a long, b long").distinct()


def near_duplicates(df: DataFrame, width: int = 5, percent: int = 80, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of ``df``."""
    docs = df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    rows = saved(sketches(docs, width))
    usable = rows.where(F.col("doc_id").isNotNull() & (F.col("n") > 0))
    classes = saved(usable.groupBy("d1", "d2", "n").agg(F.min("doc_id").alias("node"), F.count("*").alias("members")))
    heads = usable.select(F.col("doc_id").alias("node"), "d1", "d2", "n", "keys", "bits").join(classes.select("node", "d1", "d2", "n"), ["node", "d1", "d2", "n"])
    # sets of fewer members than this reach the threshold with equal sets only, which are one class already
    smallest = percent // (100 - percent) if percent < 100 else None
    heads = heads.where(F.col("n") >= smallest) if smallest is not None else heads.where(F.lit(False))
    heads = saved(heads.dropDuplicates(["node", "d1", "d2", "n"]))
    bits = heads.select("node", "n", "bits")
    same_key = Window.partitionBy("key")
    buckets = heads.select("node", F.explode("keys").alias("key")).withColumn("crowd", F.count("*").over(same_key))
    buckets = saved(buckets.where("crowd > 1"))
    fame = buckets.groupBy("node").agg(F.sum("crowd").alias("fame"))
    hub = F.min(F.struct(-F.col("fame"), F.col("node"))).over(same_key)["node"]
    starred = buckets.join(fame, "node").withColumn("hub", hub).where("node != hub")
    least = percent / 100.0 - MARGIN
    likely = with_hubs(starred.groupBy("node", "hub").agg(F.max("crowd").alias("crowd")), bits)
    likely = likely.where(sizes_fit(F.col("n"), F.col("hub_n"), percent)).withColumn("alike", agreement(F.col("bits"), F.col("hub_bits"))).where(F.col("alike") >= least)
    best = F.row_number().over(Window.partitionBy("node").orderBy(F.desc("alike"), "hub"))
    first = saved(likely.select("node", "hub", "crowd", "alike").withColumn("at", best).where("at = 1").select("node", "hub", "crowd"))
    links = saved(confirm(first, docs, width, percent).select(F.col("node").alias("a"), F.col("hub").alias("b")))
    grouped = components(links)
    # what is left: buckets that still hold more than one component
    named = buckets.join(grouped, "node", "left").withColumn("component", F.coalesce("component", "node"))
    named = named.withColumn("low", F.min("component").over(same_key)).withColumn("high", F.max("component").over(same_key)).where("low != high")
    blocks = F.ceil(F.col("crowd") / float(BLOCK)).cast("int")
    named = named.join(bits, "node").withColumn("side", F.pmod(F.xxhash64("node"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    tiles = named.select("key", F.least("side", "other").alias("t1"), F.greatest("side", "other").alias("t2"), "side", "node", "component", "n", "bits")
    tiles = tiles.repartition("key", "t1", "t2").sortWithinPartitions("key", "t1", "t2")
    alike = tiles.mapInArrow(lean(lambda it: alike_blocks(it, least, percent)), "a long, b long").distinct()
    families = components(alike)
    more = saved(within_families(families, grouped, bits, docs, width, percent, least))
    if not more.isEmpty():
        grouped = components(links.union(more))
    heads_of = classes.join(grouped, "node", "left").select("d1", "d2", "n", F.coalesce("component", "node").alias("component_id"), "members")
    slim = rows.select("doc_id", "n", "d1", "d2")
    alone = slim.where(F.col("doc_id").isNull() | (F.col("n") == 0)).select("doc_id", "n", F.col("doc_id").alias("component_id"))
    in_class = slim.where(F.col("doc_id").isNotNull() & (F.col("n") > 0))
    out = by_class(in_class, saved(heads_of), ["d1", "d2", "n"], "members").select("doc_id", "n", "component_id").union(alone)
    return out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))
