"""What reads summaries: statements, flexible queries, typologies, examples, profiles, peers, lattices, drift."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lingsum.functions import intent as I
from lingsum.functions.vocabulary import Variable, Vocabulary, membership
from lingsum.operators.hierarchy import Hierarchy, label_columns
from lingsum.operators.reduce import shrink
from lingsum.operators.translate import candidates, cell_id, cells_of, cook, with_masks


def statement(bk: Vocabulary, weight: Column, total: Column | None = None, quantifier: Variable | None = None) -> Column:
    """One sentence per summary: how many rows have which labels (attribute columns hold label arrays)."""
    if quantifier is None or total is None:
        amount = F.concat(F.format_number(weight, 1), F.lit(" rows"))
    else:
        share = weight / total
        best = F.array_max(F.array(*[F.struct(membership(share, t).alias("g"), F.lit(t.label).alias("q")) for t in quantifier.terms]))["q"]
        amount = F.concat(best, F.lit(" of the rows"))
    parts = [F.concat(F.lit(f"{a} is "), F.array_join(a, " or ")) for a in bk]
    return F.concat(amount, F.lit(": "), F.concat_ws(", ", *parts))


def describe(h: Hierarchy, cut: DataFrame, quantifier: Variable | None = None) -> DataFrame:
    total = cut.agg(F.sum("weight").alias("_total"))
    rows = cut.select("node_id", "weight", *label_columns(h.bk)).crossJoin(F.broadcast(total))
    return rows.select("node_id", statement(h.bk, F.col("weight"), F.col("_total"), quantifier).alias("statement"))


def truth(h: Hierarchy, cut: DataFrame, labels: DataFrame, quantifier: Variable | None = None) -> DataFrame:
    """The summaries of a cut with satisfaction (of each attribute's best label, the least over attributes),
    the best quantifier of their share of the rows, and truth, the smaller of both degrees.

    ``labels``: node_id, attr, label, satisfaction (see ``label_table``).
    """
    held = labels.groupBy("node_id", "attr").agg(F.max("satisfaction").alias("s")).groupBy("node_id").agg(F.min("s").alias("satisfaction"))
    rows = cut.join(held, "node_id")
    if quantifier is None:
        return rows.withColumns({"quantifier": F.lit(None).cast("string"), "truth": F.col("satisfaction")})
    rows = rows.crossJoin(F.broadcast(cut.agg(F.sum("weight").alias("_total"))))
    share = F.col("weight") / F.col("_total")
    best = F.array_max(F.array(*[F.struct(membership(share, t).alias("g"), F.lit(t.label).alias("q")) for t in quantifier.terms]))
    return rows.withColumns({"quantifier": best["q"], "truth": F.least("satisfaction", best["g"])}).drop("_total")


def query_masks(bk: Vocabulary, query: dict[str, list[str]]) -> list[int]:
    """Bits of the wanted labels; attributes that are not named accept every label."""
    return [sum(1 << i for i, x in enumerate(v.labels) if a not in query or x in query[a]) for a, v in bk.items()]


def classify(masks: list[int], intent: Column) -> Column:
    """full: every label is wanted; none: some attribute has no wanted label; else partial."""
    full, some = F.lit(True), F.lit(True)
    for i, m in enumerate(masks):
        own, want = F.get(intent, F.lit(i)), F.lit(m).cast("long")
        full = full & (own.bitwiseAND(F.bitwise_not(want)) == 0)
        some = some & (own.bitwiseAND(want) != 0)
    return F.when(full, "full").when(some, "partial").otherwise("none")


def answer(h: Hierarchy, query: dict[str, list[str]], relax: bool = False) -> DataFrame:
    """Nodes met on the way down with their class; nodes below full or none ones are not given.

    Of a hierarchy in branches, only branches that the cuts do not rule out are read.
    """
    masks = query_masks(h.bk, query)
    nodes = h.nodes if h.cuts is None else h.nodes.where(F.col("branch").isin([0, *h.cuts.reached(masks)]))
    kind = nodes.withColumn("answer", classify(masks, F.col("intent")))
    up = kind.select(F.col("node_id").alias("_p"), F.col("answer").alias("_up"))
    out = kind.join(up, F.col("parent_id") == F.col("_p"), "left").where("_up is null or _up = 'partial'").drop("_p", "_up")
    if relax and out.where("answer = 'full'").isEmpty():
        lowest = out.where("answer = 'partial'").agg(F.max("depth")).first()[0]
        return out.where((F.col("depth") == lowest) & (F.col("answer") == "partial"))
    return out


def query_from_values(bk: Vocabulary, values: DataFrame) -> dict[str, list[str]]:
    """Labels of a one-row table of constants, as a query."""
    row = cook(values, {a: v for a, v in bk.items() if a in values.columns}).first()
    return {a: [v.labels[g["pos"]] for g in row[f"g_{a}"]] for a, v in bk.items() if a in values.columns}


def approx_count(h: Hierarchy, cut: DataFrame, query: dict[str, list[str]]) -> DataFrame:
    """certain and possible weight of the query from a cut alone."""
    kind = classify(query_masks(h.bk, query), F.col("intent"))
    return cut.agg(F.coalesce(F.sum(F.when(kind == "full", F.col("weight"))), F.lit(0.0)).alias("certain"), F.coalesce(F.sum(F.when(kind != "none", F.col("weight"))), F.lit(0.0)).alias("possible"))


def locate(h: Hierarchy, query: dict[str, list[str]], rows: DataFrame) -> DataFrame:
    """Candidates (with cell_id) below leaves that answer the query, found through the tree."""
    hits = answer(h, query).where("answer = 'full'").select(F.col("node_id").alias("_n"))
    leaves = h.nodes.where("is_leaf").select("node_id", F.explode("path").alias("_n")).join(hits, "_n").select(F.col("node_id").alias("leaf_id"))
    cells = h.extension.join(leaves, "leaf_id", "left_semi")
    return rows.join(cells.select("cell_id"), "cell_id", "left_semi")


def exact_count(df: DataFrame, bk: Vocabulary, query: dict[str, list[str]]) -> DataFrame:
    """The weight of a query on the base table: the shares of candidates with wanted labels only."""
    cand = candidates(cook(df, bk), bk)
    want = F.lit(True)
    for a, labels in query.items():
        want = want & F.col(f"p_{a}").isin([i for i, x in enumerate(bk[a].labels) if x in labels])
    return cand.where(want).agg(F.coalesce(F.sum("share"), F.lit(0.0)).alias("exact"))


def typology(h: Hierarchy, group: DataFrame, size: int) -> DataFrame:
    """A reduced relation of the group's rows over the generalisations that exist already."""
    own = cells_of(group, h.bk).withColumn("cell_id", cell_id(h.bk)).select("cell_id", F.col("weight").alias("own"))
    leaf = own.join(h.extension, "cell_id").join(h.nodes.select(F.col("node_id").alias("leaf_id"), "path"), "leaf_id")
    rolled = leaf.select(F.explode("path").alias("node_id"), "own").groupBy("node_id").agg(F.sum("own").alias("own"))
    cut = shrink(h, size)
    return cut.join(rolled, "node_id").withColumn("weight", F.col("own")).drop("own")


def by_example(cells: DataFrame, bk: Vocabulary, example: DataFrame, k: int) -> DataFrame:
    """The k cells least dissimilar to the union of labels of the example rows."""
    masks = with_masks(cells_of(example, bk), bk).agg(I.collect_masks("masks", len(bk)).alias("_e"))
    near = with_masks(cells, bk).crossJoin(F.broadcast(masks)).withColumn("d", F.round(I.dissimilarity(F.col("masks"), F.col("_e"), len(bk)), 9))
    return near.drop("_e", "masks").orderBy("d", *[f"p_{a}" for a in bk]).limit(k)


def profile(df: DataFrame, user: str, bk: Vocabulary) -> DataFrame:
    """user, attr, label, weight: the labels of each user's rows by share of the user's weight."""
    cand = candidates(cook(df, bk), bk)
    flat = F.array(*[F.struct(F.lit(a).alias("attr"), F.element_at(F.array(*[F.lit(x) for x in v.labels]), F.col(f"p_{a}") + 1).alias("label")) for a, v in bk.items()])
    rows = cand.select(F.col(user).alias("user"), "share", F.explode(flat).alias("x"))
    return rows.groupBy("user", "x.attr", "x.label").agg(F.sum("share").alias("weight"))


def rank(items: DataFrame, item: str, profiles: DataFrame, bk: Vocabulary) -> DataFrame:
    """user, item, score: labels an item shares with a profile, weighted by the profile."""
    of = profile(items, item, bk).select(F.col("user").alias("item"), "attr", "label", F.col("weight").alias("grade"))
    return profiles.join(of, ["attr", "label"]).groupBy("user", "item").agg(F.sum(F.col("weight") * F.col("grade")).alias("score"))


def lattice(masks: list[list[int]], most: int = 40) -> tuple[list[tuple[int, ...]], list[tuple[int, int]]]:
    """Concepts (closed label sets) of at most ``most`` summaries, and their cover edges.

    Concepts are the meets of summaries under attribute-wise intersection of complements, that is
    the unions of their label sets; the pairwise closure runs on the driver over the bounded input.
    """
    if len(masks) > most:
        raise ValueError(f"more than {most} summaries; cut a smaller relation first")
    found = {tuple(m) for m in masks}
    fresh = set(found)
    while fresh:
        more = {tuple(a | b for a, b in zip(x, y, strict=True)) for x in fresh for y in found}
        fresh = more - found
        found |= fresh
    order = sorted(found, key=lambda c: (sum(bin(m).count("1") for m in c), c))
    inside = lambda a, b: a != b and all(x & ~y == 0 for x, y in zip(a, b, strict=True))
    edges = [(i, j) for i, a in enumerate(order) for j, b in enumerate(order) if inside(a, b) and not any(inside(a, c) and inside(c, b) for c in order)]
    return order, edges


def peers_for(query: dict[str, list[str]], peers: DataFrame, bk: Vocabulary) -> DataFrame:
    """peers (peer, intent) that may hold an answer; the others need not be asked."""
    return peers.withColumn("may_answer", classify(query_masks(bk, query), F.col("intent")) != "none")


def to_itemsets(cut: DataFrame, bk: Vocabulary) -> DataFrame:
    """R* as baskets of attribute=label items, for mining."""
    parts = [c for c in label_columns(bk)]
    named = [F.transform(p, _prefix(a)) for a, p in zip(bk, parts, strict=True)]
    return cut.select("node_id", F.flatten(F.array(*named)).alias("items"))


def _prefix(attr: str):
    return lambda x: F.concat(F.lit(f"{attr}="), x)


def drift(first: DataFrame, second: DataFrame) -> DataFrame:
    """Change of label support between two label tables (attr, label, support)."""
    a = first.select("attr", "label", F.col("support").alias("before"))
    b = second.select("attr", "label", F.col("support").alias("after"))
    zero = F.lit(0.0)
    return a.join(b, ["attr", "label"], "full").select("attr", "label", F.coalesce("before", zero).alias("before"), F.coalesce("after", zero).alias("after"), (F.coalesce("after", zero) - F.coalesce("before", zero)).alias("change"))
