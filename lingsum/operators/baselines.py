"""Neighbouring methods on the same tables: attribute induction, cubes, quotient cubes, macro data,
tolerance compression, learned rules and flat fuzzy summaries."""

from __future__ import annotations

from functools import reduce as fold

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import Taxonomy, Variable, membership


def induce_level(df: DataFrame, taxonomies: dict[str, Taxonomy], level: int) -> DataFrame:
    """Every attribute climbed to one level, equal rows merged with counts."""
    out = df.select(*taxonomies)
    for a, t in taxonomies.items():
        for k in range(1, level + 1):
            out = out.withColumn(a, t.climb(F.col(a), k))
    return out.groupBy(*taxonomies).agg(F.count("*").alias("n_rows"))


def induce(df: DataFrame, taxonomies: dict[str, Taxonomy], max_rows: int | None = None, attr_threshold: int | None = None) -> DataFrame:
    """Attribute-oriented induction: climb the attribute of most values until few rows (or values) are left.

    Attributes without a taxonomy and with more values than the threshold are removed.  The data are
    aggregated once; each round works on the shrinking aggregate.
    """
    attrs = list(taxonomies)
    now = df.groupBy(*attrs).agg(F.count("*").alias("n_rows"))
    at = dict.fromkeys(attrs, 0)
    while attrs:
        row = now.agg(F.count("*").alias("_rows"), *[F.countDistinct(a).alias(a) for a in attrs]).first()
        open_ = [a for a in attrs if row[a] > 1]
        done = (max_rows is None or row["_rows"] <= max_rows) and (attr_threshold is None or all(row[a] <= attr_threshold for a in attrs))
        if done or not open_:
            break
        a = max(open_, key=lambda x: (row[x], x))
        if not taxonomies[a].levels and attr_threshold is not None and row[a] > attr_threshold:
            attrs.remove(a)
        else:
            at[a] += 1
            now = now.withColumn(a, taxonomies[a].climb(F.col(a), at[a]))
        now = now.groupBy(*attrs).agg(F.sum("n_rows").alias("n_rows"))
    return now


def quotient_cube(df: DataFrame, dims: list[str], by: str = "cover", measure: Column | None = None) -> DataFrame:
    """Cube cells in classes that cover the same base cells (or have equal aggregates).

    Per class: number of cube cells, least and most specific level, rows.  A cover is named by the
    sum and count of its base cells' hashes, which an aggregate can build in one pass.
    """
    base = df.groupBy(*dims).agg(F.count("*").alias("n"), (F.sum(measure) if measure is not None else F.count("*").cast("double")).alias("total"))
    base = base.withColumn("h1", F.xxhash64(*dims).cast("decimal(38,0)")).withColumn("h2", F.hash(*dims).cast("long"))
    cube = base.cube(*dims).agg(F.sum("n").alias("n"), F.sum("total").alias("total"), F.count("*").alias("base"), F.sum("h1").alias("h1"), F.sum("h2").alias("h2"), F.grouping_id().alias("g"))
    cube = cube.withColumn("level", F.lit(len(dims)) - F.bit_count("g"))
    keys = ["n", "base", "h1", "h2"] if by == "cover" else ["total"]
    return cube.groupBy(*keys).agg(F.count("*").alias("cube_cells"), F.min("level").alias("lower"), F.max("level").alias("upper"), F.max("n").alias("rows"), F.max("total").alias("value"))


def macro(df: DataFrame, dims: list[str], measure: str) -> DataFrame:
    return df.groupBy(*dims).agg(F.count("*").alias("n"), F.sum(measure).alias("total"), F.min(measure).alias("low"), F.max(measure).alias("high"), F.avg(measure).alias("mean"))


def summarizable(df: DataFrame, child: str, parent: str, measure: str) -> DataFrame:
    """Is each child under one parent (disjoint), each under some parent (complete), and do totals agree?"""
    pairs = df.groupBy(child).agg(F.countDistinct(parent).alias("parents"), F.count_if(F.col(parent).isNull()).alias("orphans"))
    up = df.groupBy(parent).agg(F.sum(measure).alias("t")).agg(F.sum("t").alias("parent_total"))
    down = df.groupBy(child).agg(F.sum(measure).alias("t")).agg(F.sum("t").alias("child_total"))
    marks = pairs.agg((F.max("parents") <= 1).alias("disjoint"), (F.sum("orphans") == 0).alias("complete"))
    return marks.crossJoin(up).crossJoin(down)


def tolerance_compress(df: DataFrame, tolerance: dict[str, float]) -> DataFrame:
    """Rows in grid cells of twice the tolerance: representative midpoints and counts; no value is off by more."""
    cells = {c: F.floor(F.col(c) / (2 * t)) for c, t in tolerance.items()}
    grid = df.select(*[x.cast("long").alias(f"i_{c}") for c, x in cells.items()], *tolerance)
    marks = [(F.col(f"i_{c}") * (2 * t) + t).alias(c) for c, t in tolerance.items()]
    worst = F.greatest(*[F.max(F.abs(F.col(c) - (F.col(f"i_{c}") * (2 * t) + t)) / t) for c, t in tolerance.items()]) if len(tolerance) > 1 else F.max(F.abs(F.col(next(iter(tolerance))) - (F.col(f"i_{next(iter(tolerance))}") * (2 * next(iter(tolerance.values()))) + next(iter(tolerance.values())))) / next(iter(tolerance.values())))
    out = grid.groupBy(*[f"i_{c}" for c in tolerance]).agg(F.count("*").alias("n_rows"), worst.alias("worst"))
    return out.select(*marks, "n_rows", "worst")


def flat_fuzzy(df: DataFrame, variables: dict[str, Variable], quantifier: Variable) -> DataFrame:
    """Single-level summaries: attr, label, proportion (mean degree), quantifier and its degree."""
    terms = [(a, t) for a, v in variables.items() for t in v.terms]
    sums = df.agg(F.count("*").alias("n"), *[F.sum(membership(F.col(a), t)).alias(f"s{i}") for i, (a, t) in enumerate(terms)])
    rows = F.array(*[F.struct(F.lit(a).alias("attr"), F.lit(t.label).alias("label"), (F.col(f"s{i}") / F.col("n")).alias("proportion")) for i, (a, t) in enumerate(terms)])
    flat = sums.select(F.explode(rows).alias("x")).select("x.*")
    quantified = F.explode(F.array(*[F.struct(F.lit(t.label).alias("quantifier"), membership(F.col("proportion"), t).alias("degree")) for t in quantifier.terms]))
    return flat.withColumn("q", quantified).select("attr", "label", "proportion", "q.quantifier", "q.degree").where("degree > 0")


def decision_tree(df: DataFrame, features: list[str], label: str, depth: int = 4) -> str:
    """A learned tree as description of the label (numeric features)."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    rows = VectorAssembler(inputCols=features, outputCol="_f").transform(StringIndexer(inputCol=label, outputCol="_y").fit(df).transform(df))
    return DecisionTreeClassifier(featuresCol="_f", labelCol="_y", maxDepth=depth).fit(rows).toDebugString


def frequent_items(baskets: DataFrame, support: float = 0.1, confidence: float = 0.5) -> tuple[DataFrame, DataFrame]:
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=confidence).fit(baskets)
    return model.freqItemsets, model.associationRules


def both(columns: list[Column]) -> Column:
    return fold(lambda a, b: a & b, columns)


def raw_lattice(masks: list[list[int]], most: int = 64) -> tuple[int, int, int]:
    """The concept lattice of single rows, without summaries: (concepts, cover edges, pairs of rows compared).

    Rows enter one by one, each joined with all concepts found so far, so the cost grows with the
    square of the rows and more; only for inputs of at most ``most`` distinct rows.
    """
    if len(masks) > most:
        raise ValueError(f"more than {most} rows; summarize first")
    found: set[tuple[int, ...]] = set()
    for m in map(tuple, masks):
        found |= {tuple(a | b for a, b in zip(m, c, strict=True)) for c in found} | {m}
    inside = lambda a, b: a != b and all(x & ~y == 0 for x, y in zip(a, b, strict=True))
    edges = sum(1 for a in found for b in found if inside(a, b) and not any(inside(a, c) and inside(c, b) for c in found))
    return len(found), edges, len(masks) * (len(masks) - 1) // 2
