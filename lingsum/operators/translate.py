"""Translation: raw rows to graded labels, candidate tuples, and the distinct label combinations (cells).

Everything here is a Column expression or an aggregate; only attributes that can carry several
labels at once are exploded.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import Nominal, Variable, Vocabulary

GRADED = "array<struct<pos:int,grade:double>>"


def is_crisp(v) -> bool:
    if isinstance(v, Variable):
        return all(t.a == t.b and t.c == t.d for t in v.terms)
    return isinstance(v, Nominal) and v.is_crisp


def cook_value(value: Column, v, alpha: float = 0.0, top1: bool = False, null_policy: str = "drop", check_range: bool = False) -> Column:
    """All labels of a value with degree above ``alpha`` (at or above, if positive) as array of (pos, grade).

    Null policies: ``drop`` gives no label, ``vague`` all labels with degree 1, ``unknown`` the label
    after the last one.  A value outside the variable's range is incoherent: the label after that.
    """
    pairs = F.array(*[F.struct(F.lit(i).alias("pos"), g.cast("double").alias("grade")) for i, g in v.grades(value)])
    kept = F.filter(pairs, lambda p: (p["grade"] > 0) & (p["grade"] >= alpha))
    if top1:
        best = F.array_max(F.transform(kept, lambda p: F.struct(p["grade"].alias("grade"), (-p["pos"]).alias("at"))))
        kept = F.when(F.size(kept) > 0, F.array(F.struct((-best["at"]).alias("pos"), best["grade"].alias("grade")))).otherwise(kept)
    n = len(v.labels)
    if null_policy == "vague":
        missing = F.array(*[F.struct(F.lit(i).alias("pos"), F.lit(1.0).alias("grade")) for i in range(n)])
    elif null_policy == "unknown":
        missing = F.array(F.struct(F.lit(n).alias("pos"), F.lit(1.0).alias("grade")))
    else:
        missing = F.expr(f"cast(array() as {GRADED})")
    out = F.when(value.isNull(), missing.cast(GRADED))
    if check_range and isinstance(v, Variable):
        odd = F.array(F.struct(F.lit(n + 1).alias("pos"), F.lit(1.0).alias("grade"))).cast(GRADED)
        out = out.when((value < v.low) | (value > v.high), odd)
    return out.otherwise(kept.cast(GRADED))


def cook(df: DataFrame, bk: Vocabulary, **options) -> DataFrame:
    """The table with ``g_<attr>``, the graded labels of each attribute; other columns stay."""
    return df.select("*", *[cook_value(F.col(a), v, **options).alias(f"g_{a}") for a, v in bk.items()])


def candidates(cooked: DataFrame, bk: Vocabulary) -> DataFrame:
    """One row per combination of labels of a row: ``p_<attr>`` positions, ``d_<attr>`` degrees, ``share``.

    Shares are products of degrees, scaled to sum to 1 for each row, so they add up to the number of rows.
    """
    out, share = cooked, F.lit(1.0)
    for a, v in bk.items():
        g = f"g_{a}"
        if is_crisp(v):
            out = out.where(F.size(g) > 0).withColumns({f"p_{a}": F.col(g)[0]["pos"], f"d_{a}": F.col(g)[0]["grade"]}).drop(g)
            continue
        total = F.aggregate(g, F.lit(0.0), lambda s, p: s + p["grade"])
        out = out.withColumn(f"t_{a}", total).withColumn("_x", F.explode(g)).withColumns({f"p_{a}": F.col("_x.pos"), f"d_{a}": F.col("_x.grade")}).drop("_x", g)
        share = share * F.col(f"d_{a}") / F.col(f"t_{a}")
    return out.withColumn("share", share).drop(*[f"t_{a}" for a in bk])


def cells(cand: DataFrame, bk: Vocabulary, order: str | None = None) -> DataFrame:
    """Distinct combinations: positions, weight, n_cand, largest and summed degrees, first place in ``order``."""
    attrs = list(bk)
    first = [F.min(order).alias("first_seen")] if order else []
    return cand.groupBy(*[f"p_{a}" for a in attrs]).agg(
        F.sum("share").alias("weight"), F.count("*").alias("n_cand"),
        F.array(*[F.max(f"d_{a}") for a in attrs]).alias("gmax"), F.array(*[F.sum(f"d_{a}") for a in attrs]).alias("gsum"), *first,
    )


def cell_id(bk: Vocabulary) -> Column:
    """Mixed-radix number of a combination; exact while the product of vocabulary sizes is below 2^63."""
    out = F.lit(0).cast("long")
    for a, v in bk.items():
        out = out * (len(v.labels) + 2) + F.col(f"p_{a}")
    return out


def with_masks(table: DataFrame, bk: Vocabulary) -> DataFrame:
    """Add ``masks``: one bit per attribute."""
    return table.withColumn("masks", F.array(*[F.expr(f"shiftleft(1L, p_{a})") for a in bk]))


def signatures(cooked: DataFrame, bk: Vocabulary) -> DataFrame:
    """Rows with equal label sets counted together: ``s_<attr>`` masks and n_rows."""
    sets = {f"s_{a}": F.aggregate(f"g_{a}", F.lit(0).cast("long"), lambda acc, p: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), p["pos"]))) for a in bk}
    return cooked.select(*[c.alias(k) for k, c in sets.items()]).groupBy(*sets).agg(F.count("*").alias("n_rows"))


def cells_of(df: DataFrame, bk: Vocabulary, order: str | None = None, **options) -> DataFrame:
    keep = [c for c in (order,) if c]
    cooked = cook(df, bk, **options).select(*keep, *[f"g_{a}" for a in bk])
    return cells(candidates(cooked, bk), bk, order)


def label(a: str, v) -> Column:
    """The label at position ``p_<attr>``; the two extra positions are unknown and incoherent."""
    names = [*v.labels, "unknown", "incoherent"]
    return F.get(F.array(*[F.lit(x) for x in names]), F.col(f"p_{a}"))


def labels(table: DataFrame, bk: Vocabulary) -> DataFrame:
    """Replace positions by label columns named like the attributes."""
    return table.select(*[label(a, v).alias(a) for a, v in bk.items()], *[c for c in table.columns if c not in {f"p_{a}" for a in bk} and c not in bk])


def label_measures(table: DataFrame, bk: Vocabulary, grade: str = "max", support: str = "share") -> DataFrame:
    """attr, label, satisfaction, support over a table of cells."""
    attrs = list(bk)
    rows = F.array(*[F.struct(F.lit(a).alias("attr"), label(a, v).alias("label"), F.col("gmax")[i].alias("top"), F.col("gsum")[i].alias("sum")) for i, (a, v) in enumerate(bk.items())])
    flat = table.select(F.explode(rows).alias("x"), "weight", "n_cand").select("x.*", "weight", "n_cand")
    satisfaction = F.max("top") if grade == "max" else F.sum("sum") / F.sum("n_cand")
    held = F.sum("weight") if support == "share" else F.sum("n_cand").cast("double")
    assert attrs
    return flat.groupBy("attr", "label").agg(satisfaction.alias("satisfaction"), held.alias("support"))


def identity_vocabulary(df: DataFrame, columns: list[str], most: int = 63) -> Vocabulary:
    """No translation: the distinct values of each column are its labels (at most ``most`` of them)."""
    bk: Vocabulary = {}
    for c in columns:
        values = [r[0] for r in df.select(F.col(c).cast("string")).distinct().orderBy(c).limit(most + 1).collect()]
        if len(values) > most:
            raise ValueError(f"{c} has more than {most} values; use a taxonomy or a dictionary join")
        bk[c] = Nominal(c, tuple(values))
    return bk


def dictionary(df: DataFrame, columns: list[str], parts: int = 1024) -> DataFrame:
    """Numbers for the distinct values of columns of any size: attr, value, id (dense for each attribute).

    Values are numbered within hash parts and shifted by the counts of the parts before.
    """
    from pyspark.sql import Window

    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("attr"), F.col(c).cast("string").alias("value")) for c in columns])).alias("x")
    values = df.select(pairs).select("x.*").distinct().withColumn("_part", F.pmod(F.xxhash64("value"), F.lit(parts)))
    counts = values.groupBy("attr", "_part").agg(F.count("*").alias("_n"))
    before = Window.partitionBy("attr").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # over parts
    offsets = counts.select("attr", "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    place = F.row_number().over(Window.partitionBy("attr", "_part").orderBy("value")) - 1
    return values.withColumn("_at", place).join(F.broadcast(offsets), ["attr", "_part"]).select("attr", "value", (F.col("_at") + F.col("_before")).cast("long").alias("id"))


def raw_cells(df: DataFrame, words: DataFrame) -> DataFrame:
    """Cells of untranslated columns: numbers of a dictionary as ``i_<attr>``, and n.  Equal rows are counted first.

    In the worst case there are as many cells as rows; label sets of over 63 labels have no masks, so
    such cells are counted, joined and compared, but not clustered.
    """
    attrs = sorted(r[0] for r in words.select("attr").distinct().collect())  # a row per column
    out = df.select(*[F.col(a).cast("string").alias(a) for a in attrs]).groupBy(*attrs).agg(F.count("*").alias("n"))
    for a in attrs:
        of = words.where(F.col("attr") == a).select(F.col("value").alias("_value"), F.col("id").alias(f"i_{a}"))
        out = out.join(of, F.col(a).eqNullSafe(F.col("_value"))).drop(a, "_value")
    return out


def undictionary(cells: DataFrame, words: DataFrame) -> DataFrame:
    """Numbers turned back into values."""
    for c in [c for c in cells.columns if c.startswith("i_")]:
        of = words.where(F.col("attr") == c[2:]).select(F.col("id").alias(c), F.col("value").alias(c[2:]))
        cells = cells.join(of, c).drop(c)
    return cells


def nominal_join(df: DataFrame, column: str, table: DataFrame, most: int = 100_000) -> DataFrame:
    """``pos`` of each value by a vocabulary table (label, pos), for vocabularies too large for literals."""
    small = table.limit(most + 1).count() <= most
    words = table.select(F.col("label").alias(column), "pos")
    return df.join(F.broadcast(words) if small else words, column)


def cells_from_cooked(df: DataFrame, bk: Vocabulary, order: str | None = None) -> DataFrame:
    """Cells of a table whose columns already hold labels."""
    first = [F.min(order).alias("first_seen")] if order else []
    whole = {a for a, kind in df.dtypes if kind in ("tinyint", "smallint", "int", "bigint")}
    at = df.select(*[v.position(F.col(a), a in whole).alias(f"p_{a}") for a, v in bk.items()], *([order] if order else []))
    ones = F.array(*[F.lit(1.0) for _ in bk])
    out = at.groupBy(*[f"p_{a}" for a in bk]).agg(F.count("*").alias("n_cand"), *first)
    return out.withColumns({"weight": F.col("n_cand").cast("double"), "gmax": ones, "gsum": F.transform(ones, lambda x: x * F.col("n_cand"))})


def leaf_curve(cand: DataFrame, bk: Vocabulary, order: str, step: int) -> DataFrame:
    """bucket, new_cells, total_cells: cells met for the first time per ``step`` places of ``order``."""
    from pyspark.sql import Window

    first = cand.groupBy(*[f"p_{a}" for a in bk]).agg(F.min(order).alias("first_seen"))
    buckets = first.groupBy(F.floor(F.col("first_seen") / step).cast("long").alias("bucket")).agg(F.count("*").alias("new_cells"))
    # the window runs over few buckets, not over rows
    return buckets.withColumn("total_cells", F.sum("new_cells").over(Window.orderBy("bucket")))
