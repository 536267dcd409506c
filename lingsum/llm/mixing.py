"""Mixing sources to target weights by capped water-filling, with DataFrame functions only.

Every source asks for words in proportion to its weight and is clamped at ``cap`` epochs of its
own size; what clamped sources leave is shared by weight among the others until none exceeds its
cap.  The level at which that ends has a closed form over the sources sorted by cap / weight, so
no iteration is needed.  A source with rate target / size then gives every document
floor(rate) times whole, and the fraction left is one more whole repetition of some documents:
those of smallest seeded hash, up to the hash where their words come nearest to the target.  The
cut is found from a histogram of hash bins and an ordered walk through one bin alone.

Defined cases: a null or empty text has size 0 and gives 0 words; null is a source of its own and
sorts last; sources without words have target 0; documents of equal hash are ordered by id; rows
that repeat id and text are taken one by one, as many as come nearest to the target (which of them
is left to the order of the input); columns of any name may be mixed; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lingsum.llm.common import WORD, lookup, saved

BINS = 4096


def words(text: str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: tuple[float, ...] = (5.0, 2.0, 1.0), total: float = 1.5, cap: float = 2.0) -> DataFrame:
    """source, source_size, target from one row (source, source_size) per source.

    The windows run over sources, not documents.
    """
    in_order = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(in_order) - 1, F.lit(len(weights))) + 1).cast("int"))
    rows = sizes.withColumn("w", weight).withColumn("top", cap * F.col("source_size"))
    by_level = Window.orderBy(F.col("top") / F.col("w"), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    rows = rows.withColumn("full", F.coalesce(F.sum("top").over(by_level.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
    rows = rows.withColumn("open", F.sum("w").over(by_level.rowsBetween(0, Window.unboundedFollowing)))
    rows = rows.withColumn("asked", total * F.sum("source_size").over(everything))
    # with this source and all later ones open, the level is (asked - full) / open; the first
    # source whose own cap is not below that level fixes it
    rows = rows.withColumn("level", (F.col("asked") - F.col("full")) / F.col("open"))
    fits = F.when(F.col("level") * F.col("w") <= F.col("top"), F.struct(F.col("top") / F.col("w"), F.col("level").alias("level")))
    rows = rows.withColumn("level", F.min(fits).over(everything)["level"])
    target = F.least(F.col("top"), F.coalesce(F.col("level") * F.col("w"), F.col("top")))
    return rows.select("source", "source_size", target.cast("double").alias("target"))


def repetitions(df: DataFrame, whole_rows: bool = False, doc_id: str = "doc_id", text: str = "text", source: str = "source", seed: int = 0, weights: tuple[float, ...] = (5.0, 2.0, 1.0), total: float = 1.5, cap: float = 2.0, bins: int = BINS) -> DataFrame:
    """doc_id, source, size, source_size, target and reps (whole repetitions) of every row; with ``whole_rows``
    also the row as a struct ``row``, so that no column of ``df`` meets those made here."""
    draw = F.xxhash64(F.lit(seed), F.col(doc_id), F.xxhash64(F.coalesce(F.col(text), F.lit(""))))
    row = [F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row")] if whole_rows else []
    rows = df.select(*row, F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), words(text).alias("size"), draw.alias("draw"))
    rows = rows.withColumn("bin", F.pmod(F.shiftrightunsigned("draw", 20), F.lit(bins)).cast("int"))
    if not whole_rows:
        rows = saved(rows)
    bars = saved(rows.groupBy("source", "bin").agg(F.sum("size").alias("bar")))
    sizes = bars.groupBy("source").agg(F.sum("bar").alias("source_size"))
    aims = targets(sizes, weights, total, cap)
    aims = aims.withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
    # a rate within rounding of a whole number is that number
    aims = aims.withColumn("whole", F.when(F.abs(F.col("rate") - F.round("rate")) < 1e-12, F.round("rate")).otherwise(F.floor("rate")).cast("long"))
    aims = aims.withColumn("rest", F.greatest(F.col("target") - F.col("whole") * F.col("source_size"), F.lit(0.0)))
    up_to = Window.partitionBy("source").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    climb = lookup(bars, aims.select("source", "rest"), ["source"]).withColumn("upto", F.sum("bar").over(up_to))
    crossing = climb.where((F.col("upto") > F.col("rest")) & (F.col("upto") - F.col("bar") <= F.col("rest"))).groupBy("source").agg(F.min("bin").alias("cut"), F.min(F.col("upto") - F.col("bar")).alias("below"))
    plan = saved(aims.join(crossing, aims["source"].eqNullSafe(crossing["source"]), "left").drop(crossing["source"]))
    rows = lookup(rows, plan, ["source"])
    # rows of one draw and id are copies; the walk through the crossing bin counts them together
    inside = rows.where((F.col("bin") == F.col("cut")) & (F.col("size") > 0)).groupBy("source", "draw", "doc_id", "size").agg(F.count("*").alias("copies"), F.first("rest").alias("rest"), F.first("below").alias("below"))
    walk = Window.partitionBy("source").orderBy("draw", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    inside = inside.withColumn("before", F.col("below") + F.coalesce(F.sum(F.col("size") * F.col("copies")).over(walk), F.lit(0)))
    # the copy that crosses the target is taken if that ends nearer to it
    inside = inside.withColumn("some", F.least(F.col("copies"), F.floor((F.col("rest") - F.col("before")) / F.col("size") + 0.5))).where("some > 0")
    near = inside.groupBy("source").agg(F.max(F.struct("draw", "doc_id", "size", "some", "copies")).alias("last"))
    rows = lookup(rows, saved(plan.select("source").join(near.withColumnRenamed("source", "_s"), F.col("source").eqNullSafe(F.col("_s")), "left").select("source", "last")), ["source"])
    here = F.struct("draw", "doc_id", "size")
    last = F.struct(F.col("last.draw").alias("draw"), F.col("last.doc_id").alias("doc_id"), F.col("last.size").alias("size"))
    extra = (F.col("bin") < F.coalesce(F.col("cut"), F.lit(bins if total else 0))) | (F.col("bin") == F.col("cut")) & F.col("last").isNotNull() & (here <= last)
    partly = (F.col("bin") == F.col("cut")) & F.coalesce(here.eqNullSafe(last) & (F.col("last.some") < F.col("last.copies")), F.lit(False))
    rows = rows.withColumns({"some": (F.col("rest") > 0) & F.coalesce(extra, F.lit(False)), "partly": F.coalesce(partly, F.lit(False))})
    if not near.where("last.some < last.copies").isEmpty():
        rows = rows.where(~F.col("partly")).unionByName(some_copies(rows.where("partly")))
    reps = F.when(F.col("size") > 0, F.col("whole") + F.col("some").cast("long")).otherwise(F.lit(0)).cast("long")
    return rows.select(*(["row"] if whole_rows else []), "doc_id", "source", "size", "source_size", "target", F.least(reps, F.lit(int(cap))).alias("reps"))


def some_copies(rows: DataFrame, parts: int = 1024) -> DataFrame:
    """Of each source's copies of one row, the wanted number; counted by parts, so that no task numbers them all."""
    rows = saved(rows.withColumn("_part", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(parts)).cast("int")))
    counts = rows.groupBy("source", "_part").agg(F.count("*").alias("_n"))
    before = Window.partitionBy("source").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # over parts
    offsets = saved(counts.select("source", "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before")))
    place = F.row_number().over(Window.partitionBy("source", "_part").orderBy("draw"))
    placed = lookup(rows.withColumn("_at", place), offsets, ["source", "_part"])
    return placed.withColumn("some", F.col("_at") + F.col("_before") <= F.col("last.some")).drop("_part", "_at", "_before")


def mix_digest(df: DataFrame, **options) -> DataFrame:
    """doc_id, size, source_size, target and taken: the words that the mix takes of each document."""
    rows = repetitions(df, **options)
    return rows.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("reps")).cast("long").alias("taken"))


def mix(df: DataFrame, **options) -> DataFrame:
    """The mixed table: every row of ``df`` as often as the mix takes it, with the columns of ``df``."""
    rows = repetitions(df, True, **options)
    return rows.select("row", F.explode(F.array_repeat(F.lit(1), F.col("reps").cast("int"))).alias("again")).select("row.*")
