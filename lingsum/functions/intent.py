"""Label sets as bit masks, one long per attribute, and the measures on them as Column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def sigma(masks: Column, sizes: list[int]) -> Column:
    """1 when every attribute has one label, 0 when every attribute has all of its labels."""
    used = [(i, m) for i, m in enumerate(sizes) if m > 1]
    if not used:
        return F.lit(1.0)
    part = lambda i, m: F.greatest((F.lit(float(m)) - F.bit_count(F.get(masks, F.lit(i)))) / float(m - 1), F.lit(0.0))  # noqa: E731  labels outside the vocabulary count too
    return sum((part(i, m) for i, m in used), F.lit(0.0)) / float(len(used))


def dissimilarity(a: Column, b: Column, n: int, kind: str = "jaccard") -> Column:
    """Mean over attributes of the share of labels that two sets do not have in common."""
    if kind not in ("jaccard", "dice", "overlap"):
        raise ValueError("label sets have jaccard, dice and overlap; see graded_dissimilarity for degrees and weights")
    total = F.lit(0.0)
    for i in range(n):
        x, y = F.get(a, F.lit(i)), F.get(b, F.lit(i))
        both, either = F.bit_count(x.bitwiseAND(y)), F.bit_count(x.bitwiseOR(y))
        if kind == "jaccard":
            likeness = both / either
        elif kind == "dice":
            likeness = 2.0 * both / (F.bit_count(x) + F.bit_count(y))
        else:
            likeness = both / F.least(F.bit_count(x), F.bit_count(y))
        total = total + (1.0 - likeness)
    return total / float(n)


def graded_dissimilarity(a: Column, b: Column) -> Column:
    """1 - sum of smaller over sum of larger degrees, for maps from label to degree (or support)."""
    zero = F.lit(0.0)
    pairs = F.map_values(F.map_zip_with(a, b, lambda _, x, y: F.struct(F.least(F.coalesce(x, zero), F.coalesce(y, zero)).alias("lo"), F.greatest(F.coalesce(x, zero), F.coalesce(y, zero)).alias("hi"))))
    low = F.aggregate(pairs, F.lit(0.0), lambda s, p: s + p["lo"])
    high = F.aggregate(pairs, F.lit(0.0), lambda s, p: s + p["hi"])
    return 1.0 - low / high


def subsumes(z: Column, t: Column, n: int) -> Column:
    """Does every label of ``t`` occur in ``z``?"""
    out = F.lit(True)
    for i in range(n):
        out = out & (F.get(t, F.lit(i)).bitwiseAND(F.bitwise_not(F.get(z, F.lit(i)))) == 0)
    return out


def intersects(z: Column, t: Column, n: int) -> Column:
    """Do the two boxes share a combination, that is a label of every attribute?"""
    out = F.lit(True)
    for i in range(n):
        out = out & (F.get(t, F.lit(i)).bitwiseAND(F.get(z, F.lit(i))) != 0)
    return out


def decode(mask: Column, labels: tuple[str, ...]) -> Column:
    """The labels of a mask, in vocabulary order."""
    every = F.array(*[F.lit(x) for x in labels])
    return F.filter(every, lambda _, i: F.getbit(mask, i) == 1)


def collect_masks(column: str, n: int) -> Column:
    """Union of label sets over a group: an OR per attribute."""
    return F.array(*[F.bit_or(F.get(F.col(column), F.lit(i))) for i in range(n)])


def aggregate_quality(t: Column, c: Column, how: str = "mean", alpha: float = 0.5) -> Column:
    """Typicality and contrast in one number."""
    if how == "product":
        return t * c
    if how == "min":
        return F.least(t, c)
    if how == "harmonic":
        return F.when(t + c > 0, 2 * t * c / (t + c)).otherwise(0.0)
    return alpha * t + (1 - alpha) * c
