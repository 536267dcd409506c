"""Background knowledge: linguistic variables over numbers, nominal vocabularies and taxonomies."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

INF = math.inf
#: Labels of one attribute must fit the non-sign bits of a long.
MOST_LABELS = 63


@dataclass(frozen=True)
class Trapezoid:
    """A label with degree 0 outside (a, d), 1 on [b, c] and linear flanks; infinite ends are shoulders."""

    label: str
    a: float
    b: float
    c: float
    d: float


def membership(value: Column, t: Trapezoid) -> Column:
    """Degree to which a number carries the label; null stays null."""
    out = F.when(value.isNull(), F.lit(None).cast("double"))
    if t.a != -INF:
        out = out.when(value <= t.a, 0.0)
    if t.b not in (-INF, t.a):
        out = out.when(value < t.b, (value - t.a) / (t.b - t.a))
    if t.c == INF:
        return out.otherwise(1.0)
    out = out.when(value <= t.c, 1.0)
    if t.d not in (INF, t.c):
        out = out.when(value < t.d, (t.d - value) / (t.d - t.c))
    return out.otherwise(0.0)


@dataclass(frozen=True)
class Variable:
    """A numeric attribute's labels, in order; ``low``..``high`` bound values taken as coherent."""

    name: str
    terms: tuple[Trapezoid, ...]
    low: float = -INF
    high: float = INF

    @property
    def labels(self) -> tuple[str, ...]:
        return tuple(t.label for t in self.terms)

    def grades(self, value: Column) -> list[tuple[int, Column]]:
        return [(i, membership(value, t)) for i, t in enumerate(self.terms)]

    def crisp(self) -> Variable:
        """One label per value: neighbours are cut where their degrees cross."""
        cuts = [-INF]
        for left, right in zip(self.terms, self.terms[1:], strict=False):
            up, down = right.b - right.a, left.d - left.c
            cuts.append((right.a * down + left.d * up) / (up + down) if up + down else left.d)
        cuts.append(INF)
        return replace(self, terms=tuple(Trapezoid(t.label, lo, lo, hi, hi) for t, lo, hi in zip(self.terms, cuts, cuts[1:], strict=False)))

    def coarsen(self, parents: dict[str, str]) -> Variable:
        """Merge neighbouring labels that share a parent."""
        out: list[Trapezoid] = []
        for t in self.terms:
            name = parents.get(t.label, t.label)
            if out and out[-1].label == name:
                out[-1] = replace(out[-1], c=t.c, d=t.d)
            else:
                out.append(replace(t, label=name))
        return replace(self, terms=tuple(out))

    def label_range(self, label: str) -> tuple[float, float]:
        """Values outside this open range cannot carry the label; used to push label filters to scans."""
        t = next(t for t in self.terms if t.label == label)
        return t.a, t.d


@dataclass(frozen=True)
class Nominal:
    """Values are their own labels, or map to several graded labels."""

    name: str
    labels: tuple[str, ...]
    graded: dict[str, tuple[tuple[str, float], ...]] = field(default_factory=dict, hash=False)

    @property
    def is_crisp(self) -> bool:
        return not self.graded

    def grades(self, value: Column) -> list[tuple[int, Column]]:
        out = []
        for i, label in enumerate(self.labels):
            if not self.graded:
                out.append((i, F.when(value == label, 1.0).otherwise(0.0)))
                continue
            case = F.lit(0.0)
            for raw, pairs in self.graded.items():
                for name, grade in pairs:
                    if name == label:
                        case = F.when(value == raw, grade).otherwise(case)
            out.append((i, case))
        return out

    def position(self, value: Column, whole: bool = False) -> Column:
        """``whole``: the values are whole numbers; they are compared as such where the labels are numbers too."""
        if whole and all(x.lstrip("-").isdecimal() and x == str(int(x)) for x in self.labels):
            return F.array_position(F.array(*[F.lit(int(x)).cast("long") for x in self.labels]), value.cast("long")).cast("int") - 1
        return F.array_position(F.array(*[F.lit(x) for x in self.labels]), value.cast("string")).cast("int") - 1


@dataclass(frozen=True)
class Taxonomy:
    """Is-a levels of a nominal attribute: each maps values of the level below to their parents."""

    name: str
    levels: tuple[dict[str, str], ...]

    def climb(self, value: Column, level: int) -> Column:
        """A value of level ``level - 1`` replaced by its parent; values without one become 'any'."""
        if level > len(self.levels):
            return F.lit("any")
        pairs = [F.lit(x) for kv in sorted(self.levels[level - 1].items()) for x in kv]
        return F.coalesce(F.element_at(F.create_map(*pairs), value.cast("string")), F.lit("any"))


Vocabulary = dict  # attribute name -> Variable | Nominal, in attribute order


def to_json(bk: Vocabulary) -> str:
    out = []
    for name, v in bk.items():
        if isinstance(v, Variable):
            out.append({"attr": name, "low": v.low, "high": v.high, "terms": [[t.label, t.a, t.b, t.c, t.d] for t in v.terms]})
        else:
            out.append({"attr": name, "labels": v.labels, "graded": {k: list(p) for k, p in v.graded.items()}})
    return json.dumps(out)


def from_json(text: str) -> Vocabulary:
    bk: Vocabulary = {}
    for x in json.loads(text):
        if "terms" in x:
            bk[x["attr"]] = Variable(x["attr"], tuple(Trapezoid(*t) for t in x["terms"]), x["low"], x["high"])
        else:
            bk[x["attr"]] = Nominal(x["attr"], tuple(x["labels"]), {k: tuple(map(tuple, p)) for k, p in x["graded"].items()})
    return bk


def validate(bk: Vocabulary, df: DataFrame | None = None) -> list[str]:
    """Issues: too many labels, unordered trapezoids, degrees that do not sum to 1, uncovered data."""
    issues = []
    for name, v in bk.items():
        if len(v.labels) > MOST_LABELS:
            issues.append(f"{name}: more than {MOST_LABELS} labels")
        if isinstance(v, Variable):
            for t in v.terms:
                if not t.a <= t.b <= t.c <= t.d:
                    issues.append(f"{name}.{t.label}: ends out of order")
            for left, right in zip(v.terms, v.terms[1:], strict=False):
                if (left.c, left.d) != (right.a, right.b):
                    issues.append(f"{name}: {left.label} and {right.label} do not sum to 1")
        elif v.graded:
            issues += [f"{name}: degrees of {raw} sum to {sum(g for _, g in p)}" for raw, p in v.graded.items() if abs(sum(g for _, g in p) - 1) > 1e-9]
    if df is not None:
        numeric = [(n, v) for n, v in bk.items() if isinstance(v, Variable) and n in df.columns]
        if numeric:
            row = df.agg(*[f(n).alias(f"{k}_{n}") for n, _ in numeric for k, f in (("lo", F.min), ("hi", F.max))]).first()
            for n, v in numeric:
                if row[f"lo_{n}"] is not None and (row[f"lo_{n}"] <= v.terms[0].a or row[f"hi_{n}"] >= v.terms[-1].d):
                    issues.append(f"{n}: values outside the labels")
    return issues


def from_quantiles(df: DataFrame, column: str, k: int, overlap: float = 0.25) -> Variable:
    """k labels cut at quantiles, neighbours overlapping by a share of the narrower part."""
    cuts = df.agg(F.percentile_approx(column, [i / k for i in range(k + 1)], 10_000)).first()[0]
    inner = sorted(set(cuts[1:-1]))
    ends = [cuts[0], *inner, cuts[-1]]
    terms, before = [], (-INF, -INF)
    for i, cut in enumerate(inner):
        half = overlap * min(ends[i + 1] - ends[i], ends[i + 2] - ends[i + 1]) / 2
        terms.append(Trapezoid(f"q{i + 1}", *before, cut - half, cut + half))
        before = (cut - half, cut + half)
    terms.append(Trapezoid(f"q{len(inner) + 1}", *before, INF, INF))
    return Variable(column, tuple(terms))


#: Translators by name: a function from a value Column to graded labels (see ``translate.cook``).
TRANSLATORS: dict[str, object] = {}


def register_translator(name: str, labels: tuple[str, ...], grades) -> None:
    """Register ``grades``: value Column -> list of (position, degree Column), for any column type."""
    TRANSLATORS[name] = Custom(name, labels, grades)


@dataclass(frozen=True)
class Custom:
    name: str
    labels: tuple[str, ...]
    rule: object = None

    def grades(self, value: Column) -> list[tuple[int, Column]]:
        return self.rule(value)
