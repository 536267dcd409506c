"""Toxicity scores: gradient-boosted trees over dense text features, calibrated by isotonic regression.

Features are rates of the whole text: density of two lexicons learned from the labelled rows,
how many lexicon hits stand near a second-person word, obfuscated hits (digits or signs for
letters), capitals, punctuation, exclamation marks, digits, drawn-out letters and length.

Defined cases: a null text is the empty text and gets the score of its features; without any
labelled training row every score is 0; label rows that repeat an id count once with their
largest label, null labels not at all; rows with a null id count as held out.  Further columns
are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lingsum.llm.common import by_bytes, lean

#: The bounded training sample: labelled documents, longest document used; words per lexicon.
SAMPLE_DOCS, SAMPLE_BYTES, LEXICON = 12_000, 131_072, 400

# fixed values: second-person words of the four languages
SECOND = frozenset("you your yours yourself u ur du dich dir dein deine euch ihr tu te toi ton ta vous votre usted ustedes vosotros ti".split())
# fixed values: signs and digits that stand for letters
LEET = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"})
EDGE = ".,;:!?\"'()[]{}<>|&%$#*-_~`^+=/\\"
DRAWN = re.compile(r"([^\W\d_])\1\1")
FEATURES = 17
NEAR = 4


def bare_words(text: str) -> list[str]:
    return [w.strip(EDGE) for w in text.lower().split()]


def plain(word: str) -> str:
    """The word with signs for letters read as letters and other signs dropped."""
    return "".join(c for c in word.translate(LEET) if c.isalpha())


def features(text: str, strong: frozenset[str], weak: frozenset[str]) -> list[float]:
    words = bare_words(text)
    n = len(words) or 1
    hits = [i for i, w in enumerate(words) if w in strong]
    soft = sum(w in weak for w in words)
    odd = [(i, w) for i, w in enumerate(words) if not w.isalpha() and any(map(str.isalpha, w))]
    hidden = [i for i, w in odd if plain(w) in strong]
    second = [i for i, w in enumerate(words) if w in SECOND]
    marks = np.asarray(second)
    every = hits + hidden
    near = sum(bool(len(marks) and np.abs(marks - i).min() <= NEAR) for i in every)
    spelled = sum(1 for m in re.finditer(r"(?:\b\w[\s.\-_*]){2,}\w\b", text) if plain(m[0].lower()) in strong) if len(words) > 2 else 0
    counts = np.bincount(np.frombuffer(text.encode("utf-8", "replace"), np.uint8), minlength=256)
    size = max(int(counts.sum()), 1)
    upper, lower = int(counts[65:91].sum()), int(counts[97:123].sum())
    digits = int(counts[48:58].sum())
    signs = int(counts[33:48].sum() + counts[58:65].sum() + counts[91:97].sum() + counts[123:127].sum())
    gaps = np.diff(every) if len(every) > 1 else np.zeros(0)
    return [
        np.log1p(len(words)), len(hits) / n, np.log1p(len(hits)), soft / n, len(hidden) / n, near / n, near / (len(every) or 1), len(second) / n,
        upper / max(upper + lower, 1), signs / size, counts[33] / size, digits / size, len(odd) / n, spelled / n, len(DRAWN.findall(text)) / n,
        sum(map(len, words)) / n, float(np.abs(gaps).min()) if len(gaps) else 0.0,
    ]


@dataclass
class Forest:
    """Boosted trees of fixed depth on binned features; every tree is three arrays in heap order."""

    edges: list[np.ndarray]
    base: float
    trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]]
    depth: int

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], axis=1) if len(self.edges) else np.zeros((len(x), 0), int)

    def raw(self, x: np.ndarray) -> np.ndarray:
        b, out = self.bins(x), np.full(len(x), self.base)
        rows = np.arange(len(x))
        for feature, cut, value in self.trees:
            at = np.zeros(len(x), dtype=np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (b[rows, feature[at]] > cut[at])
            out += value[at]
        return out


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 120, depth: int = 3, rate: float = 0.1, most_bins: int = 48, least: float = 4.0) -> Forest:
    """Newton boosting of the logistic loss on histograms."""
    n, width = x.shape
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, most_bins + 1)[1:-1])) for j in range(width)]
    rate_one = np.clip(y.mean(), 1e-4, 1 - 1e-4)
    forest = Forest(edges, float(np.log(rate_one / (1 - rate_one))), [], depth)
    b = forest.bins(x)
    bins = most_bins + 1
    flat = b + np.arange(width) * bins
    score = np.full(n, forest.base)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        grad, hess = y - p, np.maximum(p * (1 - p), 1e-6)
        feature, cut, value = np.zeros(2 ** (depth + 1), np.int64), np.full(2 ** (depth + 1), bins), np.zeros(2 ** (depth + 1))
        at = np.zeros(n, np.int64)
        for level in range(depth):
            first = 2**level - 1
            key = ((at - first)[:, None] * (width * bins) + flat).ravel()
            shape = (2**level, width, bins)
            g = np.bincount(key, np.repeat(grad, width), np.prod(shape)).reshape(shape)
            h = np.bincount(key, np.repeat(hess, width), np.prod(shape)).reshape(shape)
            gl, hl = g.cumsum(2), h.cumsum(2)
            gt, ht = gl[:, :, -1:], hl[:, :, -1:]
            gain = gl**2 / (hl + 1) + (gt - gl) ** 2 / (ht - hl + 1) - gt**2 / (ht + 1)
            gain[(hl < least / 4) | (ht - hl < least / 4)] = -1
            best = gain.reshape(2**level, -1).argmax(1)
            ok = gain.reshape(2**level, -1).max(1) > 1e-6
            nodes = first + np.arange(2**level)
            feature[nodes] = np.where(ok, best // bins, 0)
            cut[nodes] = np.where(ok, best % bins, bins)
            at = 2 * at + 1 + (b[np.arange(n), feature[at]] > cut[at])
        leaf = np.bincount(at, grad, 2 ** (depth + 1)) / (np.bincount(at, hess, 2 ** (depth + 1)) + 1.0)
        value[:] = rate * leaf
        score += value[at]
        forest.trees.append((feature, cut, value))
    return forest


def isotonic(raw: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: the knots of the non-decreasing law of y given the raw score."""
    order = np.argsort(raw, kind="stable")
    blocks: list[list[float]] = []  # sum of y, count, sum of raw
    for r, t in zip(raw[order].tolist(), y[order].tolist(), strict=True):
        blocks.append([t, 1.0, r])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            last = blocks.pop()
            for i in range(3):
                blocks[-1][i] += last[i]
    # one pseudo-row of each class keeps ends away from certainty
    return np.array([b[2] / b[1] for b in blocks]), np.array([(b[0] + 0.02) / (b[1] + 0.04) for b in blocks])


@dataclass
class ToxicityModel:
    strong: frozenset[str]
    weak: frozenset[str]
    forest: Forest | None
    knots: tuple[np.ndarray, np.ndarray] | None

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.forest is None:
            return np.zeros(len(x))
        return np.clip(np.interp(self.forest.raw(x), *self.knots), 0.0, 1.0)


def feature_rows(texts: pa.Array, strong: frozenset[str], weak: frozenset[str]) -> np.ndarray:
    return np.array([features(t.as_py() or "", strong, weak) for t in texts], dtype=np.float64).reshape(len(texts), FEATURES)


def learn_lexicons(sample: DataFrame, text: str, label: str) -> tuple[frozenset[str], frozenset[str]]:
    """Words whose document frequency among toxic rows stands out against the others."""
    word = F.explode(F.array_distinct(F.split(F.lower(F.col(text)), r"[^\p{L}]+"))).alias("word")
    rows = sample.select(label, word).where(F.length("word") > 1)
    n1, n0 = sample.agg(F.count_if(F.col(label) == 1), F.count_if(F.col(label) == 0)).first()
    if not n1 or not n0:
        return frozenset(), frozenset()
    stats = rows.groupBy("word").agg(F.count_if(F.col(label) == 1).alias("a"), F.count_if(F.col(label) == 0).alias("b"))
    odds = F.log((F.col("a") + 0.5) / (n1 + 1.0)) - F.log((F.col("b") + 0.5) / (n0 + 1.0))
    stats = stats.where(F.col("a") >= max(3, n1 // 200)).withColumn("odds", odds).where("odds > 1.2")
    found = stats.orderBy(F.desc("odds"), F.desc("a"), "word").limit(LEXICON).collect()
    return frozenset(r["word"] for r in found if r["odds"] > 2.5), frozenset(r["word"] for r in found if r["odds"] <= 2.5)


def fit(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", label: str = "toxic", rows: int = SAMPLE_DOCS, longest: int = SAMPLE_BYTES) -> ToxicityModel:
    """Fit on about ``rows`` labelled documents, picked by the hash of their ids; the caller has removed held-out rows."""
    marked = labels.where(F.col(label).isNotNull() & F.col(doc_id).isNotNull()).groupBy(doc_id).agg(F.max((F.col(label) > 0).cast("int")).alias("_y"))
    n = marked.count()
    share = min(1.0, rows / n) if n else 0.0
    drawn = F.pmod(F.xxhash64(doc_id), F.lit(1 << 30)) < int(share * (1 << 30))
    some = docs.where(drawn & (F.octet_length(F.coalesce(text, F.lit(""))) <= longest)).select(doc_id, F.coalesce(text, F.lit("")).alias("_text"))
    half = F.pmod(F.xxhash64(F.lit("half"), doc_id), F.lit(2)).cast("int")
    sample = some.join(marked.where(drawn), doc_id).select("_y", "_text", half.alias("_half")).persist()
    # of all rows, and of each half alone: a half's calibration must not know its own labels
    lexicons = [learn_lexicons(part, "_text", "_y") for part in (sample, sample.where("_half = 0"), sample.where("_half = 1"))]
    model = ToxicityModel(*lexicons[0], None, None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in by_bytes(whole, "_text")):
            x = np.concatenate([feature_rows(batch.column("_text"), *words) for words in lexicons], axis=1)
            yield pa.RecordBatch.from_arrays([batch.column("_y"), batch.column("_half"), pa.array(list(x), pa.list_(pa.float64()))], names=["y", "half", "x"])

    got = sample.mapInArrow(lean(run), "y int, half int, x array<double>").toArrow()
    sample.unpersist()
    y = got.column("y").to_numpy().astype(np.float64)
    if not len(y):
        return model
    half, x = got.column("half").to_numpy(), np.array(got.column("x").to_pylist())
    order = np.lexsort((*x.T, half, y))  # rows come in any order; the model does not depend on it
    x, y, half = x[order], y[order], half[order]
    every, apart = x[:, :FEATURES], [x[:, FEATURES * i : FEATURES * (i + 1)] for i in (1, 2)]
    model.forest = boost(every, y)
    raw = model.forest.raw(every)
    for i in (0, 1):
        own, other = half == i, half != i
        if own.any() and other.any():  # words and trees of the other half
            raw[own] = boost(apart[1 - i][other], y[other]).raw(apart[1 - i][own])
    model.knots = isotonic(raw, y)
    return model


def score(df: DataFrame, model: ToxicityModel, keep: list[str], text: str = "text", score_as: str = "score", predicted_as: str = "predicted") -> DataFrame:
    """The kept columns with score and predicted for every whole text; both can be named otherwise where the table has such columns."""
    shared = df.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in (part for whole in batches for part in by_bytes(whole, "_toxic_text")):
            s = m.score(feature_rows(batch.column("_toxic_text"), m.strong, m.weak))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=[*keep, score_as, predicted_as])

    kept = ", ".join(f"`{c}` {df.select(c).schema[0].dataType.simpleString()}" for c in keep)
    return df.selectExpr(*[f"`{c}`" for c in keep], f"`{text}` as _toxic_text").mapInArrow(lean(run), f"{kept}, `{score_as}` double, `{predicted_as}` int")
