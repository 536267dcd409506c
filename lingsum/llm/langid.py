"""Language identification by prediction by partial matching over bytes.

Each language has a variable-order tree of byte contexts (order 3 down to 0).  A symbol's frozen
probability is count / (total + kinds) where the context has seen it; otherwise the context pays
its escape, kinds / (total + kinds), and the next shorter context decides, down to a uniform law.
The code length of the whole lower-cased text is the sum over its bytes, and the language with
the shortest code wins.

Defined cases: a text that is null or has no letter gives ``und`` with score 0; equal code lengths
go to the language that sorts first; a table without labelled training rows gives ``und`` for all;
rows with a null id count as held out.  Further columns of the table are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The bounded training sample of each language: documents, and bytes of one document's part.
SAMPLE_DOCS, SAMPLE_BYTES = 400, 65_536
#: A third-order context is kept from this many occurrences on.
MIN_CONTEXT = 16
#: Bytes scored at a time, times languages.
CHUNK = 1 << 22


def byte_stream(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of the lower-cased texts and the offsets of the texts in them."""
    low = pc.fill_null(pc.utf8_lower(texts.cast(pa.large_string())), "")
    if isinstance(low, pa.ChunkedArray):
        low = low.combine_chunks()
    offsets = np.frombuffer(low.buffers()[1], dtype=np.int64)[low.offset : low.offset + len(low) + 1]
    data = low.buffers()[2]
    flat = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return flat[offsets[0] : offsets[-1]], offsets - offsets[0]


#: A byte, or the place before a text.
RADIX = 257


def counted(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Every byte with the three symbols before it, packed in base RADIX, and how often it occurs."""
    flat, offsets = byte_stream(texts)
    starts, code = offsets[:-1], np.zeros(len(flat), np.int64)
    for back in (3, 2, 1):
        prior = np.full(len(flat), RADIX - 1, np.int64)
        prior[back:] = flat[: max(len(flat) - back, 0)]
        for j in range(back):
            at = starts + j
            prior[at[at < len(flat)]] = RADIX - 1
        code = code * RADIX + prior
    return np.unique(code * RADIX + flat, return_counts=True)


class ContextTrees:
    """Code lengths in bits for every kept context, symbol and language, and the map to contexts."""

    def __init__(self, samples: dict[str, list[str] | tuple[np.ndarray, np.ndarray]], min_context: int = MIN_CONTEXT):
        """``samples``: the texts of each language, or their counted grams (see ``counted``)."""
        self.langs = sorted(samples)
        found = {lang: samples[lang] if isinstance(samples[lang], tuple) else counted(pa.array(samples[lang], pa.string())) for lang in self.langs}
        seen = np.unique(np.concatenate([grams % RADIX for grams, _ in found.values()] or [np.zeros(0, np.int64)]))
        self.edge = len(seen)  # one symbol for bytes never seen and for the place before a text
        self.size = self.edge + 1
        self.symbol = np.full(256, self.edge, dtype=np.int32)
        self.symbol[seen] = np.arange(len(seen))
        symbol = np.append(self.symbol, self.edge).astype(np.int64)
        a = self.size
        grams, counts = {}, {}
        for lang, (codes, n) in found.items():
            own = np.zeros(len(codes), np.int64)
            for place in (3, 2, 1, 0):
                own = own * a + symbol[codes // RADIX**place % RADIX]
            grams[lang], back = np.unique(own, return_inverse=True)
            counts[lang] = np.bincount(back, n, len(grams[lang])).astype(np.int64)
        total = sum(np.bincount(grams[lang] // a, counts[lang], a**3) for lang in self.langs) if self.langs else np.zeros(a**3)
        deep = np.nonzero(total >= min_context)[0]
        short = np.unique(np.concatenate([np.unique(g // a % (a * a)) for g in grams.values()])) if grams else np.zeros(0, np.int64)
        # nodes: 0..a-1 single-byte contexts, then two-byte ones, then three-byte ones
        of_two = np.arange(a * a) % a
        of_two[short] = a + np.arange(len(short))
        self.node = of_two[np.arange(a**3) % (a * a)].astype(np.int32)
        self.node[deep] = a + len(short) + np.arange(len(deep))
        costs = [self._costs(grams[lang], counts[lang], short, deep, of_two) for lang in self.langs]
        self.bits = np.stack(costs, axis=-1).reshape(-1, len(self.langs)) if costs else np.zeros((0, 0), np.float32)

    def _contexts(self, s: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """The three symbols before each place, packed; places before a text's start hold the edge."""
        code = np.zeros(len(s), dtype=np.int32)
        for back in (3, 2, 1):
            prior = np.full(len(s), self.edge, dtype=np.int32)
            prior[back:] = s[: max(len(s) - back, 0)]
            for j in range(back):
                at = starts + j
                prior[at[at < len(s)]] = self.edge
            code = code * self.size + prior
        return code

    def _costs(self, grams: np.ndarray, counts: np.ndarray, short: np.ndarray, deep: np.ndarray, of_two: np.ndarray) -> np.ndarray:
        a = self.size

        def level(contexts: np.ndarray, size: int, lower: np.ndarray) -> np.ndarray:
            """Probabilities in the given contexts; ``lower`` has those of the next shorter ones."""
            rows = np.full(size, -1, dtype=np.int64)
            rows[contexts] = np.arange(len(contexts))
            found, back = np.unique(grams % (size * a), return_inverse=True)
            n = np.bincount(back, counts, len(found))
            row, sym = rows[found // a], found % a
            row, sym, n = row[row >= 0], sym[row >= 0], n[row >= 0]
            seen = np.zeros((len(contexts), a))
            seen[row, sym] = n
            total, kinds = seen.sum(1, keepdims=True), (seen > 0).sum(1, keepdims=True)
            escape = np.where(total > 0, kinds / np.maximum(total + kinds, 1), 1.0)
            return np.where(seen > 0, seen / np.maximum(total + kinds, 1), escape * lower)

        zero = level(np.arange(1), 1, np.full((1, a), 1.0 / 256))
        one = level(np.arange(a), a, np.repeat(zero, a, axis=0))
        two = level(short, a * a, one[short % a])
        both = np.concatenate([one, two])
        three = level(deep, a**3, both[of_two[deep % (a * a)]])
        return -np.log2(np.concatenate([both, three])).astype(np.float32)

    def code_lengths(self, texts: pa.Array) -> np.ndarray:
        """Bits of each whole text under each language."""
        flat, offsets = byte_stream(texts)
        out = np.zeros((len(offsets) - 1, len(self.langs)))
        starts, chunk = offsets[:-1], max(16, CHUNK // max(len(self.langs), 1))
        for lo in range(0, len(flat), chunk):
            hi, back = min(lo + chunk, len(flat)), min(lo, 3)
            s = self.symbol[flat[lo - back : hi]]
            near = starts[(starts >= lo - 3) & (starts < hi)] - (lo - back)
            code = self._contexts(s, near[near >= 0])[back:]
            if lo and len(near[near < 0]):
                raise AssertionError("the look-back covers every context")
            bits = self.bits[self.node[code] * self.size + s[back:]]
            first = np.searchsorted(offsets, lo, side="right") - 1
            last = np.searchsorted(offsets, hi, side="left")
            cuts = np.clip(offsets[first : last + 1] - lo, 0, hi - lo)
            whole = np.concatenate([np.zeros((1, bits.shape[1])), np.cumsum(bits, axis=0, dtype=np.float64)])
            out[first:last] += whole[cuts[1:]] - whole[cuts[:-1]]
        return out

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        if not self.langs:
            return ["und"] * len(texts), np.zeros(len(texts))
        bits = self.code_lengths(texts)
        best = bits.argmin(axis=1)
        gap = np.minimum(bits - bits.min(axis=1, keepdims=True), 1000.0)
        return [self.langs[i] for i in best], 1.0 / np.exp2(-gap).sum(axis=1)


def fit(train: DataFrame, text: str = "text", lang: str = "lang", key: Column | None = None, docs: int = SAMPLE_DOCS, longest: int = SAMPLE_BYTES) -> ContextTrees:
    """Fit on at most about ``docs`` documents of each language, picked by the hash of ``key``; of a document
    longer than ``longest`` bytes, one part of about that size, begun at a hashed place, is used."""
    rows = train.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    counts = {r[0]: r[1] for r in rows.groupBy(lang).count().collect()}
    if not counts:
        return ContextTrees({})
    share = F.create_map(*[F.lit(x) for k, n in counts.items() for x in (k, min(1.0, docs / n))])
    draw = F.pmod(F.xxhash64(key if key is not None else F.col(text)), F.lit(1 << 30)) / float(1 << 30)
    size = F.octet_length(text)
    chars = F.greatest(F.lit(1), (F.length(text).cast("double") * longest / F.greatest(size, F.lit(1))).cast("int"))
    start = F.pmod(F.xxhash64(F.lit("part"), key if key is not None else F.col(text)), F.greatest(F.lit(1), F.length(text) - chars + 1)).cast("int") + 1
    part = F.when(size <= longest, F.col(text)).otherwise(F.substring(text, start, chars))
    some = rows.where(draw < F.coalesce(share[F.col(lang)], F.lit(0.0))).withColumn(text, part)
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.column("_lang").to_numpy(zero_copy_only=False)
            for name in dict.fromkeys(names):
                grams, n = counted(batch.column("_text").filter(pa.array(names == name)))
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(grams), pa.string()), pa.array(grams), pa.array(n)], names=["lang", "gram", "n"])

    # grams are counted where the texts are; a language's distinct ones, bounded by its sample, reach the driver
    grams = some.select(F.col(lang).cast("string").alias("_lang"), F.col(text).alias("_text")).mapInArrow(count, "lang string, gram long, n long")
    got = grams.groupBy("lang", "gram").agg(F.sum("n").alias("n")).toArrow()
    if not got.num_rows:
        return ContextTrees({})
    names, gram, n = got.column("lang").to_numpy(), got.column("gram").to_numpy(), got.column("n").to_numpy()
    order = np.argsort(names.astype(str), kind="stable")
    cuts = np.nonzero(names[order][1:] != names[order][:-1])[0] + 1
    return ContextTrees({str(names[part[0]]): (gram[part], n[part]) for part in np.split(order, cuts)})


def identify(df: DataFrame, trees: ContextTrees, keep: list[str], text: str = "text") -> DataFrame:
    """The kept columns with lang_pred and score of every whole text."""
    model = df.sparkSession.sparkContext.broadcast(trees)
    rows = df.select(*keep, F.col(text).alias("_text"), F.coalesce(F.col(text).rlike(r"\p{L}"), F.lit(False)).alias("_letters"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lang, score = model.value.predict(batch.column("_text"))
            letters = batch.column("_letters").to_numpy(zero_copy_only=False)
            lang = [x if ok else "und" for x, ok in zip(lang, letters, strict=True)]
            score = np.where(letters & bool(model.value.langs), score, 0.0)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(lang, pa.string()), pa.array(score)], names=[*keep, "lang_pred", "score"])

    kept = ", ".join(f"`{c}` {df.select(c).schema[0].dataType.simpleString()}" for c in keep)
    return rows.mapInArrow(run, f"{kept}, lang_pred string, score double")
