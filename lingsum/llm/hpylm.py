"""A hierarchical Pitman-Yor language model over whole corpora.

Restaurants of words form a hierarchy: no context (its base law is uniform over the vocabulary and
one unseen word), and every word as the context of what follows it, all sharing the first as
parent.  A dish's customers sit at tables of the Chinese restaurant process; the tables of the
contexts are the customers of the parent.  Table counts are drawn by Gibbs sweeps: a dish's tables,
all others of its restaurant staying, from their exact law (generalised Stirling numbers; dishes of
over ``EXACT`` customers by seating them one stride after the other).  While contexts are drawn,
the parent's law is that of plain counts.  Predictive laws average the kept sweeps.

Texts become chunks of local word numbers.  Each chunk sends its distinct words, with training
counts, to the words' partitions, and gets corpus counts and ranks back; then its distinct pairs of
neighbours to the contexts' partitions, which draw the tables; then the words' partitions, which have
received all tables as customers, answer with the parent's law.  So traffic follows distinct words
and pairs per chunk, packed as byte planes, and what is gathered grows with the corpus.  A context of
over ``SPLIT`` customers is dealt out over parts by its followers; partitions are sized by the input.

Words are identified by 64-bit hashes.  Discounts and strengths are parameters, not sampled.

Defined cases: a null text is the empty one and holds only the end token; without training
documents base_score counts N = V = 0 and score is 0 bits lost, that is probability 1 per token;
rows with a null id count as remainder 0; rows that repeat are scored each; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lingsum.llm.common import fold, lean, saved
from lingsum.llm.shingles import mix, words

#: Discounts and strengths of the restaurants without and with a context word.
DISCOUNT, STRENGTH = (0.7, 0.75), (10.0, 1.0)
SWEEPS, KEPT = 6, 4
#: Customers of a dish up to which tables are drawn from their exact law.
EXACT = 128
#: Text bytes per chunk, and per partition of words or contexts; customers of a context per part.
CHUNK_BYTES, PART_BYTES, SPLIT = 14 << 20, 12 << 20, 1 << 18
#: Of the packed planes' compression.
LEVEL = 6
END = np.uint64(0x5D0F3A1C27E94B86)


# packed arrays


def pack(x: np.ndarray) -> bytes:
    """Non-negative integers as compressed byte planes."""
    x = np.ascontiguousarray(x, dtype=np.uint64)
    width = max(1, -(-int(x.max(initial=0)).bit_length() // 8))
    planes = x.view(np.uint8).reshape(len(x), 8)[:, :width].T
    head = np.array([len(x), width], np.int64).tobytes()
    return head + (pa.Codec("zstd", compression_level=LEVEL).compress(np.ascontiguousarray(planes).tobytes(), asbytes=True) if len(x) else b"")


def unpack(data: bytes) -> np.ndarray:
    n, width = np.frombuffer(data, np.int64, 2).tolist()
    out = np.zeros((n, 8), np.uint8)
    if n:
        raw = pa.decompress(data[16:], decompressed_size=n * width, codec="zstd", asbytes=True)
        out[:, :width] = np.frombuffer(raw, np.uint8).reshape(width, n).T
    return out.reshape(-1).view(np.int64)


def pack_sorted(x: np.ndarray) -> bytes:
    """Rising 64-bit hashes by their differences."""
    return pack(np.diff(x, prepend=np.uint64(0)))


def unpack_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(unpack(data).view(np.uint64), dtype=np.uint64)


# seating


@lru_cache(maxsize=8)
def stirling(discount: float, most: int = EXACT) -> np.ndarray:
    """Logarithms of the generalised Stirling numbers [customers, tables] of a discount."""
    out = np.full((most + 1, most + 1), -np.inf)
    out[0, 0] = 0.0
    for n in range(most):
        t = np.arange(1, n + 2)
        stay = np.where(n - discount * t > 0, out[n, t] + np.log(np.maximum(n - discount * t, 1e-300)), -np.inf)
        out[n + 1, t] = np.logaddexp(out[n, t - 1], stay)
    return out


def tables_given(customers: np.ndarray, parent: np.ndarray, others: np.ndarray, discount: float, strength: float, draw: np.random.Generator) -> np.ndarray:
    """A draw of each dish's tables from their law, given the ``others`` tables of its restaurant.

    P(t | n) is proportional to S(n, t) * parent**t * prod over i < t of (strength + discount * (others + i)).
    """
    out = np.minimum(customers, 1).astype(np.int64)
    numbers = stirling(discount)
    for n in np.unique(customers[(customers > 1) & (customers <= EXACT)]).tolist():
        at = np.nonzero(customers == n)[0]
        for lo in range(0, len(at), 1 << 12):
            some = at[lo : lo + (1 << 12)]
            seats = np.arange(n)
            step = np.log(strength + discount * (others[some, None] + seats)) + np.log(parent[some, None])
            law = np.cumsum(step, axis=1) + numbers[n, 1 : n + 1]
            law = np.cumsum(np.exp(law - law.max(axis=1, keepdims=True)), axis=1)
            out[some] = (law < draw.random(len(some))[:, None] * law[:, -1:]).sum(axis=1) + 1
    big = np.nonzero(customers > EXACT)[0]
    left, sat = customers[big] - 1, np.ones(len(big), np.int64)
    while (left > 0).any():
        step = np.minimum(left, np.maximum(1, sat // 32))
        new = (strength + discount * (others[big] + out[big])) * parent[big]
        out[big] += draw.binomial(step, np.clip(new / np.maximum(new + sat - discount * out[big], 1e-12), 0.0, 1.0))
        sat, left = sat + step, left - step
    return out


def gibbs(customers: np.ndarray, parent: np.ndarray, restaurant: np.ndarray, split: np.ndarray, discount: float, strength: float, draw: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
    """Tables of each dish: the sum over the kept sweeps, and the last sweep's.

    ``restaurant`` numbers the restaurants; of one dealt out over ``split`` parts, the tables elsewhere
    are taken to be as many in each part as here.
    """
    tables, kept = np.minimum(customers, 1).astype(np.int64), np.zeros(len(customers), np.int64)
    for sweep in range(SWEEPS):
        room = np.bincount(restaurant, tables, len(split)) * split
        tables = tables_given(customers, parent, np.maximum(room[restaurant] - tables, 0.0), discount, strength, draw)
        if sweep >= SWEEPS - KEPT:
            kept += tables
    return kept, tables


# chunks and words


def part_of(hashed: np.ndarray, parts: int) -> np.ndarray:
    return np.searchsorted(np.array([i * (2**64) // parts for i in range(1, parts)], np.uint64), hashed, side="right")


def chunked(docs: DataFrame) -> DataFrame:
    """Chunks of documents as local word numbers (in order of the words' hashes)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, made, held, size = TaskContext.get().partitionId(), 0, [], 0

        def flush():
            nonlocal made, held, size
            if not held:
                return
            batch = pa.Table.from_batches(held).combine_chunks()
            text = batch.column("text").combine_chunks()
            hashed, cuts = words(text.combine_chunks() if isinstance(text, pa.ChunkedArray) else text)
            n = len(cuts) - 1
            ends = cuts[1:] + np.arange(n)
            tokens, where = np.empty(len(hashed) + n, np.uint64), np.ones(len(hashed) + n, bool)
            where[ends] = False
            tokens[where], tokens[ends] = hashed, END
            sizes = np.diff(cuts) + 1
            vocabulary, local = np.unique(tokens, return_inverse=True)
            train = batch.column("train").to_numpy().astype(bool)
            counts = np.bincount(local[np.repeat(train, sizes)], minlength=len(vocabulary))
            ids = batch.column("doc_id").to_pylist()
            yield pa.RecordBatch.from_arrays(
                [pa.array([(task << 32) + made], pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([pack(train)]), pa.array([pack(sizes)]), pa.array([pack(local)]), pa.array([pack_sorted(vocabulary)]), pa.array([pack(counts)])],
                names=["chunk", "ids", "train", "sizes", "tokens", "words", "counts"],
            )
            made, held, size = made + 1, [], 0

        for whole in batches:
            for at in range(0, whole.num_rows, 64):
                batch = whole.slice(at, 64)
                held.append(batch)
                size += sum(len(t.as_buffer()) if t.is_valid else 0 for t in batch.column("text"))
                if size >= CHUNK_BYTES:
                    yield from flush()
        yield from flush()

    return docs.mapInArrow(lean(run), "chunk long, ids array<long>, train binary, sizes binary, tokens binary, words binary, counts binary")


def row_of(names: list[str], values: list, types: list[pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, types, strict=True)], names=names)


def by_key(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[int, list[dict]]]:
    """The rows of each key in turn; the rows come sorted by it."""
    now, held = None, []
    for batch in batches:
        for row in batch.to_pylist():
            if row[key] != now:
                if held:
                    yield now, held
                now, held = row[key], []
            held.append(row)
    if held:
        yield now, held


def word_counts(chunks: DataFrame, parts: int) -> DataFrame:
    """Per partition of words and chunk: ranks (by corpus count within the partition) and counts of the chunk's words."""

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk, hashed, counts in zip(batch.column("chunk").to_pylist(), batch.column("words"), batch.column("counts"), strict=True):
                hashed, counts = unpack_sorted(hashed.as_py()), unpack(counts.as_py())
                cuts = np.concatenate([[0], np.cumsum(np.bincount(part_of(hashed, parts), minlength=parts))])
                for p in range(parts):
                    cut = slice(cuts[p], cuts[p + 1])
                    if cuts[p + 1] > cuts[p]:
                        yield row_of(["part", "chunk", "words", "counts"], [p, chunk, pack_sorted(hashed[cut]), pack(counts[cut])], [pa.int32(), pa.int64(), pa.binary(), pa.binary()])

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows in by_key(batches, "part"):
            hashed = [unpack_sorted(r["words"]) for r in rows]
            every, back = np.unique(np.concatenate(hashed), return_inverse=True)
            total = np.bincount(back, np.concatenate([unpack(r["counts"]) for r in rows]), len(every)).astype(np.int64)
            rank = np.empty(len(every), np.int64)
            rank[np.lexsort((every, -total))] = np.arange(len(every))
            at = 0
            for i, (r, h) in enumerate(zip(rows, hashed, strict=True)):
                mine = back[at : at + len(h)]
                at += len(h)
                known = [int(total.sum()), int((total > 0).sum()), len(every)] if i == 0 else None
                yield row_of(["part", "chunk", "ranks", "counts", "known"], [part, r["chunk"], pack(rank[mine]), pack(total[mine]), known], [pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.list_(pa.int64())])

    asked = chunks.select("chunk", "words", "counts").mapInArrow(lean(ask), "part int, chunk long, words binary, counts binary")
    dealt = asked.repartition(parts, "part").sortWithinPartitions("part", "chunk")
    return dealt.mapInArrow(lean(answer), "part int, chunk long, ranks binary, counts binary, known array<long>")


class Pairs:
    """The distinct neighbours of a chunk's tokens, in an order that the chunk alone decides.

    ``answers``: the chunk's (part, ranks, counts) by part; words are numbered rank * parts + part.
    The first token of a text follows the number of the end token, which itself has no follower.
    """

    def __init__(self, row: dict, answers: list[dict], parts: int, places: int, split: int = SPLIT):
        answers = sorted(answers, key=lambda a: a["part"])
        self.counts = np.concatenate([unpack(a["counts"]) for a in answers])
        self.number = np.concatenate([unpack(a["ranks"]) * parts + a["part"] for a in answers])
        self.sizes, self.train = unpack(row["sizes"]), unpack(row["train"]).astype(bool)
        self.tokens = unpack(row["tokens"])
        firsts = np.concatenate([[0], np.cumsum(self.sizes)[:-1]])
        before = np.empty_like(self.tokens)
        before[1:] = self.tokens[:-1]
        before[firsts] = self.tokens[firsts + self.sizes - 1]  # every text ends with the end token
        pairs, self.back = np.unique(before * len(self.number) + self.tokens, return_inverse=True)
        self.v, self.w = pairs // len(self.number), pairs % len(self.number)
        self.n = np.bincount(self.back, np.repeat(self.train, self.sizes), len(pairs)).astype(np.int64)
        # hot contexts are dealt out by their followers
        self.split = 1 + self.counts // split
        spread = lambda x: mix(x.astype(np.uint64))
        piece = (spread(self.number[self.w]) % self.split[self.v].astype(np.uint64)).astype(np.uint64)
        self.place = (spread(self.number[self.v] * 0x10001 + piece.astype(np.int64)) % np.uint64(places)).astype(np.int64)
        self.order = np.argsort(self.place, kind="stable")  # by place, context, follower
        self.cuts = np.concatenate([[0], np.cumsum(np.bincount(self.place, minlength=places))])

    def contexts(self, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The distinct contexts of sorted pairs and each pair's place among them."""
        return np.unique(self.v[own], return_inverse=True)


BODY = ["chunk", "train", "sizes", "tokens"]


def with_answers(chunks: DataFrame, answers: DataFrame, *columns: str) -> DataFrame:
    told = answers.groupBy("chunk").agg(F.collect_list(F.struct("part", "ranks", "counts")).alias("answers"))
    return chunks.select(*BODY, *columns).join(told, "chunk")


def context_tables(chunks: DataFrame, answers: DataFrame, parts: int, places: int, n_train: int, n_words: int, split: int = SPLIT) -> DataFrame:
    """For chunks (chunk >= 0): customers, table sums of their pairs and of their contexts; for partitions
    of words (chunk = -1 - part): tables as customers of the parent, and table sums of dealt-out contexts."""

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, types = ["place", "chunk", "v", "many", "w", "n", "seen", "split"], [pa.int32(), pa.int64(), *[pa.binary()] * 6]
        for batch in batches:
            for row in batch.to_pylist():
                p = Pairs(row, row["answers"], parts, places, split)
                for place in range(places):
                    own = p.order[p.cuts[place] : p.cuts[place + 1]]
                    if len(own):
                        contexts, back = p.contexts(own)
                        many = np.bincount(back, minlength=len(contexts))
                        seen = p.counts[p.w[own]]
                        low = np.maximum(np.ceil(np.log2(seen + 1)).astype(np.int64) - 3, 0)
                        seen = seen >> low << low  # three significant bits are enough to draw by
                        yield row_of(names, [place, row["chunk"], *map(pack, (p.number[contexts], many, p.number[p.w[own]], p.n[own], seen, p.split[contexts]))], types)

    def seat(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, types = ["chunk", "place", "n", "t", "rooms"], [pa.int64(), pa.int32(), *[pa.binary()] * 3]
        for place, rows in by_key(batches, "place"):
            v = [np.repeat(unpack(r["v"]), unpack(r["many"])) for r in rows]
            w = [unpack(r["w"]) for r in rows]
            dealt = [np.repeat(unpack(r["split"]), unpack(r["many"])) for r in rows]
            contexts, restaurant = np.unique(np.concatenate(v), return_inverse=True)
            followers, dish = np.unique(np.concatenate(w), return_inverse=True)
            pairs, first, back = np.unique(restaurant * len(followers) + dish, return_index=True, return_inverse=True)
            n = np.bincount(back, np.concatenate([unpack(r["n"]) for r in rows]), len(pairs)).astype(np.int64)
            law = (np.concatenate([unpack(r["seen"]) for r in rows])[first] + 1.0) / (n_train + n_words + 1.0)
            parted = np.ones(len(contexts), np.int64)
            parted[restaurant] = np.concatenate(dealt)
            kept, last = gibbs(n, law, pairs // len(followers), parted, DISCOUNT[1], STRENGTH[1], np.random.default_rng([1, place]))
            rooms = np.bincount(pairs // len(followers), kept, len(contexts)).astype(np.int64)
            at = 0
            for r, own in zip(rows, v, strict=True):
                mine = back[at : at + len(own)]
                at += len(own)
                yield row_of(names, [r["chunk"], place, pack(n[mine]), pack(kept[mine]), pack(rooms[np.searchsorted(contexts, unpack(r["v"]))])], types)
            served = np.bincount(pairs % len(followers), last, len(followers)).astype(np.int64)
            wide = np.nonzero((parted > 1) & (rooms > 0))[0]
            for part in range(parts):
                a, b = np.nonzero(followers % parts == part)[0], wide[contexts[wide] % parts == part]
                a = a[served[a] > 0]
                if len(a) or len(b):
                    numbers = np.concatenate([followers[a], contexts[b]]) // parts
                    yield row_of(names, [-1 - part, place, pack(numbers), pack(np.concatenate([served[a], np.zeros(len(b), np.int64)])), pack(np.concatenate([np.zeros(len(a), np.int64), rooms[b]]))], types)

    sent = with_answers(chunks, answers).mapInArrow(lean(send), "place int, chunk long, v binary, many binary, w binary, n binary, seen binary, split binary")
    dealt = sent.repartition(places, "place").sortWithinPartitions("place", "chunk")
    return dealt.mapInArrow(lean(seat), "chunk long, place int, n binary, t binary, rooms binary")


def word_tables(seated: DataFrame, answers: DataFrame, n_words: int, parts: int) -> DataFrame:
    """part, customers, tables and dealt-out contexts' table sums of every word of a partition, by rank; totals."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows in by_key(batches, "part"):
            size = max(r["size"] for r in rows)
            c, rooms = np.zeros(size, np.int64), np.zeros(size, np.int64)
            for r in rows:
                if r["n"] is not None:
                    at = unpack(r["n"])
                    np.add.at(c, at, unpack(r["t"]))
                    np.add.at(rooms, at, unpack(r["rooms"]))
            used = c > 0
            kept, _ = gibbs(c[used], np.full(int(used.sum()), 1.0 / (n_words + 1)), np.zeros(int(used.sum()), np.int64), np.array([parts]), DISCOUNT[0], STRENGTH[0], np.random.default_rng([0, part]))
            t = np.zeros(size, np.int64)
            t[used] = kept
            yield row_of(["part", "c", "t", "rooms", "customers", "tables"], [part, pack(c), pack(t), pack(rooms), int(c.sum()), int(t.sum())], [pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int64(), pa.int64()])

    sizes = answers.where("known is not null").select("part", F.col("known")[2].alias("size"))
    told = seated.where("chunk < 0").select((-1 - F.col("chunk")).cast("int").alias("part"), F.lit(0).cast("long").alias("size"), "place", "n", "t", "rooms")
    rows = sizes.selectExpr("part", "size", "cast(-1 as int) as place", "cast(null as binary) as n", "cast(null as binary) as t", "cast(null as binary) as rooms").unionByName(told)
    dealt = rows.repartition(parts, "part").sortWithinPartitions("part", "place")
    return dealt.mapInArrow(lean(run), "part int, c binary, t binary, rooms binary, customers long, tables long")


def word_laws(unigram: DataFrame, answers: DataFrame, parts: int, n_words: int, customers: int, tables: float) -> DataFrame:
    """chunk, part, law and rooms of the chunk's words: the parent's predictive law, and table sums of dealt-out contexts."""
    d, s = DISCOUNT[0], STRENGTH[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, law, rooms = None, None, None
        for batch in batches:
            for r in batch.to_pylist():
                if r["chunk"] < 0:
                    now, rooms = r["part"], unpack(r["rooms"])
                    law = ((unpack(r["c"]) - d * unpack(r["t"]) / KEPT + (s + d * tables) / (n_words + 1.0)) / (customers + s)).astype(np.float32)
                    continue
                assert r["part"] == now
                at = unpack(r["ranks"])
                yield row_of(["chunk", "part", "law", "rooms"], [r["chunk"], now, law[at].tobytes(), pack(rooms[at])], [pa.int64(), pa.int32(), pa.binary(), pa.binary()])

    none = lambda *names: [F.lit(None).cast("binary").alias(x) for x in names]
    rows = unigram.select("part", F.lit(-1).cast("long").alias("chunk"), "c", "t", "rooms", *none("ranks")).unionByName(answers.select("part", "chunk", *none("c", "t", "rooms"), "ranks"))
    dealt = rows.repartition(parts, "part").sortWithinPartitions("part", "chunk")
    return dealt.mapInArrow(lean(run), "chunk long, part int, law binary, rooms binary")


def score_documents(df: DataFrame, doc_id: str = "doc_id", text: str = "text", parts: int | None = None, split: int = SPLIT) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every whole text."""
    held = fold(doc_id, 7) == 2
    docs = df.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"), (~held).alias("train"))
    if parts is None:
        size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        parts = max(8, -(-size // PART_BYTES))
    chunks = saved(chunked(docs))
    answers = saved(word_counts(chunks, parts))
    n_train, n_words = (int(x or 0) for x in answers.where("known is not null").agg(F.sum(F.col("known")[0]), F.sum(F.col("known")[1])).first())
    places = parts
    seated = saved(context_tables(chunks, answers, parts, places, n_train, n_words, split))
    unigram = saved(word_tables(seated, answers, n_words, parts))
    customers, tables = (int(x or 0) for x in unigram.agg(F.sum("customers"), F.sum("tables")).first())
    laws = word_laws(unigram, answers, parts, n_words, customers, tables / KEPT)
    d, s = DISCOUNT[1], STRENGTH[1]

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                p = Pairs(row, row["answers"], parts, places, split)
                base = np.log10((p.counts + 1.0) / (n_train + n_words + 1.0))
                told = sorted(row["laws"], key=lambda x: x["part"])
                parent = np.concatenate([np.frombuffer(x["law"], np.float32) for x in told]).astype(np.float64)
                wide = np.concatenate([unpack(x["rooms"]) for x in told])
                n, t, rooms = (np.zeros(len(p.v), np.int64) for _ in range(3))
                for x in row["seats"]:
                    own = p.order[p.cuts[x["place"]] : p.cuts[x["place"] + 1]]
                    _, back = p.contexts(own)
                    n[own], t[own], rooms[own] = unpack(x["n"]), unpack(x["t"]), unpack(x["rooms"])[back]
                rooms = np.where(p.split[p.v] > 1, wide[p.v], rooms)
                law = (n - d * t / KEPT + (s + d * rooms / KEPT) * parent[p.w]) / (p.counts[p.v] + s)
                firsts = np.concatenate([[0], np.cumsum(p.sizes)[:-1]])
                per_doc = lambda x: np.add.reduceat(x, firsts)
                score = per_doc(np.log10(law)[p.back]) if n_train else np.zeros(len(p.sizes))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(row["ids"], pa.int64()), pa.array(~p.train), pa.array(p.sizes), pa.array(per_doc((p.counts > 0)[p.tokens].astype(np.int64))), pa.array(np.full(len(p.sizes), n_train, np.int64)), pa.array(per_doc(base[p.tokens])), pa.array(score)],
                    names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
                )

    seats = seated.where("chunk >= 0").groupBy("chunk").agg(F.collect_list(F.struct("place", "n", "t", "rooms")).alias("seats"))
    laws = laws.groupBy("chunk").agg(F.collect_list(F.struct("part", "law", "rooms")).alias("laws"))
    body = with_answers(chunks, answers, "ids").join(seats, "chunk").join(laws, "chunk")
    return body.mapInArrow(lean(scored), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def perplexity(scores: DataFrame, column: str = "score") -> DataFrame:
    """Perplexity per token over the rows, by fold: held_out, tokens, perplexity."""
    return scores.groupBy("held_out").agg(F.sum("n_tokens").alias("tokens"), F.pow(F.lit(10.0), -F.sum(column) / F.sum("n_tokens")).alias("perplexity"))
