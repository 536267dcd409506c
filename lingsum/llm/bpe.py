"""Byte-level BPE by dynamic programming over prefixes.

A token sequence is what BPE gives for its bytes exactly if every two neighbours are what BPE
gives for theirs.  So each byte prefix has one valid last token, and a table of last tokens is
filled from left to right: among the tokens that end the prefix, the one that is right after the
last token of the prefix before it.  The table of a text is kept as it grows, so bytes can be
appended exactly, and after an edit only the entries from the edit on are computed again until
they fall in with the old ones.

Defined cases: a null text is encoded as the empty one: no tokens; texts of any length are
encoded whole; input rows that repeat are encoded each; further columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from lingsum.llm.common import by_bytes, lean

#: Remembered pieces per worker (in each of two generations), and the longest piece remembered; remembered pairs.
MEMO_PIECES, MEMO_BYTES = 300_000, 64
MEMO_PAIRS = 600_000
#: Stands for the place before the first token.
FIRST = 1 << 31


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def merged(data: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Plain BPE of a short string: join the neighbours of lowest rank until none can be joined."""
    parts = [data[i : i + 1] for i in range(len(data))]
    while len(parts) > 1:
        best = min(((ranks.get(a + b, 1 << 60), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False))))
        if best[0] == 1 << 60:
            break
        i = best[1]
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
    return [ranks[p] for p in parts]


class Vocabulary:
    """Ranks, and what is needed to judge neighbours: how each token's edges grow as it is merged.

    BPE of a token's bytes passes through pieces at its right edge, each merged into the next by a
    merge of known rank, and likewise at its left edge.  Two neighbours are right unless some piece
    at the right edge of the left one and some piece at the left edge of the right one would be
    merged with each other before either is merged into its own token.
    """

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {i: b for b, i in ranks.items()}
        self.text_of = {str(i): b for b, i in ranks.items()}
        self.longest = max(map(len, ranks), default=0)
        self.automaton = ahocorasick.Automaton()
        for data, token in ranks.items():
            self.automaton.add_word(data.decode("latin-1"), (token, len(data)))
        if ranks:
            self.automaton.make_automaton()
        self.edges: dict[int, tuple | None] = {}
        self.pairs: dict[int, bool] = {}

    def halves(self, token: int) -> tuple[int, int] | None:
        """The two tokens whose merge makes this one; None for a byte, or if BPE never makes it."""
        data = self.bytes_of[token]
        parts = merged(data, {b: r for b in {data[i:j] for i in range(len(data)) for j in range(i + 1, len(data) + 1)} if b != data and (r := self.ranks.get(b)) is not None})
        return tuple(parts) if len(parts) == 2 else None

    def edge(self, token: int) -> tuple | None:
        """(pieces at the left edge, pieces at the right edge), each as (bytes, rank that ends it).

        None for a token that BPE of its own bytes does not give.
        """
        if token in self.edges:
            return self.edges[token]
        data, never = self.bytes_of[token], 1 << 60
        if len(data) == 1:
            made = (((data, never),), ((data, never),))
        elif (parts := self.halves(token)) is None:
            made = None
        else:
            left, right = self.edge(parts[0]), self.edge(parts[1])
            made = left and right and ((*left[0][:-1], (left[0][-1][0], token), (data, never)), (*right[1][:-1], (right[1][-1][0], token), (data, never)))
        self.edges[token] = made
        return made

    def fit(self, left: int, right: int) -> bool:
        """Does BPE of the two tokens' bytes give just these two?  FIRST: is the right one whole?"""
        key = left << 32 | right
        known = self.pairs.get(key)
        if known is None:
            if len(self.pairs) >= MEMO_PAIRS:
                self.pairs.clear()
            known = self.pairs[key] = self._fit(left, right)
        return known

    def _fit(self, left: int, right: int) -> bool:
        get = self.ranks.get
        if self.edge(right) is None:
            return False
        if left == FIRST:
            return True
        starts = self.edge(right)[0]
        for a, a_ends in self.edge(left)[1]:
            for b, b_ends in starts:
                rank = get(a + b)
                # of equal ranks the one further left is merged first
                if rank is not None and rank < a_ends and rank <= b_ends:
                    return False
        return True

    def fill(self, data: bytes, last: list[int], stop: int) -> None:
        """Append the valid last tokens of the prefixes of ``data`` up to ``stop`` bytes.

        The automaton names the tokens that end at each byte, longest first.
        """
        pairs, have = self.pairs, len(last)
        text = data[:stop].decode("latin-1")
        for at, (token, size) in self.automaton.iter(text, max(0, have - self.longest + 1), stop):
            if at < have:
                continue
            start = at + 1 - size
            before = last[start - 1] if start > 0 else FIRST
            good = pairs.get(before << 32 | token)
            if self.fit(before, token) if good is None else good:
                last.append(token)
                have += 1
        if have != stop:
            raise ValueError("the vocabulary lacks a byte")

    def walk(self, last: list[int]) -> list[int]:
        out, end, bytes_of = [], len(last), self.bytes_of
        while end:
            token = last[end - 1]
            out.append(token)
            end -= len(bytes_of[token])
        return out[::-1]


class PrefixTable:
    """The valid last token of every prefix of a growing byte string."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.vocabulary, self.data, self.last = vocabulary, bytearray(), []
        self.append(data)

    def append(self, data: bytes) -> None:
        self.data += data
        self.vocabulary.fill(bytes(self.data), self.last, len(self.data))

    def replace(self, start: int, stop: int, data: bytes) -> int:
        """Replace bytes start..stop; returns how many entries were computed again.

        Entries after the edit depend on the ``longest`` entries and bytes before them only, so
        once that many in a row agree with the old ones, the old rest stays true.
        """
        old = self.last[stop:]
        self.data[start:stop] = data
        del self.last[start:]
        same, fixed, data = 0, start + len(data), bytes(self.data)
        for end in range(start + 1, len(self.data) + 1):
            self.vocabulary.fill(data, self.last, end)
            token = self.last[-1]
            same = same + 1 if end > fixed and old[end - fixed - 1] == token else 0
            if same >= self.vocabulary.longest:
                self.last += old[end - fixed :]
                return end - start
        return len(self.data) - start

    def tokens(self) -> list[int]:
        return self.vocabulary.walk(self.last)


class Codec(dict):
    """Splits texts by the tokenizer's pattern; remembers pieces as their ids in decimal, comma-joined."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        super().__init__()
        self.vocabulary = Vocabulary(ranks)
        self.split = regex.compile(pattern).findall
        self.older: dict[str, str] = {}

    def __missing__(self, piece: str) -> str:
        out = self.older.get(piece)
        if out is not None:  # pieces that come again outlive the others
            self._keep(piece, out)
            return out
        data, v = piece.encode("utf-8"), self.vocabulary
        whole = v.ranks.get(data)
        if whole is not None:  # as the library does: a piece that is a token is that token
            out = str(whole)
        else:
            last: list[int] = []
            v.fill(data, last, len(data))
            out = ",".join(map(str, v.walk(last)))
        if len(data) <= MEMO_BYTES:
            self._keep(piece, out)
        return out

    def _keep(self, piece: str, out: str) -> None:
        if len(self) >= MEMO_PIECES:
            self.older = dict(self)
            self.clear()
        self[piece] = out

    def encode_text(self, text: str) -> str:
        """The ids in decimal, joined by commas."""
        return ",".join(map(self.__getitem__, self.split(text)))

    def encode(self, text: str) -> list[int]:
        ids = self.encode_text(text)
        return list(map(int, ids.split(","))) if ids else []

    def decode_text(self, ids: str) -> bytes:
        return b"".join(map(self.vocabulary.text_of.__getitem__, ids.split(","))) if ids else b""

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.vocabulary.bytes_of.__getitem__, ids))


#: Codecs of this Python worker by vocabulary file; a worker serves many tasks.
_codecs: dict[tuple[str, str], Codec] = {}


def codec_on(df: DataFrame, path: str, pattern: str):
    """A broadcast of the vocabulary file's ranks (a fixed file) and the worker's codec made of it."""
    ranks = df.sparkSession.sparkContext.broadcast(load_ranks(path))

    def codec() -> Codec:
        if (path, pattern) not in _codecs:
            _codecs[path, pattern] = Codec(ranks.value, pattern)
        return _codecs[path, pattern]

    return codec


def digests(df: DataFrame, path: str, pattern: str, doc_id: str = "doc_id", text: str = "text", keep: tuple[str, ...] = (), with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256: every whole text encoded, and its ids decoded.

    ``keep`` names columns to carry along; ``with_ids`` adds the token ids as ``ids``.
    """
    codec = codec_on(df, path, pattern)
    names = [f"_k{i}" for i in range(len(keep))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in by_bytes(whole, "_text"):
                n, ids_sha, text_sha, tokens, own = [], [], [], [], codec()
                for t in batch.column("_text"):
                    ids = own.encode_text(t.as_py() or "")
                    n.append(ids.count(",") + 1 if ids else 0)
                    ids_sha.append(hashlib.sha256(ids.encode()).hexdigest())
                    text_sha.append(hashlib.sha256(own.decode_text(ids)).hexdigest())
                    if with_ids:
                        tokens.append(np.fromstring(ids, np.int32, sep=",") if ids else np.zeros(0, np.int32))
                columns = [batch.column("doc_id"), *(batch.column(c) for c in names), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())]
                columns += [pa.array(tokens, pa.list_(pa.int32()))] * with_ids
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", *names, "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids])

    kinds = {c: df.select(c).schema[0].dataType.simpleString() for c in (doc_id, *keep)}
    kept = "".join(f", {n} {kinds[c]}" for n, c in zip(names, keep, strict=True))
    out = df.selectExpr(f"`{doc_id}` as doc_id", *[f"`{c}` as {n}" for n, c in zip(names, keep, strict=True)], f"`{text}` as _text")
    out = out.mapInArrow(lean(run), f"doc_id {kinds[doc_id]}{kept}, n_tokens long, ids_sha256 string, decoded_sha256 string{', ids array<int>' * with_ids}")
    return out.withColumnsRenamed(dict(zip(names, keep, strict=True)))
