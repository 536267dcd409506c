"""Words and shingles of many texts at once, as 64-bit hashes, with array arithmetic over their bytes.

A word's hash is a polynomial of its bytes modulo 2^64 taken from running sums, so no word is ever
made into a Python object.  Two different words share a hash with a chance near 2^-64.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_U = np.uint64
BASE = _U(0x9E6C63D0876A9A4B | 1)
BASE_INVERSE = _U(pow(int(BASE), -1, 1 << 64))
#: Bytes handled in one step; a longer word makes its step longer.
STEP = 1 << 20
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
IS_WORD = np.ones(256, dtype=bool)
IS_WORD[[0x20, 9, 10, 11, 12, 13]] = False
_powers = [np.ones(1, _U), np.ones(1, _U)]


def mix(x: np.ndarray) -> np.ndarray:
    """Spread every input bit over all output bits (one-to-one)."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _powers_to(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, STEP + 4096)
        for i, b in enumerate((BASE, BASE_INVERSE)):
            steps = np.full(size, b, _U)
            steps[0] = 1
            _powers[i] = np.cumprod(steps, dtype=_U)
    return _powers[0][:n], _powers[1][:n]


def raw_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of all texts, end to end, and the texts' offsets; a null is empty."""
    column = pc.fill_null(texts.cast(pa.large_string()), "")
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    flat = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return flat[offsets[0] : offsets[-1]], offsets - offsets[0]


def words(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, text after text, and the offsets of the texts among them.

    A-Z are lower-cased; words are runs of bytes other than space and 0x09-0x0D.
    """
    flat, offsets = raw_bytes(texts)
    hashes, firsts, lo, n = [], [], 0, len(flat)
    first = np.zeros(n + 1, dtype=bool)
    first[offsets] = True
    while lo < n:
        hi = min(lo + STEP, n)
        while hi < n and IS_WORD[flat[hi]] and not first[hi]:  # end between words
            more = np.nonzero(~IS_WORD[flat[hi : hi + 4096]] | first[hi : hi + len(flat[hi : hi + 4096])])[0]
            hi = min(hi + (int(more[0]) if len(more) else 4096), n)
        part = flat[lo:hi]
        word, begin = IS_WORD[part], first[lo:hi]
        before = np.concatenate([[False], word[:-1]])
        starts = np.nonzero(word & (~before | begin))[0]
        after_begin = np.concatenate([begin[1:], [True]])
        after_word = np.concatenate([word[1:], [False]])
        ends = np.nonzero(word & (~after_word | after_begin))[0] + 1
        power, inverse = _powers_to(hi - lo + 1)
        run = np.zeros(hi - lo + 1, _U)
        np.cumsum((LOWER[part].astype(_U) + _U(1)) * power[:-1], out=run[1:], dtype=_U)
        hashes.append(mix((run[ends] - run[starts]) * inverse[starts] + (ends - starts).astype(_U) * _U(0x632BE59BD9B4E019)))
        firsts.append(starts + lo)
        lo = hi
    hashed = np.concatenate(hashes) if hashes else np.zeros(0, _U)
    where = np.concatenate(firsts) if firsts else np.zeros(0, np.int64)
    return hashed, np.searchsorted(where, offsets)


def shingle_sets(texts: pa.Array, width: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every text; a text of fewer words has one: all its words."""
    hashed, cuts = words(texts)
    spread = _U(0xD1342543DE82EF95)
    run = hashed
    for j in range(1, width):
        run = mix(run[: len(hashed) - j] * spread + hashed[j:]) if len(hashed) > j else run[:0]
    out = []
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(np.unique(run[a : b - width + 1]))
        elif b > a:
            few = hashed[a : a + 1]
            for j in range(a + 1, b):
                few = mix(few * spread + hashed[j : j + 1])
            out.append(mix(few ^ _U(b - a)))
        else:
            out.append(hashed[:0])
    return out
