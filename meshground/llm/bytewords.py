"""Array arithmetic on the UTF-8 bytes of many texts at once.

Texts stay in Arrow buffers; words are found and hashed by numpy over the whole buffer, so no
Python object is made for a word.  Separators are ASCII, so cutting bytes cuts code points.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
_GOLD = U(0x9E3779B97F4A7C15)
_M1, _M2 = U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """The public 64-bit finaliser of splitmix; a bijection."""
    x = (x ^ (x >> U(30))) * _M1
    x = (x ^ (x >> U(27))) * _M2
    return x ^ (x >> U(31))


def odd(n: int, seed: int) -> np.ndarray:
    """``n`` fixed odd multipliers."""
    with np.errstate(over="ignore"):
        return mix((np.arange(1, n + 1, dtype=U) + U(seed)) * _GOLD) | U(1)


BYTE = odd(256, 11)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_POWERS = odd(4096, 77)


def place_weights(n: int) -> np.ndarray:
    """Multipliers for the places in a word, as many as the longest word needs."""
    global _POWERS
    if n > len(_POWERS):
        _POWERS = odd(1 << int(n - 1).bit_length(), 77)
    return _POWERS


def buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; nulls are empty texts."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    col = pc.fill_null(col.cast(pa.large_string()), "")
    if len(col) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offs = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    data = col.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def chunks(offs: np.ndarray, limit: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts together stay near ``limit`` bytes; a longer text is a range alone."""
    a, n = 0, len(offs) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offs, offs[a] + limit, "right")) - 1)
        yield a, min(b, n)
        a = min(b, n)


def spans(is_word: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of maximal word runs, none across texts, and each text's first word index."""
    n = len(is_word)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(offs), np.int64)
    edge = np.zeros(n + 1, bool)
    edge[offs] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = is_word[:-1]
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = is_word[1:]
    starts = np.flatnonzero(is_word & (~before | edge[:-1]))
    ends = np.flatnonzero(is_word & (~after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, offs)


def word_hash(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each run of bytes."""
    if len(starts) == 0:
        return np.zeros(0, U)
    lens = ends - starts
    total = int(lens.sum())
    first = np.zeros(len(lens), np.int64)
    np.cumsum(lens[:-1], out=first[1:])
    place = np.arange(total, dtype=np.int64) - np.repeat(first, lens)
    at = place + np.repeat(starts, lens)
    with np.errstate(over="ignore"):
        term = BYTE[raw[at]] * place_weights(int(lens.max()))[place]
        return mix(np.add.reduceat(term, first) + lens.astype(U) * _GOLD)


def windows(h: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Hash of every run of ``k`` consecutive words (the caller leaves out those across texts)."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    m = odd(k, seed)
    with np.errstate(over="ignore"):
        acc = h[:n] * m[0]
        for j in range(1, k):
            acc += h[j : j + n] * m[j]
        return mix(acc)


SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
