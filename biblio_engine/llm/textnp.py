"""Vectorised text work on Arrow buffers: flat bytes, word hashes, shingle hashes.

All functions take the bytes of many texts laid end to end and the offsets of the
texts, and never loop over characters or words in Python.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Texts are worked on in pieces of about this many bytes; a longer text is a piece of its own.
PIECE = 1 << 19
_BASE = 0x9E3779B97F4A7C15
_UNBASE = pow(_BASE, -1, 2**64)
_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def small_batches(spark) -> None:
    """Keeps Arrow batches of whole texts small, unless the session has its own setting."""
    if spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == "10000":
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")


def flat(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts (nulls are empty) and n + 1 offsets into them."""
    texts = pc.fill_null(texts, "")
    if not len(texts):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(texts.type)
    _, at, data = texts.buffers()
    offsets = np.frombuffer(at, np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    every = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return every[offsets[0] : offsets[-1]], offsets - offsets[0]


def pieces(texts: pa.Array, size: int = PIECE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of texts: first, last + 1, their bytes and offsets."""
    data, offsets = flat(texts)
    first, n = 0, len(offsets) - 1
    while first < n:
        last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + size, "right")) - 1)
        last = min(last, n)
        yield first, last, data[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]
        first = last


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values in which every output bit depends on every input bit."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        m = 1 << (n - 1).bit_length()
        for i, base in enumerate((_BASE, _UNBASE)):
            steps = np.full(m, base, np.uint64)
            steps[0] = 1
            _powers[i] = np.cumprod(steps)
    return _powers[0], _powers[1]


def table(word: str, lower: bool = True) -> np.ndarray:
    """Byte -> code: 0 for bytes outside words, else the (lower-cased) byte + 1.

    ``word``: 'blank' splits at ASCII blanks only, 'letters' keeps ASCII letters and all bytes of other scripts.
    """
    codes = np.arange(1, 257, dtype=np.uint64)
    if lower:
        codes[65:91] = codes[97:123]
    if word == "blank":
        codes[[32, 9, 10, 11, 12, 13]] = 0
    else:
        for b in range(128):
            if not chr(b).isalpha():
                codes[b] = 0
    return codes


def words(data: np.ndarray, offsets: np.ndarray, codes: np.ndarray, prefixes: tuple[int, ...] = ()) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words, and n + 1 offsets of the texts into them.

    With ``prefixes`` the hashes have a column for the word and one for its first bytes of each of these numbers.
    """
    n = len(data)
    if not n:
        return np.zeros((0, 1 + len(prefixes)) if prefixes else 0, np.uint64), np.zeros(len(offsets), np.int64)
    c = codes[data]
    inside = c > 0
    cuts = np.zeros(n + 1, bool)
    cuts[offsets] = True
    first = inside.copy()
    first[1:] &= ~inside[:-1] | cuts[1:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:] | cuts[1:-1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last)
    up, down = _power(n)
    c *= up[:n]
    np.cumsum(c, out=c)
    before = np.where(starts > 0, c[starts - 1], np.uint64(0))
    at = np.searchsorted(starts, offsets)
    h = mixed((c[ends] - before) * down[starts])
    if not prefixes:
        return h, at
    # A salt by prefix length; a word that is shorter shares the hash of the word cut there, i.e. of itself.
    parts = [mixed((c[np.minimum(starts + k - 1, ends)] - before) * down[starts] + np.uint64(k)) for k in prefixes]
    return np.stack([h, *parts], 1), at


def shingles(hashes: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``width`` words; a text with fewer (but some) words is one run of all of them."""
    lengths = np.diff(offsets)
    counts = np.where(lengths == 0, 0, np.maximum(lengths - width + 1, 1))
    at = np.concatenate([[0], np.cumsum(counts)])
    if not at[-1]:
        return np.zeros(0, np.uint64), at
    start = np.repeat(offsets[:-1] - at[:-1], counts) + np.arange(at[-1])
    stop = np.repeat(offsets[1:], counts)
    out = np.full(at[-1], width, np.uint64)
    padded = np.concatenate([hashes, np.zeros(width, np.uint64)])
    short = np.repeat(lengths < width, counts)
    for k in range(width):
        w = padded[start + k]
        if short.any():
            w = np.where(start + k < stop, w, np.uint64(k + 1))
        out = out * np.uint64(0xD6E8FEB86659FD93) + (w ^ np.uint64(k))
        out ^= out >> np.uint64(32)
    return mixed(out), at


def distinct(hashes: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorts each text's hashes and drops repeats."""
    if not len(hashes):
        return hashes, offsets
    out, counts = [], []
    for a, b in zip(offsets[:-1], offsets[1:], strict=True):
        u = np.unique(hashes[a:b]) if b > a else hashes[a:b]
        out.append(u)
        counts.append(len(u))
    return np.concatenate(out), np.concatenate([[0], np.cumsum(counts)])
