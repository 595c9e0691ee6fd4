"""Word and shingle hashes of whole texts, in numpy. Words are runs of bytes other than ASCII white space."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
# Odd 64-bit multipliers (a splitmix finaliser and increments derived from the golden ratio).
GOLD, MIX1, MIX2 = U(0x9E3779B97F4A7C15), U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB)
CHUNK = 1 << 18  # bytes of text hashed at once; a longer document is a chunk of its own
BASE = U(pow(int(GOLD), 3, 1 << 64))


def mixed(h: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = (h ^ (h >> U(30))) * MIX1
        h = (h ^ (h >> U(27))) * MIX2
        return h ^ (h >> U(31))


def windows(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k words; fewer than k words are one run; none for no words."""
    if not len(h):
        return h
    k = min(k, len(h))
    n = len(h) - k + 1
    with np.errstate(over="ignore"):
        out, factor = h[:n] + U(k), GOLD
        for j in range(1, k):
            out += h[j : n + j] * factor
            factor *= GOLD
        return mixed(out)


def _space() -> np.ndarray:
    out = np.zeros(256, bool)
    out[[0x20, *range(0x09, 0x0E)]] = True
    return out


def _values() -> np.ndarray:
    """A random-looking number for each byte: A-Z as a-z, none for white space."""
    with np.errstate(over="ignore"):
        out = mixed(np.arange(1, 257, dtype=U) * GOLD)
    out[65:91] = out[97:123]
    out[SPACE] = 0
    return out


SPACE = _space()
VALUES = _values()
_powers: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of BASE and of its inverse modulo 2^64."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, CHUNK)
        with np.errstate(over="ignore"):
            pair = [np.cumprod(np.concatenate([[U(1)], np.full(size - 1, x, U)])) for x in (BASE, U(pow(int(BASE), -1, 1 << 64)))]
        if size > 4 * CHUNK:  # of one long document: not kept
            return pair[0], pair[1]
        _powers[:] = pair
    return _powers[0], _powers[1]


def hash_words(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of the words, how many lie before each bound) of texts end to end; bounds: where texts begin, and the end."""
    if not len(data):
        return np.empty(0, U), np.zeros(len(bounds), np.int64)
    inside = ~SPACE[data]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    edges = bounds[(bounds > 0) & (bounds < len(data))]
    begins[edges] = inside[edges]
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.empty(0, U), np.zeros(len(bounds), np.int64)
    up, down = powers(len(data))
    with np.errstate(over="ignore"):
        sums = np.add.reduceat(VALUES[data] * up[: len(data)], starts)  # white space adds nothing
        hashes = mixed(sums * down[starts])
    return hashes, np.searchsorted(starts, bounds)


def text_hashes(column: pa.Array) -> Iterator[np.ndarray]:
    """The word hashes of each text of a string column; null texts have none. A chunk of texts is held at a time."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    column = column.fill_null("")
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None and column.buffers()[2].size else np.empty(0, np.uint8)
    a = 0
    while a < n:
        z = max(a + 1, int(np.searchsorted(offsets, offsets[a] + CHUNK, side="right")) - 1)
        hashes, before = hash_words(raw[offsets[a] : offsets[z]], offsets[a : z + 1] - offsets[a])
        for x, y in zip(before[:-1].tolist(), before[1:].tolist(), strict=True):
            yield hashes[x:y]
        a = z


def lower_words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []
