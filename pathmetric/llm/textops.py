"""Vectorised text work on Arrow string columns: no Python object per word."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes and rows of text worked on at once; bounds the temporaries of every operator built on this module.
SLICE_BYTES, SLICE_ROWS = 1 << 19, 1024

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))


def powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of 64-bit words (public finaliser constants)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE_CODE = mix(np.arange(1, 257, dtype=np.uint64))

#: Space, tab, LF, VT, FF, CR.
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[32, 9, 10, 11, 12, 13]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Word bytes for word features: ASCII letters and digits, and every byte of a non-ASCII letter.
IS_WORD = np.zeros(256, bool)
IS_WORD[48:58] = IS_WORD[65:91] = IS_WORD[97:123] = IS_WORD[128:] = True


def strings(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null reads as empty."""
    arr = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if arr.null_count:
        arr = arr.fill_null("")
    arr = arr.cast(pa.large_string())
    offsets = np.frombuffer(arr.buffers()[1], np.int64)[arr.offset : arr.offset + len(arr) + 1]
    data = arr.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, offsets


def slices(column, most: int = SLICE_BYTES, most_rows: int = SLICE_ROWS) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Row ranges of at most ``most`` bytes of text (or one text) and ``most_rows`` rows: bytes and offsets from 0."""
    if not len(column):
        return
    raw, off = strings(column)
    at, n = 0, len(off) - 1
    while at < n:
        end = min(max(at + 1, int(np.searchsorted(off, off[at] + most, "right")) - 1), at + most_rows, n)
        yield at, end, raw[off[at] : off[end]], off[at : end + 1] - off[at]
        at = end


def spans(raw: np.ndarray, off: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of ``inside`` bytes that do not cross texts: starts, ends and text numbers."""
    n = len(raw)
    if not n:
        none = np.zeros(0, np.int64)
        return none, none, none
    keep = inside[raw]
    new = np.zeros(n + 1, bool)
    new[off] = True
    new = new[:n]
    start = keep.copy()
    start[1:] &= ~keep[:-1] | new[1:]
    starts = np.flatnonzero(start)
    stop = keep.copy()
    stop[:-1] &= ~keep[1:] | new[1:]
    ends = np.flatnonzero(stop) + 1
    return starts, ends, np.searchsorted(off, starts, "right") - 1


class SpanHash:
    """64-bit hashes of byte spans from one prefix sum of a polynomial."""

    def __init__(self, raw: np.ndarray):
        n = len(raw)
        self.total = np.zeros(n + 1, np.uint64)
        np.cumsum(_BYTE_CODE[raw] * powers(_BASE, n), out=self.total[1:])
        self.inverse = powers(_INVERSE, n + 1)

    def __call__(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        h = (self.total[ends] - self.total[starts]) * self.inverse[starts]
        return mix(h + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def word_hashes(raw: np.ndarray, off: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash and text number of every word (maximal run of ``inside``) of lower-cased (A-Z) bytes."""
    raw = LOWER[raw]
    starts, ends, doc = spans(raw, off, inside)
    return SpanHash(raw)(starts, ends), doc


def bounds(doc: np.ndarray, n_docs: int) -> np.ndarray:
    """First element of each text in a sorted array of text numbers, and the end."""
    return np.searchsorted(doc, np.arange(n_docs + 1))
