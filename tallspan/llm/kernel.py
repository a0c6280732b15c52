"""Vectorised text kernels shared by the document operators.

A *slab* is the text of some whole documents laid end to end as bytes, bounded
in size (a longer single document is a slab of its own), with the offsets of
the documents. Words are found and named on the slab with NumPy; no per-word
Python runs.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
#: Bytes of text in a slab.
SLAB_BYTES = 2 << 20
#: Odd multipliers of the polynomial names.
_BASE, _WINDOW_BASE = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93

_BYTE = np.arange(256, dtype=np.uint8)
#: A-Z to a-z on bytes; UTF-8 lead and continuation bytes are not touched.
LOWER = np.where((_BYTE >= 65) & (_BYTE <= 90), _BYTE + 32, _BYTE).astype(np.uint8)
#: Bytes of words `[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+` (digits, a-z, all beyond ASCII).
ALNUM_WORD = (((_BYTE >= 48) & (_BYTE <= 57)) | ((_BYTE >= 97) & (_BYTE <= 122)) | (_BYTE >= 128))
#: Bytes of words `[^\\x20\\x09-\\x0D]+`.
SPACED_WORD = ~((_BYTE == 32) | ((_BYTE >= 9) & (_BYTE <= 13)))


def release() -> None:
    """Gives memory that earlier tasks of this worker have freed back to the system: workers live on, and the allocator keeps it."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # no such call on this platform
        pass


def unused(df, name: str) -> str:
    """A column name that df does not have, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def text_slabs(batches, text_col: str = "text", slab_bytes: int = SLAB_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(rows, bytes, document offsets) of bounded size; a null text is empty."""
    release()
    for batch in batches:
        if not batch.num_rows:
            continue
        col = batch.column(batch.schema.get_field_index(text_col)).cast(pa.large_string()).fill_null("")
        offsets = np.frombuffer(col.buffers()[1], dtype=np.int64)[col.offset : col.offset + len(col) + 1]
        data = np.frombuffer(col.buffers()[2], dtype=np.uint8) if col.buffers()[2] is not None else np.zeros(0, np.uint8)
        at = 0
        while at < len(col):
            to = int(np.searchsorted(offsets, offsets[at] + slab_bytes, side="right")) - 1
            to = min(max(to, at + 1), len(col))
            yield batch.slice(at, to - at), data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
            at = to


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads a 64-bit name over all bits."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(max(n, 1), base, dtype=U64)
    out[0] = 1
    return np.multiply.accumulate(out)


#: Powers of _BASE and of its inverse by place in a slab, and places for which a worker keeps them.
_UP, _DOWN, _KEPT_PLACES = _powers(_BASE, 64), _powers(pow(_BASE, -1, 1 << 64), 64), 8 << 20


def _places(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _UP, _DOWN
    if n <= len(_UP):
        return _UP[:n], _DOWN[:n]
    size = min(2 * n, max(n, _KEPT_PLACES))
    up, down = _powers(_BASE, size), _powers(pow(_BASE, -1, 1 << 64), size)
    if size <= _KEPT_PLACES:
        _UP, _DOWN = up, down
    return up[:n], down[:n]


def words(data: np.ndarray, offsets: np.ndarray, is_word: np.ndarray, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and 64-bit names of a slab's words, and the offsets of each document among them."""
    n = len(data)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(0, U64), np.zeros(len(offsets), np.int64)
    inside = is_word[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    cut = offsets[1:-1]
    cut = cut[cut < n]
    first[cut] = inside[cut]
    starts = np.flatnonzero(first)
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    cut = cut[cut > 0] - 1
    last[cut] = inside[cut]
    ends = np.flatnonzero(last) + 1
    of_doc = np.searchsorted(starts, offsets)
    if not len(starts):
        return starts, ends, np.zeros(0, U64), of_doc
    # a word's sum of bytes by place is a difference of running sums over the slab, moved to the word's start
    up, down = _places(n)
    value = data.astype(U64)
    value += U64(1 + seed)
    value *= up
    total = np.zeros(n + 1, U64)
    np.cumsum(value, out=total[1:])
    size = (ends - starts).astype(U64)
    return starts, ends, mix((total[ends] - total[starts]) * down[starts] + size * U64(0xA24BAED4963EE407)), of_doc


def windows(names: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Names of the k consecutive words from each place on; the last k-1 places have none."""
    n = len(names) - k + 1
    if n <= 0:
        return np.zeros(0, U64)
    out = np.zeros(n, U64)
    place = 1 + 2 * seed
    for j in range(k):
        out += names[j : j + n] * U64(place)
        place = place * _WINDOW_BASE % (1 << 64)
    return mix(out + U64(k))


def window_starts(of_doc: np.ndarray, k: int) -> np.ndarray:
    """Word places from which a window of k words stays in its document, as a mask over all word places."""
    n = int(of_doc[-1])
    ok = np.zeros(n + 1, np.int32)
    has = of_doc[1:] - of_doc[:-1] >= k
    np.add.at(ok, of_doc[:-1][has], 1)
    np.add.at(ok, of_doc[1:][has] - k + 1, -1)
    return np.cumsum(ok)[:n] > 0
