"""Vectorised text kernels on Arrow buffers, shared by the operators.

Everything works on the UTF-8 bytes of a whole Arrow batch at once: no Python
string is made.  Null texts count as empty texts.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_MUL = 0x9E3779B97F4A7C15
_INV = pow(_MUL, -1, 1 << 64)
_BLOCK = 1 << 20

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Letters and digits; every byte of a multi-byte character counts as a letter.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[48:58] = ALNUM[65:91] = ALNUM[97:123] = ALNUM[128:] = True
#: Anything but ASCII white space.
SOLID = np.ones(256, dtype=bool)
SOLID[[9, 10, 11, 12, 13, 32]] = False

_tables: dict[str, np.ndarray] = {}


def text_buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (rows + 1) of a string or binary column, rebased to 0."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if len(column) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.zeros(0, np.uint8) if data is None else np.frombuffer(data, np.uint8)[off[0] : off[-1]]
    return raw, off - off[0]


def fold_case(data: np.ndarray) -> np.ndarray:
    """Lower case for ASCII and for the Latin-1 letters (two bytes, first 0xC3)."""
    low = _LOWER[data]
    if len(data) > 1 and data.max() >= 128:
        at = np.flatnonzero((data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] <= 0x9E) & (data[1:] != 0x97)) + 1
        low[at] += 32
    return low


def word_bounds(data: np.ndarray, offsets: np.ndarray, word: np.ndarray = ALNUM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of each run of word bytes, and each row's first run (rows + 1)."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    on = word[data]
    edge = np.empty(len(data) + 1, bool)
    edge[0], edge[-1] = on[0], on[-1]
    np.not_equal(on[1:], on[:-1], out=edge[1:-1])
    inner = offsets[1:-1]
    inner = np.unique(inner[(inner > 0) & (inner < len(data))])
    both = inner[on[inner] & on[inner - 1]]  # one run ends and the next begins at a row's border
    flips = np.flatnonzero(edge)
    if len(both):
        flips = np.sort(np.concatenate([flips, both, both]))
    starts, ends = flips[0::2], flips[1::2]
    return starts, ends, np.searchsorted(starts, offsets)


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "pow" not in _tables or len(_tables["pow"]) < n:
        size = max(n, _BLOCK + 1)
        for name, base in (("pow", _MUL), ("inv", _INV)):
            t = np.full(size, base, np.uint64)
            t[0] = 1
            _tables[name] = np.multiply.accumulate(t)
    return _tables["pow"], _tables["inv"]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: each input bit moves about half of the output bits."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def run_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of the bytes of each run; runs are in order and don't overlap."""
    out = np.empty(len(starts), np.uint64)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(ends, starts[i] + _BLOCK, "right")))
        base, stop = starts[i], ends[j - 1]
        power, inverse = _powers(int(stop - base) + 1)
        total = np.empty(stop - base + 1, np.uint64)
        total[0] = 0
        np.cumsum((data[base:stop].astype(np.uint64) + np.uint64(1)) * power[: stop - base], out=total[1:])
        s, e = starts[i:j] - base, ends[i:j] - base
        out[i:j] = (total[e] - total[s]) * inverse[s]
        i = j
    return mix(out ^ (ends - starts).astype(np.uint64))


def gram_hashes(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of each k neighbouring items (length n - k + 1)."""
    if len(hashes) < k:
        return np.zeros(0, np.uint64)
    n = len(hashes) - k + 1
    out = hashes[:n].copy()
    for j in range(1, k):
        out *= np.uint64(_MUL)
        out += hashes[j : j + n]
    return mix(out)


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Least value of each w neighbours (length n - w + 1)."""
    span = 1
    while span * 2 <= w:
        x = np.minimum(x[:-span], x[span:])
        span *= 2
    return x if span == w else np.minimum(x[: len(x) - (w - span)], x[w - span :])


def row_chunks(offsets: np.ndarray, limit: int = 4 << 20):
    """Row ranges of at most `limit` bytes, or of one row."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)
