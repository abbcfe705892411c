"""Words of many texts at once: token bounds and 64-bit hashes as numpy arrays.

Works on the UTF-8 bytes of an Arrow column without making Python strings. A word's hash depends
only on its (folded) bytes. Texts are worked on whole, in groups of bounded bytes (a longer text
is a group of its own).
"""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

GROUP_BYTES = 1 << 21
#: Odd multiplier of the polynomial hash and its inverse mod 2^64; fixed values.
_P = 0x9E3779B97F4A7C15
_Q = pow(_P, -1, 1 << 64)


def _fold() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


def _classes() -> np.ndarray:
    """0: white space and controls, 1: letters, digits and all bytes of other characters, 2: punctuation."""
    table = np.full(256, 2, np.uint8)
    table[:33] = 0
    table[127] = 0
    for first, last in ((48, 58), (65, 91), (97, 123), (128, 256)):
        table[first:last] = 1
    return table


FOLD, CLASSES = _fold(), _classes()


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and the offsets of its values (null: empty)."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not (pa.types.is_string(column.type) or pa.types.is_large_string(column.type)):
        column = column.cast(pa.string())
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    if len(column) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    ends = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    held = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return held[ends[0] : ends[-1]], ends - ends[0]


def groups(offsets: np.ndarray, limit: int = GROUP_BYTES, most: int | None = None) -> Iterator[tuple[int, int]]:
    """Ranges of at most ``most`` texts of at most ``limit`` bytes together, or of one text."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + limit, side="right")) - 1
        last = min(n, max(first + 1, last), first + (most or n))
        yield first, last
        first = last


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0 .. n of the multiplier and of its inverse, kept by the process (functions pickled by value have no lasting module)."""
    kept = sys.modules.setdefault("proxscan-powers", {})
    if len(kept.get("p", ())) < n + 1:
        size = max(n + 1, GROUP_BYTES + 1)
        for name, x in (("p", _P), ("q", _Q)):
            a = np.full(size, x, np.uint64)
            a[0] = 1
            kept[name] = np.cumprod(a)
    return kept["p"], kept["q"]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    h = h ^ (h >> np.uint64(32))
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


def tokens(buf: np.ndarray, offsets: np.ndarray, classes: np.ndarray = CLASSES) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of one non-zero class within one text: starts, ends, the text's index, the class."""
    n = len(buf)
    if not n:
        none = np.zeros(0, np.int64)
        return none, none, none, np.zeros(0, np.uint8)
    c = classes[buf]
    change = np.empty(n + 1, bool)
    change[0] = change[n] = True
    np.not_equal(c[1:], c[:-1], out=change[1:n])
    change[offsets] = True
    edges = np.flatnonzero(change)
    starts, ends = edges[:-1], edges[1:]
    kind = c[starts]
    keep = kind > 0
    starts, ends, kind = starts[keep], ends[keep], kind[keep]
    return starts, ends, np.searchsorted(offsets, starts, side="right") - 1, kind


def hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: np.ndarray = FOLD) -> np.ndarray:
    """A 64-bit hash of each folded token."""
    p, q = powers(len(buf))
    v = fold[buf].astype(np.uint64)
    v += np.uint64(1)
    v *= p[: len(buf)]
    total = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum(v, out=total[1:])
    return mix((total[ends] - total[starts]) * q[starts])


def joined(h: np.ndarray, owner: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of runs of ``n`` tokens of one owner, and the index of each run's first token."""
    if len(h) < n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    at = np.flatnonzero(owner[: len(h) - n + 1] == owner[n - 1 :])
    x = h[at].copy()
    for k in range(1, n):
        x *= np.uint64(_P)
        x += h[at + k]
    return mix(x), at


def sums(values: np.ndarray, owner: np.ndarray, n: int) -> np.ndarray:
    """Sum of values by owner (0 .. n-1)."""
    return np.bincount(owner, weights=values, minlength=n)
