"""Vectorised byte kernels over Arrow string columns.

Texts are handled as *slabs*: runs of whole rows whose UTF-8 bytes fit a bounded buffer (a
single longer row forms a slab of its own), so a worker's memory does not follow the Arrow
batch size.  All hashes are 64-bit polynomials modulo 2**64 over random byte codes, taken from
prefix sums and finished by a bit mixer; they depend on the content only, never on the position,
the slab or the partition.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLAB_BYTES = 1 << 20
_MASK = (1 << 64) - 1
#: Odd base with base = 3 (mod 4), so that base - 1 has a single factor two.
_BASE = 0x9E3779B97F4A7C17
_INV = pow(_BASE, -1, 1 << 64)
_CODES = np.random.Generator(np.random.PCG64(20240131)).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def byte_table(low_high: list[tuple[int, int]]) -> np.ndarray:
    """A 256-entry truth table that is False on the given inclusive ranges."""
    t = np.ones(256, dtype=bool)
    for a, b in low_high:
        t[a : b + 1] = False
    return t


#: Words as runs without ASCII white space.
NONSPACE = byte_table([(0x20, 0x20), (0x09, 0x0D)])
#: Words as runs of a-z, 0-9 and every non-ASCII character (after lower-casing).
ALNUM = byte_table([(0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F)])
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix64(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(29)
    return h


class _Powers:
    """Powers of the base and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, SLAB_BYTES + 4096)
            with np.errstate(over="ignore"):
                for name, base in (("up", _BASE), ("down", _INV)):
                    x = np.full(size, base, dtype=np.uint64)
                    x[0] = 1
                    setattr(self, name, np.multiply.accumulate(x))
        return self.up, self.down


_POWERS = _Powers()


def text_buffers(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    if column.null_count:
        column = column.fill_null("" if not pa.types.is_large_binary(column.type) else b"")
    column = column.cast(pa.large_binary())
    n = len(column)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = column.buffers()
    o = np.frombuffer(offs, np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[o[0] : o[-1]], o - o[0]


def slabs(column: pa.Array | pa.ChunkedArray, limit: int = SLAB_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Yield (first row, end row, bytes, offsets within those bytes)."""
    raw, offs = text_buffers(column)
    n, lo = len(offs) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi, raw[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def prefix_sums(buf: np.ndarray) -> np.ndarray:
    """S with S[j] - S[i] the position-weighted sum of the byte codes i..j-1."""
    up, _ = _POWERS.get(len(buf) + 1)
    out = np.empty(len(buf) + 1, np.uint64)
    out[0] = 0
    np.cumsum(_CODES[buf] * up[: len(buf)], out=out[1:])
    return out


def span_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit content hash of each byte span [start, end)."""
    _, down = _POWERS.get(len(sums))
    return mix64((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64))


def word_spans(buf: np.ndarray, offs: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, first word of each row: length rows + 1) of the maximal runs of table bytes."""
    n = len(buf)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(offs), np.int64)
    inside = table[buf]
    first = np.empty(n, bool)
    first[0] = inside[0]
    np.logical_and(inside[1:], ~inside[:-1], out=first[1:])
    last = np.empty(n, bool)
    last[-1] = inside[-1]
    np.logical_and(inside[:-1], ~inside[1:], out=last[:-1])
    cuts = offs[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < n)]
    first[cuts] = inside[cuts]
    last[cuts - 1] = inside[cuts - 1]
    start = np.flatnonzero(first)
    return start, np.flatnonzero(last) + 1, np.searchsorted(start, offs)


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w consecutive entries, by doubling."""
    have, out = 1, x
    while have * 2 <= w:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    return np.minimum(out[: len(out) - (w - have)], out[w - have :]) if have < w else out


def shingle_hash(words: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every k consecutive words of a row; a row with 1..k-1 words gives one hash of them all.

    Returns (hashes in row order, first hash of each row: length rows + 1).
    """
    n_words = np.diff(first)
    n_out = np.where(n_words >= k, n_words - k + 1, np.minimum(n_words, 1))
    out_first = np.concatenate(([0], np.cumsum(n_out)))
    row = np.repeat(np.arange(len(n_words)), n_out)
    at = first[row] + (np.arange(out_first[-1]) - out_first[row])
    have = np.minimum(n_words, k)[row]
    padded = np.concatenate((words, np.zeros(k, np.uint64)))
    h = np.zeros(len(at), np.uint64)
    for t in range(k):
        v = padded[at + t] * np.uint64((_BASE * (2 * t + 1)) & _MASK)
        h = (h ^ np.where(t < have, v, np.uint64(0))) * np.uint64(_INV)
        h ^= h >> np.uint64(31)
    return mix64(h + have.astype(np.uint64)), out_first
