"""Vectorised text primitives over Arrow string buffers, for code in Python workers.

Texts of one Arrow batch are handled as one byte buffer with offsets, in pieces
of a few MB cut at document borders, so temporaries stay bounded whatever the
batch holds (one document may be larger; it then is a piece of its own).
Words are the maximal runs outside ``\\x20`` and ``\\x09-\\x0D``; those are all
single bytes in UTF-8, so byte positions never split a character.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

PIECE_BYTES = 1 << 21
U64 = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift-multiply) in place."""
    x ^= x >> U64(31)
    x *= U64(0x7FB5D329728EA185)
    x ^= x >> U64(27)
    x *= U64(0x81DADEF4BC2DD44D)
    x ^= x >> U64(33)
    return x


_BYTE_CODE = _mix(np.arange(1, 257, dtype=U64) * U64(0x9E3779B97F4A7C15))
_IS_SPACE = np.zeros(256, dtype=bool)
_IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True


_POWERS: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64; short tables are kept for the next call."""
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        have = np.full(max(n, min(2 * n, PIECE_BYTES + 64), 1), base, dtype=U64)
        have[0] = 1
        have = np.multiply.accumulate(have)
        if len(have) <= PIECE_BYTES + 64:
            _POWERS[base] = have
    return have[:n]


def pieces(col: pa.Array, limit: int = PIECE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, bytes, offsets from 0) of a string or binary column; nulls are empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    if len(col) == 0:
        return
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    _, at, data = col.buffers()
    offs = np.frombuffer(at, dtype=np.int64 if wide else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and len(data) else np.zeros(0, np.uint8)
    lo = 0
    while lo < len(col):
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        yield lo, hi, raw[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def few(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The batches in slices of a few rows, so that what is built for each row as Python objects stays small."""
    for b in batches:
        for lo in range(0, b.num_rows, rows):
            yield b.slice(lo, rows)


def word_bounds(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of each word, and for each document the index of its first word (one more entry at the end)."""
    n = len(buf)
    inside = np.zeros(n + 2, dtype=bool)
    inside[1:-1] = ~_IS_SPACE[buf]
    starts = np.flatnonzero(inside[1:-1] & ~inside[:-2])
    ends = np.flatnonzero(inside[1:-1] & ~inside[2:]) + 1
    # a document that ends inside a run of letters ends a word there
    cuts = offs[1:-1]
    cuts = np.unique(cuts[(cuts > 0) & (cuts < n)])
    cuts = cuts[inside[cuts + 1] & inside[cuts]]
    if len(cuts):
        starts = np.sort(np.concatenate([starts, cuts]))
        ends = np.sort(np.concatenate([ends, cuts]))
    return starts, ends, np.searchsorted(starts, offs)


def span_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A mixed 64-bit hash of each byte span [start, end)."""
    if not len(starts):
        return np.zeros(0, U64)
    pw = powers(0xD6E8FEB86659FD93, len(buf) + 1)
    acc = np.zeros(len(buf) + 1, dtype=U64)
    np.cumsum(_BYTE_CODE[buf] * pw[:-1], out=acc[1:])
    inv = pow(0xD6E8FEB86659FD93, -1, 1 << 64)
    ipw = powers(inv, len(buf) + 1)
    h = (acc[ends] - acc[starts]) * ipw[starts]
    h ^= (ends - starts).astype(U64) * U64(0xA24BAED4963EE407)
    return _mix(h)


def window_hashes(items: np.ndarray, width: int, at: np.ndarray) -> np.ndarray:
    """A mixed hash of items[p : p + width] for each p in ``at`` (all windows must fit)."""
    if not len(at):
        return np.zeros(0, U64)
    base = 0xC2B2AE3D27D4EB4F
    pw = powers(base, len(items) + 1)
    acc = np.zeros(len(items) + 1, dtype=U64)
    np.cumsum(items * pw[:-1], out=acc[1:])
    ipw = powers(pow(base, -1, 1 << 64), len(items) + 1)
    return _mix((acc[at + width] - acc[at]) * ipw[at])


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices starts[i] .. starts[i]+lengths[i]-1, one after another."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    shift = np.repeat(starts - (np.cumsum(lengths) - lengths), lengths)
    return shift + np.arange(total)
