"""Vectorised work on whole columns of UTF-8 text.

A column of texts is one byte buffer with offsets.  Everything here works on that
buffer with numpy: no Python string is made per word or per row.  Nulls count as
empty texts.  Callers cut Arrow batches with :func:`slices`, so memory is bounded by
the larger of ``CHUNK_BYTES`` and the longest single text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20

#: The word separators of the contracts: space and 0x09 to 0x0D.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32

_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], dtype=np.uint64)
_STEP = np.uint64(0x9E3779B97F4A7C15)
_FAN = 8
_BLOCK = 1 << 14


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser, in blocks that stay in cache."""
    out = np.array(h, dtype=np.uint64)
    spare = np.empty(min(out.size, _BLOCK), np.uint64)
    flat = out.reshape(-1)
    for lo in range(0, len(flat), _BLOCK):
        x = flat[lo : lo + _BLOCK]
        s = spare[: len(x)]
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB), (31, 0)):
            np.right_shift(x, np.uint64(shift), out=s)
            x ^= s
            if factor:
                x *= np.uint64(factor)
    return out


def fold(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """One name for each ordered pair of names."""
    out = a * _STEP
    out += b
    return mix(out)


def _words_at(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number, zeros after the end."""
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    return np.ndarray((len(buf) + 1,), "<u8", buffer=padded, strides=(1,))


def slices(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) for runs of rows of about ``limit`` bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_null(column.type):
        column = column.cast(pa.string())
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n = len(column)
    if not n:
        return
    _, offset_buffer, data = column.buffers()
    offsets = np.frombuffer(offset_buffer, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    if column.null_count:
        lengths = np.diff(offsets)
        empty = ~np.asarray(column.is_valid())
        if lengths[empty].any():
            return (yield from slices(column.fill_null("" if not pa.types.is_binary(column.type) else b""), limit))
    at = 0
    while at < n:
        end = int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1
        end = min(n, max(end, at + 1))
        yield at, end, raw[offsets[at] : offsets[end]], offsets[at : end + 1] - offsets[at]
        at = end


def span_hash(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Names of the byte spans [start, end); equal bytes give equal names anywhere.

    A span's eight-byte words are the leaves of a tree of fan-out eight; every node mixes its parts in
    turn, so no sum over positions can cancel out, and the work is linear in the bytes.
    """
    at = _words_at(buf)
    size = np.asarray(end - start, np.int64)
    count = np.maximum(1, (size + 7) >> 3)
    out = at[start] & _MASK[np.minimum(size, 8)]
    active = np.flatnonzero(count > 1)
    if len(active):
        count = count[active]
        head = np.cumsum(count) - count
        inside = np.arange(int(count.sum())) - np.repeat(head, count)
        left = np.repeat(size[active], count) - 8 * inside
        items = at[np.repeat(np.asarray(start)[active], count) + 8 * inside] & _MASK[np.minimum(left, 8)]
        while len(active):
            groups = (count + _FAN - 1) // _FAN
            of = np.repeat(np.arange(len(count)), groups)
            nth = np.arange(len(of)) - np.repeat(np.cumsum(groups) - groups, groups)
            first = np.repeat(head, groups) + _FAN * nth
            size_of = np.minimum(_FAN, count[of] - _FAN * nth)
            merged = np.zeros(len(of), np.uint64)
            for j in range(_FAN):
                some = np.flatnonzero(size_of > j)
                merged[some] = fold(merged[some], items[first[some] + j])
            items, count = merged, groups
            head = np.cumsum(count) - count
            single = count == 1
            out[active[single]] = items[head[single]]
            active, count, head = active[~single], count[~single], head[~single]
    return mix(out ^ (size.astype(np.uint64) + np.uint64(1)) * _STEP)


def window_hash(buf: np.ndarray, width: int) -> np.ndarray:
    """Names of all spans of ``width`` bytes, by doubling."""
    n = len(buf) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = mix(_words_at(buf)[: len(buf) - min(width, 8) + 1] & _MASK[min(width, 8)])
    have = min(width, 8)
    while have < width:
        step = min(have, width - have)
        h = fold(h[:-step], h[step:])
        have += step
    return h


def words(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each maximal run without separators, never across rows."""
    solid = ~SPACE[buf]
    start, end = _runs(solid, offsets)
    return start, end, np.searchsorted(offsets, start, side="right") - 1


def _runs(solid: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    n = len(solid)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < n)]
    first[cut] = solid[cut]
    last[cut - 1] = solid[cut - 1]
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def lines(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each line; a text of k newlines has k + 1 lines."""
    breaks = np.flatnonzero(buf == 10)
    start = np.sort(np.concatenate([offsets[:-1], breaks + 1]))
    row_of_break = np.searchsorted(offsets, breaks, side="right") - 1
    per_row = np.bincount(row_of_break, minlength=len(offsets) - 1) + 1
    row = np.repeat(np.arange(len(offsets) - 1), per_row)
    # empty rows share a start with their neighbours: order by row, then by place
    order_start = np.empty(len(row), np.int64)
    first = np.concatenate([[0], np.cumsum(per_row)[:-1]])
    order_start[first] = offsets[:-1]
    rest = np.ones(len(row), bool)
    rest[first] = False
    order_start[rest] = breaks + 1
    del start
    end = np.empty(len(row), np.int64)
    end[:-1] = order_start[1:] - 1
    last = np.cumsum(per_row) - 1
    end[last] = offsets[1:]
    return order_start, end, row


def sequence_hash(items: np.ndarray, width: int, salt: int = 0) -> np.ndarray:
    """Hashes of every run of ``width`` consecutive items."""
    n = len(items) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.full(n, np.uint64((0x51ED270B * (width + 1) + salt) & 0xFFFFFFFFFFFFFFFF), dtype=np.uint64)
    for k in range(width):
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + items[k : k + n])
    return out


def signed(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


def group_starts(*keys: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin, in arrays that are sorted already."""
    n = len(keys[0])
    if not n:
        return np.zeros(0, np.int64)
    new = np.zeros(n, bool)
    new[0] = True
    for key in keys:
        new[1:] |= key[1:] != key[:-1]
    return np.flatnonzero(new)
