"""Vectorised work on the bytes of texts: words, window hashes, sliding minima. Runs in Arrow tasks.

Words are maximal runs of bytes outside space and 0x09-0x0D; in UTF-8 every other character is made of
other bytes, so byte runs and character runs are the same words.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
BASE = U64(0x9E3779B97F4A7C15 | 1)
BASE_INVERSE = U64(pow(int(BASE), -1, 1 << 64))
IS_WORD = np.ones(256, bool)
IS_WORD[[0x20, *range(0x09, 0x0E)]] = False
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32

_powers: dict[str, np.ndarray] = {}


def powers(n: int, inverse: bool = False) -> np.ndarray:
    """BASE**i (or its inverse) modulo 2**64 for i < n; kept between calls."""
    key = "inverse" if inverse else "direct"
    have = _powers.get(key)
    if have is None or len(have) < n:
        size = 1 << max(16, (n - 1).bit_length())
        have = np.full(size, BASE_INVERSE if inverse else BASE, U64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        _powers[key] = have
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (multiply, xor-shift)."""
    h = h ^ (h >> U64(30))
    h = h * U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h = h * U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


def prefix_sums(values: np.ndarray) -> np.ndarray:
    """S with S[i] the sum of values[j] * BASE**j over j < i."""
    out = np.empty(len(values) + 1, U64)
    out[0] = 0
    np.cumsum(values * powers(len(values)), out=out[1:])
    return out


def range_hashes(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of the values from starts to ends (end exclusive): equal ranges have equal hashes wherever they lie."""
    return mix((sums[ends] - sums[starts]) * powers(len(sums), inverse=True)[starts] + (ends - starts).astype(U64) * U64(0xD6E8FEB86659FD93))


def word_bounds(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end (exclusive) of each word in buf."""
    inside = np.zeros(len(buf) + 2, np.int8)
    inside[1:-1] = IS_WORD[buf]
    edge = np.diff(inside)
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def word_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return range_hashes(prefix_sums(buf.astype(U64) + U64(1)), starts, ends)


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column, end to end, and the offsets of its rows; a null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if len(off) == 0:
        off = np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def groups_of_rows(offsets: np.ndarray, limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Cut rows into runs of about limit bytes; one longer row is a run of its own."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1)
        yield i, j
        i = j


def separated(raw: np.ndarray, offsets: np.ndarray, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of rows i..j-1 with a line feed after each, so that no word spans two rows; and their starts."""
    part = offsets[i : j + 1]
    n = int(part[-1] - part[0])
    out = np.full(n + (j - i), 0x0A, np.uint8)
    starts = part - part[0] + np.arange(j - i + 1)
    keep = np.ones(len(out), bool)
    keep[starts[1:] - 1] = False
    out[keep] = raw[part[0] : part[-1]]
    return out, starts


def sliding_argmin(values: np.ndarray, width: int) -> np.ndarray:
    """For each full window of width values, the place of its least value, the leftmost of equals. values: uint64."""
    n = len(values)
    if n < width:
        return np.zeros(0, np.int64)
    # the low bits hold the place in a pair of blocks, so one minimum gives both; hashes keep their high bits
    span = width * 2
    bits = U64(max(1, (span - 1).bit_length()))
    blocks = -(-n // width)
    padded = np.full(blocks * width, np.iinfo(np.uint64).max, U64)
    padded[:n] = values >> bits
    grid = padded.reshape(blocks, width)
    place = np.arange(width, dtype=U64)
    # seen from the window's first block a place is itself, seen as its second block it is width more
    tail = np.minimum.accumulate(((grid << bits) | place)[:, ::-1], axis=1)[:, ::-1].ravel()
    head = np.minimum.accumulate((grid << bits) | (place + U64(width)), axis=1).ravel()
    starts = np.arange(n - width + 1)
    ends = starts + width - 1
    best = tail[starts].copy()
    cross = (starts % width) != 0
    best[cross] = np.minimum(best[cross], head[ends[cross]])
    return (starts // width) * width + (best & ((U64(1) << bits) - U64(1))).astype(np.int64)


def runs_of(places: np.ndarray) -> np.ndarray:
    """Sorted distinct places as rows (start, length) of consecutive runs, int32."""
    if not len(places):
        return np.zeros((0, 2), np.int32)
    cut = np.flatnonzero(np.diff(places) != 1)
    first = places[np.r_[0, cut + 1]]
    last = places[np.r_[cut, len(places) - 1]]
    return np.stack([first, last - first + 1], 1).astype(np.int32)


def met_twice(data: np.ndarray, sums: np.ndarray, at: np.ndarray, length: int, at_once: int = 1 << 14) -> np.ndarray:
    """Whether the window of length bytes at each place (ascending) equals another's. Hashes pair windows up, bytes decide.

    sums: prefix_sums of data + 1. Of a pair that follows on from a pair already compared only the last byte is new.
    """
    h = range_hashes(sums, at, at + length)
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    one, two = order[:-1][same], order[1:][same]
    again = np.zeros(len(at), bool)
    again[one] = again[two] = True
    partner = np.full(len(at) + 1, -2, np.int64)
    partner[one] = at[two]
    follows = (one > 0) & (partner[one - 1] + 1 == at[two]) & (at[one - 1] + 1 == at[one])
    alike = (data[at[one[follows]] + length - 1] == data[at[two[follows]] + length - 1]).all()
    step = np.arange(length)
    for i in range(0, int((~follows).sum()), at_once):
        a, b = at[one[~follows][i : i + at_once]], at[two[~follows][i : i + at_once]]
        alike = alike and bool((data[a[:, None] + step] == data[b[:, None] + step]).all())
    if alike:
        return again
    seen: dict[bytes, list[int]] = {}
    for i in np.flatnonzero(again).tolist():
        seen.setdefault(data[at[i] : at[i] + length].tobytes(), []).append(i)
    again[:] = False
    again[[i for group in seen.values() if len(group) > 1 for i in group]] = True
    return again
