r"""Vectorised views of Arrow string columns as UTF-8 bytes: words, shingles, rolling identifiers.

Everything here is numpy over one Arrow batch and holds no state, so that a
lost executor's task can be run again anywhere with the same result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
#: ASCII white space of the word pattern [^\x20\x09-\x0D]+.
IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
_BASE = U64(0x9E3779B97F4A7C15)
_MUL = (U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB))
_SHIFTS = (U64(30), U64(27), U64(31))
SHINGLE = 5
_WEIGHTS = np.array([0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser, so that structured sums become even hashes."""
    x = x ^ (x >> _SHIFTS[0])
    x = x * _MUL[0]
    x = x ^ (x >> _SHIFTS[1])
    x = x * _MUL[1]
    return x ^ (x >> _SHIFTS[2])


def column(array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; null counts as empty."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    array = array.cast(pa.large_string()).fill_null("")
    if len(array) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = array.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[array.offset : array.offset + len(array) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def slices(batches, text: int, limit: int = 1 << 23):
    """Record batches of about `limit` bytes of the string column number `text`, so that arrays made of them stay small."""
    for batch in batches:
        if batch.num_rows:
            sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False)
            for first, last in pieces(np.concatenate(([0], np.cumsum(sizes, dtype=np.int64))), limit):
                yield batch.slice(first, last - first)


def pieces(offsets: np.ndarray, limit: int = 1 << 21):
    """Row ranges of about `limit` bytes each; a longer text is a range of its own."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + limit, side="right")) - 1
        last = min(n, max(first + 1, last))
        yield first, last
        first = last


def runs(inside: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, end) of each maximal run of True that doesn't cross a text's border."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    before, after = np.zeros(n, dtype=bool), np.zeros(n, dtype=bool)
    before[1:] = inside[:-1]
    after[:-1] = inside[1:]
    return np.flatnonzero(inside & (~before | edge[:n])), np.flatnonzero(inside & (~after | edge[1:])) + 1


def eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each position on as one number; zeros follow the end."""
    wide = np.lib.stride_tricks.sliding_window_view(np.concatenate((data, np.zeros(8, np.uint8))), 8)
    return np.ascontiguousarray(wide[: len(data)]).view(np.uint64).ravel()


def string_ids(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit identifiers of the byte strings data[start:end] (none empty), the same wherever those bytes stand.

    Eight bytes at a time go through the finaliser with their place before they
    are summed, so no repeating structure of the bytes cancels out.
    """
    blocks = (end - start + 7) >> 3
    first = np.cumsum(blocks) - blocks
    place = np.arange(int(blocks.sum())) - np.repeat(first, blocks)
    at = np.repeat(start, blocks) + 8 * place
    wide = np.lib.stride_tricks.sliding_window_view(np.concatenate((data, np.zeros(8, np.uint8))), 8)
    value = np.ascontiguousarray(wide[at]).view(np.uint64).ravel()
    left = np.minimum(np.repeat(end, blocks) - at, 8).astype(np.uint64)
    value = value & (U64(0xFFFFFFFFFFFFFFFF) >> (U64(64) - U64(8) * left))
    mixed = mix(mix(value) + (place.astype(np.uint64) + U64(1)) * _BASE)
    total = np.add.reduceat(mixed, first) if len(first) else np.zeros(0, np.uint64)
    return mix(total ^ mix((end - start).astype(np.uint64)))


def text_parts(data: np.ndarray, offsets: np.ndarray, limit: int = 1 << 21):
    """(row of the first text, bytes, offsets) of parts of about `limit` bytes, so that arrays made of them stay small.

    A text of more than twice as much is cut in front of white space into parts of its own row.
    """
    for first, last in pieces(offsets, limit):
        low, high = int(offsets[first]), int(offsets[last])
        if high - low <= 2 * limit:
            yield first, data[low:high], offsets[first : last + 1] - low
            continue
        while low < high:
            end = min(high, low + limit)
            while end < high:
                space = np.flatnonzero(IS_SPACE[data[end : end + 65_536]])
                if len(space):
                    end += int(space[0])
                    break
                end = min(high, end + 65_536)
            yield first, data[low:end], np.array([0, end - low])
            low = end


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = True):
    """(identifier of each word, number of words of each text) of whole texts."""
    start, end = runs(~IS_SPACE[data], offsets)
    return string_ids(LOWER[data] if lower else data, start, end), np.diff(np.searchsorted(start, offsets))


def _rolled(value: np.ndarray) -> np.ndarray:
    """Hash of each five consecutive words."""
    m = len(value) - SHINGLE + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    out = value[:m] * _WEIGHTS[0]
    for j in range(1, SHINGLE):
        out = out + mix(value[j : j + m] + _WEIGHTS[j]) * _WEIGHTS[j]
    return mix(out)


def _set_of(value: np.ndarray, rolled: np.ndarray) -> np.ndarray:
    """Sorted distinct shingles of a text with these words, rolled being the hashes of its shingles."""
    if len(value) >= SHINGLE:
        return np.unique(rolled)
    if not len(value):
        return np.zeros(0, np.uint64)
    short = np.array([len(value)], dtype=np.uint64)
    for k in range(len(value)):
        short = mix(short * _WEIGHTS[4] + value[k : k + 1])
    return short


def shingle_sets(data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Sorted distinct 5-word shingle hashes of each text; shorter texts are one shingle; without words none."""
    out: list[np.ndarray] = []
    long_row, long_words = -1, []

    def close_long() -> None:
        value = np.concatenate(long_words)
        step = 1 << 19
        parts = [np.unique(_rolled(value[a : a + step + SHINGLE - 1])) for a in range(0, max(1, len(value)), step)]
        out.append(_set_of(value, np.concatenate(parts)))
        long_words.clear()

    for first, part, at in text_parts(data, offsets):
        if long_words and first != long_row:
            close_long()
        value, counts = words(part, at)
        if len(at) == 2:  # one text, or a part of one
            long_row = first
            long_words.append(value)
            continue
        rolled, ends = _rolled(value), np.cumsum(counts)
        for end, count in zip(ends.tolist(), counts.tolist(), strict=True):
            begin = end - count
            out.append(_set_of(value[begin:end], rolled[begin : max(begin, end - SHINGLE + 1)]))
    if long_words:
        close_long()
    return out
