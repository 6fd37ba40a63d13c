"""Word-aligned packing of whole numbers: a selector and as many equal-width values as fit in 64 bits.

The top four bits of a word select how many values it holds and how wide they are; the layouts
are those of the published Simple-8b code. Selector 0 is the escape: its payload is the position
of a value of more than 60 bits in a list beside the words. Values are packed in blocks of
``LANES`` that start on a word of their own; the offsets of these words let all blocks be packed
and unpacked side by side with array operations, and any block be read alone.
"""

from __future__ import annotations

import numpy as np

# How many values a word holds, and the bits of each, for selectors 2 to 15.
COUNTS = np.array([60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1])
BITS = np.array([1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60])

LANES = 128
_ESCAPE = len(COUNTS)
_LIMITS = (np.uint64(1) << BITS.astype(np.uint64)) - np.uint64(1)
_SMALL = np.searchsorted(_LIMITS, np.arange(1 << 16, dtype=np.uint64)).astype(np.int8)
_NEAR = int(np.flatnonzero(COUNTS == 8)[0])


def _widths(values: np.ndarray) -> np.ndarray:
    """Index of the narrowest layout that takes each value; one past the last for an escape."""
    if len(values) and values.max() < 1 << 16:
        return _SMALL[values.astype(np.int64)]
    return np.searchsorted(_LIMITS, values).astype(np.int8)


def _layout(width: np.ndarray, at: np.ndarray) -> np.ndarray:
    """For words starting at ``at``: the layout that takes the most of the values there."""
    near = np.maximum.accumulate(width[at[:, None] + np.arange(8)], axis=1)
    best = np.full(len(at), _ESCAPE)
    for s in range(len(COUNTS) - 1, _NEAR - 1, -1):
        best[near[:, COUNTS[s] - 1] <= s] = s
    tiny = np.flatnonzero(near[:, 7] < _NEAR)
    if len(tiny):
        far = np.maximum.accumulate(width[at[tiny, None] + np.arange(60)], axis=1)
        for s in range(_NEAR - 1, -1, -1):
            best[tiny[far[:, COUNTS[s] - 1] <= s]] = s
    return best


def pack(values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Words, the offset of each block's first word, and the escaped values, of uint64 values."""
    values = np.asarray(values, np.uint64)
    n = len(values)
    padded = np.concatenate([values, np.zeros(64, np.uint64)])
    width = np.concatenate([_widths(values), np.zeros(64, np.int8)])
    at = np.arange(0, n, LANES)
    end = np.minimum(at + LANES, n)
    starts, layouts, ends = [], [], []
    while len(at):
        best = _layout(width, at)
        starts.append(at)
        layouts.append(best)
        ends.append(end)
        at = at + np.where(best == _ESCAPE, 1, np.append(COUNTS, 1)[best])
        more = at < end
        at, end = at[more], end[more]
    if not starts:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint32), np.zeros(0, np.uint64)
    at, best, end = (np.concatenate(x) for x in (starts, layouts, ends))
    order = np.argsort(at, kind="stable")
    at, best, end = at[order], best[order], end[order]
    words = np.zeros(len(at), np.uint64)
    for s in range(len(COUNTS)):
        rows = np.flatnonzero(best == s)
        if not len(rows):
            continue
        lane = at[rows, None] + np.arange(COUNTS[s])
        cells = np.where(lane < end[rows, None], padded[np.minimum(lane, n)], np.uint64(0))
        shifts = np.arange(COUNTS[s], dtype=np.uint64) * np.uint64(BITS[s])
        words[rows] = np.bitwise_or.reduce(cells << shifts, axis=1) | np.uint64((s + 2) << 60)
    wide = np.flatnonzero(best == _ESCAPE)
    words[wide] = np.arange(len(wide), dtype=np.uint64)
    offsets = np.searchsorted(at, np.arange(0, n, LANES)).astype(np.uint32)
    return words, offsets, values[at[wide]]


def unpack(words: np.ndarray, offsets: np.ndarray, escaped: np.ndarray, n: int) -> np.ndarray:
    """The ``n`` values that ``pack`` was given."""
    out = np.zeros(n, np.uint64)
    if not n:
        return out
    selector = (words >> np.uint64(60)).astype(np.int64)
    held = np.concatenate([[1, 1], COUNTS])[selector]
    before = np.cumsum(held) - held
    block = np.repeat(np.arange(len(offsets)), np.diff(np.append(offsets.astype(np.int64), len(words))))
    first = before[offsets.astype(np.int64)]
    at = before - first[block] + block * LANES
    end = np.minimum((block + 1) * LANES, n)
    for s in range(len(COUNTS)):
        rows = np.flatnonzero(selector == s + 2)
        if not len(rows):
            continue
        shifts = np.arange(COUNTS[s], dtype=np.uint64) * np.uint64(BITS[s])
        cells = (words[rows, None] >> shifts) & _LIMITS[s]
        lane = at[rows, None] + np.arange(COUNTS[s])
        inside = lane < end[rows, None]
        out[lane[inside]] = cells[inside]
    wide = np.flatnonzero(selector == 0)
    out[at[wide]] = escaped[words[wide].astype(np.int64)]
    return out
