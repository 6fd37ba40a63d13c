"""What a worker remembers of parts of texts, and texts cut at their spaces, column-wise."""

from __future__ import annotations

import ctypes
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: What an entry takes beside its key and value, and the longest key that is kept.
ENTRY, LONGEST = 200, 64


class Memo:
    """A function of strings to bytes that remembers results in two generations of about ``limit`` bytes each."""

    def __init__(self, made: Callable[[list[str]], list[bytes]], limit: int):
        self.made, self.limit = made, limit
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.held = 0

    def __call__(self, keys: list[str]) -> list[bytes]:
        """The results for distinct keys; what is not remembered is made in one call."""
        old, young = self.old, self.young
        found = list(map(young.get, keys))
        lost = []
        for i in (i for i, x in enumerate(found) if x is None):
            found[i] = old.get(keys[i])
            if found[i] is None:
                lost.append(i)
            else:
                self._keep(keys[i], found[i])
        if lost:
            for i, x in zip(lost, self.made([keys[i] for i in lost]), strict=True):
                found[i] = x
                self._keep(keys[i], x)
        if self.held > self.limit:
            self.old, self.young, self.held = young, {}, 0
        return found

    def _keep(self, key: str, value: bytes) -> None:
        if len(key) <= LONGEST and self.held <= self.limit:
            self.young[key] = value
            self.held += ENTRY + len(key) + len(value)


def give_back() -> None:
    """Return memory that a worker has freed to the system, so that workers that wait hold little."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def spread(lengths: np.ndarray, index: np.ndarray, starts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """For entries ``index`` of a table whose rows of these lengths lie one after the other: the places of all their items in it, and the lengths."""
    starts = np.cumsum(lengths) - lengths if starts is None else starts
    each = lengths[index]
    upto = np.cumsum(each)
    places = np.repeat(starts[index] - (upto - each), each)
    places += np.arange(len(places))
    return places, each


def at_spaces(texts: pa.Array, odd: str, cut: Callable[[str], list[str]]) -> tuple[pa.Array, np.ndarray]:
    """The parts of texts in one array, and where each text's parts start in it, with the end of the last.

    A text is cut at every space, or by ``cut`` if the pattern ``odd`` is found in it.
    """
    other = pc.match_substring_regex(texts, odd)
    if pc.any(other).as_py():
        parts = [cut(t) if o else t.split(" ") for t, o in zip(texts.to_pylist(), other.to_pylist(), strict=True)]
        listed = pa.array(parts, pa.large_list(pa.large_string()))
    else:
        listed = pc.split_pattern(texts.cast(pa.large_string()), " ")
    offsets = listed.offsets.to_numpy().astype(np.int64)
    return listed.flatten(), offsets - offsets[0]
