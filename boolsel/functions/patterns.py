"""Which of many patterns the texts of a batch hold, on an executor.

What holds is told text by text and kept as places in the batch, so no row of a text and a pattern
is ever made, sorted or sent.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa


class Patterns:
    """Distinct patterns by the characters they begin with, as many as the shortest has."""

    def __init__(self, patterns: Iterable[str]):
        self.names = sorted(set(patterns))
        self.least = min((len(p) for p in self.names if p), default=0)
        self.heads: dict[str, list[tuple[int, str]]] = defaultdict(list)
        for i, p in enumerate(self.names):
            if p:
                self.heads[p[: self.least]].append((i, p))

    def held(self, text: str) -> Iterator[int]:
        """The numbers of the patterns that a text holds, each once; the empty one is in every text."""
        if self.names and not self.names[0]:
            yield 0
        k = self.least
        for head in {text[i : i + k] for i in range(len(text) - k + 1)} if k else ():
            for i, p in self.heads.get(head, ()):
                if p in text:
                    yield i

    def places(self, texts: Iterable[str]) -> Iterator[tuple[int, np.ndarray]]:
        """The number of each pattern that a text holds, with the places of those that do."""
        found: dict[int, list[int]] = defaultdict(list)
        for place, text in enumerate(texts):
            for i in self.held(text):
                found[i].append(place)
        for i, at in found.items():
            yield i, np.array(at, np.int64)


def distinct(texts: pa.Array) -> tuple[list[str], np.ndarray]:
    """The distinct texts of a batch without nulls, and each row's place among them."""
    coded = texts.dictionary_encode()
    return coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False)
