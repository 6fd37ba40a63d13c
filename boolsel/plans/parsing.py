"""Parsing a pattern into pieces that a pruned catalogue holds.

``located`` is any container of grams, closed under substrings: a dictionary of a pruned
catalogue on the driver, or a set broadcast to executors.
"""

from __future__ import annotations

from collections.abc import Container, Iterator

#: A piece with its sign: 1 for a piece, -1 for the stretch that two neighbours share.
Signed = tuple[str, int]


def _longest(pattern: str, start: int, located: Container[str], bound: int | None = None) -> int:
    """End of the longest located gram that starts at ``start``; ``start`` if there is none."""
    end, stop = start, len(pattern) if bound is None else min(len(pattern), start + bound)
    while end < stop and pattern[start : end + 1] in located:
        end += 1
    return end


def parse_greedy(pattern: str, located: Container[str]) -> list[Signed]:
    """Longest located piece, then on from its end. A character that is not located is its own piece."""
    out, at = [], 0
    while at < len(pattern):
        end = max(_longest(pattern, at, located), at + 1)
        out.append((pattern[at:end], 1))
        at = end
    return out


def parse_max_overlap(pattern: str, located: Container[str]) -> list[Signed]:
    """All longest located pieces that reach beyond the one before, with what neighbours share.

    Neighbours that share nothing have an empty overlap.
    """
    out: list[Signed] = []
    reached = 0
    for start in range(len(pattern)):
        end = max(_longest(pattern, start, located), start + 1)
        if end <= reached:
            continue
        if out:
            out.append((pattern[start:reached], -1))
        out.append((pattern[start:end], 1))
        reached = end
    return out


PARSERS = {"mo": parse_max_overlap, "greedy": parse_greedy}


def parse(pattern: str, located: Container[str], parser: str = "mo") -> list[Signed]:
    """Pieces and overlaps of a pattern; a located pattern (or the empty one) is its own piece."""
    if not pattern or pattern in located:
        return [(pattern, 1)]
    out = PARSERS[parser](pattern, located)
    if parser == "greedy":
        out = [x for i, p in enumerate(out) for x in ([("", -1), p] if i else [p])]
    return out


def rows(patterns: list[str], located: Container[str], parser: str = "mo") -> Iterator[tuple[str, int, str, int]]:
    """(pattern, piece_no, piece, sign) of each pattern."""
    for p in patterns:
        for i, (piece, sign) in enumerate(parse(p, located, parser)):
            yield p, i, piece, sign
