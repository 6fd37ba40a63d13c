"""Boolean expressions over substring predicates: trees, their text form, and their evaluation.

A tree is immutable and small; it lives on the driver and is compiled to columns or term tables.
The text form has quoted or bare patterns, parentheses and the words AND, OR and NOT, of which NOT
binds closest and OR loosest. A pattern is a plain string (no wildcards); the empty one occurs in
every string. Inside quotes a backslash takes the next character as it is.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, functions as F


class Query:
    """A Boolean expression; ``&``, ``|`` and ``~`` compose."""

    def __and__(self, other: Query) -> Query:
        return And((self, other))

    def __or__(self, other: Query) -> Query:
        return Or((self, other))

    def __invert__(self) -> Query:
        return Not(self)

    def leaves(self) -> Iterator[Has]:
        """The predicates in reading order, repeats included."""
        raise NotImplementedError

    def holds(self, test: Callable[[Has], bool]) -> bool:
        raise NotImplementedError

    def to_column(self, text: Column | dict[str | None, Column]) -> Column:
        """The expression as a filter; ``text`` may give a column for each attribute."""
        of = text if isinstance(text, dict) else None
        return self._column(lambda h: F.coalesce((text if of is None else of[h.attr]).contains(h.pattern), F.lit(False)))

    def _column(self, test: Callable[[Has], Column]) -> Column:
        raise NotImplementedError

    @property
    def negated(self) -> bool:
        """Whether a NOT stands anywhere in the tree."""
        return any(isinstance(x, Not) for x in walk(self))


@dataclass(frozen=True)
class Has(Query):
    pattern: str
    attr: str | None = None

    def leaves(self):
        yield self

    def holds(self, test):
        return test(self)

    def _column(self, test):
        return test(self)

    def __str__(self):
        quoted = self.pattern.replace("\\", "\\\\").replace('"', '\\"')
        return (f"{self.attr}:" if self.attr else "") + f'"{quoted}"'


@dataclass(frozen=True)
class Not(Query):
    part: Query

    def leaves(self):
        yield from self.part.leaves()

    def holds(self, test):
        return not self.part.holds(test)

    def _column(self, test):
        return ~self.part._column(test)

    def __str__(self):
        return f"NOT {self.part}"


@dataclass(frozen=True)
class _Many(Query):
    parts: tuple[Query, ...]

    def leaves(self):
        for p in self.parts:
            yield from p.leaves()


class And(_Many):
    def holds(self, test):
        return all(p.holds(test) for p in self.parts)

    def _column(self, test):
        return reduce(lambda a, b: a & b, (p._column(test) for p in self.parts), F.lit(True))

    def __str__(self):
        return "(" + " AND ".join(map(str, self.parts)) + ")"


class Or(_Many):
    def holds(self, test):
        return any(p.holds(test) for p in self.parts)

    def _column(self, test):
        return reduce(lambda a, b: a | b, (p._column(test) for p in self.parts), F.lit(False))

    def __str__(self):
        return "(" + " OR ".join(map(str, self.parts)) + ")"


def walk(q: Query) -> Iterator[Query]:
    yield q
    for p in q.parts if isinstance(q, _Many) else (q.part,) if isinstance(q, Not) else ():
        yield from walk(p)


def holds_in(q: Query, text: str) -> bool:
    """Truth of the expression for one string."""
    return q.holds(lambda h: h.pattern in text)


_TOKEN = re.compile(r'\s*(?:(?P<paren>[()])|(?:(?P<attr>\w+):)?"(?P<quoted>(?:[^"\\]|\\.)*)"|(?P<bare>[^\s()"]+))', re.S)


def _tokens(text: str) -> list[tuple[str, object]]:
    out, at = [], 0
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read the query at position {at}")
        at = m.end()
        if m["paren"]:
            out.append((m["paren"], None))
        elif m["quoted"] is not None:
            out.append(("has", Has(re.sub(r"\\(.)", r"\1", m["quoted"], flags=re.S), m["attr"])))
        elif m["bare"].upper() in ("AND", "OR", "NOT"):
            out.append((m["bare"].upper(), None))
        else:
            out.append(("has", Has(m["bare"])))
    return out


def parse_query(text: str) -> Query:
    """Read an expression; raises ValueError on malformed text."""
    tokens = [*_tokens(text), ("end", None)]

    def many(level: int, at: int) -> tuple[Query, int]:
        if level == 2:
            return one(at)
        word, kind = (("OR", Or), ("AND", And))[level]
        first, at = many(level + 1, at)
        parts = [first]
        while tokens[at][0] == word:
            more, at = many(level + 1, at + 1)
            parts.append(more)
        return (first if len(parts) == 1 else kind(tuple(parts))), at

    def one(at: int) -> tuple[Query, int]:
        kind, value = tokens[at]
        if kind == "NOT":
            part, at = one(at + 1)
            return Not(part), at
        if kind == "(":
            inside, at = many(0, at + 1)
            if tokens[at][0] != ")":
                raise ValueError("a parenthesis is not closed")
            return inside, at + 1
        if kind == "has":
            return value, at + 1
        raise ValueError(f"a predicate is missing before {kind!r}")

    q, at = many(0, 0)
    if tokens[at][0] != "end":
        raise ValueError(f"unexpected {tokens[at][0]!r}")
    return q
