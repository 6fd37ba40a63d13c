"""Hash families for min-wise signatures.

A family is ``ell`` functions from string ids to a space of hash values. The linear one is
h(x) = ((a (x mod p) + b) mod p) mod space with p = 2**31 - 1, whose products stay under 2**62;
its draws follow a documented recurrence, so SQL can restate them. The mixed one is a seeded
64-bit hash cut to the space, for more ids than the linear one can tell apart.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, functions as F

PRIME = 2**31 - 1
ELL, SPACE = 50, 2**17


@dataclass(frozen=True)
class Family:
    """Parameters of ``ell`` hash functions; stored beside a catalogue and checked when it is read."""

    kind: str = "linear"
    ell: int = ELL
    space: int = SPACE
    seed: int = 7

    def __post_init__(self):
        if self.kind not in ("linear", "mixed"):
            raise ValueError("kind must be linear or mixed")
        if self.kind == "linear" and self.space > PRIME:
            raise ValueError("the linear family has no values beyond its prime")

    def draws(self) -> list[tuple[int, int]]:
        """(a, b) of each linear function: a chain of x -> 48271 x mod p started from the seed."""
        x, out = self.seed % (PRIME - 1) + 1, []
        for _ in range(self.ell):
            a = x = x * 48271 % PRIME
            b = x = x * 48271 % PRIME
            out.append((a, b))
        return out

    def columns(self, sid: Column) -> list[Column]:
        """The ``ell`` hash values of an id."""
        if self.kind == "mixed":
            return [F.pmod(F.xxhash64(sid, F.lit(self.seed * 1_000_003 + i)), F.lit(self.space)) for i in range(self.ell)]
        x = F.pmod(sid.cast("bigint"), F.lit(PRIME))
        return [(F.lit(a) * x + F.lit(b)) % F.lit(PRIME) % F.lit(self.space) for a, b in self.draws()]

    def value(self, i: int, sid: int) -> int:
        """The i-th linear hash value of an id, on the driver."""
        a, b = self.draws()[i]
        return (a * (sid % PRIME) + b) % PRIME % self.space

    @property
    def type(self) -> str:
        return "int" if self.space <= 2**31 else "bigint"

    def empty(self) -> Column:
        """The signature of the empty set: a value that no hash takes, in every component."""
        return F.array_repeat(F.lit(self.space).cast("bigint"), self.ell)


def signature_agg(sid: Column, family: Family) -> Column:
    """The signature of a group of ids: one grouped minimum to a component, combined map-side."""
    return F.array(*[F.min(h) for h in family.columns(sid)]).cast("array<bigint>")


def permutation_signature(sids: set[int], permutations: list[dict[int, int]]) -> list[int]:
    """The idealised signature: least image under each permutation, for universes of test size."""
    return [min(p[s] for s in sids) if sids else len(p) + 1 for p in permutations]


def permutation_agg(place: Column, permutations: list[tuple[int, ...]]) -> Column:
    """The same of a group of places 1, 2, ... in a small universe: one grouped minimum to a permutation."""
    return F.array(*[F.min(F.element_at(F.array(*map(F.lit, p)), place.cast("int"))) for p in permutations]).cast("array<bigint>")
