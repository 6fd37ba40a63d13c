"""Set algebra on signatures, as columns over arrays.

A member is a struct (n, gram, sig): the exact size of a set, the substring that names it, and its
signature. Lists of members are small (the predicates of a query), so the work is done inside a
row. Empty members carry no information: unions ignore them and intersections are empty with them,
decided before signatures are compared, so that two empty sets never count as a match.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, functions as F

ANCHORS = ("largest", "first", "smallest")


def matches(a: Column, b: Column) -> Column:
    """In how many components two signatures agree."""
    return F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda e: e))


def resemblance(a: Column, b: Column) -> Column:
    """Estimated size of the intersection over that of the union."""
    return matches(a, b) / F.size(a)


def union_signature(sigs: Column) -> Column:
    """Component-wise minimum of an array of signatures; null if there are none."""
    least = lambda a, b: F.zip_with(a, b, lambda x, y: F.least(x, y))
    return F.aggregate(F.slice(sigs, F.lit(2), F.greatest(F.size(sigs) - 1, F.lit(0))), sigs[0], least)


def greatest_signature(sigs: Column) -> Column:
    most = lambda a, b: F.zip_with(a, b, lambda x, y: F.greatest(x, y))
    return F.aggregate(F.slice(sigs, F.lit(2), F.greatest(F.size(sigs) - 1, F.lit(0))), sigs[0], most)


def resemblance_k(sigs: Column) -> Column:
    """Share of the components in which all signatures agree: least and greatest are the same."""
    return resemblance(union_signature(sigs), greatest_signature(sigs))


def _ordered(members: Column, anchor: str) -> Column:
    """The member that sizes are scaled by; ties go to the smaller gram in binary order."""
    first = lambda x, y, sign: (
        F.when(sign * x["n"] > sign * y["n"], -1).when(sign * x["n"] < sign * y["n"], 1).when(x["gram"] < y["gram"], -1).when(x["gram"] > y["gram"], 1).otherwise(0)
    )
    if anchor == "first":
        return members[0]
    sign = 1 if anchor == "largest" else -1
    return F.array_sort(members, lambda x, y: first(x, y, sign))[0]


def present(members: Column) -> Column:
    return F.filter(members, lambda m: F.coalesce(m["n"], F.lit(0)) > 0)


def sigs_of(members: Column) -> Column:
    return F.transform(members, lambda m: m["sig"])


def gamma(members: Column, anchor: str = "largest") -> Column:
    """Estimated share of the anchor in the union, never under 1/ell or 1/k (where it must be more)."""
    a = _ordered(members, anchor)
    share = resemblance(a["sig"], union_signature(sigs_of(members)))
    floor = F.greatest(1 / F.size(a["sig"]), 1 / F.size(members))
    return F.when(share > 0, share).otherwise(floor)


def gamma_floored(members: Column, anchor: str = "largest") -> Column:
    a = _ordered(members, anchor)
    return (F.size(members) > 0) & (matches(a["sig"], union_signature(sigs_of(members))) == 0)


def union_size(members: Column, anchor: str = "largest") -> Column:
    """Estimated size of the union of the members' sets; exact for one."""
    some = present(members)
    return (
        F.when(F.size(some) == 0, F.lit(0.0))
        .when(F.size(some) == 1, some[0]["n"].cast("double"))
        .otherwise(_ordered(some, anchor)["n"] / gamma(some, anchor))
    )


def intersection_size(members: Column, anchor: str = "largest") -> Column:
    """Estimated size of the intersection of the members' sets; exact for one, zero with an empty one."""
    some = present(members)
    return (
        F.when((F.size(some) < F.size(members)) | (F.size(members) == 0), F.lit(0.0))
        .when(F.size(some) == 1, some[0]["n"].cast("double"))
        .otherwise(resemblance_k(sigs_of(some)) * _ordered(some, anchor)["n"] / gamma(some, anchor))
    )


def product_size(clauses: Column, total: Column, anchor: str = "largest") -> Column:
    """Estimated size of a conjunction of disjunctions.

    ``clauses`` is an array of arrays of members. Each clause's signature is the minimum over its
    members; the share in which all clauses agree is scaled by a member of known size: the anchor
    among all members, or with ``largest_clause`` the clause whose own estimate is largest. No clause
    at all stands for all strings, an empty clause for none.
    """
    some = F.transform(clauses, present)
    void = F.exists(some, lambda c: F.size(c) == 0)
    every = F.flatten(some)
    of_clause = F.transform(some, lambda c: union_signature(sigs_of(c)))
    if anchor == "largest_clause":
        best = F.array_sort(F.transform(some, lambda c: F.struct((-union_size(c)).alias("less"), union_signature(sigs_of(c)).alias("sig"))))[0]
        ell = F.size(best["sig"])
        share = resemblance(best["sig"], union_signature(of_clause))
        scale = -best["less"] / F.when(share > 0, share).otherwise(F.greatest(1 / ell, 1 / F.size(some)))
    else:
        scale = _ordered(every, anchor)["n"] / gamma(every, anchor)
    agree = F.when(F.size(of_clause) == 1, F.lit(1.0)).otherwise(resemblance_k(of_clause))
    return (
        F.when(F.size(clauses) == 0, total.cast("double"))
        .when(void, F.lit(0.0))
        .when(F.size(every) == 1, every[0]["n"].cast("double"))
        .otherwise(agree * scale)
    )


def difference_size(positive: Column, negative: Column, total: Column, negation: str = "union", anchor: str = "largest") -> Column:
    """Estimated count of strings in all of ``positive`` and in none of ``negative`` (arrays of members)."""
    single = F.transform(positive, lambda m: F.array(m))
    base = product_size(single, total, anchor)
    if negation == "union":
        less = product_size(F.concat(single, F.array(negative)), total, anchor)
    elif negation == "printed":
        less = product_size(F.concat(single, F.transform(negative, lambda m: F.array(m))), total, anchor)
    else:
        raise ValueError("expand needs the members one by one: see rewrite.without_negations")
    return F.when(F.size(negative) == 0, base).otherwise(base - less)


def union_with_complements(positive: Column, negative: Column, total: Column, negation: str = "union", anchor: str = "largest") -> Column:
    """Estimated count of strings in one of ``positive`` or outside one of ``negative``."""
    return total - difference_size(negative, positive, total, negation, anchor)


def product(values: list[Column]) -> Column:
    return reduce(lambda a, b: a * b, values, F.lit(1.0))
