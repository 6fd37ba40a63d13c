"""Connected components of an edge list by alternating star contractions.

Each round is two equi-joins with a grouped minimum and a distinct, written to the shared
folder, so lineage stays short and no component is ever gathered in one task or on the driver.
A round replaces every node's larger neighbours' links by links to the smallest neighbour;
components become stars around their smallest node after a logarithmic number of rounds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from boolsel.plans.scratch import drop, materialised


def _mark(edges: DataFrame) -> tuple:
    return tuple(
        edges.agg(
            F.count("*"),
            F.coalesce(F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)")), F.lit(0)),
        ).first()
    )


def _hook(pairs: DataFrame, upward: bool) -> DataFrame:
    """Link the neighbours of each node (all larger ones if ``upward``) to its smallest one."""
    least = pairs.groupBy("node").agg(F.min("other").alias("least"))
    low = F.least("node", "least")
    joined = pairs.join(least, "node")
    if upward:
        return joined.where("other > node").select(F.col("other").alias("hi"), low.alias("lo"))
    return joined.select(
        F.explode(F.array(F.col("other"), F.col("node"))).alias("hi"), low.alias("lo")
    )


def connected_components(edges: DataFrame, left: str, right: str, max_rounds: int = 60) -> DataFrame:
    """Rows (node, root): root is the smallest node that ``node`` reaches.

    Only nodes with an edge to another node appear. Edges may repeat, point either way or be
    loops; null ends are ignored. An empty edge list gives an empty result. Node ids are longs.
    """
    spark = edges.sparkSession
    current, table = materialised(
        edges.where(F.col(left) != F.col(right))
        .select(F.greatest(left, right).alias("hi"), F.least(left, right).alias("lo"))
        .distinct(),
        "edges",
    )
    before = _mark(current)
    for _ in range(max_rounds):
        if before[0] == 0:
            break
        both = current.select(
            F.explode(
                F.array(
                    F.struct(F.col("hi").alias("node"), F.col("lo").alias("other")),
                    F.struct(F.col("lo").alias("node"), F.col("hi").alias("other")),
                )
            ).alias("e")
        ).select("e.*")
        large = _hook(both, True).where("hi <> lo").distinct()
        down = large.select(F.col("hi").alias("node"), F.col("lo").alias("other"))
        current, made = materialised(_hook(down, False).where("hi <> lo").distinct(), "edges")
        drop(spark, [table])  # a round reads the table of the one before only
        after, table = _mark(current), made
        if after == before:
            break
        before = after
    else:
        raise RuntimeError("components did not settle")
    roots = current.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
    return roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
