"""Connected components of a distributed edge table.

Alternates two contractions until the edges form stars: every node's larger neighbours are hung
below the smallest node it knows, then its smaller neighbours likewise. Minima are combined before
the shuffle, so a hub costs one row a task; the joins are plain equi-joins that adaptive execution
can split. The driver only learns whether the table has become a set of stars.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corecomm.plans.scratch import discard, materialise

MAX_ROUNDS = 60


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): ``component`` is the smallest node reachable from ``node``.

    Any orderable column type will do. Edges with a null end and self-edges are ignored; repeated
    edges and both directions count once. Only nodes that have an edge to another node are listed;
    an empty edge table gives an empty result.
    """
    now = materialise(
        edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
        .select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo"))
        .distinct(),
        "edges",
    )
    for _ in range(MAX_ROUNDS):
        if not _unsettled(now):
            break
        after = materialise(_small_star(_large_star(now)), "edges")
        discard(now)
        now = after
    else:
        raise RuntimeError(f"components did not settle in {MAX_ROUNDS} rounds")
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("component")).unionByName(
        now.select(F.col("lo").alias("node"), F.col("lo").alias("component")).distinct()
    )


def _unsettled(e: DataFrame) -> bool:
    """Some node has two parents, or a parent has a parent itself: told from one count a node, combined before the shuffle."""
    ends = e.select(F.col("hi").alias("v"), F.lit(1).alias("up"), F.lit(0).alias("down")).unionByName(e.select(F.col("lo").alias("v"), F.lit(0).alias("up"), F.lit(1).alias("down")))
    seen = ends.groupBy("v").agg(F.sum("up").alias("up"), F.max("down").alias("down"))
    return bool(seen.where("up > 1 or (up > 0 and down > 0)").take(1))


def _large_star(e: DataFrame) -> DataFrame:
    known = e.select(F.col("lo").alias("u"), F.col("lo").alias("v")).unionByName(e.select(F.col("hi").alias("u"), F.col("lo").alias("v")))
    least = known.groupBy("u").agg(F.min("v").alias("m"))
    return e.join(least, e.lo == least.u).select("hi", F.col("m").alias("lo")).distinct()


def _small_star(e: DataFrame) -> DataFrame:
    least = e.groupBy("hi").agg(F.min("lo").alias("m"))
    moved = e.join(least, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
    return moved.unionByName(least.select("hi", F.col("m").alias("lo"))).distinct()
