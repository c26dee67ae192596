"""Reading communities off a model: maps, hard and soft assignments, top actors."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corecomm.functions.exprs import argmax, zcols


def tall(wide: DataFrame, key: str, t: int) -> DataFrame:
    """(key, z, p) from one column a community."""
    return wide.select(key, F.posexplode(F.array(*zcols(t))).alias("z", "p"))


def assign(psi: DataFrame, t: int) -> DataFrame:
    """(actor, community, confidence): the likeliest community, the lowest of equal ones."""
    z = zcols(t)
    return psi.select("actor", argmax(z).alias("community"), (F.greatest(*z) if t > 1 else F.col("z0")).alias("confidence"))


def memberships(psi: DataFrame, t: int, min_p: float) -> DataFrame:
    """(actor, z, p) of every community that an actor belongs to with at least ``min_p``."""
    return tall(psi, "actor", t).where(F.col("p") >= min_p)


def community_map(wide: DataFrame, t: int, max_normalised: bool = False) -> DataFrame:
    """(actor, map): relevance of each community as a map from its number."""
    z = zcols(t)
    top = F.greatest(*z) if t > 1 else F.col("z0")
    value = lambda c: F.col(c) / F.when(top > 0, top) if max_normalised else F.col(c)
    return wide.select("actor", F.map_from_arrays(F.array(*[F.lit(i) for i in range(t)]), F.array(*[value(c) for c in z])).alias("map"))


def top_actors(phi: DataFrame, t: int, n: int = 10) -> DataFrame:
    """(z, rank, actor, p): the ``n`` likeliest actors of each community, smaller keys first among equals."""
    w = Window.partitionBy("z").orderBy(F.desc("p"), "actor")
    return tall(phi, "actor", t).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n).select("z", "rank", "actor", "p")
