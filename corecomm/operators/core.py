"""Core actors: how unequal influence is, who belongs to the core, and the core's fixed dictionary."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def lorenz(actors: DataFrame, score: str = "score", by: int = 1000) -> DataFrame:
    """(rank_share, influence_share) at each of at most ``by`` equal steps of the actors, most influential first.

    Actors of equal score are interchangeable, so scores are counted first and the running sums go over
    distinct scores only; a score's actors are then placed on the steps by arithmetic.
    """
    return _steps(_score_runs(actors, score), by)


def _score_runs(actors: DataFrame, score: str) -> DataFrame:
    counted = actors.where(F.col(score).isNotNull()).groupBy(F.col(score).alias("s")).agg(F.count("*").alias("k"))
    w = Window.orderBy(F.desc("s")).rowsBetween(Window.unboundedPreceding, 0)
    return counted.select("s", "k", F.sum("k").over(w).alias("upto"), F.sum(F.col("s") * F.col("k")).over(w).alias("held")).withColumn("before", F.col("upto") - F.col("k"))


def _steps(runs: DataFrame, by: int) -> DataFrame:
    ends = runs.agg(F.max("upto").alias("n"), F.max("held").alias("all"))
    steps = runs.sparkSession.range(1, by + 1).select(F.col("id").alias("step"))
    cut = F.ceil(F.col("step") * F.col("n") / F.lit(by)).cast("bigint")
    at = steps.crossJoin(F.broadcast(ends)).select("step", "n", "all", cut.alias("cut"))
    met = at.join(runs, (F.col("cut") > F.col("before")) & (F.col("cut") <= F.col("upto")))
    held = F.col("held") - (F.col("upto") - F.col("cut")) * F.col("s")
    return met.select((F.col("step") / by).alias("rank_share"), (held / F.when(F.col("all") != 0, F.col("all"))).alias("influence_share"))


def pareto_share(actors: DataFrame, score: str = "score", p: float = 0.2) -> DataFrame:
    """(p, actors, influence_share): what the top ``p`` of the actors (rounded up) hold of all influence."""
    runs = _score_runs(actors, score)
    ends = runs.agg(F.max("upto").alias("n"), F.max("held").alias("all")).withColumn("cut", F.ceil(F.col("n") * F.lit(p)).cast("bigint"))
    met = runs.crossJoin(F.broadcast(ends)).where((F.col("cut") > F.col("before")) & (F.col("cut") <= F.col("upto")))
    held = F.col("held") - (F.col("upto") - F.col("cut")) * F.col("s")
    return met.select(F.lit(p).alias("p"), F.col("cut").alias("actors"), (held / F.when(F.col("all") != 0, F.col("all"))).alias("influence_share"))


def in_degree(edges: DataFrame, distinct: bool = True, approx: float | None = None) -> DataFrame:
    """(actor, score): the (distinct) predecessors of every actor; with ``approx`` a sketch of that relative error."""
    count = F.approx_count_distinct("src", approx) if approx else F.count_distinct("src") if distinct else F.count("src")
    return edges.groupBy(F.col("dst").alias("actor")).agg(count.cast("bigint").alias("score"))


def volume(member: DataFrame) -> DataFrame:
    """(actor, score): the distinct groups of every actor."""
    return member.distinct().groupBy("actor").agg(F.count("*").alias("score"))


def core_by_score(scored: DataFrame, least: float, strict: bool = True) -> DataFrame:
    return scored.where(F.col("score") > least if strict else F.col("score") >= least).select("actor", "score")


def core_by_in_degree(edges: DataFrame, least: int, strict: bool = True, distinct: bool = True, approx: float | None = None) -> DataFrame:
    """Actors whose in-degree exceeds ``least`` (reaches it if not ``strict``).

    With ``approx`` a sketch first discards actors far below the threshold; those that may reach it are counted exactly.
    """
    if approx:
        likely = in_degree(edges, True, approx).where(F.col("score") >= least * (1 - 4 * approx)).select(F.col("actor").alias("dst"))
        edges = edges.join(likely, "dst", "left_semi")
    return core_by_score(in_degree(edges, distinct), least, strict)


def core_by_volume(member: DataFrame, least: int, strict: bool = False) -> DataFrame:
    return core_by_score(volume(member), least, strict)


def core_by_fraction(actors: DataFrame, p: float, score: str = "score") -> DataFrame:
    """The top ``p`` of the actors, rounded up; among equal scores smaller keys first.

    The threshold score is found from counts by score; only actors at exactly that score are ranked.
    """
    runs = _score_runs(actors, score)
    cut = runs.agg(F.ceil(F.max("upto") * F.lit(p)).cast("bigint").alias("cut"))
    edge = runs.crossJoin(F.broadcast(cut)).where((F.col("cut") > F.col("before")) & (F.col("cut") <= F.col("upto"))).select(F.col("s").alias("at"), (F.col("cut") - F.col("before")).alias("room"))
    placed = actors.select("actor", F.col(score).alias("score")).crossJoin(F.broadcast(edge))
    above = placed.where("score > at").select("actor", "score")
    level = placed.where("score = at").withColumn("r", F.row_number().over(Window.partitionBy("score").orderBy("actor"))).where("r <= room").select("actor", "score")
    return above.unionByName(level)


def core_map(core: DataFrame) -> DataFrame:
    """(actor, idx): dense numbers from 0, by falling score, then key. The core is small by definition."""
    return core.select("actor", (F.row_number().over(Window.orderBy(F.desc("score"), "actor")) - 1).cast("int").alias("idx"))
