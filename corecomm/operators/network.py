"""Edges, their weights, the induced core network and association documents."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corecomm.plans.scratch import is_small

#: Weights of strong and weak ties, as the follower network uses them.
WEIGHTS = {"strong": 11.0, "weak": 1.0}
#: Most core actors that may be broadcast.
BROADCAST_CORE = 2_000_000


def maybe_broadcast(df: DataFrame, rows: int = BROADCAST_CORE) -> DataFrame:
    """``df`` with a broadcast hint if it has at most ``rows`` rows; else as it is, for a shuffled join."""
    return F.broadcast(df) if is_small(df, rows) else df


def next_words(docs: DataFrame, words: Column) -> DataFrame:
    """(src, dst): every word and the word that directly follows it within a document; a word after itself is left out."""
    held = docs.select(words.alias("w")).select("w", F.greatest(F.size("w") - 1, F.lit(0)).alias("n"))
    pair = F.explode(F.arrays_zip(F.slice("w", F.lit(1), F.col("n")).alias("a"), F.slice("w", F.lit(2), F.col("n")).alias("b")))
    return held.select(pair.alias("p")).select(F.col("p.a").alias("src"), F.col("p.b").alias("dst")).where("src <> dst")


def next_word_edges(docs: DataFrame, words: Column) -> DataFrame:
    """(src, dst, times): how often one word directly follows another within a document."""
    return next_words(docs, words).groupBy("src", "dst").agg(F.count("*").alias("times"))


def reciprocal_pairs(edges: DataFrame, mark: str | None = None) -> DataFrame:
    """(a, b, up, down) with a < b: how often the edge occurs from a to b and from b to a. Self-edges are left out.

    Both directions of a pair meet in one group, so edges are counted, made distinct and classified in one shuffle.
    With ``mark``, a text that no key holds, a pair of texts is shuffled as one, which takes a quarter less disk.
    """
    up = (F.col("src") < F.col("dst")).cast("bigint")
    ends = F.least("src", "dst"), F.greatest("src", "dst")
    counts = F.sum("up").alias("up"), (F.count("*") - F.sum("up")).alias("down")
    if mark is None:
        return edges.where("src <> dst").select(ends[0].alias("a"), ends[1].alias("b"), up.alias("up")).groupBy("a", "b").agg(*counts)
    pair = edges.where("src <> dst").select(F.concat(ends[0], F.lit(mark), ends[1]).alias("p"), up.alias("up"))
    return pair.groupBy("p").agg(*counts).select(F.substring_index("p", mark, 1).alias("a"), F.substring_index("p", mark, -1).alias("b"), "up", "down")


def edges_of_pairs(pairs: DataFrame, written: bool = False) -> DataFrame:
    """(src, dst, kind) of both directions that occur; an edge whose reverse is present is strong, another weak. ``written`` pairs are read once a direction."""
    kind = F.when((F.col("up") > 0) & (F.col("down") > 0), "strong").otherwise("weak")
    if written:
        way = lambda count, a, b: pairs.where(F.col(count) > 0).select(F.col(a).alias("src"), F.col(b).alias("dst"), kind.alias("kind"))
        return way("up", "a", "b").unionByName(way("down", "b", "a"))
    ways = F.filter(F.array(F.when(F.col("up") > 0, F.struct(F.col("a").alias("src"), F.col("b").alias("dst"))), F.when(F.col("down") > 0, F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))), lambda e: e.isNotNull())
    return pairs.select(kind.alias("kind"), F.explode(ways).alias("e")).select("e.src", "e.dst", "kind")


def classify_reciprocal(edges: DataFrame) -> DataFrame:
    """(src, dst, kind): an edge with its reverse also present is strong, another weak. Self-edges are left out."""
    return edges_of_pairs(reciprocal_pairs(edges))


def weight_edges(edges: DataFrame, weights: dict[str, float] = WEIGHTS) -> DataFrame:
    """``edges`` with ``w`` from ``kind``; a kind without a weight is an error."""
    w = F.lit(None).cast("double")
    for kind, value in weights.items():
        w = F.when(F.col("kind") == kind, F.lit(float(value))).otherwise(w)
    w = F.coalesce(w, F.raise_error(F.concat(F.lit("no weight for edge kind "), F.coalesce("kind", F.lit("null")))).cast("double"))
    return edges.withColumn("w", w)


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def core_network(edges: DataFrame, core: DataFrame, directed: bool = False, combine: str = "sum") -> DataFrame:
    """(src, dst, w): edges with both ends in the core; undirected ones once with src < dst and weights combined (sum, max or one)."""
    inner = maybe_broadcast(core.select("actor"))
    kept = edges.where("src <> dst").join(inner, F.col("src") == inner["actor"], "left_semi").join(inner, F.col("dst") == inner["actor"], "left_semi")
    how = {"sum": F.sum("w"), "max": F.max("w"), "one": F.max(F.lit(1.0))}[combine].alias("w")
    if directed:
        return kept.groupBy("src", "dst").agg(how)
    return kept.groupBy(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).agg(how)


def assoc_from_edges(edges: DataFrame, core: DataFrame, direction: str = "out", doc_scope: str = "all", include_self: bool = False) -> DataFrame:
    """(doc, actor, n): the document of an actor holds the core actors next to it, as often as its edges weigh."""
    out = edges.select(F.col("src").alias("doc"), F.col("dst").alias("actor"), "w")
    back = edges.select(F.col("dst").alias("doc"), F.col("src").alias("actor"), "w")
    flat = {"out": lambda: out, "in": lambda: back, "both": lambda: out.unionByName(back)}[direction]()
    inner = maybe_broadcast(core.select("actor"))
    kept = flat.join(inner, "actor", "left_semi")
    if doc_scope == "core":
        kept = kept.join(inner, F.col("doc") == inner["actor"], "left_semi")
    if not include_self:
        kept = kept.where("doc <> actor")
    return kept.groupBy("doc", "actor").agg(F.sum("w").alias("n"))


def assoc_from_groups(member: DataFrame, core: DataFrame, doc: str = "actor") -> DataFrame:
    """(doc, actor, n): co-occurrences of group members; ``doc='group'`` takes each group as a document instead, in linear cost.

    Members are made distinct and restricted to the core before the self-join, which is then
    bounded by the core; no group is capped.
    """
    inner = maybe_broadcast(core.select("actor"))
    once = member.select("grp", "actor").distinct()
    cored = once.join(inner, "actor", "left_semi")
    if doc == "group":
        return cored.select(F.col("grp").alias("doc"), "actor", F.lit(1.0).alias("n"))
    other = once.select("grp", F.col("actor").alias("doc"))
    return other.join(cored, "grp").where("doc <> actor").groupBy("doc", "actor").agg(F.count("*").cast("double").alias("n"))


def co_occurrence(member: DataFrame, core: DataFrame) -> DataFrame:
    """(src, dst, w): undirected edges between core actors, weighted by the groups they share."""
    inner = maybe_broadcast(core.select("actor"))
    cored = member.select("grp", "actor").distinct().join(inner, "actor", "left_semi")
    a, b = cored.select("grp", F.col("actor").alias("src")), cored.select("grp", F.col("actor").alias("dst"))
    return a.join(b, "grp").where("src < dst").groupBy("src", "dst").agg(F.count("*").cast("double").alias("w"))


def suggest_x(n_core: int, n_edges: int, dense_degree: float = 50.0) -> float:
    """0.9 for sparse core networks, 0.1 for dense ones: the two settings in use; the cut is the mean degree ``dense_degree``."""
    return 0.1 if n_core and 2 * n_edges / n_core >= dense_degree else 0.9
