"""The experiment workloads on the given tables: each gives edges, core, documents and, where there is one, truth."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from corecomm.functions.exprs import tokens
from corecomm.operators import core as C
from corecomm.operators import network as N
from corecomm.plans.scratch import materialise
from corecomm.sources.io import load_table


#: Vectors of a block.
VECTOR_BLOCK = 8_000


@dataclass
class Workload:
    edges: DataFrame | None
    core: DataFrame
    assoc: DataFrame
    network: DataFrame
    truth: DataFrame | None = None
    pairs: DataFrame | None = None  # (src, dst, w): every undirected edge once, ordinary actors included


class WordWorkload(Workload):
    """Documents and truth from one table of core words by document, made when the first of them is asked for."""

    def __init__(self, edges: DataFrame, core: DataFrame, network: DataFrame, pairs: DataFrame, cells: Callable[[], DataFrame]):
        self.edges, self.core, self.network, self.pairs, self._make = edges, core, network, pairs, cells

    @cached_property
    def cells(self) -> DataFrame:
        return materialise(self._make(), "cells", sweep=True)

    @property
    def assoc(self) -> DataFrame:
        return self.cells.select("doc", "actor", "n")

    @property
    def truth(self) -> DataFrame:
        return majority(self.cells.where("lang is not null").groupBy("actor", "lang").agg(F.count("*").alias("df")))


def word_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, times): words and the words that directly follow them."""
    docs = load_table(spark, sf_dir, "documents", ["doc_id", "text"])
    return N.next_word_edges(docs, tokens("text"))


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc, actor, n): words of every document with their counts."""
    docs = load_table(spark, sf_dir, "documents", ["doc_id", "text"])
    return docs.select(F.col("doc_id").alias("doc"), F.explode(tokens("text")).alias("actor")).groupBy("doc", "actor").agg(F.count("*").cast("double").alias("n"))


def word_language(spark: SparkSession, sf_dir: str, core: DataFrame, purity: float = 0.8) -> DataFrame:
    """(actor, grp): the language of most documents that hold a core word, if their share reaches ``purity``."""
    docs = load_table(spark, sf_dir, "documents", ["doc_id", "text", "lang"])
    words = docs.where("lang is not null").select("lang", F.explode(F.array_distinct(tokens("text"))).alias("actor"))
    return majority(words.join(N.maybe_broadcast(core.select("actor")), "actor", "left_semi").groupBy("actor", "lang").agg(F.count("*").alias("df")), purity)


def word_threshold(spark: SparkSession, sf_dir: str) -> int:
    """Predecessors that a core word must exceed: 50 for a corpus of under 1,000 documents, 100 under 10,000, 200 beyond."""
    n = load_table(spark, sf_dir, "documents", ["doc_id"]).count()  # from the files' footers
    return 50 if n < 1000 else 100 if n < 10_000 else 200


def words(spark: SparkSession, sf_dir: str, least: int | None = None, docs: str = "document") -> Workload:
    """Follower-like word graph: succession as directed edges, reciprocal ones strong, core by in-degree.

    ``docs='document'`` takes texts as association documents, ``'neighbours'`` each word's weighted core successors.
    The texts are read twice: for the pairs of successive words, written once and read by core, network and
    neighbours, and for the core words of each document, written once and read by documents and truth. Rows that
    share a document number are one document. The second reading waits until documents or truth are asked for.
    """
    pairs = materialise(N.reciprocal_pairs(N.next_words(load_table(spark, sf_dir, "documents", ["text"]), tokens("text")), " "), "word-pairs", sweep=True)  # no word holds a space
    edges = N.weight_edges(N.edges_of_pairs(pairs, written=True))
    least = word_threshold(spark, sf_dir) if least is None else least
    core = materialise(C.core_by_in_degree(edges, least, distinct=False), "core")  # edges are distinct already
    inner = N.maybe_broadcast(core.select("actor"))
    # a pair is one row, so the network needs no second grouping
    both = pairs.join(inner, F.col("a") == inner["actor"], "left_semi").join(inner, F.col("b") == inner["actor"], "left_semi")
    tied = lambda p: p.withColumn("kind", F.when((F.col("up") > 0) & (F.col("down") > 0), "strong").otherwise("weak")).transform(N.weight_edges).select(F.col("a").alias("src"), F.col("b").alias("dst"), (F.col("w") * F.when(F.col("kind") == "strong", 2.0).otherwise(1.0)).alias("w"))
    network = materialise(tied(both), "net")
    if docs == "neighbours":
        return Workload(edges, core, N.assoc_from_edges(edges, core), network, word_language(spark, sf_dir, core), tied(pairs))

    def cells() -> DataFrame:
        texts = load_table(spark, sf_dir, "documents", ["doc_id", "lang", "text"])
        # languages as numbers in their order, as the least of texts would sort all words
        langs = N.maybe_broadcast(materialise(texts.select("lang").where("lang is not null").distinct().withColumn("l", F.row_number().over(Window.orderBy("lang"))), "languages"))
        held = texts.join(langs, "lang", "left").select("doc_id", "l", tokens("text").alias("w")).select(F.col("doc_id").alias("doc"), "l", F.explode("w").alias("actor"))
        counted = held.join(inner, "actor", "left_semi").groupBy("doc", "actor").agg(F.count("*").cast("double").alias("n"), F.min("l").alias("l"))
        return counted.join(langs, "l", "left").select("doc", "actor", "n", "lang")

    return WordWorkload(edges, core, network, tied(pairs), cells)


def majority(by: DataFrame, purity: float = 0.8) -> DataFrame:
    """(actor, grp): the language of most documents that hold an actor (actor, lang, df), if their share reaches ``purity``."""
    return by.groupBy("actor").agg(F.min_by("lang", F.struct(-F.col("df"), F.col("lang"))).alias("grp"), F.max("df").alias("top"), F.sum("df").alias("all")).where(F.col("top") >= purity * F.col("all")).select("actor", "grp")


def order_members(spark: SparkSession, sf_dir: str, actor: str = "l_suppkey") -> DataFrame:
    """(grp, actor): suppliers (or parts) of every order."""
    return load_table(spark, sf_dir, "lineitem", ["l_orderkey", actor]).select(F.col("l_orderkey").alias("grp"), F.col(actor).alias("actor")).distinct()


def suppliers(spark: SparkSession, sf_dir: str, least: int = 500, actor: str = "l_suppkey") -> Workload:
    """Co-authorship-like graph: suppliers that share orders; core by volume; truth their region (at chance on these tables)."""
    member = order_members(spark, sf_dir, actor)
    core = C.core_by_volume(member, least)
    truth = None
    if actor == "l_suppkey":
        s, n, r = (load_table(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
        truth = s.join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("s_suppkey").alias("actor"), F.col("r_name").alias("grp"))
    return Workload(None, core, N.assoc_from_groups(member, core), N.co_occurrence(member, core), truth)


def customers(spark: SparkSession, sf_dir: str, actor: str = "l_suppkey", least: int = 1) -> Workload:
    """Ordinary customers describe suppliers (or parts) by their order lines."""
    lines = load_table(spark, sf_dir, "lineitem", ["l_orderkey", actor])
    orders = load_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    flat = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").alias("doc"), F.col(actor).alias("actor")).agg(F.count("*").cast("double").alias("n"))
    member = order_members(spark, sf_dir, actor)
    core = C.core_by_volume(member, least)
    return Workload(None, core, flat.join(N.maybe_broadcast(core.select("actor")), "actor", "left_semi"), N.co_occurrence(member, core))


def page_links(spark: SparkSession, sf_dir: str, least: int = 1) -> Workload:
    """Pages describe the paths they link to; paths on one page are tied; truth the pages' majority language."""
    pages = load_table(spark, sf_dir, "pages", ["page_id", "html"])
    href = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)))
    member = pages.select(F.col("page_id").alias("grp"), href.alias("actor"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"))
    core = C.core_by_volume(member.select("grp", "actor"), least, strict=True)
    by = member.groupBy("actor", "lang").agg(F.count("*").alias("k"))
    truth = by.groupBy("actor").agg(F.min_by("lang", F.struct(-F.col("k"), F.col("lang"))).alias("grp"))
    m = member.select("grp", "actor")
    return Workload(None, core, N.assoc_from_groups(m, core, "group"), N.co_occurrence(m, core), truth)


def nearest_vectors(v: DataFrame, k: int, digits: int = 9) -> DataFrame:
    """(src, dst): the ``k`` vectors of the largest inner product with each vector (vec_id, embedding), smaller ids first among equals.

    As an ordering by SQL has it, products that are not a number come first and those with a null last.
    """
    v = v.where("vec_id is not null")
    n = max(1, -(-v.count() // VECTOR_BLOCK))
    block = v.select("vec_id", F.coalesce("embedding", F.array().cast(dict(v.dtypes)["embedding"])).alias("x"), F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int").alias("b"))
    other = F.sequence(F.lit(0), F.lit(n - 1))
    asked = block.select("vec_id", "x", F.col("b").alias("q"), F.explode(other).alias("o"), F.lit(True).alias("asks"))
    shown = block.select("vec_id", "x", F.explode(other).alias("q"), F.col("b").alias("o"), F.lit(False).alias("asks"))

    def best(table: pa.Table) -> pa.Table:
        asks = table.column("asks").to_numpy(zero_copy_only=False)
        ids = table.column("vec_id").to_numpy()
        lists = table.column("x").combine_chunks()
        sizes = lists.value_lengths().to_numpy()
        x, full = np.full((len(ids), sizes.max()), np.nan), sizes == sizes.max()
        flat = lists.flatten()
        x[full] = flat.to_numpy(zero_copy_only=False)[np.repeat(full, sizes)].reshape(int(full.sum()), -1)
        full[np.repeat(np.arange(len(ids)), sizes)[flat.is_null().to_numpy(zero_copy_only=False)]] = False
        src, dst, mine, y = ids[asks], ids[~asks], x[asks], x[~asks]
        order = np.argsort(dst, kind="stable")
        dst, y, whole, known = dst[order], y[order], full[asks], full[~asks][order]
        out = []
        for at in range(0, len(src), 256):
            sim = (mine[at : at + 256] @ y.T).round(digits) + 0.0
            sim[np.isnan(sim)] = np.finfo(float).max
            sim[~(whole[at : at + 256, None] & known[None, :])] = np.finfo(float).min
            sim[src[at : at + 256, None] == dst[None, :]] = -np.inf
            cut = -np.partition(-sim, min(k, len(dst)) - 1, axis=1)[:, min(k, len(dst)) - 1]
            for i, (s, least) in enumerate(zip(sim, cut)):
                top = np.flatnonzero((s >= least) & (s > -np.inf))
                top = top[np.argsort(-s[top], kind="stable")][:k]
                out.append((np.full(len(top), src[at + i]), dst[top], s[top]))
        return pa.table({c: np.concatenate([o[i] for o in out]) if out else np.empty(0, t) for i, (c, t) in enumerate((("src", np.int64), ("dst", np.int64), ("sim", np.float64)))})

    found = asked.unionByName(shown).groupBy("q", "o").applyInArrow(best, "src long, dst long, sim double")
    w = Window.partitionBy("src").orderBy(F.desc("sim"), "dst")
    return found.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).select("src", "dst")


def vectors(spark: SparkSession, sf_dir: str, k: int = 10, least: int = 15) -> Workload:
    """Nearest-neighbour digraph of the vectors: mutual neighbours strong, others weak; core by in-degree; truth the label.

    Every vector is compared with all others, block against block; each pair of blocks hands on the best ``k`` of its rows.
    """
    v = load_table(spark, sf_dir, "embeddings")
    near = nearest_vectors(v, k)
    edges = N.weight_edges(N.classify_reciprocal(near))
    core = C.core_by_in_degree(edges, least, strict=False)
    truth = v.select(F.col("vec_id").alias("actor"), F.col("label").alias("grp"))
    return Workload(edges, core, N.assoc_from_edges(edges, core), N.core_network(edges, core), truth)


def event_actors(events: DataFrame) -> DataFrame:
    """(user_id, hour, actor): events as actors made of type and a bucket of the property ``k``."""
    k = F.from_json("props", "k int")["k"]
    return events.select("user_id", F.date_trunc("hour", F.col("ts").cast("timestamp")).alias("hour"), F.concat_ws(":", "event_type", F.floor(k / 20).cast("string")).alias("actor"))


def users(spark: SparkSession, sf_dir: str, least: int = 1) -> Workload:
    """Users describe kinds of events; kinds active in one hour of a user are tied."""
    flat = event_actors(load_table(spark, sf_dir, "events"))
    member = flat.select(F.concat_ws("|", F.col("user_id").cast("string"), F.col("hour").cast("string")).alias("grp"), "actor").distinct()
    core = C.core_by_volume(member, least)
    assoc = flat.join(N.maybe_broadcast(core.select("actor")), "actor", "left_semi").groupBy(F.col("user_id").alias("doc"), "actor").agg(F.count("*").cast("double").alias("n"))
    return Workload(None, core, assoc, N.co_occurrence(member, core))


def chats(spark: SparkSession, sf_dir: str, least: int = 5) -> Workload:
    """Small text network of conversations; core by the number of conversations that hold a word."""
    t = load_table(spark, sf_dir, "conversations", ["conv_id", "text"])
    flat = t.select(F.col("conv_id").alias("grp"), F.explode(tokens("text")).alias("actor"))
    core = C.core_by_volume(flat.distinct(), least)
    inner = N.maybe_broadcast(core.select("actor"))
    assoc = flat.join(inner, "actor", "left_semi").groupBy(F.col("grp").alias("doc"), "actor").agg(F.count("*").cast("double").alias("n"))
    return Workload(None, core, assoc, N.co_occurrence(flat.distinct(), core))
