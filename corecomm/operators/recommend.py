"""Uses of a fitted model beyond communities: recommendation, similar documents, LDA, held-out perplexity."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corecomm.functions.exprs import total, zcols
from corecomm.operators.network import BROADCAST_CORE, maybe_broadcast
from corecomm.plans.plsa import Model, fold_in, loglik
from corecomm.plans.scratch import is_small

#: Cells of one product of documents and core actors (32 MB).
PRODUCT_CELLS = 4_000_000


def _top_unseen(taste: DataFrame, actors: DataFrame, seen: DataFrame, t: int, n: int, digits: int) -> DataFrame:
    """The ``n`` actors of the highest inner product with each document's row of ``taste`` that it does not hold; smaller keys first among equals.

    What a document holds travels as one array, so no row of documents times core is ever shuffled: batches of documents meet
    the core's matrix, which is shipped to the tasks while it is small (its size is checked), as one product.
    """
    if not is_small(actors, BROADCAST_CORE):
        raise ValueError(f"recommendation needs a core of at most {BROADCAST_CORE} actors")
    z, kind = zcols(t), dict(actors.dtypes)["actor"]
    rows = actors.orderBy("actor").select("actor", *z).collect()  # the core, of checked size
    names, matrix = [r["actor"] for r in rows], np.array([[r[c] for c in z] for r in rows], np.float64).reshape(len(rows), t)
    held = taste.sparkSession.sparkContext.broadcast(({a: i for i, a in enumerate(names)}, names, matrix))
    mine = taste.select("doc", *z).join(seen.groupBy("doc").agg(F.collect_set("actor").alias("held")), "doc", "left")

    def pick(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        place, names, matrix = held.value
        step = max(1, PRODUCT_CELLS // max(1, len(names)))
        for batch in batches:
            for at in range(0, len(batch), step):
                some = batch.iloc[at : at + step]
                own = some[z].to_numpy(np.float64)
                score = sum(own[:, k : k + 1] * matrix[None, :, k] for k in range(t)).round(digits)
                for i, known in enumerate(some["held"]):
                    if known is not None:
                        score[i, [place[a] for a in known if a in place]] = -np.inf
                k = min(n, len(names))
                cut = -np.partition(-score, k - 1, axis=1)[:, k - 1] if k else np.empty(0)
                out = []
                for doc, s, least in zip(some["doc"], score, cut):
                    best = np.flatnonzero((s >= least) & np.isfinite(s))
                    best = best[np.argsort(-s[best], kind="stable")][:n]
                    out += [(doc, r, names[j], s[j]) for r, j in enumerate(best, 1)]
                yield pd.DataFrame(out, columns=["doc", "rank", "actor", "score"])

    return mine.mapInPandas(pick, f"doc {dict(taste.dtypes)['doc']}, rank int, actor {kind}, score double")


def recommend(theta: DataFrame, phi: DataFrame, seen: DataFrame, t: int, n: int = 5, digits: int = 12) -> DataFrame:
    """(doc, rank, actor, score): the likeliest actors that a document does not hold yet."""
    return _top_unseen(theta, phi, seen, t, n, digits)


def recommend_by_map(psi: DataFrame, seen: DataFrame, t: int, n: int = 5, digits: int = 9) -> DataFrame:
    """The same by community maps: an actor scores the summed inner products with the actors that the document holds.

    The sum is taken first, so each document meets each core actor once.
    """
    z = zcols(t)
    taste = seen.join(maybe_broadcast(psi), "actor").groupBy("doc").agg(*[F.sum(F.col("n") * F.col(c)).alias(c) for c in z])
    return _top_unseen(taste, psi, seen, t, n, digits)


def similar_documents(theta: DataFrame, queries: DataFrame, t: int, n: int = 5, metric: str = "cosine", digits: int = 9) -> DataFrame:
    """(doc, rank, other, score): for each document of ``queries`` (doc) the most similar ones among all of ``theta``.

    The queries' rows are shipped to the tasks; each task hands on the best ``n`` of its own documents for each query, never a row a pair.
    """
    z, kind = zcols(t), dict(theta.dtypes)["doc"]
    length = F.sqrt(total([F.col(c) * F.col(c) for c in z]))
    unit = {"cosine": lambda c: F.col(c) / length, "hellinger": lambda c: F.sqrt(c)}[metric]
    rows = theta.where("doc is not null").select("doc", *[unit(c).alias(c) for c in z])
    asked = rows.join(queries.select("doc"), "doc", "left_semi").toPandas()
    held = theta.sparkSession.sparkContext.broadcast((asked["doc"].to_numpy(), asked[z].to_numpy(np.float64)))

    def best(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        docs, mine = held.value
        top: list[list] = [[] for _ in docs]
        for batch in batches:
            batch = batch.sort_values("doc", kind="stable")
            other, every = batch["doc"].to_numpy(), batch[z].to_numpy(np.float64)
            step = max(1, PRODUCT_CELLS // max(1, len(other)))
            for at in range(0, len(docs), step):
                score = sum(mine[at : at + step, k : k + 1] * every[None, :, k] for k in range(t)).round(digits)
                score[docs[at : at + step, None] == other[None, :]] = -np.inf
                k = min(n, len(other))
                cut = -np.partition(-score, k - 1, axis=1)[:, k - 1] if k else np.empty(0)
                for i, (s, least) in enumerate(zip(score, cut), at):
                    some = np.flatnonzero((s >= least) & np.isfinite(s))
                    some = some[np.argsort(-s[some], kind="stable")][:n]
                    top[i] = sorted([*top[i], *((-s[j], other[j]) for j in some)])[:n]
        yield pd.DataFrame([(d, o, -s) for d, found in zip(docs, top) for s, o in found], columns=["doc", "other", "score"])

    found = rows.mapInPandas(best, f"doc {kind}, other {kind}, score double")
    w = Window.partitionBy("doc").orderBy(F.desc("score"), "other")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n).select("doc", "rank", "other", "score")


def sparse_vector(size: int):
    """A function of the sorted positions and the values of a row that gives the library's sparse vector."""
    from pyspark.ml.linalg import SparseVector, VectorUDT

    return F.udf(lambda at, v: SparseVector(size, at, v), VectorUDT())


def fit_lda(assoc: DataFrame, core_map: DataFrame, t: int, optimizer: str = "online", max_iter: int = 20, seed: int = 0) -> tuple[DataFrame, DataFrame]:
    """(theta, phi) of latent Dirichlet allocation over the same documents, by the library."""
    from pyspark.ml.clustering import LDA
    from pyspark.ml.functions import vector_to_array

    size = core_map.count()
    near = maybe_broadcast(core_map)
    rows = assoc.join(near, "actor").groupBy("doc").agg(F.array_sort(F.collect_list(F.struct("idx", "n"))).alias("m"))
    vec = rows.select("doc", sparse_vector(size)(F.col("m.idx"), F.col("m.n")).alias("features"))
    model = LDA(k=t, seed=seed, maxIter=max_iter, optimizer=optimizer).fit(vec)
    got = model.transform(vec).select("doc", vector_to_array("topicDistribution").alias("p"))
    theta = got.select("doc", *[F.col("p")[i].alias(f"z{i}") for i in range(t)])
    topics = model.describeTopics(size).select("topic", F.explode(F.arrays_zip("termIndices", "termWeights")).alias("x"))
    tall = topics.select("topic", F.col("x.termIndices").alias("idx"), F.col("x.termWeights").alias("p")).join(near, "idx")
    phi = tall.groupBy("actor").agg(*[F.sum(F.when(F.col("topic") == i, F.col("p")).otherwise(0.0)).alias(f"z{i}") for i in range(t)])
    return theta, phi


def heldout_perplexity(model: Model, test: DataFrame, iters: int = 10, seed: int = 0) -> DataFrame:
    """(perplexity, tokens): exp of the mean negative log probability of held-out occurrences after fold-in."""
    known = test.join(maybe_broadcast(model.phi.select("actor")), "actor", "left_semi")
    theta = fold_in(known, model.phi, model.t, iters, seed)
    return loglik(known, theta, model.phi, model.t).select(F.exp(-F.col("loglik") / F.when(F.col("tokens") > 0, F.col("tokens"))).alias("perplexity"), "tokens")


def parameter_count(model: Model) -> DataFrame:
    """(theta_parameters, phi_parameters): free parameters; the first grows with the documents."""
    d = model.theta.agg((F.count("*") * (model.t - 1)).alias("theta_parameters"))
    return d.crossJoin(model.phi.agg(((F.count("*") - 1) * model.t).alias("phi_parameters")))
