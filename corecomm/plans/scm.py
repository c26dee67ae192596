"""The smoothed community model: topic-model updates, each followed by smoothing over the core network.

The efficient form walks: a core actor's membership moves towards the weighted mean of its neighbours'.
The Newton form solves, actor by actor with neighbours held fixed, the stationarity of the regularised
objective on the simplex. Both go back to the topic model by Bayes' theorem.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corecomm.functions.exprs import total, zcols
from corecomm.operators.network import both_ways, maybe_broadcast
from corecomm.plans.plsa import Model, em, loglik, phi_from_psi
from corecomm.plans.scratch import discard, materialise


def _around(psi: DataFrame, edges: DataFrame, t: int, direction: str) -> DataFrame:
    """(actor, w, q..): total weight and weighted sum of the neighbours' memberships."""
    z = zcols(t)
    e = {"both": both_ways, "out": lambda d: d.select("src", "dst", "w"), "in": lambda d: d.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")}[direction](edges)
    near = maybe_broadcast(psi.select(F.col("actor").alias("dst"), *z))
    return e.join(near, "dst").groupBy(F.col("src").alias("actor")).agg(F.sum("w").alias("w"), *[F.sum(F.col("w") * F.col(c)).alias(f"q_{c}") for c in z])


def walk_step(psi: DataFrame, edges: DataFrame, x: float, t: int, direction: str = "both") -> DataFrame:
    """``x`` times the own membership plus ``1 - x`` times the neighbours' weighted mean; actors without edges keep theirs."""
    z = zcols(t)
    met = psi.join(_around(psi, edges, t, direction), "actor", "left")
    return met.select("actor", *[F.when(F.col("w") > 0, x * F.col(c) + (1 - x) * F.col(f"q_{c}") / F.col("w")).otherwise(F.col(c)).alias(c) for c in z])


def smoothness_penalty(edges: DataFrame, psi: DataFrame, t: int, weighted: bool = False, pair_convention: str = "once") -> DataFrame:
    """(penalty, edges): half the summed squared differences of memberships over the edges, or the full sum with ``both``."""
    z = zcols(t)
    a = maybe_broadcast(psi.select(F.col("actor").alias("src"), *[F.col(c).alias(f"a_{c}") for c in z]))
    b = maybe_broadcast(psi.select(F.col("actor").alias("dst"), *[F.col(c).alias(f"b_{c}") for c in z]))
    gap = total([(F.col(f"a_{c}") - F.col(f"b_{c}")) * (F.col(f"a_{c}") - F.col(f"b_{c}")) for c in z])
    factor = 0.5 if pair_convention == "once" else 1.0
    value = F.sum(gap * F.col("w") if weighted else gap) * factor
    return edges.join(a, "src").join(b, "dst").agg(F.coalesce(value, F.lit(0.0)).alias("penalty"), F.count("*").alias("edges"))


def criterion(loglik_value: float, penalty: float, x: float, scale: str = "raw", tokens: float = 1.0, edges: float = 1.0) -> float:
    """``x`` times the negative log likelihood plus ``1 - x`` times the penalty; ``per_unit`` divides them by tokens and edges."""
    if scale == "per_unit":
        loglik_value, penalty = loglik_value / max(tokens, 1.0), penalty / max(edges, 1.0)
    return -x * loglik_value + (1 - x) * penalty


@dataclass
class Objective:
    """Any statistical part and any regulariser, balanced by ``x``; the fit accepts or refuses walks by it.

    ``likelihood(phi, counts)`` is the part of the complete likelihood that a change of the membership moves,
    ``regulariser(psi)`` what makes the maps smooth. Documents' parameters stay as they are during an M-step's walks,
    so their part of the complete likelihood is the same on both sides of every comparison and is left out here;
    the multiplier terms vanish where all distributions sum to 1.
    """

    likelihood: Callable[[DataFrame, DataFrame], float]
    regulariser: Callable[[DataFrame], float]
    x: float
    t: int

    def __call__(self, psi: DataFrame, counts: DataFrame) -> float:
        return criterion(self.likelihood(phi_from_psi(psi, counts, self.t), counts), self.regulariser(psi), self.x)


def actor_likelihood(phi: DataFrame, counts: DataFrame, t: int) -> float:
    """The actors' part of the complete likelihood: expected counts times the log of their probabilities; minus infinity if an expected actor is impossible."""
    z = zcols(t)
    met = counts.join(maybe_broadcast(phi.select("actor", *[F.col(c).alias(f"p_{c}") for c in z])), "actor")
    term = lambda c: F.when(F.col(c) <= 0, 0.0).when(F.col(f"p_{c}") > 0, F.col(c) * F.ln(f"p_{c}")).otherwise(float("-inf"))
    return met.agg(F.coalesce(F.sum(total([term(c) for c in z])), F.lit(0.0))).first()[0]


def plsa_objective(edges: DataFrame, x: float, t: int, weighted: bool = False) -> Objective:
    """The objective in use: the topic model's complete likelihood and the squared differences over the core network."""
    return Objective(lambda phi, counts: actor_likelihood(phi, counts, t), lambda psi: smoothness_penalty(edges, psi, t, weighted).first()["penalty"], x, t)


def label_disagreement(edges: DataFrame, psi: DataFrame, t: int) -> float:
    """Another regulariser: the weight of edges whose ends differ, by total variation of their memberships."""
    z = zcols(t)
    a, b = (maybe_broadcast(psi.select(F.col("actor").alias(e), *[F.col(c).alias(f"{e}_{c}") for c in z])) for e in ("src", "dst"))
    gap = total([F.abs(F.col(f"src_{c}") - F.col(f"dst_{c}")) for c in z]) / 2
    return edges.join(a, "src").join(b, "dst").agg(F.coalesce(F.sum(gap * F.col("w")), F.lit(0.0))).first()[0]


def smooth(psi: DataFrame, edges: DataFrame, x: float, t: int, walk_steps: int = 1, direction: str = "both", value: Callable[[DataFrame], float] | None = None) -> tuple[DataFrame, int]:
    """``walk_steps`` walks, or with ``value`` as many up to that as lower it; and how many were made."""
    now, made = psi, 0
    best = value(now) if value else None
    for _ in range(walk_steps):
        after = materialise(walk_step(now, edges, x, t, direction), "psi")
        if value:
            got = value(after)
            if not got < best:
                discard(after)
                break
            best = got
        if made:
            discard(now)
        now, made = after, made + 1
    return now, made


def newton_psi(counts: DataFrame, psi: DataFrame, edges: DataFrame, x: float, t: int, steps: int = 40, damping: float = 0.5) -> DataFrame:
    """One block-Newton sweep: each actor's membership minimises its own regularised objective with neighbours frozen.

    The multiplier of each actor's simplex constraint is bracketed and found by a fixed number of halvings on the
    sum of the positive roots of the stationarity equations, all as column arithmetic; the result is mixed with the old membership by ``damping``.
    """
    z = zcols(t)
    c_all = counts.select("actor", *[F.col(k).alias(f"c_{k}") for k in z])
    met = psi.join(c_all, "actor").join(_around(psi, edges, t, "both"), "actor", "left").fillna(0.0, ["w", *[f"q_{k}" for k in z]])
    a = (1 - x) * F.col("w")
    arr = lambda cols: F.array(*cols)
    met = met.select("actor", *z, a.alias("a"), arr([x * F.col(f"c_{k}") for k in z]).alias("c"), arr([(1 - x) * F.col(f"q_{k}") for k in z]).alias("s"))
    # every root falls in the multiplier: it lies between max(s) - a and max(s) + total count
    met = met.withColumns({"lo": F.array_max("s") - F.col("a") * t - 1.0, "hi": F.array_max("s") + F.aggregate("c", F.lit(0.0), lambda p, q: p + q) + 1.0})

    def root(alpha: Column, ci: Column, si: Column) -> Column:
        b = alpha - si
        disc = F.sqrt(b * b + 4 * F.col("a") * ci)
        return F.when(b > 0, 2 * ci / (b + disc)).otherwise(F.when(F.col("a") > 0, (disc - b) / (2 * F.col("a"))).otherwise(F.lit(float("inf"))))

    def excess(alpha: Column) -> Column:
        return F.aggregate(F.zip_with("c", "s", lambda ci, si: root(alpha, ci, si)), F.lit(0.0), lambda p, q: p + q) - 1

    def narrow(span: Column, _: Column) -> Column:
        mid = (span["lo"] + span["hi"]) / 2
        over = excess(mid) > 0
        return F.struct(F.when(over, mid).otherwise(span["lo"]).alias("lo"), F.when(over, span["hi"]).otherwise(mid).alias("hi"))

    span = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), F.struct("lo", "hi"), narrow)
    solved = met.withColumn("span", span).withColumn("p", F.zip_with("c", "s", lambda ci, si: root((F.col("span.lo") + F.col("span.hi")) / 2, ci, si)))
    sum_p = F.aggregate("p", F.lit(0.0), lambda p, q: p + q)
    return solved.select("actor", *[(damping * F.col(k) + (1 - damping) * F.col("p")[i] / sum_p).alias(k) for i, k in enumerate(z)])


def fit_scm(assoc: DataFrame, edges: DataFrame, t: int, x: float, max_iter: int = 50, walk_steps: int = 1, accept: str = "always", m_step: str = "walk", scale: str = "raw", direction: str = "both", tol: float = 1e-5, seed: int = 0, init=None, trace: bool = True, objective: Callable[[DataFrame], Objective] | None = None, prior: tuple[float, float] = (0.0, 0.0)) -> Model:
    """Topic model with every M-step followed by ``walk_steps`` walks (or Newton sweeps) over the core network.

    ``accept='always'`` makes all of them, ``'objective'`` only those that lower the regularised complete objective
    (of ``objective(edges)``, if given, in place of the usual one), ``'penalty'`` only those that lower the weighted
    penalty. ``prior`` puts latent Dirichlet allocation in the topic model's place. ``x = 1`` leaves the model as it is.
    """
    edges = materialise(edges.select("src", "dst", F.col("w").cast("double").alias("w")), "core-edges")
    goal = objective(edges) if objective else plsa_objective(edges, x, t)
    walks = []

    def smoother(psi: DataFrame, counts: DataFrame) -> DataFrame:
        if m_step == "newton":
            for i in range(walk_steps):
                after = materialise(newton_psi(counts, psi, edges, x, t), "psi")
                if i:
                    discard(psi)
                psi = after
            walks.append(walk_steps)
            return psi
        value = {"always": None, "penalty": lambda p: smoothness_penalty(edges, p, t, True).first()["penalty"], "objective": lambda p: goal(p, counts)}[accept]
        out, made = smooth(psi, edges, x, t, walk_steps, direction, value)
        walks.append(made)
        return out

    def observe(i: int, ll: float, tokens: float, psi: DataFrame) -> dict:
        penalty, n = smoothness_penalty(edges, psi, t).first()
        return {"penalty": penalty, "objective": criterion(ll, penalty, x, scale, tokens, n), "accepted_walks": walks[i - 1] if walks else 0}

    model = em(assoc, t, max_iter, tol, seed, init, None if x == 1 else smoother, observe if trace or tol else None, prior)
    discard(edges)
    return model


def objective_of(assoc: DataFrame, edges: DataFrame, model: Model, x: float, scale: str = "raw") -> dict:
    ll, tokens, _ = loglik(assoc, model.theta, model.phi, model.t).first()
    penalty, n = smoothness_penalty(edges, model.psi, model.t).first()
    return {"loglik": ll, "penalty": penalty, "objective": criterion(ll, penalty, x, scale, tokens, n)}
