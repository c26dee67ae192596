"""The latent-topic model over association documents, fitted by expectation-maximisation.

Parameters are wide: one column a community (``z0`` ...), so a whole E-step is one generated-code stage.
Responsibilities are never stored. The cells are laid out by document once, so an iteration shuffles
documents x T rows of theta to meet them (the actor parameters are broadcast while they are small) and, after
map-side sums, documents x T and core x T rows back: one pass over the cells feeds both M-step sums and
the likelihood of the parameters that went in. The new parameters are written to the shared scratch folder, so
plans stay short.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corecomm.functions.exprs import hash_unit, share, total, zcols
from corecomm.operators.network import BROADCAST_CORE, maybe_broadcast
from corecomm.plans.scratch import discard, is_small, materialise, materialise_by


@dataclass
class Model:
    """theta(doc, z..), phi(actor, z..) summing to 1 over actors, psi(actor, z..) summing to 1 over communities, pa(actor, pa)."""

    t: int
    theta: DataFrame
    phi: DataFrame
    psi: DataFrame
    pa: DataFrame
    trace: list[dict] = field(default_factory=list)


def normalise_rows(df: DataFrame, key: str, t: int) -> DataFrame:
    z = zcols(t)
    return df.select(key, *[share(F.col(c), total(z)).alias(c) for c in z])


def normalise_columns(df: DataFrame, key: str, t: int, by: str | None = None) -> DataFrame:
    """Every community's column summing to 1 over the rows, or over the rows of each value of the key's field ``by``."""
    z = zcols(t)
    sums = [F.sum(c).alias(f"s_{c}") for c in z]
    scaled = [share(F.col(c), F.col(f"s_{c}")).alias(c) for c in z]
    if by is None:
        return df.crossJoin(F.broadcast(df.agg(*sums))).select(key, *scaled)
    totals = df.groupBy(F.col(f"{key}.{by}").alias("__of")).agg(*sums)  # a row a restart
    return df.join(F.broadcast(totals), F.col(f"{key}.{by}") == F.col("__of")).select(key, *scaled)


def hash_init(assoc: DataFrame, t: int, seed: int = 0, by: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Start values (theta, phi) that depend on keys and seed alone; with ``by`` the keys are structs of that seed and ``key``."""
    docs, actors = assoc.select("doc").distinct(), assoc.select("actor").distinct()
    name = lambda c: f"{c}.key" if by else c
    of = lambda c: F.col(f"{c}.{by}") if by else seed
    theta = docs.select("doc", *[hash_unit("d", name("doc"), z, of("doc")).alias(f"z{z}") for z in range(t)])
    phi = actors.select("actor", *[hash_unit("a", name("actor"), z, of("actor")).alias(f"z{z}") for z in range(t)])
    return normalise_rows(theta, "doc", t), normalise_columns(phi, "actor", t, by)


def e_step(assoc: DataFrame, theta: DataFrame, phi: DataFrame, t: int, few: bool | None = None) -> DataFrame:
    """(doc, actor, n, mix, z..): the mixture probability of each cell and the responsibilities of the communities.

    ``few`` says whether phi may be broadcast; it is counted if not given.
    """
    z = zcols(t)
    p = phi.select("actor", *[F.col(c).alias(f"p_{c}") for c in z])
    p = maybe_broadcast(p) if few is None else F.broadcast(p) if few else p
    d = theta.select("doc", *[F.col(c).alias(f"d_{c}") for c in z])
    joint = [F.col(f"d_{c}") * F.col(f"p_{c}") for c in z]
    met = assoc.join(p, "actor").join(d, "doc").withColumn("mix", total(joint))
    return met.select("doc", "actor", "n", "mix", *[share(j, F.col("mix")).alias(c) for j, c in zip(joint, z)])


def both_counts(resp: DataFrame, t: int) -> DataFrame:
    """(doc, actor, z.., ll): the expected counts of every document (actor null) and every actor (doc null) from one pass over the cells.

    ``ll`` is the log likelihood of the row's cells under the parameters that the responsibilities came from.
    """
    ll = F.sum(F.when(F.col("mix") > 0, F.col("n") * F.ln("mix"))).alias("ll")
    return resp.groupingSets([["doc"], ["actor"]], "doc", "actor").agg(*[F.sum(F.col("n") * F.col(c)).alias(c) for c in zcols(t)], ll)


def expected_counts(resp: DataFrame, key: str, t: int) -> DataFrame:
    """(key, z..): occurrences that each community is expected to account for."""
    return resp.groupBy(key).agg(*[F.sum(F.col("n") * F.col(c)).alias(c) for c in zcols(t)])


def m_step_theta(resp: DataFrame, t: int) -> DataFrame:
    return normalise_rows(expected_counts(resp, "doc", t), "doc", t)


def m_step_phi(resp: DataFrame, t: int) -> DataFrame:
    return normalise_columns(expected_counts(resp, "actor", t), "actor", t)


def loglik(assoc: DataFrame, theta: DataFrame, phi: DataFrame, t: int) -> DataFrame:
    """(loglik, tokens, unsupported): cells of zero probability are counted apart instead of giving minus infinity."""
    return e_step(assoc, theta, phi, t).agg(
        F.coalesce(F.sum(F.when(F.col("mix") > 0, F.col("n") * F.ln("mix"))), F.lit(0.0)).alias("loglik"),
        F.coalesce(F.sum("n"), F.lit(0.0)).alias("tokens"),
        F.coalesce(F.sum(F.when(F.col("mix") <= 0, 1).otherwise(0)), F.lit(0)).alias("unsupported"),
    )


def complete_q(assoc: DataFrame, theta: DataFrame, phi: DataFrame, theta2: DataFrame, phi2: DataFrame, t: int) -> DataFrame:
    """(q,): expected complete-data log likelihood of (theta2, phi2) under the responsibilities of (theta, phi)."""
    z = zcols(t)
    r = e_step(assoc, theta, phi, t)
    p = maybe_broadcast(phi2.select("actor", *[F.col(c).alias(f"p_{c}") for c in z]))
    d = theta2.select("doc", *[F.col(c).alias(f"d_{c}") for c in z])
    terms = [F.when(F.col(c) > 0, F.col(c) * F.ln(F.when(F.col(f"d_{c}") * F.col(f"p_{c}") > 0, F.col(f"d_{c}") * F.col(f"p_{c}")))).otherwise(0.0) for c in z]
    return r.join(p, "actor").join(d, "doc").agg(F.sum(F.col("n") * total(terms)).alias("q"))


def joint_probability(assoc: DataFrame, theta: DataFrame, phi: DataFrame, t: int) -> DataFrame:
    """(doc, actor, p): the document's share of all occurrences times the mixture probability."""
    size = assoc.groupBy("doc").agg(F.sum("n").alias("len"))
    everything = assoc.agg(F.sum("n").alias("all"))
    return e_step(assoc, theta, phi, t).join(size, "doc").crossJoin(F.broadcast(everything)).select("doc", "actor", (F.col("len") / F.col("all") * F.col("mix")).alias("p"))


Smoother = Callable[[DataFrame, DataFrame], DataFrame]


def em(assoc: DataFrame, t: int, max_iter: int, tol: float = 0.0, seed: int = 0, init: tuple[DataFrame, DataFrame] | None = None, smoother: Smoother | None = None, observe: Callable[[int, float, float, DataFrame], dict] | None = None, prior: tuple[float, float] = (0.0, 0.0), by: str | None = None) -> Model:
    """The iteration that all variants share; ``smoother(psi, counts)`` may change the membership before it goes back to phi.

    ``prior`` adds pseudo-counts to every cell of theta and phi: the largest posterior under Dirichlet priors, which is the
    likelihood of latent Dirichlet allocation in place of the plain one. ``by`` names the restart in struct keys. An
    iteration's likelihood falls out of the next pass, so a trace costs one pass more at the end, not one a round.
    """
    z = zcols(t)
    cells = materialise_by(assoc.select("doc", "actor", F.col("n").cast("double").alias("n")), "doc", "assoc")
    theta, phi = init or hash_init(cells, t, seed, by)
    theta, phi = materialise(theta, "theta"), materialise(phi, "phi")
    few = is_small(phi, BROADCAST_CORE)
    tokens = cells.agg(F.coalesce(F.sum("n"), F.lit(0.0))).first()[0] if observe else 0.0
    sums, psi, trace, last = None, None, [], None

    def counts_of(df: DataFrame) -> DataFrame:
        return df.where("actor is not null").select("actor", *[(F.col(c) + prior[1]).alias(c) if prior[1] else F.col(c) for c in z])

    def theta_of(df: DataFrame) -> DataFrame:
        return normalise_rows(df.where("doc is not null").select("doc", *[(F.col(c) + prior[0]).alias(c) if prior[0] else F.col(c) for c in z]), "doc", t)

    done = 0
    while True:
        if done == max_iter and not (tol or observe):
            break
        fresh = materialise(both_counts(e_step(cells, theta, phi, t, few), t), "counts")
        if done and (tol or observe):
            ll = fresh.where("doc is not null").agg(F.coalesce(F.sum("ll"), F.lit(0.0))).first()[0]
            trace.append({"iter": done, "loglik": ll} | (observe(done, ll, tokens, psi) if observe else {}))
            value = trace[-1].get("objective", -ll)
            still = last is not None and tol and abs(last - value) <= tol * max(1.0, abs(last))
            last = value
            if still or done == max_iter:
                discard(fresh)
                break
        elif done == max_iter:
            sums = fresh
            break
        free = normalise_rows(counts_of(fresh), "actor", t)
        psi_next = smoother(free, counts_of(fresh)) if smoother else free
        if smoother and not getattr(psi_next, "_scratch_path", None):
            psi_next = materialise(psi_next, "psi")
        theta_next = theta_of(fresh)
        phi_next = materialise(phi_from_psi(psi_next, counts_of(fresh), t, by) if smoother else normalise_columns(counts_of(fresh), "actor", t, by), "phi")
        for old in (theta, phi, sums, psi):
            if old is not None:
                discard(old)
        theta, phi, sums, psi, done = theta_next, phi_next, fresh, psi_next, done + 1
    if sums is None:
        sums = materialise(both_counts(e_step(cells, theta, phi, t, few), t), "counts")
    counts = counts_of(sums)
    if psi is None:
        psi = normalise_rows(counts, "actor", t)
    discard(cells)
    everything = counts.agg(F.sum(total(z)).alias("all"))
    pa = counts.crossJoin(F.broadcast(everything)).select("actor", share(total(z), F.col("all")).alias("pa"))
    return Model(t, theta, phi, psi, pa, trace)


def phi_from_psi(psi: DataFrame, counts: DataFrame, t: int, by: str | None = None) -> DataFrame:
    """Bayes: P(a|z) from P(z|a) and the actors' shares of all occurrences, normalised over the actors."""
    z = zcols(t)
    weight = counts.select("actor", total(z).alias("pa"))
    return normalise_columns(psi.join(weight, "actor").select("actor", *[(F.col(c) * F.col("pa")).alias(c) for c in z]), "actor", t, by)


def fit_plsa(assoc: DataFrame, t: int, max_iter: int = 50, tol: float = 1e-5, seed: int = 0, init: tuple[DataFrame, DataFrame] | None = None) -> Model:
    return em(assoc, t, max_iter, tol, seed, init)


def fit_map_lda(assoc: DataFrame, t: int, alpha: float = 0.1, beta: float = 0.01, max_iter: int = 50, tol: float = 1e-5, seed: int = 0) -> Model:
    """Latent Dirichlet allocation at its largest posterior: the same iteration with pseudo-counts in theta and phi."""
    return em(assoc, t, max_iter, tol, seed, prior=(alpha, beta))


def fit_best(assoc: DataFrame, t: int, seeds: Sequence[int], max_iter: int = 50) -> Model:
    """The fit of the largest final likelihood among restarts, as the iteration only finds local maxima.

    All restarts run in one iteration: the cells are keyed by seed and document, the parameters by seed and actor.
    """
    runs = assoc.sparkSession.createDataFrame([(int(s),) for s in seeds], "seed int")
    keyed = assoc.crossJoin(F.broadcast(runs)).select(F.struct("seed", F.col("doc").alias("key")).alias("doc"), F.struct("seed", F.col("actor").alias("key")).alias("actor"), F.col("n").cast("double").alias("n"))
    m = em(keyed, t, max_iter, by="seed")
    ll = e_step(keyed, m.theta, m.phi, t).groupBy("doc.seed").agg(F.sum(F.when(F.col("mix") > 0, F.col("n") * F.ln("mix"))).alias("ll"))
    best = ll.orderBy(F.desc("ll"), "seed").first()
    if best is None:
        return em(assoc, t, 0)
    one = lambda df, key: df.where(F.col(f"{key}.seed") == best["seed"]).withColumn(key, F.col(f"{key}.key"))
    pa = one(m.pa, "actor")
    everything = pa.agg(F.sum("pa").alias("all"))
    return Model(t, one(m.theta, "doc"), one(m.phi, "actor"), one(m.psi, "actor"), pa.crossJoin(F.broadcast(everything)).select("actor", share(F.col("pa"), F.col("all")).alias("pa")), [{"seed": best["seed"], "loglik": best["ll"]}])


def fold_in(assoc: DataFrame, phi: DataFrame, t: int, iters: int = 20, seed: int = 0) -> DataFrame:
    """theta of new documents under fixed phi; occurrences of actors outside phi are ignored."""
    known = materialise_by(assoc.join(maybe_broadcast(phi.select("actor")), "actor", "left_semi"), "doc", "known")
    few = is_small(phi, BROADCAST_CORE)
    theta = hash_init(known, t, seed)[0]
    for _ in range(iters):
        after = materialise(m_step_theta(e_step(known, theta, phi, t, few), t), "theta")
        discard(theta)
        theta = after
    if iters:
        discard(known)
    return theta


def check_simplex(model: Model, eps: float = 1e-9) -> DataFrame:
    """(part, rows, broken): how many of the distributions in theta, phi and psi do not sum to 1."""
    z = zcols(model.t)
    off = lambda s: F.sum((F.abs(s - 1) > eps).cast("bigint"))
    theta = model.theta.agg(F.lit("theta").alias("part"), F.count("*").alias("rows"), off(total(z)).alias("broken"))
    psi = model.psi.agg(F.lit("psi").alias("part"), F.count("*").alias("rows"), off(total(z)).alias("broken"))
    sums = model.phi.agg(*[F.sum(c).alias(c) for c in z])
    phi = sums.select(F.explode(F.array(*z)).alias("s")).agg(F.lit("phi").alias("part"), F.count("*").alias("rows"), off(F.col("s")).alias("broken"))
    return theta.unionByName(phi).unionByName(psi)


def sample_documents(model: Model, lengths: DataFrame, seed: int = 0) -> DataFrame:
    """(doc, actor, n): occurrences drawn from the model; ``lengths`` has (doc, len). Draws are looked up in cumulative intervals.

    A draw's two uniform numbers come from the md5 of document, position and seed, so a task that runs again draws the same.
    """
    from pyspark.sql import Window

    z = zcols(model.t)
    draws = lengths.join(model.theta, "doc").select("doc", *z, F.explode(F.sequence(F.lit(1), F.col("len").cast("int"))).alias("i"))
    digest = F.md5(F.concat_ws("|", F.lit("s"), F.col("doc"), F.col("i"), F.lit(str(seed))).cast("binary"))
    unit = lambda at: (F.conv(F.substring(digest, at, 8), 16, 10).cast("bigint") + 0.5) / F.lit(4294967296.0)
    picked = draws.withColumns({"u": unit(1), "v": unit(9)})
    upto, pick = F.lit(0.0), F.lit(model.t - 1)
    for k in range(model.t - 1):
        upto = upto + F.col(z[k])
        pick = F.when((F.col("u") < upto) & (pick == model.t - 1), F.lit(k)).otherwise(pick)
    tall = model.phi.select("actor", F.posexplode(F.array(*z)).alias("z", "p"))
    w = Window.partitionBy("z").orderBy("actor").rowsBetween(Window.unboundedPreceding, 0)  # the core, once a community
    cdf = tall.where("p > 0").withColumn("hi", F.sum("p").over(w)).withColumn("lo", F.col("hi") - F.col("p"))
    last = cdf.groupBy("z").agg(F.max("hi").alias("end"))  # rounding may leave the sum beside 1
    cells = 256
    ends = cdf.join(F.broadcast(last), "z").select("z", "actor", (F.col("lo") / F.col("end")).alias("lo"), F.when(F.col("hi") < F.col("end"), F.col("hi") / F.col("end")).otherwise(F.lit(2.0)).alias("hi"))
    slots = ends.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * cells).cast("int"), F.floor(F.least(F.col("hi"), F.lit(1.0)) * cells).cast("int"))))
    drawn = picked.select("doc", pick.alias("z"), "v", F.floor(F.col("v") * cells).cast("int").alias("cell"))
    met = drawn.join(maybe_broadcast(slots), ["z", "cell"]).where("v >= lo and v < hi")
    return met.groupBy("doc", "actor").agg(F.count("*").cast("double").alias("n"))
