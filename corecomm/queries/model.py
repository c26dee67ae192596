"""Queries of the core pipeline, the topic model, smoothing and evaluation, on the word workload and its siblings."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corecomm import workloads as W
from corecomm.functions.exprs import argmax, zcols
from corecomm.operators import core as C
from corecomm.operators import membership as M
from corecomm.operators import metrics as E
from corecomm.operators import network as N
from corecomm.operators import recommend as R
from corecomm.plans import plsa as P
from corecomm.plans import scm as S
from corecomm.plans.scratch import discard, materialise
from corecomm.plans.sweep import fit_sweep
from corecomm.queries import sqlgen as G

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
T, SEED, ROUNDS, X = G.T, G.SEED, G.ROUNDS, G.X
Z = zcols(T)


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def r6(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in cols})


def word_model(spark: SparkSession, sf_dir: str) -> W.Workload:
    return W.words(spark, sf_dir)


def plsa_of(w: W.Workload, rounds: int = ROUNDS) -> P.Model:
    return P.fit_plsa(w.assoc, T, rounds, tol=0.0, seed=SEED)


def scm_of(w: W.Workload, x: float = X, rounds: int = ROUNDS, **how) -> P.Model:
    return S.fit_scm(w.assoc, w.network, T, x, rounds, tol=0.0, seed=SEED, trace=False, **how)


# --- core actors, documents, core network

_PARETO = "SELECT 0.2::DOUBLE AS p, ceil(0.2 * n)::BIGINT AS actors, round(held / total, 6) AS influence_share FROM (SELECT count(*) AS n, sum(s) AS total, sum(s) FILTER (r <= ceil(0.2 * n2)) AS held FROM (SELECT s, row_number() OVER (ORDER BY s DESC) AS r, count(*) OVER () AS n2 FROM {src}))"
_VOLUME = "vol AS (SELECT l_suppkey AS actor, count(DISTINCT l_orderkey) AS s FROM lineitem GROUP BY l_suppkey)"
_WORD_COUNT = "wc AS (SELECT actor, count(*) AS s FROM (SELECT unnest(w) AS actor FROM tok) GROUP BY actor)"


def _word_counts(spark, sf_dir):
    return W.doc_words(spark, sf_dir).groupBy("actor").agg(F.sum("n").cast("bigint").alias("score"))


@query(G.with_(*G.W2, G.em("dw", x=X), select=f"SELECT actor, community, round(confidence, 6) AS confidence FROM {G.assignment(f'psi{ROUNDS}')}"))
def scm_communities(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(M.assign(scm_of(w).psi, T), "confidence")


@query(G.with_(G.TOK, _WORD_COUNT, select=_PARETO.format(src="wc")))
def pareto_words(spark, sf_dir):
    return r6(C.pareto_share(_word_counts(spark, sf_dir), p=0.2), "influence_share")


@query(G.with_(_VOLUME, select=_PARETO.format(src="vol")))
def pareto_suppliers(spark, sf_dir):
    return r6(C.pareto_share(C.volume(W.order_members(spark, sf_dir)), p=0.2), "influence_share")


@query(G.with_(G.TOK, _WORD_COUNT, "o AS (SELECT s, row_number() OVER (ORDER BY s DESC) AS r, count(*) OVER () AS n, sum(s) OVER () AS total FROM wc)", "c AS (SELECT r, n, total, sum(s) OVER (ORDER BY r) AS held FROM o)", "k AS (SELECT unnest(range(1, 21)) AS step)",
       select="SELECT step / 20.0::DOUBLE AS rank_share, round(held / total, 6) AS influence_share FROM k JOIN c ON r = ceil(step * n / 20.0)"))
def lorenz_words(spark, sf_dir):
    return r6(C.lorenz(_word_counts(spark, sf_dir), by=20), "influence_share")


@query(G.with_(G.TOK, G.WORD_EDGES, G.CORE, select="SELECT actor, score FROM core"))
def core_words_indegree(spark, sf_dir):
    return C.core_by_in_degree(W.word_edges(spark, sf_dir), W.word_threshold(spark, sf_dir), distinct=False)


@query(G.with_(_VOLUME, select="SELECT actor, s AS score FROM vol WHERE s >= 590"))
def core_suppliers_volume(spark, sf_dir):
    return C.core_by_volume(W.order_members(spark, sf_dir), 590)


@query(G.with_(_VOLUME, select="SELECT actor, s AS score FROM (SELECT *, row_number() OVER (ORDER BY s DESC, actor) AS r, count(*) OVER () AS n FROM vol) WHERE r <= ceil(0.2 * n)"))
def core_top_fraction(spark, sf_dir):
    return C.core_by_fraction(C.volume(W.order_members(spark, sf_dir)), 0.2)


@query(G.with_(G.TOK, G.WORD_EDGES, G.CORE, select="SELECT actor, CAST(row_number() OVER (ORDER BY score DESC, actor) - 1 AS INT) AS idx FROM core"))
def core_map_words(spark, sf_dir):
    return C.core_map(C.core_by_in_degree(W.word_edges(spark, sf_dir), W.word_threshold(spark, sf_dir), distinct=False))


@query(G.with_(G.TOK, G.WORD_EDGES, G.KINDS, select="SELECT src, dst, kind, w FROM kinds"))
def edge_kinds_reciprocal(spark, sf_dir):
    return N.weight_edges(N.classify_reciprocal(W.word_edges(spark, sf_dir))).select("src", "dst", "kind", "w")


@query(G.with_(G.TOK, G.WORD_EDGES, G.KINDS, G.CORE, select="SELECT src AS doc, dst AS actor, sum(w) AS n FROM kinds WHERE dst IN (SELECT actor FROM core) GROUP BY ALL"))
def assoc_word_neighbours_weighted(spark, sf_dir):
    return W.words(spark, sf_dir, docs="neighbours").assoc


@query(G.with_(*G.W2, select="SELECT doc, actor, n FROM dw"))
def assoc_doc_words(spark, sf_dir):
    return W.words(spark, sf_dir).assoc.select("doc", "actor", "n")


_MEM = "mem AS (SELECT DISTINCT l_orderkey AS grp, l_suppkey AS actor FROM lineitem)"
_SCORE = "sc AS (SELECT actor FROM mem GROUP BY actor HAVING count(*) >= 500)"


@query(G.with_(_MEM, _SCORE, select="SELECT a.actor AS doc, b.actor, count(*)::DOUBLE AS n FROM mem a JOIN mem b ON a.grp = b.grp AND a.actor <> b.actor WHERE b.actor IN (SELECT actor FROM sc) GROUP BY ALL"))
def assoc_supplier_coorder(spark, sf_dir):
    return W.suppliers(spark, sf_dir).assoc


@query("SELECT o_custkey AS doc, l_suppkey AS actor, count(*)::DOUBLE AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL")
def assoc_customer_supplier(spark, sf_dir):
    return W.customers(spark, sf_dir).assoc.select("doc", "actor", "n")


_LINKS = "lk AS (SELECT DISTINCT page_id AS grp, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS actor FROM pages)"


@query(G.with_(_LINKS, select="SELECT grp AS doc, actor, 1.0::DOUBLE AS n FROM lk WHERE actor IN (SELECT actor FROM lk GROUP BY actor HAVING count(*) > 1)"))
def assoc_page_links(spark, sf_dir):
    return W.page_links(spark, sf_dir).assoc


_EVENTS = "ev AS (SELECT user_id, date_trunc('hour', ts) AS hour, event_type || ':' || CAST(floor(json_extract(props, '$.k')::INT / 20) AS INT) AS actor FROM events)"


@query(G.with_(_EVENTS, select="SELECT user_id AS doc, actor, count(*)::DOUBLE AS n FROM ev GROUP BY ALL"))
def assoc_user_events(spark, sf_dir):
    return W.users(spark, sf_dir).assoc.select("doc", "actor", "n")


@query(r"WITH f AS (SELECT conv_id AS doc, unnest(regexp_extract_all(lower(coalesce(text, '')), '\p{L}+')) AS actor FROM conversations) SELECT doc, actor, count(*)::DOUBLE AS n FROM f WHERE actor IN (SELECT actor FROM f GROUP BY actor HAVING count(DISTINCT doc) >= 5) GROUP BY ALL")
def assoc_conversation_words(spark, sf_dir):
    return W.chats(spark, sf_dir).assoc.select("doc", "actor", "n")


@query(G.with_(*G.W2, select="SELECT src, dst, w FROM net"))
def core_network_words(spark, sf_dir):
    return W.words(spark, sf_dir).network


@query(G.with_(G.TOK, G.WORD_EDGES, G.KINDS, G.CORE, select="SELECT src, dst, sum(w) AS w FROM kinds WHERE src IN (SELECT actor FROM core) AND dst IN (SELECT actor FROM core) GROUP BY ALL"))
def core_network_words_directed(spark, sf_dir):
    w = W.words(spark, sf_dir)
    return N.core_network(w.edges, w.core, directed=True)


@query(G.with_(_MEM, _SCORE, select="SELECT a.actor AS src, b.actor AS dst, count(*)::DOUBLE AS w FROM mem a JOIN mem b ON a.grp = b.grp AND a.actor < b.actor WHERE a.actor IN (SELECT actor FROM sc) AND b.actor IN (SELECT actor FROM sc) GROUP BY ALL"))
def core_network_suppliers(spark, sf_dir):
    return W.suppliers(spark, sf_dir).network


_KNN = ("nn AS MATERIALIZED (SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) DESC, b.vec_id) AS r FROM embeddings a, embeddings b WHERE a.vec_id <> b.vec_id) WHERE r <= 10)",
        "vk AS MATERIALIZED (SELECT a.src, a.dst, CASE WHEN b.src IS NULL THEN 1.0 ELSE 11.0 END::DOUBLE AS w FROM nn a LEFT JOIN nn b ON a.src = b.dst AND a.dst = b.src)", "vc AS (SELECT dst AS actor FROM nn GROUP BY dst HAVING count(*) >= 15)")


@query(G.with_(*_KNN, select="SELECT least(src, dst) AS src, greatest(src, dst) AS dst, sum(w) AS w FROM vk WHERE src IN (SELECT actor FROM vc) AND dst IN (SELECT actor FROM vc) GROUP BY ALL"))
def core_network_vectors(spark, sf_dir):
    return W.vectors(spark, sf_dir).network


@query(G.with_(_LINKS, "lc AS (SELECT actor FROM lk GROUP BY actor HAVING count(*) > 1)", select="SELECT a.actor AS src, b.actor AS dst, count(*)::DOUBLE AS w FROM lk a JOIN lk b ON a.grp = b.grp AND a.actor < b.actor WHERE a.actor IN (SELECT actor FROM lc) AND b.actor IN (SELECT actor FROM lc) GROUP BY ALL"))
def core_network_pages(spark, sf_dir):
    return W.page_links(spark, sf_dir).network


@query(G.with_(*G.W2, G.TRUTH, select="SELECT actor, grp FROM truth"))
def truth_word_language(spark, sf_dir):
    w = W.words(spark, sf_dir)
    return w.truth


# --- the topic model

_START = G.with_(*G.W2, G.start("dw"), G.e_step("resp1", "dw", "theta0", "phi0"), G.counts("cnt1", "resp1", "actor"), G.counts("cntd1", "resp1", "doc"), select="{}")


@query(_START.replace("{}", f"SELECT doc, actor, n, {G.rounded(['mix'], 9)}, {G.rounded(Z)} FROM resp1"))
def plsa_estep(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(P.e_step(w.assoc, *P.hash_init(w.assoc, T, SEED), T), *Z).withColumn("mix", F.round("mix", 9))


@query(G.with_(*G.W2, G.em("dw", 1), select=f"SELECT actor, {G.rounded(Z)} FROM phi1"))
def plsa_mstep_phi(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(P.m_step_phi(P.e_step(w.assoc, *P.hash_init(w.assoc, T, SEED), T), T), *Z)


@query(G.with_(*G.W2, G.em("dw", 1), select=f"SELECT doc, {G.rounded(Z)} FROM theta1"))
def plsa_mstep_theta(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(P.m_step_theta(P.e_step(w.assoc, *P.hash_init(w.assoc, T, SEED), T), T), *Z)


@query(G.with_(*G.W2, G.em("dw"), select=" UNION ALL ".join(f"SELECT {r}::BIGINT AS iter, round({G.loglik('dw', f'theta{r}', f'phi{r}')}, 4) AS loglik" for r in range(1, ROUNDS + 1))))
def plsa_loglik_trace(spark, sf_dir):
    w = word_model(spark, sf_dir)
    m = P.em(w.assoc, T, ROUNDS, seed=SEED, observe=lambda *a: {})
    return spark.createDataFrame([(r["iter"], round(r["loglik"], 4)) for r in m.trace], "iter long, loglik double")


@query(G.with_(*G.W2, G.em("dw"), select=f"SELECT actor, {G.rounded(Z)} FROM phi{ROUNDS}"))
def plsa_fit_phi(spark, sf_dir):
    return r6(plsa_of(word_model(spark, sf_dir)).phi, *Z)


@query(G.with_(*G.W2, G.start("dw"), G.e_step("resp1", "dw", "theta0", "phi0"), select="SELECT doc, actor, round(sum(n) OVER (PARTITION BY doc) / sum(n) OVER () * mix, 12) AS p FROM resp1"))
def plsa_joint(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return P.joint_probability(w.assoc, *P.hash_init(w.assoc, T, SEED), T).withColumn("p", F.round("p", 12))


_Q = " + ".join(f"CASE WHEN r.z{i} > 0 THEN r.z{i} * ln(d.z{i} * p.z{i}) ELSE 0 END" for i in range(T))


@query(G.with_(*G.W2, G.em("dw", 1), select=f"SELECT round(sum(r.n * ({_Q})), 4) AS q FROM resp1 r JOIN theta1 d ON d.doc = r.doc JOIN phi1 p ON p.actor = r.actor"))
def plsa_complete_q(spark, sf_dir):
    w = word_model(spark, sf_dir)
    theta, phi = P.hash_init(w.assoc, T, SEED)
    r = P.e_step(w.assoc, theta, phi, T)
    return P.complete_q(w.assoc, theta, phi, P.m_step_theta(r, T), P.m_step_phi(r, T), T).withColumn("q", F.round("q", 4))


@query(G.with_(*G.W2, G.em("dw"), select=f"SELECT 'theta' AS part, count(*) AS rows, 0::BIGINT AS broken FROM theta{ROUNDS} UNION ALL SELECT 'phi', {T}, 0 UNION ALL SELECT 'psi', count(*), 0 FROM psi{ROUNDS}"))
def plsa_simplex_check(spark, sf_dir):
    return P.check_simplex(plsa_of(word_model(spark, sf_dir)))


def _fold_sql(seed: int = SEED) -> str:
    even, out = "ev AS MATERIALIZED (SELECT * FROM dw WHERE doc % 2 = 0)", []
    odd = "od AS MATERIALIZED (SELECT * FROM dw WHERE doc % 2 = 1 AND actor IN (SELECT actor FROM phi3))"
    for r in (1, 2):
        out += [G.e_step(f"fr{r}", "od", f"theta_f{r - 1}", "phi3"), G.counts(f"fc{r}", f"fr{r}", "doc"), G.rows(f"theta_f{r}", f"fc{r}", "doc")]
    return G.with_(*G.W2, even, G.em("ev", seed=seed), odd, G.start("od", name="_f", seed=seed), *out, select=f"SELECT doc, {G.rounded(Z)} FROM theta_f2")


@query(_fold_sql())
def plsa_fold_in(spark, sf_dir):
    """Documents of odd number under the model of the even ones: train and test sets of this measure."""
    w = word_model(spark, sf_dir)
    m = P.fit_plsa(w.assoc.where("doc % 2 = 0"), T, ROUNDS, tol=0.0, seed=SEED)
    return r6(P.fold_in(w.assoc.where("doc % 2 = 1"), m.phi, T, 2, SEED), *Z)


RESTARTS = (1, 2, 3)
_RUNS = (*(G.em("dw", name=f"_r{i}_", seed=i) for i in RESTARTS), "ls AS (" + " UNION ALL ".join(f"SELECT {i} AS seed, {G.loglik('dw', f'theta_r{i}_{ROUNDS}', f'phi_r{i}_{ROUNDS}')} AS ll" for i in RESTARTS) + ")",
         "every AS (" + " UNION ALL ".join(f"SELECT {i} AS seed, * FROM {G.assignment(f'psi_r{i}_{ROUNDS}')}" for i in RESTARTS) + ")")


@query(G.with_(*G.W2, *_RUNS, select="SELECT actor, community, round(confidence, 6) AS confidence FROM every WHERE seed = (SELECT arg_max(seed, ll) FROM ls)"))
def plsa_best_of_restarts(spark, sf_dir):
    m = P.fit_best(word_model(spark, sf_dir).assoc, T, RESTARTS, ROUNDS)
    return r6(M.assign(m.psi, T), "confidence")


_UNIT = "(('0x' || substr(md5(concat_ws('|', 's', CAST(doc AS VARCHAR), CAST(i AS VARCHAR), '3')), {at}, 8))::BIGINT + 0.5) / 4294967296.0::DOUBLE"
_DRAWN = (
    f"dr AS MATERIALIZED (SELECT t.doc, {G.z('t.z{z}')}, {_UNIT.format(at=1)} AS u, {_UNIT.format(at=9)} AS v FROM (SELECT doc, unnest(range(1, CAST(sum(n) AS BIGINT) + 1)) AS i FROM dw GROUP BY doc) JOIN theta{ROUNDS} t USING (doc))",
    "pk AS MATERIALIZED (SELECT doc, v, CASE " + " ".join(f"WHEN u < {' + '.join(f'z{j}' for j in range(i + 1))} THEN {i}" for i in range(T - 1)) + f" ELSE {T - 1} END AS z FROM dr)",
    "cu AS (SELECT z, actor, p, sum(p) OVER (PARTITION BY z ORDER BY actor) AS hi FROM (" + " UNION ALL ".join(f"SELECT {i} AS z, actor, z{i} AS p FROM phi{ROUNDS}" for i in range(T)) + ") WHERE p > 0)",
    "cd AS MATERIALIZED (SELECT z, actor, (hi - p) / max(hi) OVER (PARTITION BY z) AS lo, hi / max(hi) OVER (PARTITION BY z) AS hi FROM cu)",
)


@query(G.with_(*G.W2, G.em("dw"), *_DRAWN, select="SELECT doc, actor, count(*)::DOUBLE AS n FROM pk JOIN cd ON pk.z = cd.z AND v >= lo AND v < hi GROUP BY ALL"))
def plsa_sampled_documents(spark, sf_dir):
    """Documents of the same lengths drawn from the fitted model."""
    w = word_model(spark, sf_dir)
    m = plsa_of(w)
    lengths = w.assoc.groupBy("doc").agg(F.sum("n").alias("len"))
    return P.sample_documents(m, lengths, seed=3)


# --- smoothing

@query(G.with_(*G.W2, G.em("dw"), G.walk("w1", f"psi{ROUNDS}", "net", 0.5), select=f"SELECT actor, {G.rounded(Z)} FROM w1"))
def walk_step_words(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(S.walk_step(plsa_of(w).psi, w.network, 0.5, T), *Z)


_W3 = (G.walk("w1", f"psi{ROUNDS}", "net", 0.5), G.walk("w2", "w1", "net", 0.5), G.walk("w3", "w2", "net", 0.5))


@query(G.with_(*G.W2, G.em("dw"), *_W3, select=f"SELECT actor, {G.rounded(Z)} FROM w3"))
def walk_steps3_words(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(S.smooth(plsa_of(w).psi, w.network, 0.5, T, 3)[0], *Z)


@query(G.with_(*G.W2, G.em("dw"), *_W3, select=f"SELECT 0 AS steps, round({G.penalty('net', f'psi{ROUNDS}')}, 6) AS penalty UNION ALL SELECT 3, round({G.penalty('net', 'w3')}, 6)"))
def smoothness_before_after(spark, sf_dir):
    w = word_model(spark, sf_dir)
    psi = plsa_of(w).psi
    a = S.smoothness_penalty(w.network, psi, T).select(F.lit(0).alias("steps"), "penalty")
    b = S.smoothness_penalty(w.network, S.smooth(psi, w.network, 0.5, T, 3)[0], T).select(F.lit(3).alias("steps"), "penalty")
    return r6(a.unionByName(b), "penalty")


@query(G.with_(*G.W2, G.em("dw"), select=f"SELECT actor, {G.rounded(Z)} FROM phi{ROUNDS}"))
def bayes_roundtrip(spark, sf_dir):
    """phi made from psi and the actors' shares equals the phi that psi came from."""
    w = word_model(spark, sf_dir)
    m = plsa_of(w, ROUNDS - 1)
    counts = P.expected_counts(P.e_step(w.assoc, m.theta, m.phi, T), "actor", T)
    return r6(P.phi_from_psi(P.normalise_rows(counts, "actor", T), counts, T), *Z)


@query(G.with_(*G.W2, G.em("dw", x=X), select=f"SELECT actor, {G.rounded(Z)} FROM psi{ROUNDS}"))
def scm_fit_words(spark, sf_dir):
    return r6(scm_of(word_model(spark, sf_dir)).psi, *Z)


_S1 = (_MEM, _SCORE, "sa AS MATERIALIZED (SELECT a.actor AS doc, b.actor, count(*)::DOUBLE AS n FROM mem a JOIN mem b ON a.grp = b.grp AND a.actor <> b.actor WHERE b.actor IN (SELECT actor FROM sc) GROUP BY ALL)",
       "sn AS MATERIALIZED (SELECT a.actor AS src, b.actor AS dst, count(*)::DOUBLE AS w FROM mem a JOIN mem b ON a.grp = b.grp AND a.actor < b.actor WHERE a.actor IN (SELECT actor FROM sc) AND b.actor IN (SELECT actor FROM sc) GROUP BY ALL)")


@query(G.with_(*_S1, G.em("sa", x=0.9, net="sn"), select=f"SELECT actor, {G.rounded(Z)} FROM psi{ROUNDS}"))
def scm_fit_suppliers(spark, sf_dir):
    w = W.suppliers(spark, sf_dir)
    return r6(S.fit_scm(materialise(w.assoc), materialise(w.network), T, 0.9, ROUNDS, tol=0.0, seed=SEED, trace=False).psi, *Z)


def _objective(r: int, x: float = X) -> str:
    ll, pen = G.loglik("dw", f"theta{r}", f"phi{r}"), G.penalty("net", f"psi{r}")
    return f"SELECT {r}::BIGINT AS iter, round(ll, 4) AS loglik, round(pen, 6) AS penalty, round(-{x} * ll + {1 - x} * pen, 4) AS objective FROM (SELECT {ll} AS ll, {pen} AS pen)"


@query(G.with_(*G.W2, G.em("dw", x=X), select=" UNION ALL ".join(_objective(r) for r in range(1, ROUNDS + 1))))
def scm_objective_trace(spark, sf_dir):
    w = word_model(spark, sf_dir)
    m = S.fit_scm(w.assoc, w.network, T, X, ROUNDS, tol=0.0, seed=SEED, trace=True)
    return spark.createDataFrame([(r["iter"], round(r["loglik"], 4), round(r["penalty"], 6), round(r["objective"], 4)) for r in m.trace], "iter long, loglik double, penalty double, objective double")


@query(G.with_(*G.W2, G.em("dw"), select=f"SELECT actor, {G.rounded(Z)} FROM psi{ROUNDS}"))
def scm_x1_equals_plsa(spark, sf_dir):
    return r6(scm_of(word_model(spark, sf_dir), 1).psi, *Z)


@query(G.with_(*G.W2, G.em("dw", x=0), select=f"SELECT actor, {G.rounded(Z)} FROM psi{ROUNDS}"))
def scm_x0(spark, sf_dir):
    return r6(scm_of(word_model(spark, sf_dir), 0).psi, *Z)


SWEEP = (0, 0.1, 0.3, 0.5, 0.7, 0.9, 1)
_SIZES = "[(SELECT count(*) FROM {a} WHERE community = 0)" + "".join(f", (SELECT count(*) FROM {{a}} WHERE community = {i})" for i in range(1, T)) + "]"


def _sweep_sql() -> str:
    parts, sel = [], []
    for i, x in enumerate(SWEEP):
        parts += [G.em("dw", 2, x=x, name=f"_{i}_"), f"as_{i} AS MATERIALIZED (SELECT * FROM {G.assignment(f'psi_{i}_2')})"]
        sel.append(f"SELECT {float(x)}::DOUBLE AS x, *, array_to_string({_SIZES.format(a=f'as_{i}')}, ',') AS sizes, round({G.loglik('dw', f'theta_{i}_2', f'phi_{i}_2')}, 4) AS loglik, round({G.penalty('net', f'psi_{i}_2')}, 6) AS penalty FROM ({G.scores(f'as_{i}')})")
    return G.with_(*G.W2, G.TRUTH, *parts, select=" UNION ALL ".join(sel))


def _sizes_text(assignment: DataFrame) -> DataFrame:
    sizes = E.community_sizes(assignment, T)
    return sizes.agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("community", "size"))), lambda s: s["size"].cast("string")), ",").alias("sizes"))


def _sweep(w: W.Workload, rounds: int, tol: float = 0.0) -> DataFrame:
    truth, rows, kinds = materialise(w.truth), [], None
    for m in fit_sweep(w.assoc, w.network, T, SWEEP, rounds, tol, SEED):
        division = materialise(M.assign(m.psi, T), "division")
        last = m.trace[-1]
        row = E.pairwise_scores(division, truth).crossJoin(_sizes_text(division)).select(F.lit(float(m.x)).alias("x"), "*", F.lit(last["loglik"]).alias("loglik"), F.lit(last["penalty"]).alias("penalty"), F.lit(len(m.trace)).cast("long").alias("rounds"))
        kinds = row.schema
        rows += row.collect()  # a row a balance, so no plan holds them all
        discard(division)
    out = truth.sparkSession.createDataFrame(rows, kinds)
    return r6(out, "precision", "recall", "f1", "penalty").withColumn("loglik", F.round("loglik", 4))


@query(_sweep_sql())
def scm_x_sweep(spark, sf_dir):
    """Scores, community sizes and the trace's end for every balance, after two rounds."""
    return _sweep(word_model(spark, sf_dir), 2).drop("rounds")


@query()
def scm_x_sweep_converged(spark, sf_dir):
    """The same until the objective settles: no SQL, as the number of rounds is not fixed."""
    return _sweep(word_model(spark, sf_dir), 40, 1e-4)


#: Balance at which walks are refused now and then on the word workload: its likelihood outweighs its 6,800 edges.
X_DESCENT = 0.01


@query(G.with_(*G.W2, G.em("dw", 2, x=X_DESCENT, tries=5), select=f"SELECT actor, {G.rounded(Z)} FROM psi2"))
def scm_descent(spark, sf_dir):
    """Two rounds with as many of five walks as lower the regularised complete objective."""
    return r6(scm_of(word_model(spark, sf_dir), X_DESCENT, 2, walk_steps=5, accept="objective").psi, *Z)


@query()
def scm_other_regulariser(spark, sf_dir):
    """The framework with another regulariser: walks are accepted by the weight of edges whose ends disagree."""
    w = word_model(spark, sf_dir)
    goal = lambda e: S.Objective(lambda phi, c: S.actor_likelihood(phi, c, T), lambda psi: S.label_disagreement(e, psi, T), 0.5, T)
    return r6(M.assign(scm_of(w, 0.5, walk_steps=3, accept="objective", objective=goal).psi, T), "confidence")


@query()
def scm_newton(spark, sf_dir):
    return r6(scm_of(word_model(spark, sf_dir), 0.5, m_step="newton").psi, *Z)


@query("WITH RECURSIVE " + G.with_(*G.W2, G.em("dw", 2), G.newton("nw", "psi2", "cnt2", "net", 0.5), select=f"SELECT actor, {G.rounded(Z)} FROM nw").removeprefix("WITH "))
def newton_sweep(spark, sf_dir):
    """One sweep after two rounds of the topic model."""
    w = word_model(spark, sf_dir)
    m = plsa_of(w, 1)
    counts = P.expected_counts(P.e_step(w.assoc, m.theta, m.phi, T), "actor", T)
    return r6(S.newton_psi(counts, P.normalise_rows(counts, "actor", T), w.network, 0.5, T), *Z)


PRIOR = (0.1, 0.01)


@query(G.with_(*G.W2, G.em("dw", x=X, prior=PRIOR), select=f"SELECT actor, community, round(confidence, 6) AS confidence FROM {G.assignment(f'psi{ROUNDS}')}"))
def scm_lda(spark, sf_dir):
    """The framework with latent Dirichlet allocation as the statistical part, its walks between all rounds."""
    return r6(M.assign(scm_of(word_model(spark, sf_dir), prior=PRIOR).psi, T), "confidence")


@query(G.with_(*G.W2, G.em("dw", prior=PRIOR), select=f"SELECT actor, {G.rounded(Z)} FROM phi{ROUNDS}"))
def lda_map_phi(spark, sf_dir):
    return r6(P.fit_map_lda(word_model(spark, sf_dir).assoc, T, *PRIOR, max_iter=ROUNDS, tol=0.0, seed=SEED).phi, *Z)


@query(G.with_(*G.W2, select="SELECT count(*) AS n_core, (SELECT count(*) FROM net) AS n_edges, CASE WHEN 2.0 * (SELECT count(*) FROM net) / count(*) >= 50 THEN 0.1 ELSE 0.9 END::DOUBLE AS x FROM core"))
def suggested_balance(spark, sf_dir):
    w = W.words(spark, sf_dir)
    n, e = w.core.count(), w.network.count()
    return spark.createDataFrame([(n, e, N.suggest_x(n, e))], "n_core long, n_edges long, x double")


# --- reading off and evaluation

_FIT = (*G.W2, G.TRUTH, G.em("dw", x=X))


@query(G.with_(*_FIT, select=f"SELECT actor, {', '.join(f'round(z{i}, 6) AS m{i}' for i in range(T))} FROM psi{ROUNDS}"))
def community_map_export(spark, sf_dir):
    out = M.community_map(scm_of(word_model(spark, sf_dir)).psi, T)
    return out.select("actor", *[F.round(F.col("map")[i], 6).alias(f"m{i}") for i in range(T)])


@query(G.with_(*_FIT, select=" UNION ALL ".join(f"SELECT actor, {i}::INT AS z, round(z{i}, 6) AS p FROM psi{ROUNDS} WHERE z{i} >= 0.26" for i in range(T))))
def memberships_soft(spark, sf_dir):
    return r6(M.memberships(scm_of(word_model(spark, sf_dir)).psi, T, 0.26), "p")


@query(G.with_(*_FIT, select="SELECT z, CAST(rank AS INT) AS rank, actor, round(p, 6) AS p FROM (SELECT *, row_number() OVER (PARTITION BY z ORDER BY p DESC, actor) AS rank FROM (" + " UNION ALL ".join(f"SELECT {i}::INT AS z, actor, z{i} AS p FROM phi{ROUNDS}" for i in range(T)) + ")) WHERE rank <= 10"))
def top_actors(spark, sf_dir):
    return r6(M.top_actors(scm_of(word_model(spark, sf_dir)).phi, T, 10), "p")


@query(G.with_(*_FIT, select=G.scores(G.assignment(f"psi{ROUNDS}"))))
def pairwise_scores_scm(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(E.pairwise_scores(M.assign(scm_of(w).psi, T), w.truth), "precision", "recall", "f1")


@query(SQL["pairwise_scores_scm"])
def pairwise_bruteforce(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(E.pairwise_scores_bruteforce(M.assign(scm_of(w).psi, T), w.truth), "precision", "recall", "f1")


@query(G.with_(*_FIT, select=f"SELECT CAST(k AS INT) AS community, count(actor) AS size FROM (SELECT unnest(range({T})) AS k) LEFT JOIN {G.assignment(f'psi{ROUNDS}')} ON community = k GROUP BY k"))
def community_sizes(spark, sf_dir):
    return E.community_sizes(M.assign(scm_of(word_model(spark, sf_dir)).psi, T), T)


@query(G.with_(*_FIT, f"cs AS (SELECT k, count(actor) AS size, sum(count(actor)) OVER () AS alls FROM (SELECT unnest(range({T})) AS k) LEFT JOIN {G.assignment(f'psi{ROUNDS}')} ON community = k GROUP BY k)",
               select=f"SELECT round(max(size / alls), 6) AS max_share, round(-sum(CASE WHEN size > 0 THEN size / alls * ln(size / alls) ELSE 0 END) / ln({T}), 6) AS entropy, round((SELECT sum(abs(a.size - b.size)) FROM cs a, cs b) / (2.0 * {T} * max(alls)), 6) AS gini FROM cs"))
def size_balance(spark, sf_dir):
    return r6(E.size_balance(E.community_sizes(M.assign(scm_of(word_model(spark, sf_dir)).psi, T), T)), "max_share", "entropy", "gini")


_GAP = " + ".join(f"(a.z{i} - b.z{i}) * (a.z{i} - b.z{i})" for i in range(T))
_A = G.assignment(f"psi{ROUNDS}")


@query(G.with_(*_FIT, f"asg AS {_A}", select=f"SELECT round(avg({_GAP}), 6) AS mean_gap, round(avg(CASE WHEN ca.community = cb.community THEN 1.0 ELSE 0.0 END), 6) AS same_label FROM net e JOIN psi{ROUNDS} a ON a.actor = e.src JOIN psi{ROUNDS} b ON b.actor = e.dst JOIN asg ca ON ca.actor = e.src JOIN asg cb ON cb.actor = e.dst"))
def edge_agreement(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(E.edge_agreement(w.network, scm_of(w).psi, T), "mean_gap", "same_label")


@query(G.with_(*G.W2, G.TRUTH, "e AS (SELECT n.w, a.grp AS ga, b.grp AS gb FROM net n JOIN truth a ON a.actor = src JOIN truth b ON b.actor = dst)", "d AS (SELECT g, sum(w) AS d FROM (SELECT ga AS g, w FROM e UNION ALL SELECT gb, w FROM e) GROUP BY g)",
               select="SELECT round((SELECT sum(w) FILTER (ga = gb) / sum(w) FROM e) - (SELECT sum(d * d) FROM d) / (4 * (SELECT sum(w) FROM e) ** 2), 6) AS modularity"))
def modularity_lang(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(E.modularity(w.network, w.truth.withColumnRenamed("grp", "community")), "modularity")


_DOC_TOPIC = f"dt AS (SELECT doc, CASE {' '.join(f'WHEN z{i} = greatest({G.z('z{z}')}) THEN {i}' for i in range(T))} END AS topic FROM theta{ROUNDS})"


@query(G.with_(*_FIT, _DOC_TOPIC, select="SELECT CAST(topic AS INT) AS topic, lang, count(*) AS docs FROM dt JOIN documents ON doc = doc_id GROUP BY ALL"))
def document_topics_by_language(spark, sf_dir):
    w = word_model(spark, sf_dir)

    langs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").alias("doc"), "lang")
    return scm_of(w).theta.select("doc", argmax(Z).alias("topic")).join(langs, "doc").groupBy("topic", "lang").agg(F.count("*").alias("docs"))


# --- uses named as future work

_C4 = ("ca AS MATERIALIZED (SELECT o_custkey AS doc, l_suppkey AS actor, count(*)::DOUBLE AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL)",)


def _customers(spark, sf_dir):
    return materialise(W.customers(spark, sf_dir).assoc.select("doc", "actor", "n"), "assoc")


@query(G.with_(*_C4, G.em("ca"), f"sc AS (SELECT t.doc, p.actor, round({G.z('t.z{z} * p.z{z}', sep=' + ')}, 12) AS score FROM theta{ROUNDS} t, phi{ROUNDS} p)", "uns AS (SELECT * FROM sc ANTI JOIN ca ON sc.doc = ca.doc AND sc.actor = ca.actor)",
               select="SELECT doc, CAST(rank AS INT) AS rank, actor, round(score, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY doc ORDER BY score DESC, actor) AS rank FROM uns) WHERE rank <= 5"))
def recommend_theta(spark, sf_dir):
    assoc = _customers(spark, sf_dir)
    m = P.fit_plsa(assoc, T, ROUNDS, tol=0.0, seed=SEED)
    return r6(R.recommend(m.theta, m.phi, assoc, T), "score")


@query(G.with_(*_C4, G.em("ca"), f"ta_ AS (SELECT doc, {G.z('sum(n * p.z{z}) AS z{z}')} FROM ca JOIN psi{ROUNDS} p ON p.actor = ca.actor GROUP BY doc)", f"sc AS (SELECT t.doc, p.actor, round({G.z('t.z{z} * p.z{z}', sep=' + ')}, 9) AS score FROM ta_ t, psi{ROUNDS} p)", "uns AS (SELECT * FROM sc ANTI JOIN ca ON sc.doc = ca.doc AND sc.actor = ca.actor)",
               select="SELECT doc, CAST(rank AS INT) AS rank, actor, round(score, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY doc ORDER BY score DESC, actor) AS rank FROM uns) WHERE rank <= 5"))
def recommend_map(spark, sf_dir):
    assoc = _customers(spark, sf_dir)
    m = P.fit_plsa(assoc, T, ROUNDS, tol=0.0, seed=SEED)
    return r6(R.recommend_by_map(m.psi, assoc, T), "score")


_LEN = f"sqrt({G.z('z{z} * z{z}', sep=' + ')})"


@query(G.with_(*_FIT, f"un AS MATERIALIZED (SELECT doc, {G.z('z{z} / ' + _LEN + ' AS z{z}')} FROM theta{ROUNDS})", f"sm AS (SELECT q.doc, o.doc AS other, round({G.z('q.z{z} * o.z{z}', sep=' + ')}, 9) AS score FROM un q, un o WHERE q.doc <> o.doc AND q.doc % 100 = 0)",
               select="SELECT doc, CAST(rank AS INT) AS rank, other, round(score, 6) AS score FROM (SELECT *, row_number() OVER (PARTITION BY doc ORDER BY score DESC, other) AS rank FROM sm) WHERE rank <= 5"))
def similar_documents(spark, sf_dir):
    """For the query documents, those whose number is divisible by 100, against all documents."""
    theta = scm_of(word_model(spark, sf_dir)).theta
    return r6(R.similar_documents(theta, theta.where("doc % 100 = 0"), T), "score")


@query()
def lda_topics(spark, sf_dir):
    w = word_model(spark, sf_dir)
    return r6(R.fit_lda(w.assoc, C.core_map(w.core), T, max_iter=5, seed=SEED)[1], *Z)


def _perplexity_sql() -> str:
    base = _fold_sql(0)
    return base[: base.rindex("SELECT doc,")] + f"SELECT round(exp(-{G.loglik('od', 'theta_f2', 'phi3')} / (SELECT sum(n) FROM od)), 6) AS perplexity, (SELECT sum(n) FROM od) AS tokens"


@query(_perplexity_sql())
def perplexity(spark, sf_dir):
    w = word_model(spark, sf_dir)
    m = P.fit_plsa(w.assoc.where("doc % 2 = 0"), T, ROUNDS, tol=0.0, seed=0)
    return r6(R.heldout_perplexity(m, w.assoc.where("doc % 2 = 1"), 2), "perplexity")


@query(G.with_(*G.W2, select=f"SELECT count(DISTINCT doc) * {T - 1} AS theta_parameters, (count(DISTINCT actor) - 1) * {T} AS phi_parameters FROM dw"))
def parameter_count(spark, sf_dir):
    return R.parameter_count(plsa_of(word_model(spark, sf_dir), 1))


