"""Queries of the baselines and of the comparison of methods."""

from __future__ import annotations

from pyspark.sql import functions as F

from corecomm import workloads as W
from corecomm.operators import girvan_newman as GN
from corecomm.operators import kmeans as K
from corecomm.operators import link_communities as L
from corecomm.operators import membership as M
from corecomm.operators import metrics as E
from corecomm.plans.scratch import materialise
from corecomm.queries import sqlgen as G
from corecomm.queries.model import QUERIES as _MODEL
from corecomm.queries.model import SQL as _SQL
from corecomm.queries.model import ROUNDS, SEED, T, X, Z, plsa_of, query, r6, scm_of, word_model

#: The small graph on which SQL checks the path counts: core words with the most predecessors.
TOP = 40


def _small_net(w: W.Workload):
    """The core network among the ``TOP`` highest core words, reciprocal ties only: as much as SQL over all pairs can check."""
    top = w.core.orderBy(F.desc("score"), "actor").limit(TOP).select("actor")
    inner = F.broadcast(top)
    e = w.network.where("w >= 22").join(inner, F.col("src") == inner["actor"], "left_semi").join(inner, F.col("dst") == inner["actor"], "left_semi")
    return materialise(e.select("src", "dst", "w"), "small-net")


_SMALL = (*G.W2, f"top AS MATERIALIZED (SELECT actor FROM core ORDER BY score DESC, actor LIMIT {TOP})", "sn AS MATERIALIZED (SELECT src, dst, w FROM net WHERE w >= 22 AND src IN (SELECT actor FROM top) AND dst IN (SELECT actor FROM top))")
# all-pairs distances and path counts; distances in these dense graphs stay under 6
_PATHS = """b AS MATERIALIZED (SELECT src AS u, dst AS v FROM sn UNION ALL SELECT dst, src FROM sn), d0 AS (SELECT DISTINCT u AS s, u AS t, 0 AS d, 1.0::DOUBLE AS k FROM b),
""" + ",\n".join(
    f"d{i} AS MATERIALIZED (SELECT * FROM d{i - 1} UNION ALL SELECT s, v, {i}, sum(k) FROM d{i - 1} JOIN b ON t = u WHERE d = {i - 1} AND NOT EXISTS (SELECT 1 FROM d{i - 1} x WHERE x.s = d{i - 1}.s AND x.t = v) GROUP BY s, v)" for i in range(1, 6)
) + """,
bet AS MATERIALIZED (SELECT sn.src, sn.dst, sum(x.k * y.k / z.k) AS score FROM sn, LATERAL (SELECT 1) q JOIN d5 z ON z.s < z.t JOIN d5 x ON x.s = z.s AND (x.t = sn.src OR x.t = sn.dst)
  JOIN d5 y ON y.s = z.t AND y.t = CASE WHEN x.t = sn.src THEN sn.dst ELSE sn.src END AND x.d + y.d + 1 = z.d GROUP BY sn.src, sn.dst)"""


@query(G.with_(*_SMALL, _PATHS, select="SELECT src, dst, round(score, 6) AS score FROM bet"))
def edge_betweenness_small(spark, sf_dir):
    return r6(GN.edge_betweenness(_small_net(word_model(spark, sf_dir))), "score")


@query(G.with_(*_SMALL, _PATHS, select="SELECT src, dst, round(score, 6) AS score FROM bet ORDER BY round(score, 9) DESC, src, dst LIMIT 1"))
def ng_first_cut(spark, sf_dir):
    return r6(GN.first_cut(_small_net(word_model(spark, sf_dir))), "score")


def _core_net(w: W.Workload):
    """The whole core network: every core word that has ties, weak ties included."""
    return materialise(w.network.select("src", "dst", "w"), "core-net")


@query()
def edge_betweenness_core(spark, sf_dir):
    return r6(GN.edge_betweenness(_core_net(word_model(spark, sf_dir))), "score")


@query()
def ng_first_cut_core(spark, sf_dir):
    return r6(GN.first_cut(_core_net(word_model(spark, sf_dir))), "score")


@query()
def betweenness_edge_class_core(spark, sf_dir):
    """As ``betweenness_edge_class``, over all core edges; the upper half of the core by score are the classed ends."""
    w = word_model(spark, sf_dir)
    upper = w.core.orderBy(F.desc("score"), "actor").limit(w.core.count() // 2)
    scores = GN.edge_betweenness(_core_net(w)).withColumn("score", F.round("score", 9))
    return r6(GN.betweenness_by_edge_class(scores, upper), "mean_score", "mean_rank")


@query()
def ng_partition(spark, sf_dir):
    return GN.newman_girvan(_core_net(word_model(spark, sf_dir)), T)[0]


@query()
def ng_modularity(spark, sf_dir):
    """The division of best modularity met on the way down, over the whole core network."""
    return GN.newman_girvan(_core_net(word_model(spark, sf_dir)), None, stop="modularity")[0]


def _whole_net(w: W.Workload):
    """The network of all words, ordinary ones included, each tie once."""
    return w.pairs


@query()
def betweenness_edge_class_whole(spark, sf_dir):
    """Edges of the whole network by their core ends: what the edges between core actors carry there, estimated from 64 start words."""
    w = word_model(spark, sf_dir)
    net = _whole_net(w)
    scores = GN.edge_betweenness(net, GN.sampled_sources(net, 64, SEED))
    return r6(GN.betweenness_by_edge_class(scores.withColumn("score", F.round("score", 9)), w.core), "mean_score", "mean_rank")


@query()
def ng_whole_network(spark, sf_dir):
    """The whole network divided, by the paths from all words and with a recount after every cut, then restricted to the core."""
    w = word_model(spark, sf_dir)
    return GN.divide_whole_network(_whole_net(w), w.core, T)


@query(G.with_(*_SMALL, _PATHS, "hi AS (SELECT actor FROM top ORDER BY actor LIMIT 20)",
               "rk AS (SELECT *, percent_rank() OVER (ORDER BY round(score, 9)) AS r, (src IN (SELECT actor FROM hi))::INT + (dst IN (SELECT actor FROM hi))::INT AS core_ends FROM bet)",
               select="SELECT core_ends, count(*) AS edges, round(avg(score), 6) AS mean_score, round(avg(r), 6) AS mean_rank FROM rk GROUP BY core_ends"))
def betweenness_edge_class(spark, sf_dir):
    w = word_model(spark, sf_dir)
    top = w.core.orderBy(F.desc("score"), "actor").limit(TOP).select("actor")
    scores = GN.edge_betweenness(_small_net(w)).withColumn("score", F.round("score", 9))
    return r6(GN.betweenness_by_edge_class(scores, top.orderBy("actor").limit(20)), "mean_score", "mean_rank")


@query("WITH RECURSIVE " + G.with_(*G.W2, "e2 AS (SELECT src AS u, dst AS v FROM net WHERE w = 1 UNION SELECT dst, src FROM net WHERE w = 1)", "r(a, o) AS (SELECT DISTINCT u, u FROM e2 UNION SELECT r.a, e2.v FROM r JOIN e2 ON e2.u = r.o)", select="SELECT a AS actor, min(o) AS component FROM r GROUP BY a").removeprefix("WITH "))
def components_core(spark, sf_dir):
    """Components of the weakest ties of the core network."""
    return GN.components(word_model(spark, sf_dir).network.where("w = 1"))


def _lloyd(feats: str, rounds: int, t: int = T) -> str:
    out = [f"c0 AS MATERIALIZED (SELECT community, dim, v FROM {feats} JOIN (SELECT actor, CAST(row_number() OVER (ORDER BY actor) - 1 AS INT) AS community FROM (SELECT DISTINCT actor FROM {feats}) ORDER BY actor LIMIT {t}) USING (actor))", f"own AS MATERIALIZED (SELECT actor, sum(v * v) AS own FROM {feats} GROUP BY actor)"]
    for r in range(1, rounds + 1):
        out.append(f"""a{r} AS MATERIALIZED (SELECT actor, arg_min(community, (d2, community)) AS community, min(d2) AS d2 FROM (SELECT o.actor, n.community, round(o.own + n.norm - 2 * coalesce(x.dot, 0), 9) AS d2 FROM own o CROSS JOIN (SELECT community, sum(v * v) AS norm FROM c{r - 1} GROUP BY community) n
  LEFT JOIN (SELECT f.actor, c.community, sum(f.v * c.v) AS dot FROM {feats} f JOIN c{r - 1} c ON c.dim = f.dim GROUP BY ALL) x ON x.actor = o.actor AND x.community = n.community) GROUP BY actor)""")
        out.append(f"c{r} AS MATERIALIZED (SELECT a.community, f.dim, sum(f.v) / max(k.k) AS v FROM {feats} f JOIN a{r} a ON a.actor = f.actor JOIN (SELECT community, count(*) AS k FROM a{r} GROUP BY community) k ON k.community = a.community GROUP BY ALL)")
    return ",\n".join(out)


_FEATS = "rw AS (SELECT src AS actor, dst AS dim, w AS v FROM net UNION ALL SELECT dst, src, w FROM net), ft AS MATERIALIZED (SELECT actor, dim, v / sqrt(sum(v * v) OVER (PARTITION BY actor)) AS v FROM rw)"


@query(G.with_(*G.W2, _FEATS, _lloyd("ft", 3), select="SELECT actor, community, round(d2, 6) AS d2 FROM a3"))
def kmeans_words(spark, sf_dir):
    return r6(K.kmeans_actors(K.features(word_model(spark, sf_dir).network, laid=True), T, 3), "d2")


@query(G.with_("ft AS MATERIALIZED (SELECT vec_id AS actor, i AS dim, embedding[i]::DOUBLE AS v FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings))", _lloyd("ft", 3), select="SELECT actor, community, round(d2, 6) AS d2 FROM a3"))
def kmeans_embeddings(spark, sf_dir):
    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    feats = v.select(F.col("vec_id").alias("actor"), F.posexplode("embedding").alias("i", "v")).select("actor", (F.col("i") + 1).cast("bigint").alias("dim"), F.col("v").cast("double").alias("v"))
    return r6(K.kmeans_actors(feats, T, 3), "d2")


@query()
def kmeans_ml_words(spark, sf_dir):
    return K.kmeans_ml(K.features(word_model(spark, sf_dir).network), T, seed=SEED)


@query()
def kmeans_refined(spark, sf_dir):
    feats = materialise(K.features(word_model(spark, sf_dir).network))
    return K.refine(feats, K.kmeans_actors(feats, T, 5), 3)


def _links_sql(rounds: int) -> str:
    out = [f"k0 AS MATERIALIZED (SELECT actor, {', '.join(f'{G.hash_unit('k', 'actor', i)} AS z{i}' for i in range(T))} FROM (SELECT src AS actor FROM net UNION SELECT dst FROM net))", "bw AS MATERIALIZED (SELECT src, dst, w FROM net UNION ALL SELECT dst, src, w FROM net)"]
    mix = G.z("a.z{z} * b.z{z}", sep=" + ")
    for r in range(1, rounds + 1):
        out.append(f"s{r} AS MATERIALIZED (SELECT src AS actor, {G.z('sum(CASE WHEN mix <> 0 THEN w * j{z} / mix ELSE 0 END) AS z{z}')} FROM (SELECT e.src, e.w, {mix} AS mix, {G.z('a.z{z} * b.z{z} AS j{z}')} FROM bw e JOIN k{r - 1} a ON a.actor = e.src JOIN k{r - 1} b ON b.actor = e.dst) GROUP BY src)")
        out.append(f"k{r} AS MATERIALIZED (SELECT actor, {G.z('CASE WHEN t{z} > 0 THEN z{z} / sqrt(t{z}) ELSE 0 END AS z{z}')} FROM s{r}, (SELECT {G.z('sum(z{z}) AS t{z}')} FROM s{r}))")
    return ",\n".join(out)


def _links_of(spark, sf_dir, rounds: int = ROUNDS):
    w = word_model(spark, sf_dir)
    return w, L.fit_link_communities(w.network, T, rounds, seed=SEED)


@query(G.with_(*G.W2, _links_sql(ROUNDS), select=f"SELECT actor, {G.rounded(Z)} FROM k{ROUNDS}"))
def bkn_fit_words(spark, sf_dir):
    return r6(_links_of(spark, sf_dir)[1], *Z)


_MIX = G.z("a.z{z} * b.z{z}", sep=" + ")


@query(G.with_(*G.W2, _links_sql(ROUNDS), select=f"SELECT round((SELECT sum(e.w * ln({_MIX})) FROM net e JOIN k{ROUNDS} a ON a.actor = e.src JOIN k{ROUNDS} b ON b.actor = e.dst) - (SELECT ({G.z('sum(z{z}) ** 2', sep=' + ')}) / 2 FROM k{ROUNDS}), 4) AS loglik"))
def bkn_loglik(spark, sf_dir):
    w, k = _links_of(spark, sf_dir)
    return L.link_loglik(w.network, k, T).withColumn("loglik", F.round("loglik", 4))


@query(G.with_(*G.W2, _links_sql(ROUNDS), f"m AS (SELECT actor, {G.z('z{z} / (' + G.z('z{z}', sep=' + ') + ') AS z{z}')} FROM k{ROUNDS})", select=" UNION ALL ".join(f"SELECT actor, {i}::INT AS z, round(z{i}, 6) AS p FROM m WHERE z{i} >= 0.26" for i in range(T))))
def bkn_memberships(spark, sf_dir):
    return r6(M.memberships(L.link_memberships(_links_of(spark, sf_dir)[1], T), T, 0.26), "p")


METHODS = ("smoothed model", "topic model", "k-means", "link communities")


def divisions(spark, sf_dir, rounds: int = ROUNDS, w: W.Workload | None = None) -> dict:
    """(actor, community) of every method that scales, and the seconds each took."""
    w = w or word_model(spark, sf_dir)
    out = {}
    for name, fit in (
        ("smoothed model", lambda: M.assign(scm_of(w, X, rounds).psi, T)),
        ("topic model", lambda: M.assign(plsa_of(w, rounds).psi, T)),
        ("k-means", lambda: K.kmeans_actors(K.features(w.network, laid=True), T, rounds)),
        ("link communities", lambda: M.assign(L.link_memberships(L.fit_link_communities(w.network, T, rounds, seed=SEED), T), T)),
    ):
        out[name] = E.timed(lambda fit=fit: materialise(fit().select("actor", "community"), "division"))
    return out


def _all_sql() -> str:
    asg = {"smoothed model": G.assignment(f"psi_s_{ROUNDS}"), "topic model": G.assignment(f"psi_p_{ROUNDS}"), "k-means": f"a{ROUNDS}", "link communities": G.assignment("lm")}
    lm = f"lm AS (SELECT actor, {G.z('z{z} / (' + G.z('z{z}', sep=' + ') + ') AS z{z}')} FROM k{ROUNDS})"
    return G.with_(*G.W2, G.TRUTH, G.em("dw", x=X, name="_s_"), G.em("dw", name="_p_"), _FEATS, _lloyd("ft", ROUNDS), _links_sql(ROUNDS), lm, select=" UNION ALL ".join(f"SELECT '{m}' AS method, * FROM ({G.scores(a)})" for m, a in asg.items()))


@query(_all_sql())
def pairwise_scores_all(spark, sf_dir):
    w = word_model(spark, sf_dir)
    truth = materialise(w.truth, "truth")
    made = [E.pairwise_scores(d, truth).select(F.lit(m).alias("method"), "*") for m, (d, _) in divisions(spark, sf_dir, w=w).items()]
    return r6(made[0].unionByName(made[1]).unionByName(made[2]).unionByName(made[3]), "precision", "recall", "f1")


def _balance_sql() -> str:
    asg = {"smoothed model": G.assignment(f"psi_s_{ROUNDS}"), "topic model": G.assignment(f"psi_p_{ROUNDS}"), "k-means": f"a{ROUNDS}", "link communities": G.assignment("lm")}
    lm = f"lm AS (SELECT actor, {G.z('z{z} / (' + G.z('z{z}', sep=' + ') + ') AS z{z}')} FROM k{ROUNDS})"
    one = f"""SELECT '{{m}}' AS method, round(max(size / alls), 6) AS max_share, round(-sum(CASE WHEN size > 0 THEN size / alls * ln(size / alls) ELSE 0 END) / ln({T}), 6) AS entropy, round(sum(size * (2 * r - {T} - 1)) / ({T} * max(alls)), 6) AS gini
  FROM (SELECT size, sum(size) OVER () AS alls, row_number() OVER (ORDER BY size) AS r FROM (SELECT k, count(actor) AS size FROM (SELECT unnest(range({T})) AS k) LEFT JOIN {{a}} ON community = k GROUP BY k))"""
    return G.with_(*G.W2, G.em("dw", x=X, name="_s_"), G.em("dw", name="_p_"), _FEATS, _lloyd("ft", ROUNDS), _links_sql(ROUNDS), lm, select=" UNION ALL ".join(one.format(m=m, a=a) for m, a in asg.items()))


@query(_balance_sql())
def balance_all(spark, sf_dir):
    """How uneven the communities of each method are, after three rounds."""
    out = None
    for m, (d, _) in divisions(spark, sf_dir).items():
        row = E.size_balance(E.community_sizes(d, T)).select(F.lit(m).alias("method"), "*")
        out = row if out is None else out.unionByName(row)
    return r6(out, "max_share", "entropy", "gini")


@query(G.with_(*G.W2, "rw AS (SELECT src AS actor, dst AS dim, w AS v FROM net UNION ALL SELECT dst, src, w FROM net), ft AS MATERIALIZED (SELECT actor, dim, sum(v) AS v FROM rw GROUP BY ALL)", _lloyd("ft", 3), select="SELECT actor, community, round(d2, 6) AS d2 FROM a3"))
def kmeans_raw_words(spark, sf_dir):
    """k-means on raw rows of the weighted adjacency."""
    return r6(K.kmeans_actors(K.features(word_model(spark, sf_dir).network, normalise=False, laid=True), T, 3), "d2")


@query()
def kmeans_starts(spark, sf_dir):
    """The sizes that k-means ends in from each kind of start, on unit and on raw rows."""
    held, out = K.features(word_model(spark, sf_dir).network, laid=True), None
    for rows, feats in (("unit", held), ("raw", held.raw())):
        starts = {"first keys": K.first_centres(feats, T), "by hash": K.hash_centres(feats, T, SEED), "far apart": K.spread_centres(feats, T)}
        for name, made in zip(starts, K.kmeans_actors(feats, T, 10, list(starts.values()))):
            part = E.community_sizes(made, T).select(F.lit(rows).alias("rows"), F.lit(name).alias("start"), "community", "size")
            out = part if out is None else out.unionByName(part)
    return out


@query()
def method_comparison(spark, sf_dir):
    """Precision, recall, F1, seconds and community sizes of each method after 20 rounds at most; all divide the whole core network."""
    w = word_model(spark, sf_dir)
    truth = materialise(w.truth, "truth")
    rows = []
    made = divisions(spark, sf_dir, 20, w)
    cut: list = []

    def divide():
        parts, cuts = GN.newman_girvan(_core_net(w), T)
        cut.extend(cuts)
        return parts

    made["edge betweenness"] = E.timed(divide)
    for name, (d, seconds) in made.items():
        p, r, f = E.pairwise_scores(d, truth).first()
        sizes = E.community_sizes(d, T)
        b = E.size_balance(sizes).first()
        rows.append((name, p, r, f, seconds, [x["size"] for x in sizes.orderBy("community").collect()], b["max_share"], b["gini"], len(cut) if name == "edge betweenness" else 0))
    return spark.createDataFrame(rows, "method string, precision double, recall double, f1 double, seconds double, sizes array<long>, max_share double, gini double, cuts long")


QUERIES, SQL = _MODEL, _SQL
