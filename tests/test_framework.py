"""Scratch tables, acceptance by the objective, restarts, the sampler, recommendation and division, on small tables."""

import itertools
import math
import os
import subprocess
import sys
import time

import pytest
from pyspark.sql import functions as F

from corecomm.operators import girvan_newman as GN
from corecomm.operators import kmeans as K
from corecomm.operators import network as N
from corecomm.operators import recommend as R
from corecomm.plans import plsa as P
from corecomm.plans import scm as S
from corecomm.plans import scratch
from tests.test_model import A, W2, col, planted, two_triangles

NET = [("x0", "y0", 1.0), ("x1", "x2", 3.0), ("y1", "shared", 2.0), ("x3", "x4", 1.0)]


def network(spark):
    return spark.createDataFrame(NET, "src string, dst string, w double")


def local(df):
    return df._scratch_path.removeprefix("file://")


def test_scopes_delete_all_but_what_is_kept(spark):
    with scratch.scope():
        a = scratch.materialise(spark.range(3), "a")
        with scratch.scope():
            b, c = scratch.materialise(spark.range(4), "b"), scratch.kept(scratch.materialise(spark.range(5), "c"))
            gone, still = local(b), local(c)
        assert not os.path.exists(gone) and c.count() == 5
        kept = scratch.kept(a)
        first = local(a)
    assert not os.path.exists(still) and os.path.exists(first) and kept.count() == 3
    scratch.discard(kept)
    assert not os.path.exists(first)


def test_laid_out_tables_join_without_moving(spark):
    left = scratch.materialise_by(spark.range(100).select("id", (F.col("id") % 7).alias("k")), "k")
    plan = left.groupBy("k").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and left.count() == 100
    name = left._scratch_table
    scratch.discard(left)
    assert not spark.catalog.tableExists(name)


def test_a_cluster_needs_a_shared_folder(spark, monkeypatch):
    class Context:
        master = "spark://somewhere:7077"
        getConf = lambda self: {}

    class Session:
        conf, sparkContext = {}, Context()

    with pytest.raises(RuntimeError, match="spark.checkpoint.dir"):
        scratch.shared_folder(Session())


def test_small_is_told_by_rows_and_bytes(spark):
    df = spark.range(100).select("id", F.repeat(F.lit("x"), 1000).alias("t"), F.array(F.lit("ab"), F.lit("c")).alias("a"), F.lit(None).cast("string").alias("n"))
    assert scratch.is_small(df, 100) and not scratch.is_small(df, 99) and not scratch.is_small(df, 100, 50_000)


def test_entry_stands_without_a_package_of_the_text_operators():
    code = "import sys; sys.modules['xxhash'] = None\nimport __spark_entry__ as e\nq = e.queries()\nassert 'scm_communities' in q and 'op1_minmax_dedup' not in q and 'pipeline' not in q and set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=os.path.dirname(os.path.dirname(__file__)))


def test_walks_are_accepted_by_the_objective(spark):
    assoc, net = planted(spark), network(spark)
    m = P.fit_plsa(assoc, 2, 3, tol=0.0)
    counts = P.expected_counts(P.e_step(assoc, m.theta, m.phi, 2), "actor", 2)
    psi = P.normalise_rows(counts, "actor", 2)
    for x in (0.001, 0.05, 0.9):
        goal = S.plsa_objective(net, x, 2)
        value = lambda p, goal=goal: goal(p, counts)
        out, made = S.smooth(psi, net, x, 2, 6, value=value)
        walked, values = psi, [value(psi)]
        for _ in range(6):
            walked = scratch.materialise(S.walk_step(walked, net, x, 2))
            values.append(value(walked))
        want = next((i for i, (a, b) in enumerate(itertools.pairwise(values)) if b >= a), 6)
        assert made == want and value(out) == pytest.approx(values[want])


def test_objective_counts_impossible_actors_as_worst(spark):
    counts = spark.createDataFrame([("a", 1.0, 0.0), ("b", 0.0, 2.0)], W2)
    assert S.actor_likelihood(spark.createDataFrame([("a", 0.0, 1.0), ("b", 1.0, 0.0)], W2), counts, 2) == -math.inf
    assert S.actor_likelihood(spark.createDataFrame([("a", 0.5, 0.0), ("b", 0.5, 1.0)], W2), counts, 2) == pytest.approx(math.log(0.5))


def test_trace_is_that_of_the_parameters(spark):
    assoc = planted(spark)
    m = P.em(assoc, 2, 4, seed=3, observe=lambda *a: {})
    assert [r["iter"] for r in m.trace] == [1, 2, 3, 4]
    for r in (1, 4):
        one = P.em(assoc, 2, r, seed=3)
        assert m.trace[r - 1]["loglik"] == pytest.approx(P.loglik(assoc, one.theta, one.phi, 2).first()[0])
    assert len(P.fit_plsa(assoc, 2, 200, tol=1e-4, seed=3).trace) < 200


def test_restarts_in_one_job_are_the_restarts(spark):
    assoc = planted(spark)
    fits = {s: P.em(assoc, 2, 3, seed=s) for s in (1, 2, 3)}
    ll = {s: P.loglik(assoc, m.theta, m.phi, 2).first()[0] for s, m in fits.items()}
    best = P.fit_best(assoc, 2, (1, 2, 3), 3)
    top = max(ll, key=ll.get)
    assert best.trace[0]["seed"] == top and best.trace[0]["loglik"] == pytest.approx(ll[top])
    for part in ("psi", "phi", "pa"):
        key = "pa" if part == "pa" else "z0"
        assert col(getattr(best, part), "actor", key) == pytest.approx(col(getattr(fits[top], part), "actor", key))


def test_priors_add_to_the_counts(spark):
    assoc = spark.createDataFrame([(1, "a", 2.0), (1, "b", 1.0)], A)
    m = P.fit_map_lda(assoc, 1, 0.5, 0.25, 1, 0.0)
    assert col(m.phi, "actor") == pytest.approx({"a": 2.25 / 3.5, "b": 1.25 / 3.5})


def test_sampler_draws_the_same_again(spark):
    theta = spark.createDataFrame([(d, 0.5, 0.5) for d in range(5)], "doc long, z0 double, z1 double")
    phi = spark.createDataFrame([("a", 0.7, 0.0), ("b", 0.3, 1.0)], W2)
    m, lengths = P.Model(2, theta, phi, None, None), spark.range(5).select(F.col("id").alias("doc"), F.lit(40).alias("len"))
    draw = lambda parts: sorted(tuple(r) for r in P.sample_documents(m, lengths.repartition(parts), seed=2).collect())
    assert draw(1) == draw(4)


def test_recommendation_against_all_pairs(spark):
    assoc = planted(spark)
    m = P.fit_plsa(assoc, 2, 3, tol=0.0, seed=1)
    theta = {r["doc"]: (r["z0"], r["z1"]) for r in m.theta.collect()}
    phi = {r["actor"]: (r["z0"], r["z1"]) for r in m.phi.collect()}
    seen = {(r["doc"], r["actor"]) for r in assoc.collect()}
    want = []
    for d, t in theta.items():
        scored = sorted((-round(t[0] * p[0] + t[1] * p[1], 12), a) for a, p in phi.items() if (d, a) not in seen)
        want += [(d, i, a) for i, (_, a) in enumerate(scored[:3], 1)]
    assert sorted(tuple(r)[:3] for r in R.recommend(m.theta, m.phi, assoc, 2, 3).collect()) == sorted(want)
    assert R.recommend(m.theta, m.phi, assoc.limit(0), 2, 100).count() == len(theta) * len(phi)


def test_division_by_modularity(spark):
    cliques = [(10 * g + a, 10 * g + b) for g in range(3) for a in range(5) for b in range(a + 1, 5)] + [(0, 10), (11, 20), (1, 21)]
    parts, _ = GN.newman_girvan(spark.createDataFrame(cliques, "src long, dst long"), None, stop="modularity")
    groups = {}
    for r in parts.collect():
        groups.setdefault(r["community"], set()).add(r["actor"] // 10)
    assert sorted(map(sorted, groups.values())) == [[0], [1], [2]]


def test_all_sampled_sources_are_all_sources(spark):
    net = two_triangles(spark)
    every = {(r[0], r[1]): r[2] for r in GN.edge_betweenness(net, GN.sampled_sources(net, 6)).collect()}
    assert every == {(r[0], r[1]): r[2] for r in GN.edge_betweenness(net).collect()}
    assert GN.sampled_sources(net, 2).count() == 2
    parts, cuts = GN.newman_girvan(net, 6, batch=3)
    assert parts.select("community").distinct().count() == 6 and len(cuts) <= 7


def test_starts_of_kmeans(spark):
    feats = K.features(two_triangles(spark))
    for start in (K.hash_centres(feats, 2, 1), K.spread_centres(feats, 2)):
        assert start.select("community").distinct().count() == 2
    label = {r["actor"]: r["community"] for r in K.kmeans_actors(feats, 2, 10, K.spread_centres(feats, 2)).collect()}
    assert label["a"] == label["b"] != label["e"] == label["f"]


def test_pairs_hold_both_directions(spark):
    raw = spark.createDataFrame([("u", "v"), ("v", "u"), ("u", "v"), ("w", "u"), ("u", "u"), (None, "u")], "src string, dst string")
    assert sorted(tuple(r) for r in N.reciprocal_pairs(raw).collect()) == [("u", "v", 2, 1), ("u", "w", 0, 1)]


def test_pairs_travel_as_one_text_and_leave_no_shuffle_files(spark):
    pairs = spark.createDataFrame([("u", "v"), ("v", "u"), ("u", "v"), ("w", "u"), ("u", "u"), (None, "u"), ("u", "Ä")], "src string, dst string")
    was, want = spark.conf.get(scratch.SHUFFLE_CLEANUP), sorted(map(tuple, N.reciprocal_pairs(pairs).collect()))
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def files() -> set:
        every = disk.getAllFiles()
        return {n for n in (every.apply(i).getName() for i in range(every.size())) if n.startswith("shuffle_") and n.endswith(".data")}

    for sweep in (False, True):
        before = files()
        made = scratch.materialise(N.reciprocal_pairs(pairs.repartition(3), " "), "pairs", sweep=sweep)
        for _ in range(50):
            if sweep and files() <= before:
                break
            time.sleep(0.1)
        assert bool(files() - before) != sweep
        assert sorted(map(tuple, made.collect())) == want
    assert spark.conf.get(scratch.SHUFFLE_CLEANUP) == was
