import random

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from corecomm import workloads as W
from corecomm.operators import girvan_newman as GN
from corecomm.operators import metrics as E
from corecomm.operators import recommend as R
from tests.test_model import scores_by_hand


def as_lists(pairs, n):
    near = [sorted({b for a, b in pairs if a == i} | {a for a, b in pairs if b == i}) for i in range(n)]
    return np.concatenate([[0], np.cumsum([len(x) for x in near])]), np.array([v for x in near for v in x], np.int32)


@pytest.mark.parametrize("share", [0.08, 0.3])
def test_blocks_and_single_sources_count_all_paths(spark, monkeypatch, share):
    monkeypatch.setattr(GN, "TILE", 7)
    monkeypatch.setattr(GN, "STEP_EDGES", 5)
    rng = random.Random(9)
    pairs = [(a, b) for a in range(24) for b in range(a + 1, 24) if rng.random() < share]
    want = {e: pytest.approx(v) for e, v in scores_by_hand(pairs).items()}
    starts, near = as_lists(pairs, 24)
    blocks, single = np.zeros(len(near)), np.zeros(len(near))
    for at in range(0, 24, 10):
        GN._block_paths(starts, near, np.arange(at, min(at + 10, 24)), blocks)
    for s in range(24):
        GN._source_paths(starts, near, s, single)
    for score in (blocks, single):
        got = {}
        for u in range(24):
            for v, x in zip(near[starts[u] : starts[u + 1]], score[starts[u] : starts[u + 1]]):
                got[min(u, v), max(u, v)] = got.get((min(u, v), max(u, v)), 0.0) + x / 2
        assert got == want
    for dense in (0, 10**9):
        monkeypatch.setattr(GN, "DENSE_SHARE", dense)
        assert {(r[0], r[1]): r[2] for r in GN.edge_betweenness(spark.createDataFrame(pairs, "src long, dst long")).collect()} == want


def test_ranks_by_edge_class_without_one_task_for_all_edges(spark):
    rng = random.Random(2)
    rows = [(a, b, float(rng.randrange(6))) for a in range(20) for b in range(a + 1, 20)]
    core = set(range(8))
    found = GN.betweenness_by_edge_class(spark.createDataFrame(rows, "src long, dst long, score double").repartition(5), spark.createDataFrame([(a, 1) for a in core], "actor long, score long"))
    want = {}
    for a, b, s in rows:
        rank = sum(x[2] < s for x in rows) / (len(rows) - 1)
        want.setdefault((a in core) + (b in core), []).append((s, rank))
    assert {r[0]: tuple(r)[1:] for r in found.collect()} == {k: (len(v), pytest.approx(sum(s for s, _ in v) / len(v)), pytest.approx(sum(x for _, x in v) / len(v))) for k, v in want.items()}
    assert "percent_rank" not in found._jdf.queryExecution().toString()


def test_more_than_two_million_edges(spark):
    star = spark.range(1, 2_000_002).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"))
    middle = spark.createDataFrame([(0,)], "actor long")
    assert tuple(GN.edge_betweenness(star, middle).agg(F.count("*"), F.min("score"), F.max("score")).first()) == (2_000_001, 0.5, 0.5)


def test_bruteforce_scores_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(E, "PAIR_BLOCK", 7)
    rng = random.Random(5)
    pred = [(a, rng.choice([0, 1, 2, None])) for a in range(60)]
    truth = [(a, rng.choice("xyz")) for a in range(5, 70)]
    made = spark.createDataFrame(pred, "actor long, community int"), spark.createDataFrame(truth, "actor long, grp string")
    assert tuple(E.pairwise_scores_bruteforce(*made).first()) == pytest.approx(tuple(E.pairwise_scores(*made).first()))
    more = truth + [(a, rng.choice("uvw")) for a in range(5, 70, 3)]  # groups that overlap
    group, label = {}, dict(pred)
    for a, g in more:
        group.setdefault(a, set()).add(g)
    pairs = [(a, b) for a in group for b in group if a < b]
    found = {p for p in pairs if label.get(p[0]) is not None and label.get(p[0]) == label.get(p[1])}
    true = {p for p in pairs if group[p[0]] & group[p[1]]}
    got = E.pairwise_scores_bruteforce(made[0], spark.createDataFrame(more, "actor long, grp string")).first()
    assert tuple(got)[:2] == pytest.approx((len(found & true) / len(found), len(found & true) / len(true)))


def test_bruteforce_scores_of_more_than_five_thousand_actors(spark):
    made = spark.range(5200).select(F.col("id").alias("actor"), (F.col("id") % 4).cast("int").alias("community"), (F.col("id") % 6).cast("string").alias("grp"))
    assert tuple(E.pairwise_scores_bruteforce(made, made).first()) == pytest.approx(tuple(E.pairwise_scores(made, made).first()))


def test_nearest_vectors_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(W, "VECTOR_BLOCK", 9)
    rng = random.Random(1)
    rows = [(i, [float(rng.randrange(-2, 3)) for _ in range(3)]) for i in range(40)] + [(40, None), (41, [1.0, None, 0.0]), (42, [float("nan"), 0.0, 0.0])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    dot = F.aggregate(F.zip_with("x", "y", lambda p, q: p * q), F.lit(0.0), lambda s, p: s + p)
    pairs = v.select(F.col("vec_id").alias("src"), F.col("embedding").cast("array<double>").alias("x")).crossJoin(v.select(F.col("vec_id").alias("dst"), F.col("embedding").cast("array<double>").alias("y"))).where("src <> dst")
    want = pairs.select("src", "dst", F.round(dot, 9).alias("sim")).withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))).where("r <= 5")
    assert sorted(tuple(r) for r in W.nearest_vectors(v, 5).collect()) == sorted((r["src"], r["dst"]) for r in want.collect())


def test_vectors_beyond_twenty_thousand(spark, tmp_path):
    v = spark.range(20_100).select(F.col("id").alias("vec_id"), F.array(F.cos(F.col("id") / 7).cast("float"), F.sin(F.col("id") / 7).cast("float")).alias("embedding"), F.lit(0).alias("label"))
    v.write.parquet(f"{tmp_path}/embeddings.parquet")
    assert W.vectors(spark, str(tmp_path)).edges.groupBy("src").count().where("count = 10").count() == 20_100


def test_similar_documents_hand_on_no_row_a_pair(spark):
    rng = random.Random(3)
    rows = [(d, *[rng.randrange(1, 4) / 8 for _ in range(2)]) for d in range(300)]
    theta = spark.createDataFrame(rows, "doc long, z0 double, z1 double").repartition(3)
    unit = {d: (a / (a * a + b * b) ** 0.5, b / (a * a + b * b) ** 0.5) for d, a, b in rows}
    want = []
    for d in range(0, 300, 100):
        near = sorted((-round(sum(x * y for x, y in zip(unit[d], u)), 9), o) for o, u in unit.items() if o != d)
        want += [(d, i, o) for i, (_, o) in enumerate(near[:4], 1)]
    found = R.similar_documents(theta, theta.where("doc % 100 = 0"), 2, 4)
    assert sorted(tuple(r)[:3] for r in found.collect()) == want
    assert "CartesianProduct" not in (plan := found._jdf.queryExecution().toString()) and "NestedLoopJoin" not in plan
