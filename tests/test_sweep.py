import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from corecomm import workloads as works
from corecomm.plans import scm as S
from corecomm.plans import sweep as W


def test_balances_fitted_together_equal_single_fits(spark, monkeypatch):
    monkeypatch.setattr(W, "STEP", 7)
    monkeypatch.setattr(W, "PIECE", 5)
    rng = random.Random(6)
    cells = [(d, f"a{rng.randrange(9) + 3 * (d % 2)}", float(rng.randrange(1, 4))) for d in range(30) for _ in range(5)]
    ties = sorted({tuple(sorted(rng.sample([f"a{i}" for i in range(13)], 2))) for _ in range(25)})  # a12 is in no document
    assoc = spark.createDataFrame(cells, "doc long, actor string, n double").groupBy("doc", "actor").agg(F.sum("n").alias("n"))
    edges = spark.createDataFrame([(a, b, float(rng.randrange(1, 12))) for a, b in ties], "src string, dst string, w double")
    calls, layout = [], W.materialise_by
    monkeypatch.setattr(W, "materialise_by", lambda *a, **k: calls.append(1) or layout(*a, **k))
    xs = (0.1, 0.9, 1)
    found = W.fit_sweep(assoc, edges, 2, xs, 6, 1e-2, 3)
    assert calls == [1]  # one layout of the cells for all balances
    assert len({len(f.trace) for f in found}) > 1
    for x, got in zip(xs, found):
        want = S.fit_scm(assoc, edges, 2, x, 6, tol=1e-2, seed=3)
        assert [(r["iter"], r["loglik"], r["penalty"], r["objective"]) for r in got.trace] == [(r["iter"], pytest.approx(r["loglik"]), pytest.approx(r["penalty"]), pytest.approx(r["objective"])) for r in want.trace]
        assert {r[0]: r[1:] for r in map(tuple, got.psi.collect())} == {r[0]: pytest.approx(r[1:]) for r in map(tuple, want.psi.collect())}


def test_cells_are_dealt_by_work_and_few_sums_added_at_once(spark, monkeypatch):
    monkeypatch.setattr(W, "PIECE", 5)
    monkeypatch.setattr(W, "BUCKET_ROWS", 40)
    rng = random.Random(7)
    assoc = spark.createDataFrame([(d, f"a{a}", 1.0 + d % 3) for d in range(20) for a in rng.sample(range(12), 4)], "doc long, actor string, n double")
    edges = spark.createDataFrame([(f"a{i}", f"a{i + 1}", 1.0) for i in range(11)], "src string, dst string, w double")
    buckets, layout, grouped, group_by = [], W.materialise_by, [], type(assoc).groupBy
    monkeypatch.setattr(W, "materialise_by", lambda *a, **k: buckets.append(a[3]) or layout(*a, **k))
    monkeypatch.setattr(type(assoc), "groupBy", lambda self, *a: grouped.append(a) or group_by(self, *a))
    found = {}
    for few in (W.FEW_BYTES, 0):
        grouped.clear()
        monkeypatch.setattr(W, "FEW_BYTES", few)
        found[few] = [f.trace for f in W.fit_sweep(assoc, edges, 2, (0.2, 0.6, 1), 3)]
        assert (("piece",) in grouped) == (few == 0)
    assert found[0] == found[max(found)]  # the same order of additions
    most = int(spark.conf.get("spark.sql.shuffle.partitions"))
    assert buckets == [min(most, 80 * 3 // 40)] * 2


def test_sums_by_actor_take_one_number_a_cell():
    at, values = np.array([3, 0, 3, 1, 3]), np.array([1.0, 2.0, 4.0, 8.0, 0.5])
    for size in (4, 40):  # added up, or one by one where there are few
        sums = np.ones(size)
        W._by_actor(at, values, sums)
        assert sums[:4].tolist() == [3.0, 9.0, 1.0, 6.5]


def test_cells_and_truth_wait_until_asked_for(spark, tmp_path):
    docs = [(i // 2, f"hub {chr(97 + i // 26)}{chr(97 + i % 26)}q hub {chr(97 + i % 3)}xx end", ["de", "en", None][i % 3]) for i in range(130)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    made, write = [], works.materialise
    with pytest.MonkeyPatch.context() as m:
        m.setattr(works, "materialise", lambda df, tag="step", **how: made.append(tag) or write(df, tag, **how))
        w = works.words(spark, str(tmp_path), least=50)
        assert "cells" not in made
        cells = {(r["doc"], r["actor"]): r["n"] for r in w.assoc.collect()}
        truth = {r["actor"]: r["grp"] for r in w.truth.collect()}
    assert made.count("cells") == 1
    assert {a for _, a in cells} == {r["actor"] for r in w.core.collect()} >= {"hub"}
    want, langs = Counter(), {}
    for doc, text, lang in docs:
        for word in text.split():
            if word in {a for _, a in cells}:
                want[doc, word] += 1
                langs.setdefault((doc, word), set()).add(lang)
    assert cells == want
    df = {}
    for (_, word), found in langs.items():
        if found - {None}:
            df.setdefault(word, Counter())[min(found - {None})] += 1
    assert truth == {k: v.most_common(1)[0][0] for k, v in df.items() if v.most_common(1)[0][1] >= 0.8 * sum(v.values())}
