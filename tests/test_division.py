import random

import numpy as np
import pytest
from pyspark.sql.classic.dataframe import DataFrame

from corecomm import workloads as W
from corecomm.operators import girvan_newman as GN
from corecomm.queries import baselines as B
from tests.test_model import scores_by_hand


@pytest.mark.parametrize("nodes", [4, 512])
def test_division_holds_no_row_an_edge_on_the_driver(spark, monkeypatch, nodes):
    rng = random.Random(4)
    pairs = [(f"w{a:02d}", f"w{b:02d}") for a in range(14) for b in range(a + 1, 14) if rng.random() < 0.25]
    net = spark.createDataFrame(pairs + pairs[:5], "src string, dst string")
    left, want = set(pairs), []
    for _ in range(3):
        score = scores_by_hand(sorted(left))
        want.append(min(left, key=lambda e: (-round(score[e], 9), e)))
        left.discard(want[-1])
    monkeypatch.setattr(GN, "MATRIX_NODES", nodes)
    monkeypatch.setattr(DataFrame, "collect", lambda self: pytest.fail("rows of edges on the driver"))
    assert GN.newman_girvan(net, 99, 3)[1] == want


def test_labels_are_the_smallest_node_met(monkeypatch):
    monkeypatch.setattr(GN, "STEP_EDGES", 3)
    rng = random.Random(8)
    ends = np.array(sorted({tuple(sorted(rng.sample(range(40), 2))) for _ in range(36)}), np.int32)
    alive = np.array([rng.random() < 0.8 for _ in ends])
    want = list(range(40))
    for _ in range(40):
        for a, b in ends[alive].tolist():
            want[a] = want[b] = min(want[a], want[b])
    assert GN._labels(40, ends[:, 0], ends[:, 1], alive).tolist() == want


def test_the_whole_network_is_divided_by_all_paths_and_cut_by_cut(spark, monkeypatch):
    rng = random.Random(3)
    pairs = sorted({tuple(sorted((min(rng.randrange(66), rng.randrange(66)), a))) for a in range(66) for _ in range(4)} - {(a, a) for a in range(66)})
    net = spark.createDataFrame([(f"w{a:02d}", f"w{b:02d}", 1.0) for a, b in pairs], "src string, dst string, w double")
    core = spark.createDataFrame([(f"w{a:02d}", 9) for a in range(0, 66, 2)], "actor string, score int")
    left = {(f"w{a:02d}", f"w{b:02d}") for a, b in pairs}
    assert len(left) > 200  # the hundredth part is more than one tie

    def parts() -> dict:
        low = {x: x for e in left for x in e} | {f"w{a:02d}": f"w{a:02d}" for a in range(66)}
        for _ in low:
            for a, b in left:
                low[a] = low[b] = min(low[a], low[b])
        return low

    while len(set(parts().values())) < B.T:
        score = scores_by_hand(sorted(left))
        left.discard(min(left, key=lambda e: (-round(score[e], 9), e)))
    low = parts()
    sizes = {x: list(low.values()).count(x) for x in low.values()}
    order = sorted(sizes, key=lambda x: (-sizes[x], x))
    want = sorted((a, order.index(low[a]), sizes[low[a]]) for a in low if int(a[1:]) % 2 == 0)
    monkeypatch.setattr(GN, "MATRIX_NODES", 4)
    monkeypatch.setattr(B, "word_model", lambda *_: W.Workload(None, core, net, net, None, net))
    assert sorted(tuple(r) for r in B.ng_whole_network(spark, "").collect()) == want
