"""The driver's contract, and value parity with DuckDB where SQL exists, on the smallest tables."""

import glob
import math
import os

import duckdb
import pytest

import __spark_entry__ as E

SF = "/root/testdata/sf0.001"
#: One query of each kind; the driver compares all of them.
NAMES = [
    "scm_communities", "pareto_words", "lorenz_words", "core_top_fraction", "edge_kinds_reciprocal", "assoc_supplier_coorder", "core_network_words", "plsa_loglik_trace", "plsa_fold_in", "smoothness_before_after",
    "scm_objective_trace", "pairwise_bruteforce", "size_balance", "recommend_map", "scm_descent", "newton_sweep", "scm_lda", "plsa_best_of_restarts", "plsa_sampled_documents", "balance_all", "edge_betweenness_small", "kmeans_embeddings", "bkn_loglik", "op_join_asof_events", "op_join_interval_events", "op_agg_approx_distinct", "op_json_props", "op_stream_late", "op_stream_fold_in", "op_agg_pivot_contingency", "op_stream_session", "op_udtf_pairs", "op_udf_scalar", "op_edge_list_text",
]


def norm(v):
    if isinstance(v, bool) or v is None:
        return v
    if isinstance(v, float) or type(v).__name__ == "Decimal":
        return "nan" if math.isnan(v) else float(f"{float(v):.6g}")
    return str(v) if hasattr(v, "isoformat") or isinstance(v, (list, dict)) else v


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_same_rows_as_sql(spark, con, name):
    df = E.queries()[name](spark, SF)
    got = con.execute(E.oracle_sql()[name])
    cols = [d[0] for d in got.description]
    assert sorted(cols) == sorted(df.columns)
    want = sorted(str([norm(r[cols.index(c)]) for c in sorted(cols)]) for r in got.fetchall())
    assert sorted(str([norm(r[c]) for c in sorted(cols)]) for r in df.collect()) == want


def test_entry(spark):
    assert E.entry(spark).columns == ["actor", "community", "confidence"]


def test_every_sql_has_a_query():
    assert set(E.oracle_sql()) <= set(E.queries())


def test_sql_views(spark):
    from corecomm import sql, workloads

    made = sql.register(spark, workloads.words(spark, SF, 50), prefix="t_")
    assert made == ["t_edges", "t_core", "t_assoc", "t_network", "t_truth"]
    assert spark.sql("SELECT count(*) AS n FROM t_core WHERE score > 50").first()["n"] == 96
