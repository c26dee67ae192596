"""Queries over made rows against DuckDB: those whose given tables hold nothing for the method to act on."""

import glob
import os

import duckdb
import pytest

from corecomm.llm import queries as Q

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", ["op5_revisit_resolution", "op7_chat_snapshots", "url_aliases_made", "op9_url_rules", "op10_line_dedup"])
def test_same_rows_as_sql(spark, con, name):
    df = Q.QUERIES[name](spark, SF)
    got = con.execute(Q.SQL[name])
    cols = [d[0] for d in got.description]
    assert sorted(cols) == sorted(df.columns)
    key = lambda rows: sorted(str([str(x) for x in r]) for r in rows)
    assert key([r[c] for c in cols] for r in df.collect()) == key(got.fetchall())


def test_revisits_choose_among_responses(spark):
    """The made captures reach every state and every kind of response, and some revisits look back over many time buckets."""
    done = Q.op5_revisit_resolution(spark, SF).collect()
    assert {r["state"] for r in done} == {"resolved", "changed", "unchecked", "no_response"}
    assert {r["source_id"] % 8 for r in done if r["state"] == "resolved"} == {0, 1, 2}
    assert any(r["record_id"] % 8 == 5 and r["state"] == "resolved" for r in done)
    by_page = {}
    for r in done:
        by_page.setdefault(r["record_id"] // 8, []).append(r)
    for page, rows in by_page.items():
        if page % 6 == 0:
            assert all(r["source_id"] in (None, page * 8 + 2) for r in rows)
