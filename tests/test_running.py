import duckdb
import numpy as np
import pandas as pd

from __spark_entry__ import oracle_sql, queries
from corecomm.operators.running import running_sum


def _sql(path, sql):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW part AS SELECT * FROM read_parquet('{path}/part.parquet/*.parquet')")
    return con.execute(sql).fetchall()


def _write(spark, rows, path):
    spark.createDataFrame(rows, "p_partkey long, p_retailprice double").repartition(3).write.parquet(f"{path}/part.parquet")
    return str(path)


def test_sums_over_several_blocks_equal_sql_to_the_last_bit(spark, tmp_path):
    cents = np.random.default_rng(5).integers(1, 200_000, 150_000)
    path = _write(spark, pd.DataFrame({"p_partkey": np.random.default_rng(6).permutation(150_000), "p_retailprice": cents / 100}), tmp_path)
    got = dict(map(tuple, running_sum(spark.read.parquet(f"{path}/part.parquet"), "p_partkey", "p_retailprice").select("p_partkey", "hi").collect()))
    want = dict(_sql(path, "SELECT p_partkey, sum(p_retailprice) OVER (ORDER BY p_partkey) FROM part"))
    assert got == want


def test_draws_that_fall_on_limits_equal_sql(spark, tmp_path):
    prices = [(900_00 + 10 * (i % 1000)) / 100 for i in range(20_000)] * 4
    path = _write(spark, [(i, p) for i, p in enumerate(prices)], tmp_path)
    assert sorted(map(tuple, queries()["op_join_range_cdf"](spark, path).collect())) == sorted(_sql(path, oracle_sql()["op_join_range_cdf"]))


def test_equal_keys_nulls_and_an_empty_table_equal_sql(spark, tmp_path):
    odd = [(1, 2.0), (1, 3.0), (2, None), (3, 4.0), (None, 5.0), (None, 1.0)]
    for name, rows in (("odd", odd), ("empty", []), ("zero", [(1, 0.0), (2, 0.0)]), ("null", [(1, None)]), ("minus", [(1, -5.0), (2, 5.25), (3, 0.5)])):
        path = _write(spark, rows, tmp_path / name)
        assert sorted(map(tuple, queries()["op_join_range_cdf"](spark, path).collect())) == sorted(_sql(path, oracle_sql()["op_join_range_cdf"])), name
