"""Queries whose rows come from the given tables: files are read, and the result is SQL's."""

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = ("a08_max_by", "b07b_critical_values", "b10_leaf_cap", "m06_adapt_th", "q02_speed_up", "q03_delta_k", "q06_ranges", "q07_rollup_runs", "q07_table3_summary", "s04_range_source", "s05_mixture_data_source")


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_table_and_equals_sql(spark, sf, name):
    out = entry.queries()[name](spark, sf)
    assert out.inputFiles()
    con = duckdb.connect()
    for t in ("customer", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    key = lambda row: tuple((v is None, "" if v is None else v) for v in row)
    want = sorted(con.execute(entry.oracle_sql()[name]).fetchall(), key=key)
    got = sorted((tuple(x) for x in out.collect()), key=key)
    assert len(got) == len(want) and all(a == pytest.approx(b, abs=1e-9) for a, b in zip(got, want, strict=True))


def test_of_equal_balances_the_smallest_key_counts(spark, tmp_path):
    rows = [(k * 10 + i, "A", b) for k in range(4) for i, b in enumerate((5.0, 1.0, 5.0, None))] + [(None, "A", 9.0), (7, "B", None)]
    spark.createDataFrame(rows, "c_custkey bigint, c_mktsegment string, c_acctbal double").coalesce(1).write.parquet(f"{tmp_path}/customer.parquet")
    got = {r[0]: (r[1], r[2]) for r in entry.queries()["a08_max_by"](spark, str(tmp_path)).collect()}
    assert got == {"A": (0, 1), "B": (None, None)}
