"""Results that differed from their SQL on larger tables, on small ones that show why."""

import duckdb
import pytest

from modelsweep import registry


def both(spark, folder, name, **tables):
    """A query's rows and its SQL's on small tables (name -> SELECT), as strings, so that -0.0 and 0.0 differ."""
    con = duckdb.connect()
    for t, select in tables.items():
        con.sql(f"COPY ({select}) TO '{folder}/{t}.parquet'")
        con.sql(f"CREATE VIEW {t} AS FROM '{folder}/{t}.parquet'")
    got = registry.QUERIES[name](spark, str(folder))
    pick = ", ".join(f'"{c}"' for c in got.columns)
    want = con.sql(f"SELECT {pick} FROM ({registry.ORACLES[name]})").fetchall()
    return got, sorted(map(str, map(tuple, got.collect()))), sorted(map(str, want))


def test_pooled_means_keep_the_sign_of_zero(spark, tmp_path):
    value = "CASE i // 8 WHEN 0 THEN -0.000001 WHEN 1 THEN 0.000001 WHEN 2 THEN 0 WHEN 3 THEN -0.000006 ELSE i - 40 END"
    rows = f"SELECT v AS vec_id, [({value})::float FOR i IN range(64)] AS embedding, 0 AS label FROM range(3) t(v)"
    _, got, want = both(spark, tmp_path, "d06_pool", embeddings=rows)
    assert got == want and "-0.0," in got[0]


def test_dearest_orders_are_ranked_in_a_window(spark, tmp_path):
    price = "CASE WHEN o % 7 = 0 THEN NULL ELSE (o % 5)::double END"
    got, rows, want = both(
        spark, tmp_path, "j6_lateral_join",
        customer="SELECT c AS c_custkey FROM range(40) t(c)",
        orders=f"SELECT CASE WHEN o % 11 = 0 THEN NULL ELSE o END AS o_orderkey, o % 31 AS o_custkey, {price} AS o_totalprice FROM range(200) t(o)",
    )
    assert rows == want
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    window = next(line for line in plan.splitlines() if "row_number()" in line)
    assert "o_totalprice" in window and "DESC NULLS LAST" in window  # no order is left to what an exchange keeps
    assert "Sort [" not in plan
