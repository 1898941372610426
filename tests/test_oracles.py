"""Registered queries against their SQL on the smallest tables."""

import duckdb
import pytest

from modelsweep import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A cross-section; the driver compares all.
NAMES = ["a01_expand_passes", "a05_shard_assign_exact", "a08_rotation_waves", "bl4_epoch_average", "b04_cyclic_waves", "c03_successive_halving", "c04_hyperband_brackets", "m03_network_bytes", "d04_staged", "g03_hierarchical_fit", "w02_many_lengths_one_scan", "x02_occlusion_incremental", "j5_as_of_join", "m13_auc", "str1_ingest_shards", "h6_shared_batch_statistics", "c03_halving_trains", "c09_row_filters_train", "bl6_step_sync_ring", "h1_team_rotation", "x05_coarse_to_fine", "d01_conv_layer", "s04_bucketed_join", "sql_functions", "str7_sgd_by_key"]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


def canonical(rows):
    def one(v):
        if isinstance(v, (list, tuple)) or hasattr(v, "__len__") and not isinstance(v, str):
            return tuple(map(one, v))
        return round(float(v), 6) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v)

    return sorted((tuple(map(one, r)) for r in rows), key=str)


@pytest.mark.parametrize("name", NAMES)
def test_equal(spark, con, name):
    got = registry.QUERIES[name](spark, SF)
    want = con.sql(registry.ORACLES[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    pick = ", ".join(f'"{c}"' for c in columns)
    assert canonical(got.select(*[f"`{c}`" for c in columns]).collect()) == canonical(con.sql(f"select {pick} from ({registry.ORACLES[name]})").fetchall())


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES)


def test_bucketed_tables_join_without_an_exchange(spark):
    plan = registry.QUERIES["s04_bucketed_join"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    below = plan[plan.index("SortMergeJoin") :]
    assert "Exchange" not in below


def test_a_scan_of_one_shard_is_pruned(spark):
    plan = registry.QUERIES["s01_pruned_scan"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<label:double>" in plan and "PartitionFilters: [isnotnull(shard" in plan
