"""Queries that once made their data up: each reads a given table and equals its SQL."""

import duckdb
import pytest

from modelsweep import registry
from modelsweep.sources import catalog
from tests.test_oracles import SF, canonical

READS = {
    "a01_expand_passes": "events",
    "ab1_feature_configs": "embeddings",
    "ab2_architecture_ablation": "embeddings",
    "ab3_ablation_report": "events",
    "b01_violations": "events",
    "b02_random_dense": "events",
    "b03_exact_optimum": "events",
    "b04_cyclic_waves": "events",
    "b05_lower_bound": "events",
    "b06_longest_first": "events",
    "b07_random_waves": "events",
}


@pytest.mark.parametrize("name", READS)
def test_reads_its_table(spark, monkeypatch, name):
    asked, table = [], catalog.table
    monkeypatch.setattr(catalog, "table", lambda spark, sf_dir, t: asked.append(t) or table(spark, sf_dir, t))
    got = registry.QUERIES[name](spark, SF)
    assert READS[name] in asked
    con = duckdb.connect()
    for t in ("events", "embeddings"):
        con.sql(f"CREATE VIEW {t} AS FROM '{SF}/{t}.parquet'")
    pick = ", ".join(f'"{c}"' for c in got.columns)
    assert canonical(got.collect()) == canonical(con.sql(f"SELECT {pick} FROM ({registry.ORACLES[name]})").fetchall())
