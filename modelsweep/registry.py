"""Every query of the package by its inventory id, and the SQL that must give the same rows."""

from __future__ import annotations

import importlib

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register f(spark, sf_dir) under a name, with its SQL if it has one."""

    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


for _module in ("training", "scheduling", "searching", "costing", "transferring", "analysing", "relational", "streams", "more", "experiments", "grid", "surface"):
    importlib.import_module(f"modelsweep.workloads.{_module}")
