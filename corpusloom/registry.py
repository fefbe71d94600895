"""Collects the queries of the engine and their SQL twins."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
#: Modules of corpusloom.plans, each with QUERIES and ORACLES.
MODULES: tuple[str, ...] = ("contamination", "dedup", "functions", "measures", "mixture", "overlap", "quality", "relational", "suite")


def _plans() -> list:
    return [importlib.import_module(f"corpusloom.plans.{name}") for name in MODULES]


def queries() -> dict[str, Query]:
    return {k: v for m in _plans() for k, v in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for m in _plans() for k, v in m.ORACLES.items()}
