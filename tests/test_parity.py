"""Each query with an SQL twin gives the rows that DuckDB gives on the same tables."""

import math
import os

import duckdb
import pytest

from corpusloom import registry

SF = "/root/testdata/sf0.001"
SLOW = {"dc_replicated", "dc_sweep"}


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{SF}/{f}'")
    return con


def cells(rows):
    def one(v):
        if v is None or (isinstance(v, float) and math.isnan(v)):
            return "null"
        if isinstance(v, bool):
            return str(int(v))
        try:
            return f"{float(v):.6g}"
        except (TypeError, ValueError):
            return str(v).replace("T", " ")

    return sorted(tuple(one(v) for v in r) for r in rows)


@pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
@pytest.mark.parametrize("name", sorted(set(registry.oracle_sql()) - SLOW))
def test_same_rows(spark, duck, name):
    ours = registry.queries()[name](spark, SF)
    columns = sorted(ours.columns)
    theirs = duck.execute(registry.oracle_sql()[name])
    names = [d[0] for d in theirs.description]
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    assert cells([r[c] for c in columns] for r in ours.collect()) == cells([r[i] for i in at] for r in theirs.fetchall())
