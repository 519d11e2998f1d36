"""Queries of the model work on the series of a table, which Spark reads, and give what SQL does."""

import duckdb
import pytest

from segmatch import registry
from segmatch.measures import count_candidates
from segmatch.sources.series import TABLES


@pytest.fixture(scope="module")
def duck(sf01):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf01}/{t}.parquet'")
    return c


def against_sql(spark, duck, sf_dir, name, table):
    got = registry.QUERIES[name](spark, sf_dir)
    assert any(f.endswith(f"/{table}.parquet") for f in got.inputFiles())
    cur = duck.execute(registry.ORACLE_SQL[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(got.columns)
    rows = sorted(tuple(r) for r in got.select(*names).collect())
    assert rows == sorted(cur.fetchall()) and len(rows) > 50
    return [dict(zip(names, r, strict=True)) for r in rows]


def test_candidates_of_every_series(spark, duck, sf01):
    assert all(r["value"] > 0 for r in against_sql(spark, duck, sf01, "m_space_count", "lineitem"))
    assert count_candidates((25, 30), (1, 5), 20) == 0  # no room, not less than none


def test_cardinalities_of_every_series(spark, duck, sf01):
    found = against_sql(spark, duck, sf01, "opt_card", "events")
    assert {r["kind"] for r in found} == {"leaf", "both", "either", "neg", "chain", "rep"} and len({r["n"] for r in found}) > 5


def test_unsatisfiable_windows_of_every_series(spark, duck, sf01):
    found = against_sql(spark, duck, sf01, "rw_unsatisfiable", "events")
    assert all(r["together"] == 0 for r in found) and any(r["near"] and r["far"] for r in found)
