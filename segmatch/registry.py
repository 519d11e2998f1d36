"""Registered queries of the library and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles, workloads
from .api import find
from .runtime import stage
from .sources.series import SERIES, walk_supp

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def add(name: str, f: Query, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql is not None:
        ORACLE_SQL[name] = sql


def series(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name == "walk_supp_ref":
        w = stage(walk_supp(spark, sf_dir), "walk")  # read for the average and for the walk itself
        return w.join(w.groupBy("i").agg(F.round(F.avg("v")).cast("long").alias("ref")), "i")
    return SERIES[name](spark, sf_dir)


def _workload(name: str, base: str, **params) -> None:
    make, source, _ = workloads.WORKLOADS[base]
    add(name, lambda s, d: find(series(s, d, source), make(**params)), oracles.WORKLOADS[name])


for _name in workloads.WORKLOADS:
    _workload(_name, _name)
for _k in (2, 3):
    _workload(f"w_repeat_cycle_{_k}", "w_repeat_cycle", k=_k)
for _k in (1, 3):
    _workload(f"w_zigzag_equal_{_k}", "w_zigzag_equal", k=_k)
_workload("w_cold_snap_fused", "w_cold_snap", fused=True)


from . import model_queries, operator_queries, support_queries  # noqa: E402, F401  they register their own
