"""Every registered query of the engine and its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import relational
from .plans import method_queries, workloads
from .plans.graph import graph
from .plans.iterate import Halt
from .plans.methods import rank
from .streaming import streams


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice", "range", 3)
    ranks = rank(g, "seed_sized", Halt.fixed(12)).ranks
    return ranks.orderBy(F.col("pr").desc(), "id").limit(20)


def _meta_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.meta_report(graph(spark, sf_dir, "lattice", "range", 6), iters=40)


#: Workloads without SQL of their own that take seconds; experiments.py runs all of them.
_WORKLOADS = {"workload_phases": workloads.w9_phases, "meta_report_lattice": _meta_report}


def _all() -> dict:
    return {**method_queries.registry(), **relational.REGISTRY, **streams.REGISTRY, **{k: (q, None) for k, q in _WORKLOADS.items()}}


def queries() -> dict:
    return {k: q for k, (q, _) in _all().items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for k, (_, s) in _all().items() if s is not None}
