"""Collects the query functions and oracle texts of the query modules."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankmesh.queries import graphs, ranks, searches, streams  # noqa: F401  (they register their queries)
from rankmesh.queries.common import ORACLES, QUERIES, event_edges, event_nodes, q


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Threshold-driven ranks of the event graph at the recommended threshold, best documents first."""
    from rankmesh.operators.chaotic import chaotic_rank

    got = chaotic_rank(event_edges(spark, sf_dir), event_nodes(spark, sf_dir), 1e-3)
    return got.ranks.select("doc", q("rank")).orderBy(F.desc("rank_q"), "doc")
