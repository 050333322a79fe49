"""Queries on the given tables, each with the SQL that recomputes it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tokenmesh import experiments  # noqa: E402
from tokenmesh.catalog import analysis, measures, relational, surroundings, training  # noqa: E402

_groups = (training, measures, analysis, relational, surroundings, experiments)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: run for group in _groups for name, run in group.QUERIES.items()}


def oracles() -> dict[str, str]:
    return {name: sql for group in _groups for name, sql in group.ORACLES.items()}
