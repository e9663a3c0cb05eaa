"""All queries of the engine, each with its SQL twin where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from repsample import catalog_methods, catalog_surface

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    return catalog_methods.REGISTRY.queries | catalog_surface.REGISTRY.queries


def oracle_sql() -> dict[str, str]:
    return catalog_methods.REGISTRY.sql | catalog_surface.REGISTRY.sql

