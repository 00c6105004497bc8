"""All queries of the anonymisation methods by name, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from spatial_anon.operators import bichrom
from spatial_anon.plans import methods, surface
from spatial_anon.sources import locations


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    assert surface  # registers its queries beside those of methods
    return dict(methods.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(methods.SQL)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ordered clustering of the smoke workload: a mapping with a region for each site."""
    s = locations.sample_sets(locations.view(spark, sf_dir, "geo_orders"), 1000, 20)
    return bichrom.map_sites(s.users, s.sites, 5)
