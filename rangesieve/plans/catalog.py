"""All registered queries of the engine, by key."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import core, relational, streams, surface


def queries() -> dict:
    return {**core.QUERIES, **relational.QUERIES, **streams.QUERIES, **surface.QUERIES}


def oracle_sql() -> dict:
    return {**core.SQL, **relational.SQL, **streams.SQL, **surface.SQL}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return core.flagship(spark, sf_dir)
