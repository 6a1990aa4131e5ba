"""Registered queries of the factorization engine and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from coupled_spark.queries import relational, surface, tensor

QUERIES = {**tensor.QUERIES, **relational.QUERIES, **surface.QUERIES}
ORACLES = {**tensor.ORACLES, **relational.ORACLES, **surface.ORACLES}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One coupled update of the customer factor by sparse-first order and reuse."""
    return tensor.q31(spark, sf_dir)
