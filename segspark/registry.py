"""All queries of the segmentation engine by name, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .plans import experiments, relational, workloads


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.QUERIES["prf_overall"](spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return workloads.QUERIES | experiments.QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return workloads.ORACLES | experiments.ORACLES | relational.ORACLES
