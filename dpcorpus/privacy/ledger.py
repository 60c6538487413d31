"""Composition ledger: an append-only Parquet table of charges.

Charges in sequence add up. Charges in ``parallel`` under one group stand for
disjoint data and count once, at their maximum; that needs a group key that is a function of
the unit and a list of values fixed in advance.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "entry_id string, stage string, epsilon double, delta double, unit string, parallel_group string"


def entries(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """Rows of (entry_id, stage, epsilon, delta, unit[, parallel_group])."""
    return spark.createDataFrame([(*r, None)[:6] for r in rows], SCHEMA)


def charge(spark: SparkSession, path: str, entry_id: str, stage: str, epsilon: float, delta: float, unit: str = "example", parallel_group: str | None = None) -> None:
    entries(spark, [(entry_id, stage, epsilon, delta, unit, parallel_group)]).coalesce(1).write.mode("append").parquet(path)


def total(ledger: DataFrame) -> DataFrame:
    """One row for each unit: the sums of epsilon and delta, parallel groups at their maximum."""
    group = F.coalesce("parallel_group", "entry_id")
    once = ledger.groupBy("unit", "stage", group.alias("g")).agg(F.max("epsilon").alias("epsilon"), F.max("delta").alias("delta"))
    return once.groupBy("unit").agg(F.sum("epsilon").alias("epsilon"), F.sum("delta").alias("delta"), F.count("*").alias("n_charges"))


def report(ledger: DataFrame) -> DataFrame:
    """Totals by stage and, with a null stage, over all stages."""
    return ledger.rollup("stage").agg(F.sum("epsilon").alias("epsilon"), F.sum("delta").alias("delta"))


def for_group(epsilon: float, delta: float, size: int) -> tuple[float, float]:
    """Guarantee for units that own up to ``size`` examples (basic group privacy)."""
    import math

    return size * epsilon, delta * (math.expm1(size * epsilon) / math.expm1(epsilon) if epsilon else size)
