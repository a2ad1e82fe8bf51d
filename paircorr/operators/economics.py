"""What fraud and its detection cost over a grid of thresholds, and where the sum is least."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sweep(grid: DataFrame, publishers: DataFrame, fraud_cents: int, case_cents: int, honest_cents: int) -> DataFrame:
    """``k, missed, suspects, honest, fraud_cost, detection_cost, total_cost, trough``.

    ``grid`` lists reported publishers ``(k, x)`` per setting; ``publishers`` has ``(x, planted)``. A missed fraud costs
    ``fraud_cents``, a suspect costs ``case_cents`` to look into, an honest one ``honest_cents`` of revenue forgone.
    """
    per = grid.join(publishers, "x").groupBy("k").agg(F.count("*").alias("suspects"), F.sum(F.when(F.col("planted"), 1).otherwise(0)).alias("caught"))
    frauds = publishers.agg(F.sum(F.when(F.col("planted"), 1).otherwise(0)).alias("frauds"))
    c = per.join(F.broadcast(frauds)).select("k", (F.col("frauds") - F.col("caught")).alias("missed"), "suspects", (F.col("suspects") - F.col("caught")).alias("honest"))
    c = c.withColumn("fraud_cost", F.col("missed") * fraud_cents).withColumn("detection_cost", F.col("suspects") * case_cents + F.col("honest") * honest_cents)
    c = c.withColumn("total_cost", F.col("fraud_cost") + F.col("detection_cost"))
    best = c.agg(F.min(F.struct("total_cost", "k")).alias("b")).select(F.col("b.k").alias("best"))
    return c.join(F.broadcast(best)).withColumn("trough", F.col("k") == F.col("best")).drop("best")
