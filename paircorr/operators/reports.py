"""Campaign reports before and after suspects' traffic is discounted, and the queue of cases."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def discount(s: DataFrame, suspects: DataFrame) -> DataFrame:
    """The stream without the traffic of the reported pairs; other traffic of the same publishers stays."""
    return s.join(suspects.select("x", "y"), ["x", "y"], "left_anti")


def campaign(s: DataFrame, suspects: DataFrame) -> DataFrame:
    """``advertiser, hits, sales, charged, sales_kept``: totals before and after the discount."""
    pairs = suspects.select("x", "y").distinct().withColumn("bad", F.lit(1))
    m = s.join(pairs, ["x", "y"], "left")
    keep = F.col("bad").isNull()
    return m.groupBy("advertiser").agg(F.count("*").alias("hits"), F.sum("sale_cents").alias("sales"), F.sum(F.when(keep, 1).otherwise(0)).alias("charged"), F.sum(F.when(keep, F.col("sale_cents")).otherwise(0)).alias("sales_kept"))


def rollup(s: DataFrame, window: str = "month") -> DataFrame:
    """``period, advertiser, hits, sales`` with subtotals per period and a grand total (nulls)."""
    return s.withColumn("period", F.date_format(F.date_trunc(window, "ts"), "yyyy-MM-dd")).rollup("period", "advertiser").agg(F.count("*").alias("hits"), F.sum("sale_cents").alias("sales"))


def by_window(s: DataFrame, suspects: DataFrame, window: str = "1 hour") -> DataFrame:
    """``start, advertiser, hits, sales, charged, sales_kept``: the report of each campaign window before and after its own suspects' traffic is discounted.

    ``suspects`` has ``start, x, y``: pairs are discounted in the window in which they were reported.
    """
    timed = s.withColumn("start", F.window("ts", window)["start"])
    pairs = suspects.select("start", "x", "y").distinct().withColumn("bad", F.lit(1))
    m = timed.join(pairs, ["start", "x", "y"], "left")
    keep = F.col("bad").isNull()
    return m.groupBy("start", "advertiser").agg(F.count("*").alias("hits"), F.sum("sale_cents").alias("sales"), F.sum(F.when(keep, 1).otherwise(0)).alias("charged"), F.sum(F.when(keep, F.col("sale_cents")).otherwise(0)).alias("sales_kept"))


def queue(suspects: DataFrame, k: int) -> DataFrame:
    """The ``k`` strongest pairs by the lesser of both shares."""
    least = F.least(F.col("fxy") / F.col("fx"), F.col("fxy") / F.col("fy"))
    return suspects.withColumn("strength", least).orderBy(F.desc("strength"), F.desc("fxy"), "x", "y").limit(k)


def sessions(s: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Sessions of a y by gaps in its hits: ``(y, sessions, hits)``."""
    w = s.groupBy("y", F.session_window("ts", gap)).agg(F.count("*").alias("n"))
    return w.groupBy("y").agg(F.count("*").alias("sessions"), F.sum("n").alias("hits"))


def top_addresses(s: DataFrame, k: int) -> DataFrame:
    """The ``k`` most frequent y of each x."""
    w = Window.partitionBy("x").orderBy(F.desc("fxy"), "y")
    c = s.groupBy("x", "y").agg(F.count("*").alias("fxy"))
    return c.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
