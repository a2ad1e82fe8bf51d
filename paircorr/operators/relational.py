"""Joins and shapes that users of the methods need and Spark's API lacks by name."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """Each row of ``left(by, at)`` with the ``value`` of the latest row of ``right(by, at, value)`` at or before it; null if there is none.

    One window over the union of both sides, so each key is sorted once and nothing is multiplied. ``at`` must be
    unique per key on the right; a tie between the sides counts as before.
    """
    a = left.select(by, at, F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias(value))
    b = right.select(by, at, F.lit(0).alias("_side"), value)
    w = Window.partitionBy(by).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side")


def follows(first: DataFrame, second: DataFrame, keys: list[str], seconds: int) -> DataFrame:
    """Pairs of a row of ``first`` and one of ``second`` with equal keys, the second within ``seconds`` after the first.

    Rows are matched by time bucket as well as by key, so a key with very many rows meets only its neighbours in
    time. Both sides have ``ts`` and ``seq``; the result has ``keys, first_seq, second_seq``. On streams, give both sides a watermark.
    """
    bucket = F.floor(F.unix_micros("ts") / F.lit(seconds * 1_000_000)).cast("long")
    a = first.select(*keys, F.col("ts").alias("t1"), F.col("seq").alias("first_seq"), F.explode(F.array(bucket, bucket + 1)).alias("_b"))
    b = second.select(*keys, F.col("ts").alias("t2"), F.col("seq").alias("second_seq"), bucket.alias("_b"))
    near = (F.unix_micros("t2") >= F.unix_micros("t1")) & (F.unix_micros("t2") - F.unix_micros("t1") <= seconds * 1_000_000)
    return a.join(b, [*keys, "_b"]).where(near).select(*keys, "first_seq", "second_seq")


def grid_table(reported: DataFrame) -> DataFrame:
    """Numbers of reported publishers, a row per phi tenth and a column per psi tenth (0 where nobody is)."""
    c = reported.groupBy("k_phi").pivot("k_psi", list(range(1, 11))).count()
    return c.select("k_phi", *(F.coalesce(F.col(str(k)), F.lit(0)).alias(f"psi_{k}") for k in range(1, 11)))


def grid_rows(table: DataFrame) -> DataFrame:
    """The rows again: ``k_phi, setting, n``."""
    return table.unpivot(["k_phi"], [c for c in table.columns if c != "k_phi"], "setting", "n")


def grid_report(reported: DataFrame) -> DataFrame:
    """Distinct publishers reported per phi, per psi, per both and over all (nulls mark what is summed over)."""
    return reported.groupingSets([["k_phi", "k_psi"], ["k_phi"], ["k_psi"], []], "k_phi", "k_psi").agg(F.count_distinct("x").alias("publishers"))


def every_kth(s: DataFrame, k: int, of: int = 0) -> DataFrame:
    """A systematic sample by arrival number (an ablation; no method samples by itself)."""
    return s.where(F.col("seq") % k == of)


def stratified(s: DataFrame, k: int) -> DataFrame:
    """Every ``k``-th entry of each x by its own arrival order."""
    w = Window.partitionBy("x").orderBy("seq")
    return s.withColumn("_n", F.row_number().over(w)).where((F.col("_n") - 1) % k == 0).drop("_n")


def approximate_profile(s: DataFrame) -> DataFrame:
    """Per x: approximate distinct y by HyperLogLog and by theta sketches, which also merge over windows (theta sketches also intersect)."""
    return s.groupBy("x").agg(
        F.count("*").alias("hits"), F.hll_sketch_estimate(F.hll_sketch_agg("y")).alias("addresses"), F.theta_sketch_estimate(F.theta_sketch_agg("y")).alias("theta_addresses")
    )


def sample_by(s: DataFrame, fractions: dict, rest: float, seed: int) -> DataFrame:
    """A random sample with a fraction per x; those not listed are sampled at ``rest``."""
    listed = s.where(F.col("x").isin(list(fractions))).sampleBy("x", fractions, seed)
    return listed.unionByName(s.where(~F.col("x").isin(list(fractions))).sample(rest, seed))
