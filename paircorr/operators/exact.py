"""Exact correlated pairs. ``S`` is a pair stream ``(x, y, ...)``; results are ``(x, y, fxy, fx, fy)``."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from paircorr.functions.thresholds import Thresholds, passes, ratio


def pair_counts(s: DataFrame) -> DataFrame:
    return s.groupBy("x", "y").agg(F.count("*").alias("fxy"))


def _bar(df: DataFrame, key: str, t: Fraction, groups: DataFrame | None) -> tuple[DataFrame, tuple[Column, Column] | Fraction, list[str]]:
    """Thresholds per row: the key's own where a group table ``(key, p, q)`` lists it, else the general one."""
    if groups is None:
        return df, t, []
    p, q = f"_p{key}", f"_q{key}"
    own = groups.select(F.col("key").alias(f"_k{key}"), F.col("p").alias(p), F.col("q").alias(q))
    df = df.join(own, F.col(key) == F.col(f"_k{key}"), "left")
    return df, (F.coalesce(p, F.lit(t.numerator)), F.coalesce(q, F.lit(t.denominator))), [f"_k{key}", p, q]


def frequent_for_x(s: DataFrame, t: Thresholds) -> DataFrame:
    """Pairs whose y is frequent for their x: ``(x, y, fxy, fx)``. Totals per x come from a scan of x alone."""
    fx = s.groupBy("x").agg(F.count("*").alias("fx"))
    df, bar, extra = _bar(pair_counts(s).join(fx, "x"), "x", t.x, t.x_groups)
    return df.where(passes(F.col("fxy"), F.col("fx"), bar, t.comparator)).drop(*extra).select("x", "y", "fxy", "fx")


def frequent_for_y(s: DataFrame, t: Thresholds) -> DataFrame:
    """Pairs whose x is frequent for their y: ``(x, y, fxy, fy)``."""
    fy = s.groupBy("y").agg(F.count("*").alias("fy"))
    df, bar, extra = _bar(pair_counts(s).join(fy, "y"), "y", t.y, t.y_groups)
    return df.where(passes(F.col("fxy"), F.col("fy"), bar, t.comparator)).drop(*extra).select("x", "y", "fxy", "fy")


def correlations(s: DataFrame, t: Thresholds = Thresholds(), strategy: str = "pruned", swap: bool | str = False) -> DataFrame:
    """All pairs that pass both tests.

    ``pruned`` tests the x side first, so that at most ``1 / phi`` pairs per x go on, and counts y only where some pair
    survived. ``windows`` puts both totals on every pair (sorts all pairs; a comparison). ``swap`` exchanges the
    dimensions before the work ('auto' starts with the one of fewer values); the answer is the same.
    """
    if swap == "auto":
        d = s.agg(F.approx_count_distinct("x").alias("x"), F.approx_count_distinct("y").alias("y")).first()
        swap = d["y"] < d["x"]
    if swap:
        mirrored = Thresholds(t.psi, t.phi, comparator=t.comparator, x_groups=t.y_groups, y_groups=t.x_groups)
        out = correlations(s.select(F.col("y").alias("x"), F.col("x").alias("y")), mirrored, strategy)
        return out.select(F.col("y").alias("x"), F.col("x").alias("y"), "fxy", F.col("fy").alias("fx"), F.col("fx").alias("fy"))
    s = s.select("x", "y")
    if strategy == "windows":
        c = pair_counts(s).withColumn("fx", F.sum("fxy").over(Window.partitionBy("x"))).withColumn("fy", F.sum("fxy").over(Window.partitionBy("y")))
    else:
        cand = frequent_for_x(s, t)
        fy = s.select("y").join(cand.select("y").distinct(), "y", "left_semi").groupBy("y").agg(F.count("*").alias("fy"))
        c = cand.join(fy, "y")
    df, bar, extra = _bar(c, "x", t.x, t.x_groups)
    df = df.where(passes(F.col("fxy"), F.col("fx"), bar, t.comparator))
    df, bar, more = _bar(df, "y", t.y, t.y_groups)
    return df.where(passes(F.col("fxy"), F.col("fy"), bar, t.comparator)).select("x", "y", "fxy", "fx", "fy")


def of_counts(c: DataFrame, t: Thresholds = Thresholds()) -> DataFrame:
    """All pairs that pass both tests, from pre-counted traffic ``(x, y, cnt)``; equal pairs may come in several rows."""
    c = c.groupBy("x", "y").agg(F.sum("cnt").alias("fxy"))
    fx = c.groupBy("x").agg(F.sum("fxy").alias("fx"))
    cand = c.join(fx, "x").where(passes(F.col("fxy"), F.col("fx"), t.x, t.comparator))
    fy = c.join(cand.select("y").distinct(), "y", "left_semi").groupBy("y").agg(F.sum("fxy").alias("fy"))
    return cand.join(fy, "y").where(passes(F.col("fxy"), F.col("fy"), t.y, t.comparator)).select("x", "y", "fxy", "fx", "fy")


def correlations_nd(df: DataFrame, dims: list[str], thetas: list[str], comparator: str = "strict") -> DataFrame:
    """Tuples that are frequent for the value of each of their dimensions."""
    c = df.dropna(subset=dims).groupBy(*dims).agg(F.count("*").alias("f"))
    for d, t in zip(dims, thetas, strict=True):
        total = df.dropna(subset=dims).groupBy(d).agg(F.count("*").alias(f"f_{d}"))
        c = c.join(total, d).where(passes(F.col("f"), F.col(f"f_{d}"), ratio(t), comparator))
    return c.select(*dims, "f", *(f"f_{d}" for d in dims))


def frequent_items(df: DataFrame, col: str, t: str, comparator: str = "strict") -> DataFrame:
    """Values that make up more than the share ``t`` of all rows: ``(item, f, total)``."""
    c = df.where(F.col(col).isNotNull()).groupBy(F.col(col).alias("item")).agg(F.count("*").alias("f"))
    total = c.agg(F.sum("f").alias("total"))  # one row
    return c.join(F.broadcast(total), passes(F.col("f"), F.col("total"), ratio(t), comparator)).select("item", "f", "total")
