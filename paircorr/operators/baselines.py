"""What the methods are compared with: one-sided tests, rejected stores and older signals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from paircorr.functions.thresholds import Thresholds, passes, ratio
from paircorr.operators import exact

#: The dense matrix refuses more cells than this.
MAX_CELLS = 50_000_000


def x_only(s: DataFrame, t: Thresholds, k: int = 3) -> DataFrame:
    """Publishers whose traffic few addresses make up: frequent pairs of the x side with the share of the x's top ``k``."""
    c = exact.pair_counts(s)
    top = Window.partitionBy("x").orderBy(F.desc("fxy"), "y")
    shares = c.withColumn("r", F.row_number().over(top)).where(F.col("r") <= k).groupBy("x").agg(F.sum("fxy").alias("top_k"))
    return exact.frequent_for_x(s, t).join(shares, "x")


def y_only(s: DataFrame, t: Thresholds) -> DataFrame:
    return exact.frequent_for_y(s, t)


def lift(s: DataFrame) -> DataFrame:
    """Observed pair counts against what independence expects: ``(x, y, observed, expected, lift)``."""
    c = exact.pair_counts(s)
    fx, fy = (c.groupBy(d).agg(F.sum("fxy").alias(f"f{d}")) for d in ("x", "y"))
    total = c.agg(F.sum("fxy").alias("n"))  # one row
    both = c.join(fx, "x").join(fy, "y").join(F.broadcast(total))
    expected = F.col("fx") * F.col("fy") / F.col("n")
    return both.select("x", "y", F.col("fxy").alias("observed"), expected.alias("expected"), (F.col("fxy") * F.col("n") / (F.col("fx") * F.col("fy"))).alias("lift"))


def duplicates(s: DataFrame, by: str, within_seconds: int) -> DataFrame:
    """Hits of an x that repeat a ``by`` value (cookie or address) within a short time: ``(x, hits, repeats)``; hits without the value never repeat."""
    w = Window.partitionBy("x", by).orderBy("ts", *(["seq"] if "seq" in s.columns else []))
    gap = F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w))
    marked = s.withColumn("repeat", F.when(F.col(by).isNotNull() & (gap <= within_seconds * 1_000_000), 1).otherwise(0))
    return marked.groupBy("x").agg(F.count("*").alias("hits"), F.sum("repeat").alias("repeats"))


def cookieless_outliers(s: DataFrame, k: float) -> DataFrame:
    """Publishers whose share of hits without a cookie is more than ``k`` deviations over the mean: ``(x, hits, bare)``."""
    per = s.groupBy("x").agg(F.count("*").alias("hits"), F.sum(F.when(F.col("cookie").isNull(), 1).otherwise(0)).alias("bare")).withColumn("share", F.col("bare") / F.col("hits"))
    norm = per.agg(F.avg("share").alias("mean"), F.stddev_pop("share").alias("dev"))  # one row
    return per.join(F.broadcast(norm), F.col("share") > F.col("mean") + F.lit(float(k)) * F.col("dev")).select("x", "hits", "bare")


def virtual_ip_share(s: DataFrame, ranges: DataFrame, bucket: int = 1000) -> DataFrame:
    """Hits from well-known address ranges ``(lo, hi, isp)`` per publisher: ``(x, hits, virtual)``.

    The range join is an equi-join on address buckets with a check of the bounds; ranges must not overlap.
    """
    spread = ranges.select("lo", "hi", F.explode(F.sequence(F.expr(f"lo div {bucket}"), F.expr(f"hi div {bucket}"))).alias("b"))
    hits = s.groupBy("x", "y").agg(F.count("*").alias("n")).withColumn("b", F.expr(f"y div {bucket}"))
    inside = hits.join(spread, "b", "left").groupBy("x", "y", "n").agg(F.max(F.when(F.col("y").between(F.col("lo"), F.col("hi")), 1).otherwise(0)).alias("v"))
    return inside.groupBy("x").agg(F.sum("n").alias("hits"), F.sum(F.col("n") * F.col("v")).alias("virtual"))


def all_publishers(s: DataFrame) -> DataFrame:
    return s.select("x").distinct()


def meager_sales(s: DataFrame, cents_per_hit: int) -> DataFrame:
    """Publishers whose sales stay under a bar per hit: ``(x, hits, sales)``."""
    per = s.groupBy("x").agg(F.count("*").alias("hits"), F.sum("sale_cents").alias("sales"))
    return per.where(F.col("sales") < F.col("hits") * cents_per_hit)


def sparse_matrix(s: DataFrame, t: Thresholds) -> DataFrame:
    """The rejected store of linked lists: a list of ``(y, count)`` per x, searched for both sides."""
    rows = exact.pair_counts(s).groupBy("x").agg(F.collect_list(F.struct("y", "fxy")).alias("cells"), F.sum("fxy").alias("fx"))
    fy = rows.select(F.explode("cells").alias("c")).groupBy("c.y").agg(F.sum("c.fxy").alias("fy"))
    p, q, less = t.x.numerator, t.x.denominator, 1 if t.comparator == "strict" else 0
    kept = rows.select("x", "fx", F.explode(F.filter("cells", lambda c: (c["fxy"] - less) * q >= F.col("fx") * p)).alias("c"))
    return kept.select("x", "c.y", "c.fxy", "fx").join(fy, "y").where(passes(F.col("fxy"), F.col("fy"), t.y, t.comparator)).select("x", "y", "fxy", "fx", "fy")


def dense_matrix(s: DataFrame, t: Thresholds) -> DataFrame:
    """The rejected store of all cells, one per x and y, held or not. Refuses large domains, which is why it is rejected."""
    xs, ys = s.select("x").distinct(), s.select("y").distinct()
    if xs.count() * ys.count() > MAX_CELLS:
        raise ValueError("too many cells for a dense array")
    cells = xs.crossJoin(ys).join(exact.pair_counts(s), ["x", "y"], "left").withColumn("fxy", F.coalesce("fxy", F.lit(0)))
    cells = cells.withColumn("fx", F.sum("fxy").over(Window.partitionBy("x"))).withColumn("fy", F.sum("fxy").over(Window.partitionBy("y")))
    return cells.where(passes(F.col("fxy"), F.col("fx"), t.x, t.comparator) & passes(F.col("fxy"), F.col("fy"), t.y, t.comparator))


def qualified(s: DataFrame, psi: str) -> DataFrame:
    """Publishers with enough hits to judge: ``F(x) * psi >= 10``."""
    t = ratio(psi)
    return s.groupBy("x").agg(F.count("*").alias("fx")).where(F.col("fx") * t.numerator >= 10 * t.denominator)


def spark_sketches(s: DataFrame, t: Thresholds, k: int = 20) -> DataFrame:
    """``sketch, truth, reported, correct``: the frequent items of each x by Spark's own sketches, against the exact ones.

    ``approx_top_k`` leaves out what it cannot prove and ``freqItems`` knows no key (it is asked for all pairs), so neither may serve as a discovery pass that misses
    nothing; the count-min sketch bounds from above but needs the items from elsewhere: here, whether it confirms all true ones.
    """
    truth = exact.frequent_for_x(s, t).select("x", "y").distinct()
    fx = s.groupBy("x").agg(F.count("*").alias("fx"))
    top = s.groupBy("x").agg(F.expr(f"approx_top_k(y, {k})").alias("top")).select("x", F.explode("top").alias("c")).select("x", F.col("c.item").alias("y"), F.col("c.count").alias("n"))
    top = top.join(fx, "x").where(passes(F.col("n"), F.col("fx"), t.x, t.comparator)).select("x", "y")
    many = s.select(F.struct("x", "y").alias("pair")).freqItems(["pair"], 0.001).select(F.explode("pair_freqItems").alias("p")).select("p.x", "p.y")
    many = exact.pair_counts(s.join(F.broadcast(many), ["x", "y"], "left_semi")).join(fx, "x").where(passes(F.col("fxy"), F.col("fx"), t.x, t.comparator)).select("x", "y")
    out = None
    for name, found in (("approx_top_k", top), ("freq_items", many)):
        both = truth.withColumn("t", F.lit(1)).join(found.distinct().withColumn("f", F.lit(1)), ["x", "y"], "full")
        row = both.agg(F.count("t").alias("truth"), F.count("f").alias("reported"), F.count_if(F.col("t").isNotNull() & F.col("f").isNotNull()).alias("correct")).withColumn("sketch", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out.select("sketch", "truth", "reported", "correct")


def top_share(s: DataFrame) -> DataFrame:
    """``x, share`` of each x's most frequent y, by a grouped aggregate in pandas over pre-counted pairs (one row a pair, not one an entry)."""
    import pandas as pd

    def largest(f: pd.Series) -> float:
        return float(f.max() / f.sum())

    largest.__annotations__ = {"f": pd.Series, "return": float}
    return exact.pair_counts(s).groupBy("x").agg(F.pandas_udf(largest, "double")("fxy").alias("share"))
