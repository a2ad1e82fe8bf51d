"""The one-pass method in window functions, exact where no summary ever evicts.

After a hit at place n of its x, a pair with k hits is on iff ``k q >= p n``. It falls at the x's entry number
``floor(k q / p) + 1`` unless it is hit again by then. A y is monitored from the last rise of its activation count
from zero that no return to zero follows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from paircorr.functions.thresholds import Thresholds, passes, ratio


def _placed(s: DataFrame, by: list[str], ranges: int = 64) -> DataFrame:
    """``s`` with ``n``, each entry's place within its x. A hot x is numbered in ranges of ``seq`` apart, which then follow each other."""
    ends = s.agg(F.min("seq").alias("_lo"), F.max("seq").alias("_hi"))  # one row
    cut = s.join(F.broadcast(ends)).withColumn("_r", F.expr(f"cast((seq - _lo) div ((_hi - _lo) div {ranges} + 1) as int)")).drop("_lo", "_hi")
    sizes = cut.groupBy(*by, "x", "_r").agg(F.count("*").alias("_c"))
    before = F.sum("_c").over(Window.partitionBy(*by, "x").orderBy("_r").rowsBetween(Window.unboundedPreceding, -1))  # at most ``ranges`` rows per x
    start = sizes.select(*by, "x", "_r", F.coalesce(before, F.lit(0)).alias("_before"))
    inside = F.row_number().over(Window.partitionBy(*by, "x", "_r").orderBy("seq"))
    return cut.withColumn("_n", inside).join(start, [*by, "x", "_r"]).withColumn("n", (F.col("_before") + F.col("_n")).cast("long")).drop("_r", "_n", "_before")


def transitions(s: DataFrame, grid: list[str], by: list[str] | None = None) -> DataFrame:
    """``g, [by,] x, y, seq, step``: rises (1) and falls (-1) for each reduced threshold of ``grid`` (``g`` is its place).

    ``by`` columns are independent streams (time slices) in one plan.
    """
    by = by or []
    of_pair = Window.partitionBy(*by, "x", "y").orderBy("seq")
    hits = _placed(s.select(*by, "x", "y", "seq"), by)
    hits = hits.withColumn("k", F.row_number().over(of_pair).cast("long")).withColumn("next_n", F.lead("n").over(of_pair)).withColumn("prev_n", F.lag("n").over(of_pair))
    # hits below the least reduced share of the grid go before they are multiplied
    least = min(ratio(r) for r in grid)
    on = hits.where(F.col("k") * least.denominator >= F.col("n") * least.numerator)
    each = F.explode(F.array(*(F.struct(F.lit(i).alias("g"), F.lit(ratio(r).numerator).cast("long").alias("p"), F.lit(ratio(r).denominator).cast("long").alias("q")) for i, r in enumerate(grid))))
    h = on.withColumn("t", each).select("t.*", *by, "x", "y", "seq", "n", "k", "next_n", "prev_n")
    h = h.where("k * q >= p * n")  # on after this hit
    rise = h.where("prev_n is null or not ((k - 1) * q >= p * prev_n and n <= ((k - 1) * q div p) + 1)").select("g", *by, "x", "y", "seq", F.lit(1).alias("step"))
    fall = h.withColumn("n_off", F.expr("(k * q div p) + 1")).where("next_n is null or next_n > n_off").select("g", *by, "x", "y", "n_off")
    place = hits.select(*(F.col(b).alias(f"_{b}") for b in by), F.col("x").alias("_x"), F.col("n").alias("_n"), "seq")
    same = [F.col(b) == F.col(f"_{b}") for b in by] + [F.col("x") == F.col("_x"), F.col("n_off") == F.col("_n")]
    cond = same[0]
    for c in same[1:]:
        cond &= c
    fall = fall.join(place, cond).select("g", *by, "x", "y", "seq", F.lit(-1).alias("step"))
    return rise.unionByName(fall)


def monitored(tr: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``g, [by,] y, start``: every y monitored at the end, and the entry it is monitored from."""
    by = by or []
    run = Window.partitionBy("g", *by, "y").orderBy("seq", "step").rowsBetween(Window.unboundedPreceding, 0)
    t = tr.withColumn("on", F.sum("step").over(run))
    out = t.groupBy("g", *by, "y").agg(F.sum("step").alias("left"), F.max(F.when((F.col("on") == 1) & (F.col("step") == 1), F.col("seq"))).alias("start"))
    return out.where("left > 0").drop("left")


def run_grid(s: DataFrame, grid: list[Thresholds], by: list[str] | None = None, bootstrap: str = "forward") -> DataFrame:
    """``g, [by,] x, y, cnt_xy, fx, cnt_yx, fy_seen``: what the one-pass method reports for each of several settings."""
    by = by or []
    reduced = [f"{t.reduced.numerator}/{t.reduced.denominator}" for t in grid]
    start = monitored(transitions(s, reduced, by), by)
    seen = s.select(*by, "x", "y", "seq").join(start, [*by, "y"])
    if bootstrap == "forward":
        seen = seen.where("seq >= start")
    yx = seen.groupBy("g", *by, "x", "y").agg(F.count("*").alias("cnt_yx"))
    fy = yx.groupBy("g", *by, "y").agg(F.sum("cnt_yx").alias("fy_seen"))
    xy = s.groupBy(*by, "x", "y").agg(F.count("*").alias("cnt_xy"))
    fx = s.groupBy(*by, "x").agg(F.count("*").alias("fx"))
    both = yx.join(fy, ["g", *by, "y"]).join(xy, [*by, "x", "y"]).join(fx, [*by, "x"])
    test = F.lit(False)
    for i, t in enumerate(grid):
        test |= (F.col("g") == i) & passes(F.col("cnt_xy"), F.col("fx"), t.x, t.comparator) & passes(F.col("cnt_yx"), F.col("fy_seen"), t.y, t.comparator)
    return both.where(test).select("g", *by, "x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


def run(s: DataFrame, t: Thresholds = Thresholds(), bootstrap: str = "forward") -> DataFrame:
    return run_grid(s, [t], bootstrap=bootstrap).drop("g")
