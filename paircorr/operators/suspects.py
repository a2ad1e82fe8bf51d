"""The report over the x-table and the y-table, at any thresholds the tables can answer."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from paircorr.functions.thresholds import Thresholds, passes, ratio


def query(x_table: DataFrame, y_table: DataFrame, t: Thresholds, phi: str | None = None, psi: str | None = None) -> DataFrame:
    """``(x, y, cnt_xy, err_xy, fx, cnt_yx, err_yx, fy_seen, guaranteed)``.

    The y side is held against the hits seen since monitoring began. Other thresholds than those of the build may
    be asked for: phi not below the reduced one, psi not below the y side's error.
    """
    px, py = ratio(phi) if phi else t.x, ratio(psi) if psi else t.y
    if px < t.reduced or py < t.error_y:
        raise ValueError("the tables cannot answer thresholds that low")
    a = x_table.where(passes(F.col("cnt"), F.col("total"), px, t.comparator)).select("x", "y", F.col("cnt").alias("cnt_xy"), F.col("err").alias("err_xy"), F.col("total").alias("fx"))
    b = y_table.where(passes(F.col("cnt"), F.col("total"), py, t.comparator)).select("x", "y", F.col("cnt").alias("cnt_yx"), F.col("err").alias("err_yx"), F.col("total").alias("fy_seen"))
    sure = passes(F.col("cnt_xy") - F.col("err_xy"), F.col("fx"), px, t.comparator) & passes(F.col("cnt_yx") - F.col("err_yx"), F.col("fy_seen"), py, t.comparator)
    return a.join(b, ["x", "y"]).withColumn("guaranteed", sure)


def query_grid(x_table: DataFrame, y_table: DataFrame, grid: list[Thresholds], by: list[str] | None = None) -> DataFrame:
    """``[by,] g, x, y, cnt_xy, fx, cnt_yx, fy_seen``: the report of each of several settings (``g`` is the place) and streams."""
    by = by or []

    def over(side: str) -> Column:
        out = F.lit(False)
        for g, t in enumerate(grid):
            out |= (F.col("g") == g) & passes(F.col("cnt"), F.col("total"), t.x if side == "x" else t.y, t.comparator)
        return out

    a = x_table.where(over("x")).select(*by, "g", "x", "y", F.col("cnt").alias("cnt_xy"), F.col("total").alias("fx"))
    b = y_table.where(over("y")).select(*by, "g", "x", "y", F.col("cnt").alias("cnt_yx"), F.col("total").alias("fy_seen"))
    return a.join(b, [*by, "g", "x", "y"])
