"""The two-pass method: bounded discovery per x, then verification of the y that any x found frequent."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from paircorr.functions.storage import written
from paircorr.functions.thresholds import Thresholds, passes
from paircorr.operators import exact, summaries

#: A frequent group of at most this many values may be broadcast (about 8 bytes a value).
BROADCAST_GROUP = 2_000_000
#: Most parts a stream is cut into for local discovery.
MAX_SPLITS = 1024


def totals(s: DataFrame) -> DataFrame:
    """``x, fx``: a scan of one column, kept for the planner and for verification."""
    return written(s.groupBy("x").agg(F.count("*").alias("fx")), "totals")


def plan_splits(fx: DataFrame, t: Thresholds) -> int:
    """Parts for local discovery: publishers with enough hits to judge should have at least ``4 / phi`` entries in a part.

    In thinner parts nearly every pair exceeds the share somewhere and becomes a candidate. The fifth percentile of such publishers decides; the answer does not depend on it.
    """
    p, q = t.y.numerator, t.y.denominator
    low = fx.where(F.col("fx") * p >= 10 * q).agg(F.percentile_approx("fx", 0.05).alias("low")).first()["low"]
    return max(1, min(MAX_SPLITS, int((low or 0) * t.x / 4)))


def discover(s: DataFrame, t: Thresholds, mode: str = "local", splits: int | None = None, lanes: int = 8, scheme: str = "space_saving", fx: DataFrame | None = None) -> DataFrame:
    """First pass: candidates ``(x, y)``, none of the frequent pairs missing.

    ``local`` counts exactly inside each part of the stream and keeps what exceeds the threshold there: a pair over the share
    overall is over it in at least one part. Parts are groups of the scan's own tasks, as many as the planner says (``fx`` are its totals),
    or ``splits`` equal ranges of ``seq``. ``summary`` keeps bounded counters per x; ``lanes`` does so per (x, part of y).
    """
    if mode == "local":
        if splits:
            # seq is dense from 1, so its largest value is the number of entries
            top = s.agg(F.max("seq").alias("top"))
            part = s.join(F.broadcast(top)).select("x", "y", F.expr(f"(seq - 1) * {splits} div top").alias("part"))
        else:
            part = s.select("x", "y", F.pmod(F.spark_partition_id(), F.lit(plan_splits(fx if fx is not None else totals(s), t))).alias("part"))
        c = part.groupBy("part", "x", "y").agg(F.count("*").alias("f"))
        total = part.groupBy("part", "x").agg(F.count("*").alias("fx"))
        p, q = t.x.numerator, t.x.denominator
        # without the ceiling, which would be stricter on small splits
        test = F.col("f") * q > p * F.col("fx") if t.comparator == "strict" else F.col("f") * q >= p * F.col("fx")
        return c.join(total, ["part", "x"]).where(test).select("x", "y").distinct()
    built = summaries.build(s, "x", "y", t.m, scheme, weighted="seq" not in s.columns, lanes=lanes if mode == "lanes" else 1)
    # folded once: both the counters and their key's total are read from it
    got = summaries.frequent(written(built, "x-side"), t.x, t.comparator)
    return got.select(F.col("key").alias("x"), F.col("item").alias("y"), "cnt", "err", F.col("total").alias("fx"))


def frequent_group(candidates: DataFrame) -> DataFrame:
    """The distinct y of all candidates; at most ``1 / phi`` per x."""
    return candidates.select("y").distinct()


def _restricted(s: DataFrame, group: DataFrame) -> DataFrame:
    """Rows whose y is in the group: broadcast behind a check of its size, else a shuffled semi join."""
    small = group.count() <= BROADCAST_GROUP
    return s.join(F.broadcast(group) if small else group, "y", "left_semi")


def verify(s: DataFrame, candidates: DataFrame, t: Thresholds, how: str = "exact", fx: DataFrame | None = None) -> DataFrame:
    """Second pass over the traffic of the frequent group alone.

    ``exact`` counts its pairs, giving the exact answer; totals per x come with the candidates or in ``fx`` if the first pass has them. ``summary`` keeps
    bounded counters per y and gives estimates ``(x, y, cnt_xy, err_xy, fx, cnt_yx, err_yx, fy_seen, guaranteed)``; it needs
    candidates of a summary mode.
    """
    candidates = written(candidates, "candidates")
    part = _restricted(s, written(frequent_group(candidates), "group"))
    if how == "summary":
        y_side = summaries.frequent(written(summaries.build(part, "y", "x", t.n, weighted="seq" not in s.columns), "y-side"), t.y, t.comparator)
        y_side = y_side.select(F.col("key").alias("y"), F.col("item").alias("x"), F.col("cnt").alias("cnt_yx"), F.col("err").alias("err_yx"), F.col("total").alias("fy_seen"), F.col("guaranteed").alias("_g"))
        sure = passes(F.col("cnt") - F.col("err"), F.col("fx"), t.x, t.comparator)
        both = candidates.join(y_side, ["x", "y"])
        return both.select("x", "y", F.col("cnt").alias("cnt_xy"), F.col("err").alias("err_xy"), "fx", "cnt_yx", "err_yx", "fy_seen", (F.col("_g") & sure).alias("guaranteed"))
    part = part.select("x", "y")
    # one aggregate of the group's traffic gives the pairs and, added up, the totals per y
    pairs = written(exact.pair_counts(part), "group-pairs")
    fy = pairs.groupBy("y").agg(F.sum("fxy").alias("fy"))
    if "fx" in candidates.columns:
        both = candidates.select("x", "y", "fx").distinct().join(pairs, ["x", "y"])
    else:
        both = candidates.join(pairs, ["x", "y"]).join(fx if fx is not None else totals(s), "x")
    out = both.where(passes(F.col("fxy"), F.col("fx"), t.x, t.comparator)).join(fy, "y")
    return out.where(passes(F.col("fxy"), F.col("fy"), t.y, t.comparator)).select("x", "y", "fxy", "fx", "fy")


def correlations(s: DataFrame, t: Thresholds = Thresholds(), discovery: str = "local", verification: str = "exact", **more) -> DataFrame:
    if verification == "summary" and discovery == "local":
        raise ValueError("verification by summaries needs the counts of a summary discovery")
    fx = totals(s) if discovery == "local" else None
    return verify(s, discover(s, t, discovery, fx=fx, **more), t, verification, fx)


def run_grid(s: DataFrame, grid: list[Thresholds], by: list[str] | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """``(candidates, x_side, y_side)`` with ``[by,] g``: both passes by summaries at several settings, each with its own numbers of counters.

    ``x_side`` and ``y_side`` are the summaries of the two passes, from which space is counted; ``candidates`` are the pairs ``(x, y, cnt, fx)`` of the first.
    Both sides can be given to ``discard`` when no frame will read them again.
    """
    by = by or []
    sizes = sorted({t.m for t in grid})
    built = written(summaries.build(s, "x", "y", sizes, by=by), "x-side")
    # settings of the same size share a summary
    of = F.array(*(F.array(*(F.lit(g) for g, t in enumerate(grid) if t.m == z)) for z in sizes))
    x_side = built.withColumn("g", F.explode(F.element_at(of, F.col("g") + 1)))
    x_side._paircorr_table = built._paircorr_table
    got = summaries.frequent(x_side, [t.x for t in grid], grid[0].comparator, [*by, "g"])
    candidates = written(got.select(*by, "g", F.col("key").alias("x"), F.col("item").alias("y"), "cnt", F.col("total").alias("fx")), "candidates")
    group = written(candidates.select(*by, "g", "y").distinct(), "group")
    part = s.join(group, [*by, "y"]).select(*by, "g", "x", "y", *(["seq"] if "seq" in s.columns else []))
    y_side = written(summaries.build(part, "y", "x", [t.n for t in grid], weighted="seq" not in s.columns, by=[*by, "g"]), "y-side")
    return candidates, x_side, y_side


def grid_pairs(candidates: DataFrame, y_side: DataFrame, grid: list[Thresholds], by: list[str] | None = None) -> DataFrame:
    """``[by,] g, x, y`` that both passes of ``run_grid`` hold for correlated."""
    by = by or []
    ok = summaries.frequent(y_side, [t.y for t in grid], grid[0].comparator, [*by, "g"])
    return candidates.join(ok.select(*by, "g", F.col("key").alias("y"), F.col("item").alias("x")), [*by, "g", "x", "y"], "left_semi").select(*by, "g", "x", "y")
