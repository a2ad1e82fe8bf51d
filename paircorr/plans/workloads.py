"""The experiments: threshold sweeps over time slices, growth along the stream, the trade-off grid.

A grid is one plan: pair counts are made once and every setting is answered from them.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from paircorr.functions.storage import discard, written
from paircorr.functions.thresholds import Thresholds, passes
from paircorr.operators import documents, exact, metrics, one_pass, suspects, two_pass
from paircorr.sources import streams

TENTHS = [f"{k / 10:.1f}" for k in range(1, 11)]


def slices(s: DataFrame, n: int, parts: int = 15) -> DataFrame:
    """Equal time slices 0 .. parts-1 of a stream of ``n`` entries with dense ``seq``."""
    return s.withColumn("slice", F.expr(f"(seq - 1) * {parts} div {n}"))


def passing_tenths(s: DataFrame, by: list[str] | None = None, comparator: str = "strict") -> DataFrame:
    """Per pair the largest tenths ``k_phi, k_psi`` (0 to 10) at which it passes each side."""
    by = by or []
    c = s.groupBy(*by, "x", "y").agg(F.count("*").alias("f"))
    c = c.withColumn("fx", F.sum("f").over(Window.partitionBy(*by, "x"))).withColumn("fy", F.sum("f").over(Window.partitionBy(*by, "y")))
    less = 1 if comparator == "strict" else 0
    return c.select(*by, "x", "y", F.expr(f"least(10, 10 * (f - {less}) div fx)").alias("k_phi"), F.expr(f"least(10, 10 * (f - {less}) div fy)").alias("k_psi"))


def settings_of(vary: str) -> list[Thresholds]:
    """The ten settings of a sweep: one threshold in tenths, the other at 0.1; counters follow from the thresholds."""
    return [Thresholds(phi=t if vary == "phi" else "0.1", psi=t if vary == "psi" else "0.1") for t in TENTHS]


def slice_pairs(s: DataFrame, vary: str, parts: int = 15) -> dict[str, tuple[DataFrame, DataFrame, DataFrame]]:
    """Per method ``(found, x_counters, y_counters)`` on each time slice and setting, all three methods run for real.

    ``found`` has ``slice, g, x, y``; the others ``slice, g, n``, the counters in use at the end of the slice. ``exact`` holds a counter a pair.
    ``two_pass`` keeps summaries in both passes; ``two_pass_exact`` counts the frequent group's pairs in the second; ``one_pass`` is the replay.
    """
    cut = written(slices(s, s.count(), parts).select("slice", "x", "y", "seq"), "slices")
    grid, by = settings_of(vary), ["slice"]
    g = F.explode(F.sequence(F.lit(0), F.lit(len(grid) - 1))).alias("g")
    tenths = written(passing_tenths(cut, by), "tenths")
    main, other = ("k_phi", "k_psi") if vary == "phi" else ("k_psi", "k_phi")
    truth = tenths.where(f"{other} >= 1 and {main} >= 1").select("slice", "x", "y", main, g).where(F.col(main) >= F.col("g") + 1).select("slice", "g", "x", "y")
    none = cut.select("slice").distinct().select("slice", g, F.lit(0).cast("long").alias("n"))
    pairs = tenths.groupBy("slice").agg(F.count("*").alias("n")).select("slice", g, "n")

    # tables as large as the stream times the settings go as soon as what is asked of them is written
    few = lambda df: written(df.coalesce(1), "counters")
    candidates, x_side, y_side = two_pass.run_grid(cut, grid, by)
    size = lambda df: few(df.groupBy("slice", "g").agg(F.sum(F.size("counters")).alias("n")))
    both = written(two_pass.grid_pairs(candidates, y_side, grid, by), "found")
    two_x, two_y = size(x_side), size(y_side)
    discard(x_side, y_side)
    group = candidates.select("slice", "g", "y").distinct()
    counted = written(cut.join(group, ["slice", "y"]).groupBy("slice", "g", "x", "y").agg(F.count("*").alias("f")), "group-pairs")
    whole = counted.groupBy("slice", "g", "y").agg(F.sum("f").alias("fy"))
    judged = counted.join(candidates.select("slice", "g", "x", "y", "fx"), ["slice", "g", "x", "y"]).join(whole, ["slice", "g", "y"])
    sure = F.lit(False)
    for i, t in enumerate(grid):
        sure |= (F.col("g") == i) & passes(F.col("f"), F.col("fx"), t.x) & passes(F.col("f"), F.col("fy"), t.y)
    exactly = written(judged.where(sure).select("slice", "g", "x", "y"), "found")
    rows = lambda df: few(df.groupBy("slice", "g").agg(F.count("*").alias("n")))
    exact_y = rows(counted)
    discard(counted)

    x_table, y_table = one_pass.run_grid(cut, grid, by)
    y_table = written(y_table, "y-table")
    reported = written(suspects.query_grid(x_table, y_table, grid, by).select("slice", "g", "x", "y"), "found")
    one_x, one_y = rows(x_table), rows(y_table)
    discard(x_table, y_table)
    return {
        "exact": (truth, pairs, none),
        "two_pass": (both, two_x, two_y),
        "two_pass_exact": (exactly, two_x, exact_y),
        "one_pass": (reported, one_x, one_y),
    }


def sweep(s: DataFrame, vary: str, parts: int = 15) -> DataFrame:
    """``method, k, samples, found, truth, correct, recall, min_recall, precision, min_precision, x_counters, y_counters, space_ratio``.

    Recall and precision are means over slices (1 where there is nothing to find or nothing found), counters are sums over slices of what the
    methods' own summaries hold, ``space_ratio`` is the exact method's counters over the method's.
    """
    return measured(slice_pairs(s, vary, parts))


def sweep_words(texts: DataFrame, vary: str, parts: int = 15) -> DataFrame:
    """``sweep`` over the words of documents ``(x, t)``, by document and then by text, without a row per word."""
    starts = written(streams.word_starts(texts), "starts")
    n = starts.agg(F.sum("n").alias("n")).first()["n"] or 0
    return measured(documents.slice_pairs(texts, starts, n, settings_of(vary), parts))


def measured(runs: dict[str, tuple[DataFrame, DataFrame, DataFrame]]) -> DataFrame:
    """The rows of ``sweep`` from what ``slice_pairs`` gives."""
    truth, pairs, _ = runs["exact"]
    out = None
    zero = lambda c: F.coalesce(c, F.lit(0))
    for method, (found, x_n, y_n) in runs.items():
        acc = metrics.accuracy(found, truth, ["slice", "g"])
        full = pairs.withColumnRenamed("n", "pairs").join(acc, ["slice", "g"], "left")
        for side, n in (("x_counters", x_n), ("y_counters", y_n)):
            full = full.join(n.withColumnRenamed("n", side), ["slice", "g"], "left")
        r, p = F.coalesce("recall", F.lit(1.0)), F.coalesce("precision", F.lit(1.0))
        row = full.groupBy((F.col("g") + 1).alias("k")).agg(
            F.count("*").alias("samples"),
            *(F.sum(zero(F.col(c))).alias(c) for c in ("found", "truth", "correct")),
            F.avg(r).alias("recall"),
            F.min(r).alias("min_recall"),
            F.avg(p).alias("precision"),
            F.min(p).alias("min_precision"),
            *(F.sum(zero(F.col(c))).alias(c) for c in ("x_counters", "y_counters", "pairs")),
        )
        row = row.withColumn("space_ratio", metrics.ratio(F.col("pairs"), F.col("x_counters") + F.col("y_counters"))).drop("pairs").withColumn("method", F.lit(method))
        out = row if out is None else out.unionByName(row)
    return out


def method_runs(s: DataFrame, t: Thresholds) -> dict[str, Callable[[], DataFrame]]:
    """The three methods on one stream with arrival numbers, to be timed."""

    def one() -> DataFrame:
        x_table, y_table, _ = one_pass.run(s, t)
        return suspects.query(x_table, y_table, t)

    return {"exact": lambda: exact.correlations(s, t), "two_pass": lambda: two_pass.correlations(s, t), "one_pass": one}


def timings(s: DataFrame, grid: list[Thresholds]) -> DataFrame:
    """``method, phi, psi, entries, seconds, entries_per_s, us_per_entry, within_50_us, second_pass`` by wall clock, each method at each setting.

    ``second_pass`` is the share of the two-pass method's time that its verification takes (null for the others).
    """
    n = s.count()
    rows = []
    for t in grid:
        for method, run in method_runs(s, t).items():
            got, split = metrics.timed(run, n), None
            if method == "two_pass":
                fx = two_pass.totals(s)
                kept: dict = {}

                def first(fx=fx, t=t, kept=kept) -> DataFrame:
                    kept["c"] = written(two_pass.discover(s, t, fx=fx), "candidates")
                    return kept["c"]

                one = metrics.timed(first, n)
                split = metrics.pass_split(one, metrics.timed(lambda fx=fx, t=t, c=kept["c"]: two_pass.verify(s, c, t, fx=fx), n))
            rows.append((method, t.phi, t.psi, n, got["seconds"], got["entries_per_s"], got["us_per_entry"], got["within_50_us"], split))
    return s.sparkSession.createDataFrame(rows, "method string, phi string, psi string, entries bigint, seconds double, entries_per_s double, us_per_entry double, within_50_us boolean, second_pass double")


def onlineness(s: DataFrame, checkpoints: int = 27) -> DataFrame:
    """``point, entries, exact_counters``: distinct pairs seen by each of equally spaced points of the stream."""
    n = s.count()
    first = s.groupBy("x", "y").agg(F.min("seq").alias("seq"))
    at = F.expr(f"(seq - 1) * {checkpoints} div {n}")
    new = first.groupBy(at.alias("point")).agg(F.count("*").alias("new"))
    seen = s.groupBy(at.alias("point")).agg(F.count("*").alias("n"))
    run = Window.partitionBy(F.lit(0)).orderBy("point").rowsBetween(Window.unboundedPreceding, 0)  # one row a checkpoint
    return seen.join(new, "point", "left").select("point", F.sum("n").over(run).alias("entries"), F.sum(F.coalesce("new", F.lit(0))).over(run).alias("exact_counters"))


def onlineness_counters(s: DataFrame, t: Thresholds, checkpoints: int = 27, m: int | None = None, n: int | None = None) -> DataFrame:
    """``point, entries, exact_counters, x_counters, y_counters, monitored``: what the exact and the one-pass method hold at each checkpoint.

    Counters are counted in the summaries as the replay uses and frees them; ``monitored`` are the addresses with a summary.
    """
    total = s.count()
    _, _, moves = one_pass.run(s, t, m, n, marks=(total, checkpoints))
    at = F.expr(f"(seq - 1) * {checkpoints} div {total}")
    grown = moves.where(F.col("kind") == one_pass.MARK).groupBy(F.col("seq").alias("point")).agg(
        F.sum(F.when(F.col("x").isNotNull(), F.col("cnt")).otherwise(0)).alias("dx"), F.sum(F.when(F.col("x").isNull(), F.col("cnt")).otherwise(0)).alias("dy")
    )
    # an address is monitored while it is on for some publisher
    run = Window.partitionBy("y").orderBy("seq", "kind").rowsBetween(Window.unboundedPreceding, 0)
    step = F.when(F.col("kind") == one_pass.ON, 1).otherwise(-1)
    on = moves.where(F.col("kind") != one_pass.MARK).withColumn("step", step).withColumn("on", F.sum("step").over(run))
    edge = on.select(at.alias("point"), F.when((F.col("on") == 1) & (F.col("step") == 1), 1).when(F.col("on") == 0, -1).otherwise(0).alias("d"))
    edge = edge.groupBy("point").agg(F.sum("d").alias("dm"))
    cum = Window.partitionBy(F.lit(0)).orderBy("point").rowsBetween(Window.unboundedPreceding, 0)  # one row a checkpoint
    held = lambda c: F.sum(F.coalesce(F.col(c), F.lit(0))).over(cum)
    return onlineness(s, checkpoints).join(grown, "point", "left").join(edge, "point", "left").select("point", "entries", "exact_counters", held("dx").alias("x_counters"), held("dy").alias("y_counters"), held("dm").alias("monitored"))


def onlineness_time(s: DataFrame, t: Thresholds, parts: int = 3) -> DataFrame:
    """``part, entries, method, seconds, us_per_entry, suspect_query_seconds``: the exact and the one-pass method on growing prefixes of the stream.

    ``suspect_query_seconds`` is the latency of the report over the finished tables (null for the exact method, which has none).
    """
    n, rows = s.count(), []
    for part in range(1, parts + 1):
        some = s.where(F.col("seq") <= n * part // parts)
        entries = n * part // parts
        got = metrics.timed(lambda some=some: exact.correlations(some, t), entries)
        rows.append((part, entries, "exact", got["seconds"], got["us_per_entry"], None))
        kept: dict = {}

        def build(some=some, kept=kept) -> DataFrame:
            x_table, y_table, _ = one_pass.run(some, t)
            kept["x"], kept["y"] = x_table, written(y_table, "y-table")
            return kept["y"]

        got = metrics.timed(build, entries)
        asked = metrics.timed(lambda kept=kept: suspects.query(kept["x"], kept["y"], t), entries)
        rows.append((part, entries, "one_pass", got["seconds"], got["us_per_entry"], asked["seconds"]))
    return s.sparkSession.createDataFrame(rows, "part int, entries bigint, method string, seconds double, us_per_entry double, suspect_query_seconds double")


def error_sources(s: DataFrame, t: Thresholds, ample: int) -> DataFrame:
    """``counters, monitor, found, truth, correct, recall, precision``: the rule's counters or ample ones, gated monitoring or all addresses.

    What ample counters take away is due to the summaries, what monitoring all takes away is due to the late start.
    """
    truth = written(exact.correlations(s, t).select("x", "y"), "truth")
    out = None
    for counters, size in (("rule", None), ("ample", ample)):
        for monitor in ("frequent", "all"):
            x_table, y_table, _ = one_pass.run(s, t, size, size, monitor=monitor)
            row = metrics.accuracy(suspects.query(x_table, y_table, t), truth).select(F.lit(counters).alias("counters"), F.lit(monitor).alias("monitor"), "found", "truth", "correct", "recall", "precision")
            out = row if out is None else out.unionByName(row)
    return out


def detectability(s: DataFrame, comparator: str = "strict") -> DataFrame:
    """``x, addresses, hits, least_share, k_found``: of each planted attack, how many addresses it is spread over and the largest tenth at which it is reported.

    ``s`` has ``x, y, planted``. A publisher with other traffic has a smaller share of its own; ``k_found`` is 0 where no tenth finds it.
    """
    bad = s.where("planted").groupBy("x").agg(F.count_distinct("y").alias("addresses"), F.count("*").alias("hits"))
    tenths = passing_tenths(s.select("x", "y"), comparator=comparator)
    best = tenths.join(s.where("planted").select("x", "y").distinct(), ["x", "y"], "left_semi").groupBy("x").agg(F.max(F.least("k_phi", "k_psi")).alias("k_found"))
    return bad.join(best, "x").select("x", "addresses", "hits", "k_found")


def reported(s: DataFrame, comparator: str = "strict") -> DataFrame:
    """``k_phi, k_psi, x`` for all hundred settings: the publishers reported at each."""
    t = passing_tenths(s, comparator=comparator)
    a, b = F.explode(F.sequence(F.lit(1), F.lit(10))), F.explode(F.sequence(F.lit(1), F.lit(10)))
    best = t.where("k_phi >= 1 and k_psi >= 1").groupBy("x", "k_phi", "k_psi").count().drop("count")
    g = best.select("x", "k_phi", "k_psi", a.alias("a")).where("a <= k_phi").select("x", "k_psi", "a", b.alias("b")).where("b <= k_psi")
    return g.select(F.col("a").alias("k_phi"), F.col("b").alias("k_psi"), "x").distinct()


def tradeoff(s: DataFrame, planted: DataFrame, comparator: str = "strict") -> DataFrame:
    """``k, qualified, reported, honest`` on the diagonal: publishers with ``F(x) psi >= 10`` and those reported, honest = none of their rows planted."""
    k = F.explode(F.sequence(F.lit(1), F.lit(10))).alias("k")
    fx = s.groupBy("x").agg(F.count("*").alias("fx")).select("x", "fx", k).where("fx * k >= 100")
    rep = reported(s, comparator).where("k_phi = k_psi").select(F.col("k_phi").alias("k"), "x", F.lit(1).alias("r"))
    bad = planted.where("planted").select("x").distinct().withColumn("bad", F.lit(1))
    m = fx.join(rep, ["k", "x"], "left").join(bad, "x", "left")
    one = F.coalesce("r", F.lit(0))
    return m.groupBy("k").agg(F.count("*").alias("qualified"), F.sum(one).alias("reported"), F.sum(F.when(F.col("bad").isNull(), one).otherwise(0)).alias("honest"))


def grid_shares(s: DataFrame, planted: DataFrame) -> DataFrame:
    """``k_phi, k_psi, qualified, reported, honest, reported_share, honest_share`` over the hundred settings.

    Only publishers with ``F(x) psi >= 10`` count. Shares: reported of qualified, honest of reported (0 where nobody is reported).
    """
    k = F.explode(F.sequence(F.lit(1), F.lit(10)))
    fx = s.groupBy("x").agg(F.count("*").alias("fx")).select("x", "fx", k.alias("k_psi")).where("fx * k_psi >= 100")
    bad = planted.where("planted").select("x").distinct().withColumn("bad", F.lit(1))
    who = reported(s).join(fx.select("x", "k_psi"), ["x", "k_psi"], "left_semi").join(bad, "x", "left")
    many = who.groupBy("k_phi", "k_psi").agg(F.count("*").alias("reported"), F.sum(F.when(F.col("bad").isNull(), 1).otherwise(0)).alias("honest"))
    base = fx.groupBy("k_psi").agg(F.count("*").alias("qualified")).select("k_psi", "qualified", k.alias("k_phi"))
    full = base.join(many, ["k_phi", "k_psi"], "left").fillna(0, ["reported", "honest"])
    share = lambda a, b: F.when(F.col(b) == 0, F.lit(0.0)).otherwise(F.col(a) / F.col(b))
    return full.select("k_phi", "k_psi", "qualified", "reported", "honest", share("reported", "qualified").alias("reported_share"), share("honest", "reported").alias("honest_share"))


def grid_medians(s: DataFrame) -> DataFrame:
    """One row: median, least and largest number of reported publishers over the hundred settings."""
    settings = s.sparkSession.range(100).select((F.expr("cast(id div 10 as int)") + 1).alias("k_phi"), (F.col("id") % 10 + 1).cast("int").alias("k_psi"))
    per = reported(s).groupBy("k_phi", "k_psi").agg(F.count("*").alias("n"))
    n = settings.join(per, ["k_phi", "k_psi"], "left").select(F.coalesce("n", F.lit(0)).alias("n"))
    return n.agg(F.median("n").alias("median_reported"), F.min("n").alias("min_reported"), F.max("n").alias("max_reported"))
