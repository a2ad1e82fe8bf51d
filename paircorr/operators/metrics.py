"""Cost and accuracy measures. Ratios of an empty base are 1 for accuracy and 0 for shares."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from paircorr.functions.storage import written
from paircorr.functions.thresholds import Thresholds
from paircorr.operators import exact


def _share(hit: str, base: str, empty: float = 1.0):
    return F.when(F.col(base) == 0, F.lit(empty)).otherwise(F.col(hit) / F.col(base))


def accuracy(found: DataFrame, truth: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``found, truth, correct, recall, precision`` per ``by`` (all rows without it) of sets of pairs ``(x, y)``."""
    by = by or []
    f = found.select(*by, "x", "y").distinct().withColumn("f", F.lit(1))
    t = truth.select(*by, "x", "y").distinct().withColumn("t", F.lit(1))
    both = f.join(t, [*by, "x", "y"], "full")
    c = both.groupBy(*by).agg(*(F.coalesce(F.sum(e), F.lit(0)).alias(n) for n, e in (("found", F.coalesce("f", F.lit(0))), ("truth", F.coalesce("t", F.lit(0))), ("correct", F.coalesce(F.col("f") * F.col("t"), F.lit(0))))))
    return c.withColumn("recall", _share("correct", "truth")).withColumn("precision", _share("correct", "found"))


def recall(found: DataFrame, truth: DataFrame) -> float:
    return accuracy(found, truth).first()["recall"]


def precision(found: DataFrame, truth: DataFrame) -> float:
    return accuracy(found, truth).first()["precision"]


def space(s: DataFrame, t: Thresholds) -> DataFrame:
    """``method, counters, bytes``: counters that each method holds at the end, counted in the summaries it has built.

    A counter is taken for 24 bytes: two keys and a count, or an item, a count and an error.
    """
    from paircorr.operators import one_pass, two_pass

    exactly = exact.pair_counts(s).agg(F.count("*").alias("counters")).select(F.lit("exact").alias("method"), "counters", (F.col("counters") * 24).alias("bytes"))
    _, x_side, y_side = two_pass.run_grid(s, [t])
    two = x_side.select(F.size("counters").alias("n")).unionByName(y_side.select(F.size("counters").alias("n"))).agg(F.sum("n").cast("long").alias("counters"))
    x_table, y_table, _ = one_pass.run(s, t)
    one = x_table.select("cnt").unionByName(y_table.select("cnt")).agg(F.count("*").alias("counters"))
    for method, df in (("two_pass", two), ("one_pass", one)):
        exactly = exactly.unionByName(df.select(F.lit(method).alias("method"), "counters", (F.col("counters") * 24).alias("bytes")))
    return exactly


def ratio(a, b):
    """A column ratio; null over an empty base."""
    return F.when(b == 0, F.lit(None).cast("double")).otherwise(a / b)


def space_bound(t: Thresholds, publishers: int, method: str) -> int:
    """Analytic bound on counters: ``A1 (1/eps + 1/(phi eta))``, with the reduced threshold for the one-pass method."""
    lead = t.x if method == "two_pass" else t.reduced
    return int(publishers * (1 / t.error_x + 1 / (lead * t.error_y)))


def timed(run: Callable[[], DataFrame], entries: int) -> dict:
    """Wall clock of a full evaluation: seconds, entries a second, microseconds an entry, and whether 50 of these hold."""
    begun = time.perf_counter()
    rows = run().count()
    took = time.perf_counter() - begun
    return {"seconds": took, "rows": rows, "entries_per_s": entries / took, "us_per_entry": took / max(1, entries) * 1e6, "within_50_us": took / max(1, entries) * 1e6 <= 50}


def pass_split(first: dict, second: dict) -> float:
    """Share of the second pass in the time of both."""
    return second["seconds"] / (first["seconds"] + second["seconds"])


def increments(s: DataFrame, group: DataFrame) -> DataFrame:
    """Counter updates per dimension: every entry on the x side, entries of the group on the y side."""
    n = s.agg(F.count("*").alias("x_side"))
    y = s.join(group.select("y").distinct(), "y", "left_semi").agg(F.count("*").alias("y_side"))
    return n.join(F.broadcast(y))


def monitoring(transitions: DataFrame) -> DataFrame:
    """``ever, at_end, rises, falls, most`` of transitions ``(y, seq, step)``; ``most`` is the largest number of y monitored at once."""
    run = Window.partitionBy("y").orderBy("seq", "step").rowsBetween(Window.unboundedPreceding, 0)
    t = transitions.withColumn("on", F.sum("step").over(run))
    per = t.groupBy("y").agg(F.sum("step").alias("left"), F.sum(F.when(F.col("step") > 0, 1).otherwise(0)).alias("up"), F.sum(F.when(F.col("step") < 0, 1).otherwise(0)).alias("down"))
    one = per.agg(F.count("*").alias("ever"), F.sum(F.when(F.col("left") > 0, 1).otherwise(0)).alias("at_end"), F.sum("up").alias("rises"), F.sum("down").alias("falls"))
    edge = t.select("seq", F.when((F.col("on") == 1) & (F.col("step") == 1), 1).when(F.col("on") == 0, -1).otherwise(0).alias("d")).where("d <> 0").groupBy("seq").agg(F.sum("d").alias("d"))
    return one.join(F.broadcast(running_maximum(edge)))


def running_maximum(edge: DataFrame, parts: int = 64) -> DataFrame:
    """``most``: the largest running sum of ``d`` by ``seq``; ranges of ``seq`` are summed apart and then set one after the other."""
    ends = edge.agg(F.min("seq").alias("lo"), F.max("seq").alias("hi"))  # one row
    cut = edge.join(F.broadcast(ends)).select("seq", "d", F.expr(f"(seq - lo) * {parts} div (hi - lo + 1)").alias("part"))
    run = Window.partitionBy("part").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    per = cut.withColumn("r", F.sum("d").over(run)).groupBy("part").agg(F.max("r").alias("top"), F.sum("d").alias("d"))
    before = Window.partitionBy(F.lit(0)).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    return per.withColumn("before", F.coalesce(F.sum("d").over(before), F.lit(0))).agg(F.coalesce(F.max(F.col("before") + F.col("top")), F.lit(0)).alias("most"))


def summary_error(counters: DataFrame, s: DataFrame, m: int) -> DataFrame:
    """Violations of a summary's promises against exact counts, in one row: all must be 0."""
    c = exact.pair_counts(s).select(F.col("x").alias("key"), F.col("y").alias("item"), "fxy")
    total = s.groupBy(F.col("x").alias("key")).agg(F.count("*").alias("fx"))
    low = counters.groupBy("key").agg(F.min("cnt").alias("low"), F.count("*").alias("held"), F.sum("cnt").alias("sum")).join(total, "key")
    bad = counters.join(c, ["key", "item"], "left").join(low.select("key", "low"), "key")
    f = F.coalesce("fxy", F.lit(0))
    one = bad.agg(F.sum(F.when((F.col("cnt") < f) | (F.col("cnt") - F.col("err") > f), 1).otherwise(0)).alias("bounds"), F.sum(F.when(F.col("err") > F.col("low"), 1).otherwise(0)).alias("errors"))
    two = low.agg(F.sum(F.when(F.col("sum") != F.col("fx"), 1).otherwise(0)).alias("sums"), F.sum(F.when((F.col("held") == m) & (F.col("low") * m > F.col("fx")), 1).otherwise(0)).alias("minima"))
    return one.join(F.broadcast(two))


def merge_error(merged: DataFrame, s: DataFrame, m: int, t: Thresholds) -> DataFrame:
    """Violations of a merged summary's promises in one row: counts outside their bounds, errors over ``total / m``, frequent items that are missing."""
    from paircorr.operators import summaries

    c = exact.pair_counts(s).select(F.col("x").alias("key"), F.col("y").alias("item"), "fxy")
    held = summaries.counters(merged)
    bad = held.join(c, ["key", "item"], "left").withColumn("f", F.coalesce("fxy", F.lit(0)))
    one = bad.agg(F.count_if((F.col("cnt") < F.col("f")) | (F.col("cnt") - F.col("err") > F.col("f"))).alias("bounds"), F.count_if(F.col("err") * m > F.col("total")).alias("errors"))
    truth = exact.frequent_for_x(s, t).select(F.col("x").alias("key"), F.col("y").alias("item"))
    return one.join(F.broadcast(truth.join(summaries.frequent(merged, t.x).select("key", "item"), ["key", "item"], "left_anti").agg(F.count("*").alias("missed"))))


def compare_schemes(s: DataFrame, t: Thresholds, m: int, schemes: tuple[str, ...]) -> DataFrame:
    """``scheme, counters, reported, truth, missed, undercounted, most_error``: frequent-item schemes of ``m`` counters per x side by side.

    ``missed`` are frequent items that are not reported, ``undercounted`` counters below the true count, ``most_error`` the largest overestimate.
    """
    from paircorr.operators import summaries

    c = exact.pair_counts(s).select(F.col("x").alias("key"), F.col("y").alias("item"), "fxy")
    truth = exact.frequent_for_x(s, t).select(F.col("x").alias("key"), F.col("y").alias("item"))
    total = truth.agg(F.count("*").alias("truth"))
    out = None
    for scheme in schemes:
        built = written(summaries.build(s, "x", "y", m, scheme), "scheme")
        got = summaries.frequent(built, t.x, t.comparator).select("key", "item")
        held = summaries.counters(built).join(c, ["key", "item"], "left").withColumn("over", F.col("cnt") - F.coalesce("fxy", F.lit(0)))
        one = held.agg(F.count("*").alias("counters"), F.count_if(F.col("over") < 0).alias("undercounted"), F.max("over").alias("most_error"))
        row = one.join(F.broadcast(got.agg(F.count("*").alias("reported")))).join(F.broadcast(total)).join(F.broadcast(truth.join(got, ["key", "item"], "left_anti").agg(F.count("*").alias("missed"))))
        row = row.select(F.lit(scheme).alias("scheme"), "counters", "reported", "truth", "missed", "undercounted", "most_error")
        out = row if out is None else out.unionByName(row)
    return out


def attack_profile(suspects: DataFrame, s: DataFrame) -> DataFrame:
    """Addresses per reported publisher and cookies per reported pair: ``(x, addresses, pairs_many_cookies)``."""
    cookies = s.join(suspects.select("x", "y"), ["x", "y"], "left_semi").groupBy("x", "y").agg(F.count_distinct("cookie").alias("cookies"))
    return cookies.groupBy("x").agg(F.count("*").alias("addresses"), F.sum(F.when(F.col("cookies") > 1, 1).otherwise(0)).alias("pairs_many_cookies"))


def attack_shares(profile: DataFrame, few: int = 8) -> DataFrame:
    """One row: frauds, those from at most ``few`` addresses, and those with several cookies, of all and of those from few addresses."""
    is_few, several = F.col("addresses") <= few, F.col("pairs_many_cookies") > 0
    many = lambda c: F.sum(F.when(c, 1).otherwise(0))
    c = profile.agg(F.count("*").alias("frauds"), F.coalesce(many(is_few), F.lit(0)).alias("few"), F.coalesce(many(several), F.lit(0)).alias("several"), F.coalesce(many(is_few & several), F.lit(0)).alias("few_several"))
    share = lambda a, b: _share(a, b, 0.0)
    return c.select("*", share("few", "frauds").alias("few_share"), share("several", "frauds").alias("several_share"), share("few_several", "few").alias("several_share_of_few"))


def sales_profile(s: DataFrame, suspects: DataFrame, cents_per_hit: int, visible: list | None = None) -> DataFrame:
    """``x, hits, sales, seen_hits, seen_sales, suspect, meager, verdict`` per publisher.

    Sales are known for the ``visible`` advertisers only (all without it). ``meager``: all sales stay under a bar per hit. ``verdict`` on a suspect from what
    is visible: fraud without a visible sale, honest with one, open where no visible advertiser had traffic; null for the others.
    """
    see = F.col("advertiser").isin(visible) if visible is not None else F.lit(True)
    per = s.groupBy("x").agg(
        F.count("*").alias("hits"), F.sum("sale_cents").alias("sales"), F.sum(F.when(see, 1).otherwise(0)).alias("seen_hits"), F.sum(F.when(see, F.col("sale_cents")).otherwise(0)).alias("seen_sales")
    )
    per = per.join(suspects.select("x").distinct().withColumn("suspect", F.lit(True)), "x", "left").withColumn("suspect", F.coalesce("suspect", F.lit(False)))
    verdict = F.when(~F.col("suspect"), F.lit(None)).when(F.col("seen_hits") == 0, F.lit("open")).when(F.col("seen_sales") == 0, F.lit("fraud")).otherwise(F.lit("honest"))
    return per.select("*", (F.col("sales") < F.col("hits") * cents_per_hit).alias("meager"), verdict.alias("verdict"))


def ip_ratio(s: DataFrame) -> DataFrame:
    """Distinct y over entries."""
    return s.agg(F.count("*").alias("entries"), F.count_distinct("y").alias("addresses")).withColumn("ratio", F.col("addresses") / F.col("entries"))


def stationarity(s: DataFrame, parts: int, n: int) -> DataFrame:
    """Counts of each equal part of the stream per x: how evenly its traffic arrives."""
    part = F.expr(f"(seq - 1) * {parts} div {n}")
    c = s.groupBy("x", part.alias("part")).agg(F.count("*").alias("f"))
    total = c.groupBy("x").agg(F.sum("f").alias("fx"))
    return c.join(total, "x")


def stationarity_of_pairs(s: DataFrame, start: int, n: int, least: int = 1) -> DataFrame:
    """The premise of the one-pass guarantee: what share of each pair, x and y comes after entry ``start``, against that of the stream.

    ``x, y, fxy, tail_xy, tail_x, tail_y, fx, fy, drift`` for pairs with ``least`` hits; ``drift`` is the pair's share of late hits minus the stream's.
    """
    late = F.sum(F.when(F.col("seq") > start, 1).otherwise(0))
    c = s.groupBy("x", "y").agg(F.count("*").alias("fxy"), late.alias("tail_xy"))
    fx = s.groupBy("x").agg(F.count("*").alias("fx"), late.alias("tail_x"))
    fy = s.groupBy("y").agg(F.count("*").alias("fy"), late.alias("tail_y"))
    both = c.where(F.col("fxy") >= least).join(fx, "x").join(fy, "y")
    return both.select("x", "y", "fxy", "tail_xy", "fx", "tail_x", "fy", "tail_y", (F.col("tail_xy") / F.col("fxy") - F.lit(n - start) / F.lit(n)).alias("drift"))


def observed_increments(s: DataFrame, name: str = "increments"):
    """The stream with an observation that counts its entries as they flow, and the observation to read."""
    from pyspark.sql import Observation

    o = Observation(name)
    return s.observe(o, F.count(F.lit(1)).alias("entries")), o
