"""One pass over a stream: two chained stateful operators, and windows counted exactly.

The first operator is keyed by x and emits hits and transitions; the second is keyed by lanes of y and folds them for each y. Both keep
plain value state (packed arrays), cleared by processing rules alone. Within a micro-batch rows are sorted by ``seq``,
so a y's messages meet in arrival order whatever x they come from.
"""

from __future__ import annotations

import json
import sys
from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from paircorr.functions import summary as _summary
from paircorr.functions.storage import fresh_path, ship
from paircorr.functions.summary import SpaceSaving
from paircorr.functions.thresholds import Thresholds, passes
from paircorr.operators import one_pass as _replay
from paircorr.operators import suspects, two_pass
from paircorr.operators.one_pass import HIT, OFF, ON, StageX, StageY

#: Lanes that the y of a window are dealt into. A lane is one call and one state a micro-batch, with what is on in it.
LANES = 64
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def packed(s: SpaceSaving) -> list:
    """Counters as lists: item, count and error in order of count and last update."""
    return [[i, c, s.err[i]] for c in sorted(s.buckets) for i in s.buckets[c]]


def unpack(total: int, counters: list, m: int) -> SpaceSaving:
    return SpaceSaving.restored(m, total, counters)


class XSide(StatefulProcessor):
    def __init__(self, m: int, p: int, q: int, min_hits: int, ttl_ms: int | None):
        self.args, self.ttl_ms = (m, p, q, min_hits), ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("xside", "total bigint, counters string, on string", *([self.ttl_ms] if self.ttl_ms else []))

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        m, p, q, least = self.args
        stage = StageX(m, p, q, least)
        if self.state.exists():
            total, text, on = self.state.get()
            stage.summary = unpack(total, json.loads(text), m)
            for i in json.loads(on):
                stage.on[i] = stage.summary.cnt[i]
                stage.by_count[stage.on[i]].add(i)
            stage.bar = -(-p * total // q)
        batch = pd.concat(list(rows)).sort_values("seq")
        w, x, out = key[0], key[1], []
        for y, seq in zip(batch["y"].tolist(), batch["seq"].tolist(), strict=True):
            out += [(w, item, seq, kind, x) for item, kind in stage.feed(y)]
            out.append((w, y, seq, HIT, x))
        self.state.update((stage.summary.total, json.dumps(packed(stage.summary)), json.dumps(sorted(stage.on))))
        yield pd.DataFrame(out, columns=["w", "y", "seq", "kind", "x"])

    def close(self) -> None:
        pass


class YSide(StatefulProcessor):
    """All y of a lane: each that is on has a summary of its own, the others leave nothing and cost no call to the state."""

    def __init__(self, n: int, ttl_ms: int | None):
        self.n, self.ttl_ms = n, ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("yside", "monitored string", *([self.ttl_ms] if self.ttl_ms else []))

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        was, stages = self.state.exists(), {}
        if was:
            for r in json.loads(self.state.get()[0]):
                stages[r["y"]] = stage = StageY(self.n)
                stage.on, stage.summary = r["on"], unpack(r["total"], r["c"], self.n)
        before = set(stages)
        batch = pd.concat(list(rows))
        batch = batch[batch["y"].isin(before.union(batch.loc[batch["kind"] == ON, "y"].tolist()))]
        last = batch.groupby("y")["seq"].max().to_dict()
        batch = batch.sort_values(["seq", "kind"])
        for y, kind, x in zip(batch["y"].tolist(), batch["kind"].tolist(), batch["x"].tolist(), strict=True):
            stage = stages.get(y)
            if stage is None:
                if kind != ON:
                    continue
                stage = stages[y] = StageY(self.n)
            stage.feed(kind, x)
            if stage.on == 0:
                del stages[y]
        out = []
        for y, seq in last.items():
            if y in stages:
                total = stages[y].summary.total
                out += [(key[0], y, i, c, e, total, seq) for i, c, e in stages[y].summary.counters()]
            elif y in before:
                # it was monitored when the batch began: say that it is no longer; what was never monitored says nothing
                out.append((key[0], y, None, 0, 0, 0, seq))
        if stages:
            self.state.update((json.dumps([{"y": y, "on": g.on, "total": g.summary.total, "c": packed(g.summary)} for y, g in stages.items()]),))
        elif was:
            self.state.clear()
        yield pd.DataFrame(out, columns=["w", "y", "x", "cnt", "err", "total", "seq"]).astype({"x": "Int64"})

    def close(self) -> None:
        pass


SNAPSHOT = "w bigint, y bigint, x bigint, cnt bigint, err bigint, total bigint, seq bigint"


def one_pass(stream: DataFrame, t: Thresholds, window: str | None = None, ttl_ms: int | None = None) -> DataFrame:
    """A streaming frame of y-side snapshots ``(w, y, x, cnt, err, total, seq)``: the state of each monitored y touched by a micro-batch.

    The latest ``seq`` of a y holds; a row without x says that it is monitored no longer. ``stream`` has ``x, y`` (BIGINT) and ``seq``; with
    ``window`` also ``ts``, and every window (``w`` is its start in seconds, 0 without) begins with structures of its own.
    ``ttl_ms`` lets the state of windows that get no more rows go; it needs a trigger that goes on, since a stream that minds the clock has always another batch to run. Hits are forwarded for every y, since only the second operator knows which are on; those of others leave no state and no output.
    """
    spark = stream.sparkSession
    ship(spark)
    # the worker that prepares a stateful stream does not get shipped files: what it needs travels with the processor
    for module in (_summary, _replay, sys.modules[__name__]):
        cloudpickle.register_pickle_by_value(module)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKS)
    p, q = t.reduced.numerator, t.reduced.denominator
    w = F.window("ts", window)["start"].cast("bigint") if window else F.lit(0).cast("bigint")
    mode = "ProcessingTime" if ttl_ms else "None"
    messages = stream.select(w.alias("w"), "x", "y", "seq").groupBy("w", "x").transformWithStateInPandas(XSide(t.m, p, q, t.min_hits, ttl_ms), "w bigint, y bigint, seq bigint, kind int, x bigint", "Append", mode)
    messages = messages.withColumn("lane", F.pmod(F.xxhash64("y"), F.lit(LANES)).cast("int"))
    return messages.groupBy("w", "lane").transformWithStateInPandas(YSide(t.n, ttl_ms), SNAPSHOT, "Append", mode)


def run_files(spark: SparkSession, path: str, schema: str, build, t: Thresholds, name: str = "stream", window: str | None = None) -> tuple[DataFrame, str]:
    """Run the one-pass stream over the files of ``path`` until none is left: the y-side snapshots it wrote, and its checkpoint.

    ``build`` turns the raw stream into ``(x, y, seq[, ts])``. Output and checkpoint lie in the shared folder; a file is a micro-batch, in the order of writing.
    """
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    out, mark = fresh_path(spark, f"{name}-out"), fresh_path(spark, f"{name}-checkpoint")
    q = one_pass(build(raw), t, window).writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", mark).trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return spark.read.schema(SNAPSHOT).parquet(out), mark


def latest(snapshots: DataFrame) -> DataFrame:
    """The y-table of the last snapshot of each y."""
    last = snapshots.groupBy("w", "y").agg(F.max("seq").alias("seq"))
    return snapshots.join(last, ["w", "y", "seq"]).where("x is not null").select("w", "y", "x", "cnt", "err", "total")


def live_tables(spark: SparkSession, checkpoint: str) -> tuple[DataFrame, DataFrame]:
    """``(x_table, y_table)`` with ``w``, read from the state of a running or ended stream at its last committed micro-batch.

    The last operator of a chain is number 0, so the x side is number 1.
    """
    spark.streams.active  # noqa: B018  a fresh session starts its state coordinator here

    def held(operator: int, name: str) -> DataFrame:
        return spark.read.format("statestore").option("operatorId", operator).option("stateVarName", name).load(checkpoint)

    def counters(rows: DataFrame, key: str, other: str) -> DataFrame:
        return rows.select("w", key, "total", F.explode("c").alias("c")).select("w", key, F.col("c")[0].alias(other), F.col("c")[1].alias("cnt"), F.col("c")[2].alias("err"), "total")

    x_side = held(1, "xside").select("key.w", "key.x", F.col("value.total").alias("total"), F.from_json("value.counters", "array<array<bigint>>").alias("c"))
    of = F.from_json("value.monitored", "array<struct<y:bigint,on:int,total:bigint,c:array<array<bigint>>>>")
    y_side = held(0, "yside").select("key.w", F.explode(of).alias("r")).select("w", "r.y", "r.total", "r.c")
    return counters(x_side, "x", "y"), counters(y_side, "y", "x")


def live_suspects(spark: SparkSession, checkpoint: str, t: Thresholds, phi: str | None = None, psi: str | None = None) -> DataFrame:
    """The report over a stream's state, per window: ``w`` beside the columns of the suspect query."""
    x_table, y_table = live_tables(spark, checkpoint)
    key = lambda df, c: df.withColumn(c, F.struct("w", F.col(c).alias("v"))).drop("w")
    got = suspects.query(key(x_table, "x"), key(y_table, "x"), t, phi, psi)
    return got.select(F.col("x.w").alias("w"), F.col("x.v").alias("x"), *(c for c in got.columns if c != "x"))


def first_hits(stream: DataFrame, keys: list[str], delay: str) -> DataFrame:
    """A stream without the hits that repeat their keys within ``delay`` of the first; state older than the watermark goes."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


def follows(first: DataFrame, second: DataFrame, keys: list[str], seconds: int, delay: str = "10 minutes") -> DataFrame:
    """Interval join of two streams ``(keys, ts, seq)``: ``keys, first_seq, second_seq``, the second within ``seconds`` after the first.

    Both sides are held only as long as the watermarks and the interval ask for.
    """
    a = first.select(*(F.col(k).alias(f"_{k}") for k in keys), F.col("ts").alias("t1"), F.col("seq").alias("first_seq")).withWatermark("t1", delay)
    b = second.select(*keys, F.col("ts").alias("t2"), F.col("seq").alias("second_seq")).withWatermark("t2", delay)
    same = " and ".join(f"_{k} = {k}" for k in keys)
    return a.join(b, F.expr(f"{same} and t2 >= t1 and t2 <= t1 + interval {seconds} seconds")).select(*keys, "first_seq", "second_seq")


def exact_windows(s: DataFrame, t: Thresholds, window: str = "1 hour", watermark: str | None = None) -> DataFrame:
    """Exact pairs of each tumbling window; on a stream, pair counts per window are what is kept, late rows are left to the watermark.

    ``start, x, y, fxy, fx, fy`` on a batch frame; on a streaming frame the pair counts ``start, x, y, fxy`` of closed windows.
    """
    if s.isStreaming:
        s = s.withWatermark("ts", watermark or "10 minutes")
        c = s.groupBy(F.window("ts", window).alias("w"), "x", "y").agg(F.count("*").alias("fxy"))
        return c.select(F.col("w.start").alias("start"), "x", "y", "fxy")
    c = s.groupBy(F.window("ts", window).alias("w"), "x", "y").agg(F.count("*").alias("fxy")).select(F.col("w.start").alias("start"), "x", "y", "fxy")
    return of_counts(c, t)


def of_counts(c: DataFrame, t: Thresholds) -> DataFrame:
    """The report test on pair counts of windows ``start, x, y, fxy``."""
    fx = c.groupBy("start", "x").agg(F.sum("fxy").alias("fx"))
    cand = c.join(fx, ["start", "x"]).where(passes(F.col("fxy"), F.col("fx"), t.x, t.comparator))
    fy = c.groupBy("start", "y").agg(F.sum("fxy").alias("fy"))
    return cand.join(fy, ["start", "y"]).where(passes(F.col("fxy"), F.col("fy"), t.y, t.comparator)).select("start", "x", "y", "fxy", "fx", "fy")


def windows_of_files(spark: SparkSession, path: str, schema: str, build, t: Thresholds, window: str = "1 hour") -> DataFrame:
    """Exact pairs of every window of a file stream: counts of closed windows go to a table, the last open ones follow from a final empty batch's watermark.

    Windows that the watermark has not closed by the end, or has closed with rows missing (files out of the order of time), are counted
    from the files themselves: a window of the stream holds only where its rows add up to those of the files.
    """
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    out, mark = fresh_path(spark, "windows-out"), fresh_path(spark, "windows-checkpoint")
    q = exact_windows(build(raw), t, window).writeStream.format("parquet").outputMode("append").option("path", out).option("checkpointLocation", mark).trigger(availableNow=True).start()
    q.awaitTermination()
    closed = spark.read.schema("start timestamp, x bigint, y bigint, fxy bigint").parquet(out)
    batch = build(spark.read.schema(schema).parquet(path))
    batch = batch.withColumn("start", F.window("ts", window)["start"])
    whole = batch.groupBy("start").agg(F.count("*").alias("n"))
    done = closed.groupBy("start").agg(F.sum("fxy").alias("n")).join(whole, ["start", "n"]).select("start")
    rest = batch.join(done, "start", "left_anti").groupBy("start", "x", "y").agg(F.count("*").alias("fxy"))
    closed = closed.join(done, "start", "left_semi")
    return of_counts(closed.unionByName(rest), t)


class ClosedWindows:
    """``foreachBatch`` writer for the two-pass method on each window once it is closed.

    Rows of a micro-batch go to a spool under the batch's number and their window, so a batch that is run again overwrites its own rows and
    a window reads its own files alone. A window is closed when an entry later than its end by ``delay`` seconds has come; then
    ``sink(pairs, start)`` gets its pairs, once. Rows that come for a closed window are too late and are counted in ``late``.
    """

    def __init__(self, spark: SparkSession, t: Thresholds, seconds: int, sink, delay: int = 600):
        self.t, self.seconds, self.sink, self.delay = t, seconds, sink, delay
        self.spool = fresh_path(spark, "windows-spool")
        self.newest, self.closed, self.late = None, None, 0

    def __call__(self, batch: DataFrame, number: int) -> None:
        timed = batch.select("x", "y", F.unix_seconds("ts").alias("at")).withColumn("w", F.expr(f"at - pmod(at, {self.seconds})"))
        timed.repartition("w").write.mode("overwrite").partitionBy("w").parquet(f"{self.spool}/batch={number}")
        rows = self._rows(batch.sparkSession).where(F.col("batch") == number)
        if self.closed is not None:
            self.late += rows.where(F.col("w") + self.seconds <= self.closed).count()
        top = rows.agg(F.max("at").alias("at")).first()["at"]
        self.newest = max((v for v in (self.newest, top) if v is not None), default=None)
        if self.newest is not None:
            self.close(batch.sparkSession, self.newest - self.delay)

    def _rows(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema("x bigint, y bigint, at bigint, batch bigint, w bigint").parquet(self.spool)

    def close(self, spark: SparkSession, until: int | None = None) -> None:
        """Report the windows that end by ``until``; all that are left without it."""
        rows = self._rows(spark)
        end = F.col("w") + self.seconds
        open_ones = rows.where(end > self.closed) if self.closed is not None else rows
        ended = open_ones.where(end <= until) if until is not None else open_ones
        for r in ended.select("w").distinct().orderBy("w").collect():  # one row a window that is open
            self.sink(two_pass.correlations(rows.where(F.col("w") == r["w"]).select("x", "y"), self.t), r["w"])
            self.closed = r["w"] + self.seconds


__all__ = ["OFF", "ON", "ClosedWindows", "exact_windows", "first_hits", "follows", "latest", "live_suspects", "live_tables", "one_pass", "run_files", "windows_of_files"]
