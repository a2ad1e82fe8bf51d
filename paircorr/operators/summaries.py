"""Summaries per key: ``(key, total, counters array<struct<item, cnt, err>>)``.

Rows are sorted by key and folded with one summary in hand, so memory is the counters, however long a key's traffic is.
A hot key can be cut into lanes by its item; an item lives in one lane, so lanes are united, not merged.
"""

from __future__ import annotations

from dataclasses import replace
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from paircorr.functions.summary import SCHEMES, SpaceSaving, merge
from paircorr.functions.thresholds import Thresholds, passes
from paircorr.operators.keyed import folded


def lane_of(y: Column, lanes: int) -> Column:
    return F.pmod(F.crc32(y.cast("string").cast("binary")), F.lit(lanes)).cast("int")


def kinds_of(df: DataFrame) -> dict[str, str]:
    return {f.name: f.dataType.simpleString() for f in df.schema.fields}


def ample(s: DataFrame, t: Thresholds) -> Thresholds:
    """``t`` with so many counters a key that no summary of the stream evicts: no key has more partners than entries.

    Counters are made as items come, so only those in use take memory.
    """
    most = {k: s.groupBy(k).agg(F.count("*").alias("n")).agg(F.max("n").alias("n")).first()["n"] or 0 for k in ("x", "y")}
    return replace(t, own_m=max(t.m, most["x"]), own_n=max(t.n, most["y"]))


def build(s: DataFrame, key: str, item: str, m: int | list[int], scheme: str = "space_saving", weighted: bool = False, lanes: int = 1, by: list[str] | None = None) -> DataFrame:
    """``[by,] [g,] key, lane, total, counters`` per key and lane; entries are fed in ``seq`` order if the stream has one, else in order of the item.

    ``weighted`` counts equal pairs first (map-side), so that a summary takes one weighted entry per pair. ``by`` columns are independent
    streams in one plan. A list of sizes builds a summary of each (``g`` is its place) in the same pass, unless ``by`` holds a
    column ``g``, which then tells the size to take.
    """
    by = by or []
    ordered = "seq" in s.columns and not weighted
    rows = s.select(*by, F.col(key).alias("key"), F.col(item).alias("item"), *(["seq"] if ordered else []))
    if weighted:
        rows = rows.groupBy(*by, "key", "item").agg(F.count("*").alias("w"))
    rows = rows.withColumn("lane", lane_of(F.col("item"), lanes) if lanes > 1 else F.lit(0))
    kinds, told = kinds_of(rows), "g" in by
    sizes = m if isinstance(m, list) else [m]
    grid = isinstance(m, list) and not told
    keys = [*by, "key", "lane"]

    def start(k: tuple) -> list:
        return [SCHEMES[scheme](sizes[k[by.index("g")]])] if told else [SCHEMES[scheme](z) for z in sizes]

    def feed(state: list, cols: dict, emit) -> None:
        for one in state:
            add = one.add
            if weighted:
                for i, w in zip(cols["item"], cols["w"], strict=True):
                    add(i, w)
            else:
                for i in cols["item"]:
                    add(i)

    def finish(state: list, k: tuple, emit) -> int:
        held = 0
        for g, one in enumerate(state):
            counters = [{"item": i, "cnt": c, "err": e} for i, c, e in one.counters()]
            emit((*k[: len(by)], *([g] if grid else []), k[-2], k[-1], one.total, counters))
            held += len(counters)
        return held

    schema = ", ".join([*(f"{b} {kinds[b]}" for b in by), *(["g int"] if grid else []), f"key {kinds['key']}", "lane int", "total bigint", f"counters array<struct<item:{kinds['item']},cnt:bigint,err:bigint>>"])
    return folded(rows, keys, ["seq" if ordered else "item"], schema, start, feed, finish)


def merged(summaries: DataFrame, m: int) -> DataFrame:
    """``key, lane, total, counters``: one summary of ``m`` counters per key from several ones (of parts of a stream) of ``m`` counters each."""
    kinds = kinds_of(summaries)

    def start(k: tuple) -> list:
        return []

    def feed(state: list, cols: dict, emit) -> None:
        for total, held in zip(cols["total"], cols["counters"], strict=True):
            state.append(SpaceSaving.restored(m, total, [(c["item"], c["cnt"], c["err"]) for c in held]))
        if len(state) > 8:
            state[:] = [merge(state, m)]

    def finish(state: list, k: tuple, emit) -> None:
        one = merge(state, m)
        emit((k[0], 0, one.total, [{"item": i, "cnt": c, "err": e} for i, c, e in one.counters()]))

    return folded(summaries.select("key", "total", "counters"), ["key"], ["total"], f"key {kinds['key']}, lane int, total bigint, counters {kinds['counters']}", start, feed, finish)


def counters(summaries: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``[by,] key, lane, total, item, cnt, err, rank``: one row per counter."""
    by = by or []
    rows = summaries.select(*by, "key", "lane", "total", F.posexplode("counters").alias("rank", "c"))
    return rows.select(*by, "key", "lane", "total", "c.item", "c.cnt", "c.err", (F.col("rank") + 1).alias("rank"))


def frequent(summaries: DataFrame, t: Fraction | list[Fraction], comparator: str = "strict", by: list[str] | None = None) -> DataFrame:
    """Counters over the bar of their key's whole total, and whether their lower bound passes too. A list of bars goes by column ``g`` of ``by``."""
    by = by or []
    whole = summaries.groupBy(*by, "key").agg(F.sum("total").alias("whole"))
    rows = counters(summaries, by).join(whole, [*by, "key"])
    bars = t if isinstance(t, list) else [t]
    p, q = (F.element_at(F.array(*(F.lit(v).cast("long") for v in vs)), F.col("g") + 1 if isinstance(t, list) else F.lit(1)) for vs in ([b.numerator for b in bars], [b.denominator for b in bars]))
    rows = rows.where(passes(F.col("cnt"), F.col("whole"), (p, q), comparator))
    return rows.select(*by, "key", "item", "cnt", "err", F.col("whole").alias("total"), passes(F.col("cnt") - F.col("err"), F.col("whole"), (p, q), comparator).alias("guaranteed"))
