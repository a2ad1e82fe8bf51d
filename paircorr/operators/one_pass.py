"""The one-pass method replayed in arrival order.

The sequential loop falls apart into two keyed stages without shared state. The summary of an x depends on
its own entries only; a y's activation count and summary depend only on the transitions that name it and its
hits, in arrival order. So stage X, keyed by x, emits messages (y, seq, kind, x), and stage Y, keyed by y, folds
them in the order (seq, off before on before hit). The result equals the loop entry for entry. Both stages are folds of sorted rows:
a task holds the counters of one key and one batch of rows.

Several settings, and several independent streams, are replayed in the same pass.
"""

from __future__ import annotations

from collections import Counter, defaultdict

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from paircorr.functions.storage import written
from paircorr.functions.summary import SpaceSaving
from paircorr.functions.thresholds import Thresholds
from paircorr.operators.keyed import folded
from paircorr.operators.summaries import kinds_of
from paircorr.operators.two_pass import BROADCAST_GROUP

#: Kinds of messages. FINAL rows are the counters at the end, GONE names an item that lost its counter, MARK rows count counters along the stream.
OFF, ON, HIT, FINAL, GONE, MARK = 0, 1, 2, 3, 4, 5


class StageX:
    """One x: its summary, and which of its items are on. ``feed`` gives the transitions of an entry."""

    def __init__(self, m: int, p: int, q: int, min_hits: int = 0):
        self.summary, self.p, self.q, self.min_hits = SpaceSaving(m), p, q, min_hits
        self.on: dict = {}  # item -> its count
        self.by_count: dict[int, set] = defaultdict(set)
        self.bar = 0
        self.gone = None

    def feed(self, y) -> list[tuple]:
        s, out = self.summary, []
        self.gone = gone = s.add(y)
        if gone is not None and gone in self.on:
            self._drop(gone)
            out.append((gone, OFF))
        if y in self.on:
            self.by_count[self.on[y]].discard(y)
            self.on[y] = s.cnt[y]
            self.by_count[s.cnt[y]].add(y)
        # the least count that still reaches the reduced share; it moves by one step at most
        bar = -(-self.p * s.total // self.q)
        for c in range(self.bar, bar):
            for i in sorted(self.by_count.pop(c, ()), key=str):
                del self.on[i]
                out.append((i, OFF))
        self.bar = bar
        if y not in self.on and s.cnt[y] >= bar and s.total >= self.min_hits:
            self.on[y] = s.cnt[y]
            self.by_count[s.cnt[y]].add(y)
            out.append((y, ON))
        return out

    def _drop(self, item) -> None:
        self.by_count[self.on.pop(item)].discard(item)


class StageY:
    """One y: how many x it is on for, and its summary while there is one.

    ``collect`` starts a summary with what every x holds of the y just then, told by the counts that come with hits.
    """

    def __init__(self, n: int, always: bool = False, collect: bool = False):
        self.n, self.on, self.always = n, int(always), always
        self.summary = SpaceSaving(n) if always else None
        self.known: dict | None = {} if collect else None

    def feed(self, kind: int, x, cnt: int | None = None) -> None:
        if kind == HIT:
            if self.on > 0:
                self.summary.add(x)
            if self.known is not None:
                self.known[x] = cnt
        elif kind == GONE:
            self.known.pop(x, None)
        elif not self.always:
            self.on += 1 if kind == ON else -1
            if self.on == 1 and kind == ON:
                self.summary = SpaceSaving(self.n)
                if self.known is not None:
                    # the entry that turned it on follows as a hit of its own
                    for other, c in sorted({**self.known, x: cnt - 1}.items(), key=lambda r: (r[1], str(r[0]))):
                        if c > 0:
                            self.summary.add(other, c)
            elif self.on == 0:
                self.summary = None


def _x_setting(t: Thresholds, m: int | None) -> tuple[int, int, int, int]:
    return (m or t.m, t.reduced.numerator, t.reduced.denominator, t.min_hits)


def stage_x(s: DataFrame, t: Thresholds | list[Thresholds], m: int | None = None, until: int | None = None, by: list[str] | None = None, hits: bool = False, marks: tuple[int, int] | None = None) -> DataFrame:
    """``kind, [by,] [g,] x, y, seq, cnt, err, total``: transitions (OFF, ON) and final counters (FINAL) of every x, in one pass.

    A list of settings replays them side by side (``g`` is the place). ``hits`` sends every entry with its count, and items that lost
    their counter. ``marks=(entries, parts)`` adds how many more counters are in use in each part of the stream (``seq`` is the part).
    """
    by, grid = by or [], isinstance(t, list)
    settings = [_x_setting(one, m) for one in (t if grid else [t])]
    rows = s.select(*by, "x", "y", "seq")
    if until is not None:
        rows = rows.where(F.col("seq") <= until)
    kinds = kinds_of(rows)

    def start(k: tuple) -> tuple:
        head = [(*k[:-1], *([g] if grid else [])) for g in range(len(settings))]
        return k[-1], head, [StageX(*z) for z in settings], [Counter() for _ in settings]

    def feed(state: tuple, cols: dict, emit) -> None:
        x, heads, stages, used = state
        for head, stage, new in zip(heads, stages, used, strict=True):
            cnt = stage.summary.cnt
            for y, seq in zip(cols["y"], cols["seq"], strict=True):
                before = len(cnt)
                for item, kind in stage.feed(y):
                    emit((kind, *head, x, item, seq, cnt.get(item), None, None))
                if hits:
                    emit((HIT, *head, x, y, seq, cnt[y], None, None))
                    if stage.gone is not None:
                        emit((GONE, *head, x, stage.gone, seq, None, None, None))
                if marks and len(cnt) != before:
                    new[(seq - 1) * marks[1] // marks[0]] += 1

    def finish(state: tuple, k: tuple, emit) -> None:
        x, heads, stages, used = state
        for head, stage, new in zip(heads, stages, used, strict=True):
            for i, c, e in stage.summary.counters():
                emit((FINAL, *head, x, i, None, c, e, stage.summary.total))
            for part, n in new.items():
                emit((MARK, *head, x, None, part, n, None, None))

    schema = ", ".join(["kind int", *(f"{b} {kinds[b]}" for b in by), *(["g int"] if grid else []), f"x {kinds['x']}", f"y {kinds['y']}", "seq bigint", "cnt bigint", "err bigint", "total bigint"])
    return folded(rows, [*by, "x"], ["seq"], schema, start, feed, finish)


def stage_y(messages: DataFrame, n: int | list[int], always: bool = False, by: list[str] | None = None, collect: bool = False, marks: tuple[int, int] | None = None) -> DataFrame:
    """``[by,] y, x, cnt, err, total``: counters of every y that is monitored at the end, from messages ``(y, seq, kind, x[, cnt])``.

    A list of sizes goes by the last column of ``by``. With ``marks`` further rows (``x`` null, ``err`` -1) count how many more
    counters (``cnt``, it may fall) are in use in part ``total`` of the stream.
    """
    by = by or []
    rows = messages.select(*by, "y", "seq", "kind", "x", *(["cnt"] if collect else []))
    kinds = kinds_of(rows)

    def start(k: tuple) -> tuple:
        return StageY(n[k[len(by) - 1]] if isinstance(n, list) else n, always, collect), Counter()

    def feed(state: tuple, cols: dict, emit) -> None:
        stage, used = state
        counts = cols["cnt"] if collect else [None] * len(cols["x"])
        for kind, x, seq, c in zip(cols["kind"], cols["x"], cols["seq"], counts, strict=True):
            if marks:
                before = len(stage.summary.cnt) if stage.summary else 0
                stage.feed(kind, x, c)
                after = len(stage.summary.cnt) if stage.summary else 0
                if after != before:
                    used[(seq - 1) * marks[1] // marks[0]] += after - before
            else:
                stage.feed(kind, x, c)

    def finish(state: tuple, k: tuple, emit) -> None:
        stage, used = state
        if stage.summary is not None and stage.on > 0:
            for i, c, e in stage.summary.counters():
                emit((*k, i, c, e, stage.summary.total))
        for part, d in used.items():
            if d:
                emit((*k, None, d, -1, part))

    schema = ", ".join([*(f"{b} {kinds[b]}" for b in by), f"y {kinds['y']}", f"x {kinds['x']}", "cnt bigint", "err bigint", "total bigint"])
    return folded(rows, [*by, "y"], ["seq", "kind"], schema, start, feed, finish)


def transitions(s: DataFrame, t: Thresholds = Thresholds(), m: int | None = None) -> DataFrame:
    """``x, y, seq, kind``: each item of each x that turns frequent (ON) or infrequent (OFF) at the reduced threshold, as entries arrive."""
    return stage_x(s, t, m).where(F.col("kind").isin(OFF, ON)).select("x", "y", "seq", "kind")


def _sent_on(hits: DataFrame, ever: DataFrame, on: list[str]) -> DataFrame:
    return hits.join(F.broadcast(ever) if ever.count() <= BROADCAST_GROUP else ever, on, "left_semi")


def run(
    s: DataFrame,
    t: Thresholds = Thresholds(),
    m: int | None = None,
    n: int | None = None,
    monitor: str = "frequent",
    bootstrap: str = "forward",
    until: int | None = None,
    marks: tuple[int, int] | None = None,
) -> tuple[DataFrame, DataFrame, DataFrame]:
    """``(x_table, y_table, transitions)`` after the stream (or its entries up to ``until``).

    ``x_table`` and ``y_table`` are counters ``(key side, other side, cnt, err, total)``. Hits are sent on only for a y
    that was ever on. ``monitor='all'`` keeps a summary of every y from its first hit. ``bootstrap='collect'``
    starts a y with the counts that the summaries of all x hold of it at that moment (the costly alternative: every entry's count is sent on).
    With ``marks=(entries, parts)`` the transitions end in rows of kind MARK: ``x`` (null for the y side), part ``seq`` and how many more counters, ``cnt``.
    """
    collect = bootstrap == "collect"
    first = written(stage_x(s, t, m, until, hits=collect, marks=marks), "stage-x")
    x_table = first.where(F.col("kind") == FINAL).select("x", "y", "cnt", "err", "total")
    moves = first.where(F.col("kind").isin(OFF, ON)).select("x", "y", "seq", "kind", "cnt")
    out = moves.drop("cnt")
    if collect:
        hits = first.where(F.col("kind").isin(HIT, GONE)).select("x", "y", "seq", "kind", "cnt")
    else:
        hits = s.select("x", "y", "seq", F.lit(HIT).alias("kind"), F.lit(None).cast("bigint").alias("cnt"))
        if until is not None:
            hits = hits.where(F.col("seq") <= until)
    if monitor == "all":
        y_side = stage_y(hits, n or t.n, always=True, marks=marks)
    else:
        ever = written(moves.where(F.col("kind") == ON).select("y").distinct(), "ever-on")
        y_side = stage_y(moves.unionByName(_sent_on(hits, ever, ["y"])), n or t.n, collect=collect, marks=marks)
    if marks:
        y_side = written(y_side, "stage-y")
        grown = first.where(F.col("kind") == MARK).select("x", "y", "seq", "kind", "cnt")
        freed = y_side.where("x is null").select("x", "y", F.col("total").alias("seq"), F.lit(MARK).alias("kind"), "cnt")
        out = moves.unionByName(grown).unionByName(freed)
        y_side = y_side.where("x is not null")
    return x_table, y_side, out


def monitored_since(moves: DataFrame, keys: list[str]) -> DataFrame:
    """``keys, since``: what is on at the end of the transitions ``(keys, seq, kind)``, and the entry that last turned it on while no x held it."""
    step = F.when(F.col("kind") == ON, 1).otherwise(-1)
    left = moves.groupBy(*keys).agg(F.sum(step).alias("left")).where("left > 0").select(*keys)
    order = Window.partitionBy(*keys).orderBy("seq", "kind").rowsBetween(Window.unboundedPreceding, 0)
    run = moves.join(left, keys, "left_semi").withColumn("on", F.sum(step).over(order))
    return run.where((F.col("kind") == ON) & (F.col("on") == 1)).groupBy(*keys).agg(F.max("seq").alias("since"))


def run_grid(s: DataFrame, grid: list[Thresholds], by: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """``(x_table, y_table)`` with ``[by,] g``: the method replayed at several settings, each with its own numbers of counters.

    What a y holds at the end began when it was last turned on: hits before that, and all of a y that is not on at the end, leave nothing
    and are not sent on. ``x_table`` can be given to ``discard`` when no frame will read it again.
    """
    by = by or []
    # settings that differ on the y side alone share their x side
    own = {}
    for t in grid:
        own.setdefault(_x_setting(t, None), t)
    place = [list(own).index(_x_setting(t, None)) for t in grid]
    first = written(stage_x(s, list(own.values()), by=by), "stage-x")
    of = F.array(*(F.array(*(F.lit(g) for g, p in enumerate(place) if p == i)) for i in range(len(own))))
    each = first.withColumn("g", F.explode(F.element_at(of, F.col("g") + 1)))
    x_table = each.where(F.col("kind") == FINAL).select(*by, "g", "x", "y", "cnt", "err", "total")
    x_table._paircorr_table = first._paircorr_table
    moves = each.where(F.col("kind").isin(OFF, ON)).select(*by, "g", "y", "seq", "kind")
    since = written(monitored_since(moves, [*by, "g", "y"]), "monitored")
    hits = s.select(*by, "y", "seq", F.lit(HIT).alias("kind"), "x").join(since, [*by, "y"]).where("seq >= since").select(*by, "g", "y", "seq", "kind", "x")
    return x_table, stage_y(hits, [t.n for t in grid], always=True, by=[*by, "g"])
