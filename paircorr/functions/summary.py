"""Bounded counter summaries of one key's entries. Plain Python without Spark.

All of them keep: upper bound ``cnt``, lower bound ``cnt - err``. Space-Saving never underestimates a monitored
item, its counts add up to the entries, and its least count is at most ``total / m``.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterable, Iterator
from fractions import Fraction


class SpaceSaving:
    """``m`` counters; buckets of items by count, oldest update first, so that the victim is found at once."""

    def __init__(self, m: int):
        if m < 1:
            raise ValueError("at least one counter")
        self.m, self.total = m, 0
        #: Upper bound of items that are not monitored while there are free counters (a merge may leave one).
        self.floor = 0
        self.cnt: dict = {}
        self.err: dict = {}
        self.buckets: dict[int, OrderedDict] = {}
        self.low = 0

    def add(self, item, w: int = 1):
        """Feed ``w`` entries of ``item``; returns the item that had to go, or None."""
        self.total += w
        cnt, buckets, gone = self.cnt, self.buckets, None
        old = cnt.get(item)
        if old is not None:
            self._leave(old, item)
            new = old + w
        elif len(cnt) < self.m:
            new = w
            self.err[item] = 0
            if not cnt or w < self.low:
                self.low = w
        else:
            old = self.low
            gone = next(iter(buckets[old]))
            self._leave(old, gone)
            del cnt[gone], self.err[gone]
            new = old + w
            self.err[item] = old
        cnt[item] = new
        buckets.setdefault(new, OrderedDict())[item] = None
        if self.low not in buckets:
            # a weight of one moves the least count by one step; larger weights look it up
            self.low = self.low + 1 if w == 1 and self.low + 1 in buckets else min(buckets)
        return gone

    @classmethod
    def restored(cls, m: int, total: int, counters: Iterable[tuple]) -> SpaceSaving:
        """A summary from its ``(item, count, error)`` rows; within a count, earlier rows are older."""
        out = cls(m)
        out.total = total
        for i, c, e in counters:
            out.cnt[i], out.err[i] = c, e
            out.buckets.setdefault(c, OrderedDict())[i] = None
        out.low = min(out.buckets, default=0)
        out.floor = max(out.err.values(), default=0) if len(out.cnt) < m else 0
        return out

    def _leave(self, count: int, item) -> None:
        b = self.buckets[count]
        del b[item]
        if not b:
            del self.buckets[count]

    @property
    def minimum(self) -> int:
        """Upper bound of any item that is not monitored."""
        return self.low if len(self.cnt) == self.m else self.floor

    def counters(self) -> list[tuple]:
        """``(item, cnt, err)`` by falling count, then by item."""
        return sorted(((i, c, self.err[i]) for i, c in self.cnt.items()), key=lambda r: (-r[1], str(r[0]) if isinstance(r[0], str) else r[0]))

    def frequent(self, t: Fraction) -> Iterator[tuple]:
        """Items over the bar in count order; stops at the first below it."""
        for i, c, e in self.counters():
            if (c - 1) * t.denominator < t.numerator * self.total:
                return
            yield i, c, e, (c - e - 1) * t.denominator >= t.numerator * self.total


def merge(parts: Iterable[SpaceSaving], m: int) -> SpaceSaving:
    """One summary of all parts' entries: lower bounds (least counts subtracted) are added and cut back to ``m`` items.

    The sum of the least counts, at most ``total / m``, is what an item may have lost: it is added to each count and kept as its error.
    """
    parts = list(parts)
    low: dict = {}
    slack = sum(p.minimum for p in parts)
    for p in parts:
        for i, c in p.cnt.items():
            low[i] = low.get(i, 0) + max(0, c - p.minimum)
    kept = sorted(low.items(), key=lambda r: (-r[1], str(r[0])))[:m]
    return SpaceSaving.restored(m, sum(p.total for p in parts), [(i, c + slack, slack) for i, c in kept])


class MisraGries:
    """``m`` counters that undercount by at most ``total / (m + 1)``; ``cnt`` is lifted by that so that it bounds from above."""

    def __init__(self, m: int):
        self.m, self.total, self.kept, self.lost = m, 0, {}, 0

    def add(self, item, w: int = 1) -> None:
        self.total += w
        if item in self.kept or len(self.kept) < self.m:
            self.kept[item] = self.kept.get(item, 0) + w
            return
        d = min(w, min(self.kept.values()))
        self.lost += d
        self.kept = {i: c - d for i, c in self.kept.items() if c > d}
        if w > d:
            self.total -= w - d
            self.add(item, w - d)

    def counters(self) -> list[tuple]:
        return sorted(((i, c + self.lost, self.lost) for i, c in self.kept.items()), key=lambda r: (-r[1], str(r[0])))


class LossyCounting:
    """Counters of bucketed entries; an item's error is the bucket before it came."""

    def __init__(self, m: int):
        self.width, self.total, self.kept = m, 0, {}

    def add(self, item, w: int = 1) -> None:
        for _ in range(w):
            self.total += 1
            bucket = -(-self.total // self.width)
            c, d = self.kept.get(item, (0, bucket - 1))
            self.kept[item] = (c + 1, d)
            if self.total % self.width == 0:
                self.kept = {i: (c, d) for i, (c, d) in self.kept.items() if c + d > bucket}

    def counters(self) -> list[tuple]:
        return sorted(((i, c + d, d) for i, (c, d) in self.kept.items()), key=lambda r: (-r[1], str(r[0])))


class CountMin:
    """A count-min sketch with the ``m`` largest items seen beside it."""

    def __init__(self, m: int, rows: int = 4):
        import zlib

        self.m, self.total, self.kept, self.width = m, 0, {}, 8 * m
        self.cells = [[0] * self.width for _ in range(rows)]
        self.at = lambda i, r: zlib.crc32(f"{r}:{i}".encode()) % self.width

    def add(self, item, w: int = 1) -> None:
        self.total += w
        for r, row in enumerate(self.cells):
            row[self.at(item, r)] += w
        self.kept[item] = min(row[self.at(item, r)] for r, row in enumerate(self.cells))
        if len(self.kept) > self.m:
            del self.kept[min(self.kept, key=lambda i: (self.kept[i], str(i)))]

    def counters(self) -> list[tuple]:
        return sorted(((i, c, c) for i, c in self.kept.items()), key=lambda r: (-r[1], str(r[0])))


SCHEMES = {"space_saving": SpaceSaving, "misra_gries": MisraGries, "lossy": LossyCounting, "count_min": CountMin}
