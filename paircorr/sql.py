"""The methods from SQL: views of a stream, a table function over it, and a partitioned Python table function."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from paircorr.functions.storage import ship
from paircorr.functions.summary import SpaceSaving
from paircorr.functions.thresholds import Thresholds, ratio, size_for


def register(spark: SparkSession, s: DataFrame, name: str = "traffic", t: Thresholds = Thresholds()) -> None:
    """Make ``name`` a view of the stream and ``<name>_pairs(p, q)`` a table function: exact pairs at the share p/q on both sides."""
    ship(spark)
    s.createOrReplaceTempView(name)
    spark.sql(
        f"""create or replace temporary function {name}_pairs(p bigint, q bigint) returns table (x bigint, y bigint, fxy bigint, fx bigint, fy bigint)
        return select c.x, c.y, c.fxy, a.fx, b.fy from (select x, y, count(*) as fxy from {name} group by x, y) c
        join (select x, count(*) as fx from {name} group by x) a on a.x = c.x join (select y, count(*) as fy from {name} group by y) b on b.y = c.y
        where (c.fxy - 1) * q >= p * a.fx and (c.fxy - 1) * q >= p * b.fy"""
    )
    spark.udtf.register("frequent_partners", FrequentPartners)


@udtf(returnType="x bigint, y bigint, cnt bigint, fx bigint")
class FrequentPartners:
    """``frequent_partners(table(t) partition by (x), '0.1')``: the y that are frequent for each x, with a bounded summary (an error of a hundredth of the share).

    Counts are upper bounds that are exact where a partition has no more distinct y than counters; no frequent y is missed. The SQL function counts exactly.
    """

    def __init__(self):
        self.x, self.summary, self.share = None, None, None

    def eval(self, row, share: str):
        if self.summary is None:
            self.x, self.share = row["x"], ratio(share)
            self.summary = SpaceSaving(size_for(self.share / 100))
        self.summary.add(row["y"])

    def terminate(self):
        if self.summary is not None:
            for y, n, _, _ in self.summary.frequent(self.share):
                yield self.x, y, n, self.summary.total
