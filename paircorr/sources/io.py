"""Readers of logs in other formats, and sinks of reports."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from paircorr.sources.streams import pair_stream


def read_log(spark: SparkSession, path: str, kind: str, x: str, y: str, schema: str | None = None, more: list[str] | None = None, **options) -> DataFrame:
    """A pair stream from ``parquet``, ``csv`` or ``json`` files; text formats need a schema, so that nothing is read twice to guess it."""
    if kind not in ("parquet", "csv", "json", "orc"):
        raise ValueError(f"no reader for {kind}")
    if kind in ("csv", "json") and not schema:
        raise ValueError("text formats need a schema")
    reader = spark.read.options(**options)
    if schema:
        reader = reader.schema(schema)
    return pair_stream(reader.format(kind).load(path), x, y, *(more or []))


def stream_log(spark: SparkSession, path: str, schema: str, x: str, y: str, ts: str, delay: str = "10 minutes", kind: str = "parquet") -> DataFrame:
    """A streaming pair stream with a watermark; times without a zone are read in the session's."""
    raw = spark.readStream.schema(schema).format(kind).load(path)
    return pair_stream(raw, x, y, f"cast({ts} as timestamp) as ts").withWatermark("ts", delay)


def rate_stream(spark: SparkSession, per_second: int, publishers: int, addresses: int) -> DataFrame:
    """A made-up stream for trials: ``x, y, seq, ts`` by modulus arithmetic."""
    raw = spark.readStream.format("rate").option("rowsPerSecond", per_second).load()
    return raw.select((F.col("value") % publishers).alias("x"), (F.col("value") * 7919 % addresses).alias("y"), F.col("value").alias("seq"), F.col("timestamp").alias("ts"))


def write_by_window(df: DataFrame, path: str, ts: str = "ts", unit: str = "hour") -> None:
    """Parquet partitioned by the start of each row's window, one file group a window."""
    part = F.date_format(F.date_trunc(unit, ts), "yyyyMMddHH")
    df.withColumn("window_start", part).repartition("window_start").write.mode("append").partitionBy("window_start").parquet(path)


def upsert(path_of: Callable[[int], str]) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` writer that keeps one version of the suspects per batch; the newest holds. Replaying a batch overwrites its own version."""

    def each(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(path_of(number))

    return each


def newest(versions: DataFrame, keys: list[str]) -> DataFrame:
    """The row of the largest ``batch`` per key."""
    rest = [c for c in versions.columns if c not in (*keys, "batch")]
    best = versions.groupBy(*keys).agg(F.max_by(F.struct(*rest, "batch"), "batch").alias("r"))
    return best.select(*keys, "r.*")
