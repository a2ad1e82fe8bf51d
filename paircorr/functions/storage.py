"""Tables in storage that every executor sees."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: spark.checkpoint.dir. A session on one machine (tests) may leave it unset; a cluster may not."""
    told = spark.conf.get("spark.checkpoint.dir", None)
    if told:
        return told.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"file://{tempfile.gettempdir()}/paircorr-shared"


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str = "t", compression: str = "snappy") -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back: lineage ends in durable files.

    ``zstd`` makes smaller files; each of its streams takes memory outside the heap.
    """
    path = fresh_path(df.sparkSession, name)
    df.write.option("compression", compression).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._paircorr_table = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables made by ``written`` that no frame will read again."""
    for df in tables:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(df._paircorr_table)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def ship(spark: SparkSession) -> None:
    """Send this package to the executors, so that Python workers can import it wherever they run."""
    sc = spark.sparkContext
    if getattr(sc, "_paircorr_shipped", False):
        return
    top = Path(__file__).resolve().parents[2]
    out = Path(tempfile.mkdtemp()) / "paircorr_src.zip"
    with zipfile.ZipFile(out, "w") as z:
        for p in sorted((top / "paircorr").rglob("*.py")):
            z.write(p, os.path.relpath(p, top))
    sc.addPyFile(str(out))
    sc._paircorr_shipped = True
