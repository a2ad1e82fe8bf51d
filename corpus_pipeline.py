"""A corpus pipeline of five stages; each keeps, changes or drops rows for good.

language ID -> line dedup -> MinHash near-dedup -> benchmark decontamination -> byte-level BPE.
Each stage's rows are written to the shared folder and read again as the next stage's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from paircorr.llm import bpe, decontam, lang_id, line_dedup, near_dup
from paircorr.llm.common import written

#: None: trained language models, signatures and merges are not expressible in SQL; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def keep_known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts whose language cannot be told (null, empty, or without a letter) and those the classifier holds for none of the learned languages.

    Where no row has a language to learn from, nothing can be told and no row stays.
    """
    out = lang_id.identify(docs, lang_id.train(docs))
    return out.where((F.col("_pc_lang") != lang_id.UNKNOWN) & F.col("_pc_known")).select(docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes repeated lines out of texts; all rows stay. ``n_chars`` follows the text."""
    out = line_dedup.dedup_lines(docs)
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        out = out.withColumn("n_chars", F.when(F.col("_pc_n_dropped") > 0, F.length("text").cast(kind)).otherwise(F.col("n_chars")))
    return out.drop("_pc_n_lines", "_pc_n_dropped").select(docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each group of near duplicates, that of the smallest id (five-word shingles, similarity 0.8 or more); rows without an id stay."""
    return near_dup.keep_one(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item."""
    return decontam.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text, with digests of the ids and of what they decode to."""
    return bpe.encode_decode(docs, with_ids=True).withColumnRenamed("id", "doc_id")


STAGES = [
    ("language_id", keep_known_language),
    ("line_dedup", drop_repeated_lines),
    ("minhash_near_dedup", drop_near_duplicates),
    ("benchmark_decontamination", drop_benchmark_leaks),
    ("byte_bpe", tokenize),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
