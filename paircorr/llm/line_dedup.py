"""Corpus-wide line deduplication.

Lines are exploded, normalised and hashed to 128 bits; documents per hash are counted distinctly with
partial aggregation, so a line shared by a third of all documents costs one row per map task. Lines
over the threshold are dropped everywhere but in the largest document id that holds them, and each text is put
together again in line order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from paircorr.llm.common import SPACES, ascii_lower, written

MIN_POINTS = 40
MIN_DOCS = 5
#: Repeated lines that may be broadcast (16 bytes and an id each); beyond, the join deals each of them to SALTS tasks.
BROADCAST_LINES = 500_000
SALTS = 16


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _key(line: Column) -> Column:
    return ascii_lower(F.trim(line, F.lit(SPACES)))


def _hash(key: Column) -> Column:
    return F.struct(F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(29), key).alias("h2"))


def repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_points: int = MIN_POINTS, min_docs: int = MIN_DOCS) -> DataFrame:
    """``(h1, h2, n_docs, keeper)`` of every line key found in at least ``min_docs`` documents."""
    return _hashed(docs, id_col, text_col, min_points).groupBy("h1", "h2").agg(F.count_distinct("id").alias("n_docs"), F.max("id").alias("keeper")).where(F.col("n_docs") >= min_docs)


def _hashed(docs: DataFrame, id_col: str, text_col: str, min_points: int) -> DataFrame:
    lines = docs.select(F.col(id_col).alias("id"), F.explode(_lines(F.col(text_col))).alias("line")).where("id is not null")
    keys = lines.select("id", _key(F.col("line")).alias("key")).where(F.length("key") >= min_points)
    return keys.select("id", _hash(F.col("key")).alias("h")).select("id", "h.h1", "h.h2")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_points: int = MIN_POINTS, min_docs: int = MIN_DOCS) -> DataFrame:
    """All rows and columns of ``docs`` with repeated lines gone from ``text_col``; adds ``_pc_n_lines`` and ``_pc_n_dropped``.

    A null text counts as one empty line and comes back null when the document loses nothing (it never
    does). Rows without an id neither count nor change. Rows that share an id are one document: each
    loses the document's dropped keys. An empty table gives an empty result; further columns pass through.
    """
    repeated = written(repeated_lines(docs, id_col, text_col, min_points, min_docs).select("h1", "h2", "keeper"), "lines")
    hashed, on = _hashed(docs, id_col, text_col, min_points), ["h1", "h2"]
    if repeated.count() <= BROADCAST_LINES:
        repeated = F.broadcast(repeated)
    else:
        # a line that most documents hold would meet in one task
        repeated = repeated.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        hashed, on = hashed.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")), [*on, "salt"]
    lost = (
        hashed.join(repeated, on)
        .where("id <> keeper")
        .groupBy("id")
        .agg(F.collect_set(F.struct("h1", "h2")).alias("_pc_lost"))
        .withColumnRenamed("id", "_pc_id")
    )
    lines = _lines(F.col(text_col))
    kept = F.filter(lines, lambda x: (F.length(_key(x)) < min_points) | ~F.array_contains(F.col("_pc_lost"), _hash(_key(x))))
    out = docs.join(lost, F.col(id_col) == F.col("_pc_id"), "left")
    out = out.withColumn("_pc_kept", F.when(F.col("_pc_lost").isNotNull(), kept)).withColumn("_pc_n_lines", F.size(lines).cast("long"))
    out = out.withColumn("_pc_n_dropped", F.when(F.col("_pc_lost").isNull(), F.lit(0)).otherwise(F.col("_pc_n_lines") - F.size("_pc_kept")).cast("long"))
    out = out.withColumn(text_col, F.when(F.col("_pc_lost").isNull(), F.col(text_col)).otherwise(F.array_join("_pc_kept", "\n")))
    return out.drop("_pc_id", "_pc_lost", "_pc_kept")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = dedup_lines(docs)
    return out.select("doc_id", F.col("_pc_n_lines").alias("n_lines"), F.col("_pc_n_dropped").alias("n_dropped"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


ORACLE = r"""
with l as (
  select doc_id, u.line, u.pos, translate(trim(u.line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)),
         'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as k
  from (select doc_id, string_split(coalesce(text, ''), chr(10)) as a from documents) d,
       lateral (select unnest(a) as line, unnest(range(len(a))) as pos) u),
r as (select k, max(doc_id) as keeper from l where length(k) >= 40 group by k having count(distinct doc_id) >= 5),
m as (select l.*, (r.k is not null and l.doc_id <> r.keeper) as gone from l left join r on l.k = r.k)
select doc_id, cast(count(*) as bigint) as n_lines, cast(sum(case when gone then 1 else 0 end) as bigint) as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) as kept_sha256
from m group by doc_id
"""
