"""Benchmark decontamination in DataFrame functions alone.

Windows the size of benchmark items are fingerprinted by SimHash over their word shingles. Fingerprints are cut into
blocks; by the generalised pigeonhole principle every window within the radius of an item agrees with it on a block up
to the block's allowed errors, and the item side lists those variants, so the index gives all fingerprints within the radius. Windows so found are
verified by the exact weighted similarity of their shingles; no window is verified that the index did not find.

Shingles as features tie the radius to the similarity: two sets of weighted similarity 0.8 have an angle whose share of 64 bits is 9.7 on average with a deviation of
2.9, so that RADIUS is 4.3 deviations off; in trials with windows just over 0.8 less than one in ten thousand lay beyond it.

Which windows are fingerprinted: a window that passes the verification shares at least a shingle with its
item, so windows are laid where a text has a shingle of the benchmark, aligned with the place it has in the item.
This loses no window that could pass by more than what the alignment of another shared shingle gives.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from paircorr.llm.common import written

WORDS = 5
SIMILARITY = 0.8
BITS = 64
BLOCKS = 8
RADIUS = 22
#: Rows of the benchmark's tables that may be broadcast (some 30 bytes each); beyond, joins are shuffled.
BROADCAST_ROWS = 2_000_000


def words_of(text: Column) -> Column:
    """Lower-cased runs of letters and digits."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", -1), lambda w: w != "")


def _shingles(words: Column, k: int) -> Column:
    """64-bit hashes of the k-word shingles, in order."""
    one = lambda i: F.xxhash64(F.lit(k), *(F.element_at(words, (i + d).cast("int")) for d in range(k)))
    return F.when(F.size(words) >= k, F.transform(F.sequence(F.lit(1), F.size(words) - (k - 1)), one)).otherwise(F.array().cast("array<bigint>"))


def _shingles_of(words: Column, most: int = WORDS) -> Column:
    """Shingles of ``most`` words, or the whole sequence as one where there are fewer words."""
    out = _shingles(words, most)
    for k in range(1, most):
        out = F.when(F.size(words) == k, _shingles(words, k)).otherwise(out)
    return out


def simhash(hashes: str) -> Column:
    """64-bit SimHash of the hashes in the named column, each weighing as often as it occurs."""
    ones = f"aggregate({hashes}, 0, (s, h) -> s + cast(shiftright(h, b) & 1 as int))"
    return F.expr(f"aggregate(sequence(0, {BITS - 1}), 0L, (acc, b) -> acc | case when 2 * {ones} > size({hashes}) then shiftleft(1L, b) else 0L end)")


def block_bounds(radius: int = RADIUS, blocks: int = BLOCKS) -> list[int]:
    """Allowed errors of each block; errors + 1 add up to radius + 1."""
    base, more = divmod(radius + 1, blocks)
    return [base + (i < more) - 1 for i in range(blocks)]


def _block(fingerprint: Column, i: int) -> Column:
    return F.shiftright(fingerprint, i * (BITS // BLOCKS)).bitwiseAND(F.lit((1 << (BITS // BLOCKS)) - 1)).cast("int")


def _blocks(fingerprint: Column) -> Column:
    return F.array(*(F.struct(F.lit(i).alias("block"), _block(fingerprint, i).alias("value")) for i in range(BLOCKS)))


def _variants_of(fingerprint: Column, i: int, errors: int) -> Column:
    masks = F.filter(F.sequence(F.lit(0), F.lit((1 << (BITS // BLOCKS)) - 1)), lambda m: F.bit_count(m) <= errors)
    return F.transform(masks, lambda m: F.struct(F.lit(i).alias("block"), _block(fingerprint, i).bitwiseXOR(m).alias("value")))


def _variants(fingerprint: Column, radius: int) -> Column:
    """All values of each block within its allowed errors."""
    return F.concat(*(_variants_of(fingerprint, i, errors) for i, errors in enumerate(block_bounds(radius))))


def similarity(a: Column, b: Column) -> Column:
    """Weighted Jaccard similarity of two shingle arrays, each shingle weighing as often as it occurs."""
    count = lambda arr, s: F.size(F.filter(arr, lambda x: x == s))
    common = F.aggregate(F.array_distinct(a), F.lit(0), lambda acc, s: acc + F.least(count(a, s), count(b, s)))
    return common / (F.size(a) + F.size(b) - common)


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", least: float = SIMILARITY, radius: int = RADIUS) -> DataFrame:
    """``t1, t2, item, similarity, start, words``: the best window of each distinct text for each benchmark item it holds.

    ``t1, t2`` hash the text (``text_key``), so equal texts are searched once. Null, empty and wordless texts and items match
    nothing. Equal items each match. An empty table on either side gives no row.
    """
    items = written(
        benchmark.select(F.col(item_id).alias("item"), words_of(F.col(item_text)).alias("w")).where(F.size("w") > 0).select("item", "w", F.size("w").alias("len"), _shingles_of(F.col("w")).alias("sh")).withColumn("fp", simhash("sh")),
        "leak-items",
    )
    sizes = [r["k"] for r in items.select(F.least("len", F.lit(WORDS)).alias("k")).distinct().collect()]  # at most WORDS values
    seeds = written(items.select("len", F.posexplode("sh").alias("at", "h")).distinct(), "leak-seeds")
    texts = docs.select(text_key(F.col(text_col)).alias("t"), words_of(F.col(text_col)).alias("w")).select("t.t1", "t.t2", "w")
    all_shingles = lambda w: F.concat(*(_shingles(w, k) for k in sizes)) if sizes else F.array().cast("array<bigint>")
    held = texts.select("t1", "t2", F.explode(all_shingles(F.col("w"))).alias("h")).join(_small(seeds.select("h").distinct()), "h", "left_semi")
    hit = written(held.select("t1", "t2").distinct(), "leak-hit")
    found = written(texts.join(_small(hit), ["t1", "t2"], "left_semi").dropDuplicates(["t1", "t2"]), "leak-texts")

    placed = None
    for k in sizes or [WORDS]:
        some = found.select("t1", "t2", F.size("w").alias("n"), F.posexplode(_shingles(F.col("w"), k)).alias("p", "h"))
        placed = some if placed is None else placed.unionByName(some)
    starts = placed.join(_small(seeds), "h").select("t1", "t2", "len", F.greatest(F.lit(0), F.least(F.col("p") - F.col("at"), F.col("n") - F.col("len"))).alias("start")).distinct()
    per_text = starts.groupBy("t1", "t2").agg(F.collect_list(F.struct("start", "len")).alias("s"))
    windows = found.join(per_text, ["t1", "t2"]).select("t1", "t2", F.explode(F.transform("s", lambda s: F.struct(s["start"].alias("start"), s["len"].alias("len"), F.slice("w", s["start"] + 1, s["len"]).alias("ws")))).alias("x"))
    windows = windows.select("t1", "t2", "x.start", "x.len", F.col("x.ws").alias("ws")).select("t1", "t2", "start", "len", _shingles_of(F.col("ws")).alias("wsh")).withColumn("wfp", simhash("wsh"))
    windows = written(windows, "leak-windows")

    table = items.select("item", "len", "fp", F.explode(_variants(F.col("fp"), radius)).alias("v")).select("item", "len", "fp", "v.block", "v.value")
    near = windows.select("t1", "t2", "start", "len", "wfp", F.explode(_blocks(F.col("wfp"))).alias("v")).select("t1", "t2", "start", "len", "wfp", "v.block", "v.value")
    near = near.join(_small(written(table, "leak-table")), ["len", "block", "value"]).where(F.bit_count(F.col("fp").bitwiseXOR(F.col("wfp"))) <= radius)
    near = near.select("t1", "t2", "start", "len", "item").distinct()
    judged = near.join(windows.select("t1", "t2", "start", "len", "wsh"), ["t1", "t2", "start", "len"]).join(_small(items.select("item", "len", "sh").distinct()), ["item", "len"])
    judged = judged.withColumn("similarity", similarity(F.col("wsh"), F.col("sh"))).where(F.col("similarity") >= least)
    best = judged.groupBy("t1", "t2", "item").agg(F.max(F.struct("similarity", (-F.col("start")).alias("back"), "len")).alias("b"))
    return best.select("t1", "t2", "item", "b.similarity", (-F.col("b.back")).alias("start"), F.col("b.len").alias("words"))


def text_key(text: Column) -> Column:
    """128 bits that stand for the text."""
    return F.struct(F.xxhash64(text).alias("t1"), F.xxhash64(F.lit(41), text).alias("t2"))


def search(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **more) -> DataFrame:
    """``id, item, similarity, start, words`` for each row of ``docs`` and item it holds; rows without a leak are not returned."""
    got = written(leaks(docs, benchmark, id_col, text_col, **more), "leak-found")
    keyed = docs.select(F.col(id_col).alias("id"), text_key(F.col(text_col)).alias("t")).select("id", "t.t1", "t.t2")
    return keyed.join(_small(got), ["t1", "t2"]).select("id", "item", "similarity", "start", "words")


def clean(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **more) -> DataFrame:
    """The rows of ``docs``, all columns, whose text holds no benchmark item. Rows with a null text or id stay."""
    got = written(leaks(docs, benchmark, id_col, text_col, **more).select(F.col("t1").alias("_pc_t1"), F.col("t2").alias("_pc_t2")).distinct(), "leak-found")
    key = text_key(F.col(text_col))
    return docs.join(_small(got), (key["t1"] == F.col("_pc_t1")) & (key["t2"] == F.col("_pc_t2")), "left_anti")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    out = search(docs, bench)
    return out.select(F.col("id").alias("doc_id"), F.col("item").alias("item_id"), "similarity", F.col("start").cast("long").alias("start_word"), F.col("words").cast("long").alias("n_words"))


assert math.log2(BITS // BLOCKS).is_integer()
