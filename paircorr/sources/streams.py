"""Pair streams ``(x, y[, seq, ts, ...])`` over the given tables, and the DuckDB text of each.

The row expressions are plain arithmetic that both engines read alike. ``seq`` is added on request only: order
costs a sort, and just the one-pass method and slices need it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from paircorr.functions.storage import written

#: Fixed values of the planted traffic: addresses per attack group.
ATTACK_IPS = [1, 1, 2, 3, 4, 6, 8, 10]
#: Primes, one of which is above any number of entries, and a multiplier, for a permutation of arrival numbers.
PRIMES = [1000003, 1000000007, 1000000000039]
MULTIPLIER = 7919
#: The 13 of 25 advertisers whose sales are known.
VISIBLE = [f"Brand#{k}" for k in range(1, 14)]
LINEITEM_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]

_A = "l_orderkey % 250"


def _spread(group: str) -> str:
    return "case " + " ".join(f"when {group} = {a} then l_partkey % {k}" for a, k in enumerate(ATTACK_IPS)) + " end"


PLANTED_X = f"""case when {_A} between 0 and 7 and ({_A}) % 2 = 0 then 10000000 + ({_A}) when {_A} between 0 and 7 then {_A}
 when {_A} between 120 and 122 then 30000000 + ({_A}) - 120 else l_suppkey end"""
PLANTED_Y = f"""case when {_A} between 0 and 7 then 20000000 + 100 * ({_A}) + {_spread(_A)}
 when {_A} between 101 and 103 then 20000000 + 100 * (({_A}) - 100) + {_spread(f'(({_A}) - 100)')}
 when {_A} between 120 and 122 and l_linenumber <= ({_A}) - 119 then 40000000 + ({_A}) - 120
 when {_A} between 140 and 142 and l_linenumber <= 3 then 40000000 + ({_A}) - 140 else l_orderkey end"""
PLANTED = f"({_A} between 0 and 7)"
COOKIE = f"""case when {_A} = 5 then null when {_A} in (0, 3, 6) then {_A} when {_A} between 0 and 7 then l_partkey
 when l_linenumber = 7 then null else l_partkey end"""
SALE = f"case when {_A} between 0 and 7 then 0 when l_returnflag = 'N' then cast(round(l_extendedprice * 100) as bigint) else 0 end"


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def pair_stream(df: DataFrame, x: str, y: str, *more: str) -> DataFrame:
    """The checked form of a stream: key expressions named x and y, rows with a null key left out, further columns carried."""
    return df.selectExpr(f"{x} as x", f"{y} as y", *more).where("x is not null and y is not null")


def planted(spark: SparkSession, sf_dir: str, full: bool = False) -> DataFrame:
    """Planted attacks, diluting visits and honest niche sites on the line items; ``full`` adds cookie, sales, advertiser and order columns."""
    rows = load(spark, sf_dir, "lineitem")
    if not full:
        return pair_stream(rows, f"cast({PLANTED_X} as bigint)", f"cast({PLANTED_Y} as bigint)")
    brand = load(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").alias("advertiser"))
    rows = rows.join(brand, rows.l_partkey == brand.p_partkey, "left")
    more = [f"cast({COOKIE} as bigint) as cookie", "advertiser", f"cast({SALE} as bigint) as sale_cents", f"{PLANTED} as planted", "cast(l_shipdate as timestamp) as ts"]
    return pair_stream(rows, f"cast({PLANTED_X} as bigint)", f"cast({PLANTED_Y} as bigint)", *more, *LINEITEM_ORDER)


def honest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pair_stream(load(spark, sf_dir, "lineitem"), "l_suppkey", "l_orderkey")


def events(spark: SparkSession, sf_dir: str, attack: bool = False) -> DataFrame:
    """Timed events: the number in the properties against the user; ``attack`` plants hits of four machines on one publisher."""
    k = "cast(get_json_object(props, '$.k') as bigint)"
    x = f"case when event_id % 50 = 0 then 7 else {k} end" if attack else k
    y = "case when event_id % 50 = 0 then 1000000 + (event_id div 50) % 4 else user_id end" if attack else "user_id"
    return pair_stream(load(spark, sf_dir, "events"), f"cast({x} as bigint)", f"cast({y} as bigint)", "event_id as seq", "cast(ts as timestamp) as ts", "event_type", "value")


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("t"))
    return pair_stream(rows, "doc_id", "t").where(F.length(F.trim("y")) > 0)


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", " ")).alias("t"))
    return pair_stream(rows, "doc_id", "t").where(F.length(F.trim("y")) > 0)


def short_key(y: Column) -> Column:
    """A text as at most 16 bytes, for work that only tells texts apart: short ones stay, longer ones become 128 bits of their SHA-256."""
    return F.when(F.octet_length(y) < 16, y.cast("binary")).otherwise(F.unhex(F.substring(F.sha2(y, 256), 1, 32)))


def doc_arrivals(spark: SparkSession, sf_dir: str, separator: str) -> DataFrame:
    """``x, y, seq``: the pieces of documents by document and then by text, each piece under its short key.

    The place of a piece is found within its row, so that texts are neither dealt out nor written.
    """
    cut = F.array_sort(F.filter(F.split("text", separator), lambda t: F.length(F.trim(t)) > 0))
    rows = load(spark, sf_dir, "documents").select("doc_id", F.posexplode(cut).alias("place", "t")).select("doc_id", "place", short_key(F.col("t")).alias("k"))
    return with_seq(pair_stream(rows, "doc_id", "k", "place"), ["x", "place", "y"]).select("x", "y", "seq")


def doc_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``x, t``: documents with their texts whole."""
    return pair_stream(load(spark, sf_dir, "documents"), "doc_id", "text", "text as t").select("x", "t")


def word_starts(texts: DataFrame) -> DataFrame:
    """``x, n, first``: words of each x, and how many come before them when all are ordered by x."""
    words = texts.groupBy("x").agg(F.sum(F.size(F.array_remove(F.split("t", " "), F.lit("")))).alias("n"))
    return with_seq(words.where("n > 0"), ["x"], "last", "n").select("x", "n", (F.col("last") - F.col("n")).alias("first"))


def host_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    host = F.split(F.split("url", "//").getItem(1), "/").getItem(0)
    rows = load(spark, sf_dir, "pages").select(host.alias("host"), F.explode(F.split("html", " ")).alias("t"))
    return pair_stream(rows, "host", "t").where(F.length(F.trim("y")) > 0)


def conversation_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "conversations").select("conv_id", F.explode(F.split("text", " ")).alias("t"))
    return pair_stream(rows, "conv_id", "t").where(F.length(F.trim("y")) > 0)


def nation_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    rows = load(spark, sf_dir, "lineitem").select("l_suppkey").join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return pair_stream(rows, "s_nationkey", "l_suppkey")


def with_seq(df: DataFrame, order: list[str], name: str = "seq", weight: str | None = None) -> DataFrame:
    """A dense arrival number from a total order, without a single-task sort. A row of ``weight`` entries gets the number of its last one.

    Rows are range-partitioned and written with their place in their range; ranges then start where the
    ones before them end. Only one number per range is joined.
    """
    parts = df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id())
    place = Window.partitionBy("_range").orderBy(*order)
    ranked = parts.withColumn("_place", F.sum(weight).over(place.rowsBetween(Window.unboundedPreceding, 0)) if weight else F.row_number().over(place))
    kept = written(ranked, "seq")
    sizes = kept.groupBy("_range").agg((F.sum(weight) if weight else F.count("*")).alias("_n"))
    # one row per range, of which there are as many as shuffle partitions
    starts = sizes.withColumn("_start", F.sum("_n").over(Window.partitionBy(F.lit(0)).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)))
    out = kept.join(F.broadcast(starts.select("_range", F.coalesce("_start", F.lit(0)).alias("_start"))), "_range")
    return out.withColumn(name, (F.col("_start") + F.col("_place")).cast("long")).drop("_range", "_place", "_start")


def planted_ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The planted stream as ``(x, y, seq)`` in arrival order."""
    rows = load(spark, sf_dir, "lineitem")
    s = pair_stream(rows, f"cast({PLANTED_X} as bigint)", f"cast({PLANTED_Y} as bigint)", *LINEITEM_ORDER)
    return with_seq(s, LINEITEM_ORDER).select("x", "y", "seq", (F.col("l_orderkey") % 250).alias("a"))


def reordered(s: DataFrame, kind: str) -> DataFrame:
    """The planted stream (with its group ``a``) in another arrival order. ``permuted`` multiplies arrival numbers modulo a prime above all of them, so none repeats."""
    dilution = F.when(F.col("a").between(101, 103) | F.col("a").between(140, 142), 1).otherwise(0)
    attack = F.when(F.col("a").between(0, 7), 1).otherwise(0)
    if kind == "arrival":
        return s.select("x", "y", "seq")
    if kind == "permuted":
        prime = next(p for p in PRIMES if p > s.agg(F.max("seq").alias("n")).first()["n"])
        return s.withColumn("seq", (F.col("seq") * MULTIPLIER) % prime).select("x", "y", "seq")
    shift = {"dilution_first": -dilution, "attack_first": -attack, "dilution_first_attack_last": attack - dilution}[kind]
    # classes are shifted by more than any seq, so the number stays unique
    return s.withColumn("seq", F.col("seq") + shift.cast("long") * F.lit(1 << 40)).select("x", "y", "seq")


# ---- DuckDB twins -------------------------------------------------------------------------------

_ORDER = ", ".join(LINEITEM_ORDER)
SQL = {
    "P": f"select cast({PLANTED_X} as bigint) as x, cast({PLANTED_Y} as bigint) as y from lineitem",
    "PS": f"select cast({PLANTED_X} as bigint) as x, cast({PLANTED_Y} as bigint) as y, {_A} as a, cast(row_number() over (order by {_ORDER}) as bigint) as seq from lineitem",
    "PF": f"""select cast({PLANTED_X} as bigint) as x, cast({PLANTED_Y} as bigint) as y, cast({COOKIE} as bigint) as cookie, p_brand as advertiser,
 cast({SALE} as bigint) as sale_cents, {PLANTED} as planted, l_shipdate as ts from lineitem left join part on l_partkey = p_partkey""",
    "H": "select l_suppkey as x, l_orderkey as y from lineitem",
    "E": "select cast(json_extract_string(props, '$.k') as bigint) as x, user_id as y, event_id as seq, ts, event_type, value from events",
    "PE": """select case when event_id % 50 = 0 then 7 else cast(json_extract_string(props, '$.k') as bigint) end as x,
 case when event_id % 50 = 0 then 1000000 + (event_id // 50) % 4 else user_id end as y, event_id as seq, ts from events""",
    "D": "select * from (select doc_id as x, unnest(string_split(text, chr(10))) as y from documents) where length(trim(y, ' ')) > 0",
    "W": "select * from (select doc_id as x, unnest(string_split(text, ' ')) as y from documents) where length(trim(y, ' ')) > 0",
    "G": "select * from (select string_split(string_split(url, '//')[2], '/')[1] as x, unnest(string_split(html, ' ')) as y from pages) where length(trim(y, ' ')) > 0",
    "V": "select * from (select conv_id as x, unnest(string_split(text, ' ')) as y from conversations) where length(trim(y, ' ')) > 0",
    "N": "select s_nationkey as x, l_suppkey as y from lineitem join supplier on l_suppkey = s_suppkey",
}
SQL["PSH"] = f"select x, y, seq from ({SQL['PS']}) where seq <= (select count(*) from lineitem) // 2"
_DILUTION, _ATTACK = "(case when a between 101 and 103 or a between 140 and 142 then 1 else 0 end)", "(case when a between 0 and 7 then 1 else 0 end)"
for _kind, _shift in (("dilution_first", f"-{_DILUTION}"), ("attack_first", f"-{_ATTACK}"), ("dilution_first_attack_last", f"({_ATTACK} - {_DILUTION})")):
    SQL[f"PS_{_kind}"] = f"select x, y, seq + {_shift} * 1099511627776 as seq from ({SQL['PS']})"
SQL["PS_permuted"] = f"select x, y, (seq * {MULTIPLIER}) % (case when (select count(*) from lineitem) < {PRIMES[0]} then {PRIMES[0]} else {PRIMES[1]} end) as seq from ({SQL['PS']})"
# each window's keys are numbers of their own: the window's start beside the key
SQL["PEW"] = f"select cast(epoch(time_bucket(interval '1 day', ts)) as bigint) * 1000000 + x as x, cast(epoch(time_bucket(interval '1 day', ts)) as bigint) * 10000000 + y as y, seq from ({SQL['PE']})"
