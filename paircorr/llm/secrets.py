"""Secret scans with corpus-wide ownership frequency, in DataFrame functions alone.

Candidates are found per kind with regular expressions; positions come from the pieces between
matches. The value of every candidate is hashed and counted by distinct repositories and owners over the whole
corpus: one that many owners share, or that many repositories hold even under one owner, is a copied example; one that few hold looks live.
Of the kinds that only this method adds, live-looking candidates alone become spans; base spans always stay, and every one has its verdict.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from paircorr.llm.common import written

#: Kinds, their patterns, the group of the value, and the least length of that group.
BASE = [
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]{16,}", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),
]
ADDED = [
    ("prefixed", r"(?<![A-Za-z0-9])(?:gh[pousr]_[A-Za-z0-9]{20,}|xox[abprs]-[A-Za-z0-9-]{10,}|sk-[A-Za-z0-9]{20,}|AIza[A-Za-z0-9_-]{30,})", 0, 16),
    ("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 20),
    ("pem", r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----[A-Za-z0-9+/=\s]{16,}", 0, 40),
    ("userinfo", r"[a-z][a-z0-9+.-]{1,20}://[^\s/:@]{1,64}:([^\s/@]{6,64})@", 1, 6),
]
#: A value held by at most this many owners, and by at most this many repositories, looks live.
MAX_OWNERS = 2
MAX_REPOS = 50


def spans(text: Column, kind: str, order: int, pattern: str, group: int, least: int) -> Column:
    """Array of ``(s, o, e, kind, h1, h2)``: leftmost non-overlapping matches whose value has ``least`` characters or more.

    The gaps between matches come from ``split``; the start of match i is the length of all gaps up to it
    and all matches before it, in code points.
    """
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    values = found if group == 0 else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
    steps = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), found.alias("hit"), values.alias("value"))
    none = F.array().cast("array<struct<s:int,o:int,e:int,kind:string,h1:bigint,h2:bigint>>")
    start = F.struct(F.lit(0).alias("at"), none.alias("out"))

    def step(acc: Column, x: Column) -> Column:
        s = acc["at"] + F.length(x["gap"])
        e = s + F.length(F.coalesce(x["hit"], F.lit("")))
        one = F.struct(s.alias("s"), F.lit(order).alias("o"), e.alias("e"), F.lit(kind).alias("kind"), F.xxhash64(x["value"]).alias("h1"), F.xxhash64(F.lit(17), x["value"]).alias("h2"))
        return F.struct(e.alias("at"), F.when(F.length(x["value"]) >= least, F.concat(acc["out"], F.array(one))).otherwise(acc["out"]).alias("out"))

    return F.when(text.rlike(pattern), F.aggregate(steps, start, step, lambda a: a["out"])).otherwise(none)


def _shown(a: Column) -> Column:
    return F.array_join(F.transform(a, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", repo_col: str | None = None, owner_col: str | None = "source", max_owners: int = MAX_OWNERS, max_repos: int = MAX_REPOS) -> DataFrame:
    """One row per row of ``docs``: ``id, base, live, added`` (span arrays) and ``copied``, the number of candidates of any kind that look copied.

    ``base`` has all spans of the base kinds, ``live`` those of them whose value few owners and few repositories hold, ``added`` the live-looking spans of
    the added kinds. ``repo_col`` defaults to the row's id; owners that are null count as one owner. Null texts
    are empty. Rows may repeat: each keeps its own spans, and equal owners count once. An empty table
    gives an empty result; other columns of ``docs`` are not read.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(
        F.col(id_col).alias("id"),
        F.coalesce(F.col(repo_col or id_col).cast("string"), F.lit("")).alias("repo"),
        F.coalesce(F.col(owner_col).cast("string") if owner_col else F.lit(None).cast("string"), F.lit("")).alias("owner"),
        F.col(text_col).alias("text"),
    )
    base = F.concat(*(spans(text, k, i, p, g, n) for i, (k, p, g, n) in enumerate(BASE)))
    more = F.concat(*(spans(text, k, i + len(BASE), p, g, n) for i, (k, p, g, n) in enumerate(ADDED)))
    found = written(rows.select("id", "repo", "owner", F.monotonically_increasing_id().alias("row"), F.array_sort(base).alias("base"), F.array_sort(more).alias("more")), "secrets")
    each = found.select("row", "repo", "owner", F.explode(F.concat("base", "more")).alias("x"))
    held = ownership(each.select("repo", "owner", "x.h1", "x.h2"))
    few = (F.col("owners") <= max_owners) & (F.col("repos") <= max_repos)
    judged = each.select("row", "x", "x.h1", "x.h2").join(held.select("h1", "h2", few.alias("few")), ["h1", "h2"])
    extra = F.col("x.o") >= len(BASE)
    by_row = judged.groupBy("row").agg(
        F.collect_list(F.when(F.col("few") & extra, F.col("x"))).alias("added"),
        F.collect_list(F.when(F.col("few") & ~extra, F.col("x"))).alias("live"),
        F.count_if(~F.col("few")).alias("copied"),
    )
    none = F.slice("more", 1, 0)
    out = found.join(by_row, "row", "left")
    return out.select("id", "base", F.array_sort(F.coalesce("live", none)).alias("live"), F.array_sort(F.coalesce("added", none)).alias("added"), F.coalesce("copied", F.lit(0).cast("long")).alias("copied"))


def ownership(candidates: DataFrame) -> DataFrame:
    """``(h1, h2, repos, owners, uses)``: how many distinct repositories and owners hold each value, counted over the whole corpus."""
    by_repo = candidates.groupBy("h1", "h2", "owner", "repo").agg(F.count("*").alias("uses"))
    by_owner = by_repo.groupBy("h1", "h2", "owner").agg(F.count("*").alias("repos"), F.sum("uses").alias("uses"))
    return by_owner.groupBy("h1", "h2").agg(F.sum("repos").alias("repos"), F.count("*").alias("owners"), F.sum("uses").alias("uses"))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    out = scan(docs)
    count = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return out.select(
        F.col("id").alias("doc_id"),
        count("assign"),
        count("access"),
        count("hex"),
        F.sha2(_shown(F.col("base")), 256).alias("base_sha256"),
        _shown(F.array_sort(F.concat("base", "added"))).alias("spans"),
        _shown(F.array_sort(F.concat("live", "added"))).alias("live_spans"),
        F.col("copied").alias("n_copied"),
    )
