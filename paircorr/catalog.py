"""Registry of the queries of the correlated-pair engine and of their SQL twins.

The SQL is built on its own: exact answers by joins of grouped counts, the one-pass answer by islands of
monitored intervals. Only the stream definitions are shared.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from paircorr import sql
from paircorr.functions import storage
from paircorr.functions.thresholds import Thresholds
from paircorr.operators import baselines, economics, exact, metrics, one_pass, one_pass_sql, relational, reports, summaries, suspects, two_pass
from paircorr.plans import workloads
from paircorr.sources import streams
from paircorr.sources.streams import SQL
from paircorr.streaming import engine

T = Thresholds()
#: Counters that never evict on the given tables up to sf0.1.
AMPLE = 1_000_000
#: The same by error rates: a thousand counters a key. Keys with more partners need ``summaries.ample``.
WIDE = Thresholds(eps="0.001", eta="0.001")

QUERIES: dict = {}
ORACLES: dict = {}


def query(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


# ---- exact --------------------------------------------------------------------------------------


def _exact_sql(stream: str, p: int, q: int, less: int = 1, pick: str = "c.x, c.y, c.fxy, fx.fx, fy.fy") -> str:
    return f"""with s as ({SQL[stream]}), t as (select x, y from s where x is not null and y is not null),
 c as (select x, y, count(*) as fxy from t group by x, y), fx as (select x, count(*) as fx from t group by x), fy as (select y, count(*) as fy from t group by y)
 select {pick} from c join fx on c.x = fx.x join fy on c.y = fy.y
 where (c.fxy - {less}) * {q} >= {p} * fx.fx and (c.fxy - {less}) * {q} >= {p} * fy.fy"""


for _name, _stream, _load, _phi, _p, _q in [
    ("exact_correlations_planted", "P", streams.planted, "0.1", 1, 10),
    ("exact_correlations_events_low", "E", streams.events, "0.02", 2, 100),
    ("exact_correlations_doc_line", "D", streams.doc_lines, "0.1", 1, 10),
    ("exact_correlations_doc_word", "W", streams.doc_words, "0.1", 1, 10),
    ("exact_correlations_host_token", "G", streams.host_tokens, "0.1", 1, 10),
    ("exact_correlations_conv_word", "V", streams.conversation_words, "0.1", 1, 10),
    ("exact_correlations_nation_supplier", "N", streams.nation_supplier, "0.1", 1, 10),
    ("exact_correlations_honest", "H", streams.honest, "0.02", 2, 100),
]:
    query(_name, _exact_sql(_stream, _p, _q))(lambda spark, d, load=_load, phi=_phi: exact.correlations(load(spark, d), Thresholds(phi, phi)))


@query("exact_windows_strategy", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    return exact.correlations(streams.planted(spark, d), T, strategy="windows")


@query("exact_inclusive_planted", _exact_sql("P", 1, 10, 0))
def _(spark, d) -> DataFrame:
    return exact.correlations(streams.planted(spark, d), Thresholds(comparator="inclusive"))


@query("exact_swapped", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    return exact.correlations(streams.planted(spark, d), T, swap=True)


@query("exact_auto_swap", _exact_sql("E", 2, 100))
def _(spark, d) -> DataFrame:
    return exact.correlations(streams.events(spark, d), Thresholds("0.02", "0.02"), swap="auto")


@query(
    "exact_group_thresholds",
    f"""with s as ({SQL["H"]}), g as (select s_suppkey as k, case when n_regionkey = 0 then 1 when n_regionkey = 1 then 5 else 3 end as p
  from supplier join nation on s_nationkey = n_nationkey),
 yg as (select o_orderkey as k, case when c_mktsegment = 'BUILDING' then 1 else 2 end as p from orders join customer on o_custkey = c_custkey),
 c as (select x, y, count(*) as fxy from s group by x, y), fx as (select x, count(*) as fx from s group by x), fy as (select y, count(*) as fy from s group by y)
 select c.x, c.y, c.fxy, fx.fx, fy.fy from c join fx on c.x = fx.x join fy on c.y = fy.y left join g on g.k = c.x left join yg on yg.k = c.y
 where c.fxy * 1000 >= coalesce(g.p, 2) * fx.fx and c.fxy * 10 >= coalesce(yg.p, 3) * fy.fy""",
)
def _(spark, d) -> DataFrame:
    nation = streams.load(spark, d, "nation").select("n_nationkey", "n_regionkey")
    p = F.when(F.col("n_regionkey") == 0, 1).when(F.col("n_regionkey") == 1, 5).otherwise(3)
    xg = streams.load(spark, d, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("key"), p.alias("p"), F.lit(1000).alias("q"))
    seg = F.when(F.col("c_mktsegment") == "BUILDING", 1).otherwise(2)
    yg = streams.load(spark, d, "orders").join(streams.load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").alias("key"), seg.alias("p"), F.lit(10).alias("q"))
    return exact.correlations(streams.honest(spark, d), Thresholds("0.002", "0.3", comparator="inclusive").by_group(xg, yg))


@query(
    "exact_three_dims",
    """with c as (select l_suppkey, l_orderkey, l_partkey, count(*) as f from lineitem group by all),
 a as (select l_suppkey as k, count(*) as n from lineitem group by 1), b as (select l_orderkey as k, count(*) as n from lineitem group by 1), e as (select l_partkey as k, count(*) as n from lineitem group by 1)
 select c.*, a.n as f_l_suppkey, b.n as f_l_orderkey, e.n as f_l_partkey from c join a on a.k = l_suppkey join b on b.k = l_orderkey join e on e.k = l_partkey
 where f * 1000 >= 1 * a.n and f * 4 >= b.n and f * 20 >= e.n""",
)
def _(spark, d) -> DataFrame:
    rows = streams.load(spark, d, "lineitem").select("l_suppkey", "l_orderkey", "l_partkey")
    return exact.correlations_nd(rows, ["l_suppkey", "l_orderkey", "l_partkey"], ["0.001", "0.25", "0.05"], "inclusive")


@query("frequent_ips_per_publisher", f"with s as ({SQL['P']}), c as (select x, y, count(*) as fxy from s group by x, y) select c.x, c.y, c.fxy, f.fx from c join (select x, count(*) as fx from s group by x) f on f.x = c.x where (c.fxy - 1) * 10 >= f.fx")
def _(spark, d) -> DataFrame:
    return exact.frequent_for_x(streams.planted(spark, d), T)


@query("frequent_publishers_per_ip", f"with s as ({SQL['P']}), c as (select x, y, count(*) as fxy from s group by x, y) select c.x, c.y, c.fxy, f.fy from c join (select y, count(*) as fy from s group by y) f on f.y = c.y where (c.fxy - 1) * 10 >= f.fy")
def _(spark, d) -> DataFrame:
    return exact.frequent_for_y(streams.planted(spark, d), T)


@query("frequent_items_1d", "select event_type as item, count(*) as f, (select count(*) from events where event_type is not null) as total from events where event_type is not null group by 1 having (count(*) - 1) * 10 >= (select count(*) from events where event_type is not null) * 2")
def _(spark, d) -> DataFrame:
    return exact.frequent_items(streams.load(spark, d, "events").select("event_type"), "event_type", "0.2")


# ---- two passes ---------------------------------------------------------------------------------


@query("two_pass_exact_verify", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    return two_pass.correlations(streams.planted(spark, d), T)


@query("two_pass_lanes", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    return two_pass.correlations(streams.planted(spark, d), T, discovery="lanes", lanes=4)


@query(
    "two_pass_local_candidates",
    f"""with s as ({SQL["PS"]}), b as (select x, y, (seq - 1) * 16 // (select count(*) from s) as part from s)
 select distinct c.x, c.y from (select part, x, y, count(*) as f from b group by all) c join (select part, x, count(*) as fx from b group by all) t on c.part = t.part and c.x = t.x where c.f * 10 > t.fx""",
)
def _(spark, d) -> DataFrame:
    return two_pass.discover(streams.planted_ordered(spark, d), T, splits=16)


@query("two_pass_summary_verify")
def _(spark, d) -> DataFrame:
    return two_pass.correlations(streams.planted(spark, d), T, discovery="summary", verification="summary")


@query("two_pass_summary_verify_wide", _exact_sql("P", 1, 10, pick="c.x, c.y, c.fxy as cnt_xy, 0::bigint as err_xy, fx.fx, c.fxy as cnt_yx, 0::bigint as err_yx, fy.fy as fy_seen, true as guaranteed"))
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d)
    return two_pass.correlations(s, summaries.ample(s, WIDE), discovery="summary", verification="summary")


@query("frequent_group", f"with s as ({SQL['P']}), c as (select x, y, count(*) as f from s group by x, y) select distinct c.y from c join (select x, count(*) as fx from s group by x) t on c.x = t.x where (c.f - 1) * 10 >= t.fx")
def _(spark, d) -> DataFrame:
    built = summaries.build(streams.planted(spark, d), "x", "y", AMPLE, weighted=True)
    return two_pass.frequent_group(summaries.frequent(built, T.x).select(F.col("item").alias("y")))


# ---- summaries ----------------------------------------------------------------------------------


@query("space_saving_no_eviction", f"with s as ({SQL['N']}) select x as key, y as item, count(*) as cnt, cast(0 as bigint) as err, (select count(*) from s t where t.x = s.x) as total from s group by x, y")
def _(spark, d) -> DataFrame:
    rows = summaries.counters(summaries.build(streams.nation_supplier(spark, d), "x", "y", AMPLE, weighted=True))
    return rows.select("key", "item", "cnt", "err", "total")


@query("space_saving_invariants", "select cast(0 as bigint) as bounds, cast(0 as bigint) as errors, cast(0 as bigint) as sums, cast(0 as bigint) as minima")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d)
    return metrics.summary_error(summaries.counters(summaries.build(s, "x", "y", 50)), s, 50)


for _scheme in ("misra_gries", "lossy", "count_min"):
    query(f"frequent_items_{_scheme}")(lambda spark, d, scheme=_scheme: summaries.frequent(summaries.build(streams.planted(spark, d), "x", "y", T.m, scheme), T.x))


_SCHEMES = ("count_min", "lossy", "misra_gries", "space_saving")


@query("scheme_guarantees", " union all ".join(f"select '{k}' as scheme, cast(0 as bigint) as missed, cast(0 as bigint) as undercounted" for k in _SCHEMES))
def _(spark, d) -> DataFrame:
    return metrics.compare_schemes(streams.planted(spark, d), T, T.m, _SCHEMES).select("scheme", "missed", "undercounted")


@query("scheme_comparison")
def _(spark, d) -> DataFrame:
    return metrics.compare_schemes(streams.planted(spark, d), T, T.m, _SCHEMES)


@query("merged_summaries", "select cast(0 as bigint) as bounds, cast(0 as bigint) as errors, cast(0 as bigint) as missed")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d).withColumn("part", F.pmod("y", F.lit(7)))
    return metrics.merge_error(summaries.merged(summaries.build(s, "x", "y", 50, by=["part"]), 50), s, 50, T)


@query("spark_sketches")
def _(spark, d) -> DataFrame:
    return baselines.spark_sketches(streams.planted(spark, d), T)


@query("top_share_udf", f"with c as (select x, y, count(*) as f from ({SQL['P']}) group by x, y) select x, max(f) / sum(f) as share from c group by x")
def _(spark, d) -> DataFrame:
    return baselines.top_share(streams.planted(spark, d))


@query("two_pass_misra_gries", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    return two_pass.correlations(streams.planted(spark, d), T, discovery="summary", scheme="misra_gries")


# ---- one pass -----------------------------------------------------------------------------------


def _intervals_sql(stream: str, p: int, q: int) -> str:
    """Islands of intervals in which some x holds y over the reduced share p/q, as a chain of common tables."""
    return f"""s as ({SQL[stream]}),
 h as (select x, y, seq, row_number() over (partition by x order by seq) as n, row_number() over (partition by x, y order by seq) as k from s),
 o as (select h.y, h.seq as lo, coalesce(e.seq, 9223372036854775807) as hi from h left join h e on e.x = h.x and e.n = h.k * {q} // {p} + 1 where h.k * {q} >= {p} * h.n),
 -- an interval that a further hit of the pair outlives ends later than this one: the union is what counts
 r as (select y, lo, hi, max(hi) over (partition by y order by lo rows between unbounded preceding and 1 preceding) as before from o),
 i as (select y, lo, hi, sum(case when before is null or before < lo then 1 else 0 end) over (partition by y order by lo) as island from r),
 m as (select y, min(lo) as start from i group by y, island having max(hi) = 9223372036854775807)"""


def _one_pass_sql(stream: str, p: int, q: int, rp: int, rq: int, pick: str, psi: tuple[int, int] | None = None, seen: str = "where s.seq >= m.start") -> str:
    """``seen``: which hits of a monitored y count; all of them where a summary begins with what every x holds."""
    yp, yq = psi or (p, q)
    return f"""with {_intervals_sql(stream, rp, rq)},
 xy as (select x, y, count(*) as cnt_xy from s group by x, y), fx as (select x, count(*) as fx from s group by x),
 z as (select s.x, s.y from s join m on m.y = s.y {seen}),
 yx as (select x, y, count(*) as cnt_yx from z group by x, y), fy as (select y, count(*) as fy_seen from z group by y)
 select {pick} from yx join fy on fy.y = yx.y join xy on xy.x = yx.x and xy.y = yx.y join fx on fx.x = yx.x
 where (cnt_xy - 1) * {q} >= {p} * fx and (cnt_yx - 1) * {yq} >= {yp} * fy_seen"""


_FULL = "yx.x, yx.y, cnt_xy, fx, cnt_yx, fy_seen"


@query("one_pass_interval", _one_pass_sql("PS", 1, 10, 1, 20, _FULL))
def _(spark, d) -> DataFrame:
    return one_pass_sql.run(streams.planted_ordered(spark, d), T)


@query("one_pass_interval_unreduced", _one_pass_sql("PS", 1, 10, 1, 10, _FULL))
def _(spark, d) -> DataFrame:
    return one_pass_sql.run(streams.planted_ordered(spark, d), Thresholds(phi_r="0.1"))


@query("one_pass_interval_at_error", _one_pass_sql("PS", 1, 10, 1, 100, _FULL))
def _(spark, d) -> DataFrame:
    return one_pass_sql.run(streams.planted_ordered(spark, d), Thresholds(phi_r="0.01"))


def _replay(s: DataFrame, **more) -> DataFrame:
    x_table, y_table, _ = one_pass.run(s, T, **more)
    return suspects.query(x_table, y_table, T)


@query("one_pass_replay_no_eviction", _one_pass_sql("PS", 1, 10, 1, 20, _FULL))
def _(spark, d) -> DataFrame:
    out = _replay(streams.planted_ordered(spark, d).drop("a"), m=AMPLE, n=AMPLE)
    return out.select("x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


@query("one_pass_replay_default")
def _(spark, d) -> DataFrame:
    return _replay(streams.planted_ordered(spark, d).drop("a"))


@query("one_pass_monitor_all", _exact_sql("PS", 1, 10, pick="c.x, c.y, c.fxy as cnt_xy, fx.fx, c.fxy as cnt_yx, fy.fy as fy_seen"))
def _(spark, d) -> DataFrame:
    out = _replay(streams.planted_ordered(spark, d).drop("a"), m=AMPLE, n=AMPLE, monitor="all")
    return out.select("x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


@query("one_pass_collect_bootstrap")
def _(spark, d) -> DataFrame:
    return _replay(streams.planted_ordered(spark, d).drop("a"), bootstrap="collect")


@query("one_pass_collect_wide", _one_pass_sql("PS", 1, 10, 1, 20, _FULL, seen=""))
def _(spark, d) -> DataFrame:
    out = _replay(streams.planted_ordered(spark, d).drop("a"), m=AMPLE, n=AMPLE, bootstrap="collect")
    return out.select("x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


@query("one_pass_error_sources")
def _(spark, d) -> DataFrame:
    return workloads.error_sources(streams.reordered(streams.planted_ordered(spark, d), "dilution_first_attack_last"), Thresholds("0.1", "0.5"), AMPLE)


@query(
    "one_pass_monitoring_profile",
    f"""with {_intervals_sql("PS", 1, 20)}, d as (select x, y, seq, n, k, lag(n) over (partition by x, y order by seq) as pn, lead(n) over (partition by x, y order by seq) as nn from h),
 up as (select y from d where k * 20 >= n and (pn is null or not ((k - 1) * 20 >= pn and n <= (k - 1) * 20 + 1))),
 down as (select d.y from d join h e on e.x = d.x and e.n = d.k * 20 + 1 where d.k * 20 >= d.n and (d.nn is null or d.nn > d.k * 20 + 1)),
 e as (select y, island, min(lo) as lo, max(hi) as hi from i group by y, island),
 v as (select lo as seq, 1 as d from e union all select hi, -1 from e where hi < 9223372036854775807),
 w as (select sum(sum(d)) over (order by seq) as r from v group by seq)
 select (select count(distinct y) from up) as ever, (select count(*) from m) as at_end, (select count(*) from up) as rises, (select count(*) from down) as falls, (select max(r) from w)::bigint as most""",
)
def _(spark, d) -> DataFrame:
    return metrics.monitoring(one_pass_sql.transitions(streams.planted_ordered(spark, d), ["1/20"]))


@query("one_pass_transitions_wide", ORACLES["one_pass_monitoring_profile"])
def _(spark, d) -> DataFrame:
    moves = one_pass.transitions(streams.planted_ordered(spark, d), T, AMPLE)
    return metrics.monitoring(moves.select("y", "seq", F.when(F.col("kind") == one_pass.ON, 1).otherwise(-1).alias("step")))


@query("suspect_query_snapshot")
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d).drop("a")
    half = s.agg(F.max("seq")).first()[0] // 2
    x_table, y_table, _ = one_pass.run(s, T, until=half)
    return suspects.query(x_table, y_table, T, phi="0.2", psi="0.3")


@query("suspect_query_snapshot_wide", _one_pass_sql("PSH", 1, 5, 1, 20, _FULL, psi=(3, 10)))
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d).drop("a")
    half = s.agg(F.max("seq")).first()[0] // 2
    x_table, y_table, _ = one_pass.run(s, T, AMPLE, AMPLE, until=half)
    return suspects.query(x_table, y_table, T, phi="0.2", psi="0.3").select("x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


# ---- streaming ----------------------------------------------------------------------------------

_EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
_PE = ["cast(case when event_id % 50 = 0 then 7 else cast(get_json_object(props, '$.k') as bigint) end as bigint) as x", "cast(case when event_id % 50 = 0 then 1000000 + (event_id div 50) % 4 else user_id end as bigint) as y", "event_id as seq", "cast(ts as timestamp) as ts"]


def _pe(raw: DataFrame) -> DataFrame:
    return raw.selectExpr(*_PE).where("x is not null and y is not null")


def _in_files(spark, d, files: int = 3) -> str:
    """The events in several files in order of time, written one after the other: each is a micro-batch."""
    raw = spark.read.schema(_EVENTS).parquet(f"{d}/events.parquet")
    path = storage.fresh_path(spark, "event-files")
    top = raw.agg(F.max("event_id").alias("n")).first()["n"] + 1
    for k in range(files):
        raw.where((F.col("event_id") >= top * k // files) & (F.col("event_id") < top * (k + 1) // files)).coalesce(1).write.mode("append").parquet(path)
    return f"{path}/*.parquet"


@query("streaming_one_pass_events", _one_pass_sql("PE", 1, 10, 1, 20, _FULL))
def _(spark, d) -> DataFrame:
    _, mark = engine.run_files(spark, _in_files(spark, d), _EVENTS, lambda raw: _pe(raw).select("x", "y", "seq"), WIDE)
    return engine.live_suspects(spark, mark, WIDE).select("x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


@query("streaming_one_pass_windows", _one_pass_sql("PEW", 1, 10, 1, 20, "yx.x // 1000000 as w, yx.x % 1000000 as x, yx.y % 10000000 as y, cnt_xy, fx, cnt_yx, fy_seen"))
def _(spark, d) -> DataFrame:
    _, mark = engine.run_files(spark, _in_files(spark, d, 2), _EVENTS, _pe, WIDE, window="1 day")
    return engine.live_suspects(spark, mark, WIDE).select("w", "x", "y", "cnt_xy", "fx", "cnt_yx", "fy_seen")


@query(
    "streaming_exact_windows",
    f"""with s as (select x, y, time_bucket(interval '1 day', ts) as start from ({SQL["PE"]})), c as (select start, x, y, count(*) as fxy from s group by all),
 fx as (select start, x, count(*) as fx from s group by all), fy as (select start, y, count(*) as fy from s group by all)
 select epoch(c.start)::bigint as start_s, c.x, c.y, fxy, fx.fx, fy.fy from c join fx on fx.start = c.start and fx.x = c.x join fy on fy.start = c.start and fy.y = c.y
 where (fxy - 1) * 10 >= fx and (fxy - 1) * 10 >= fy""",
)
def _(spark, d) -> DataFrame:
    out = engine.windows_of_files(spark, f"{d}/events.parquet*", _EVENTS, _pe, T, "1 day")
    return out.select(F.col("start").cast("long").alias("start_s"), "x", "y", "fxy", "fx", "fy")


# ---- baselines ----------------------------------------------------------------------------------


@query(
    "one_sided_x",
    f"""with s as ({SQL["P"]}), c as (select x, y, count(*) as fxy from s group by x, y), f as (select x, count(*) as fx from s group by x),
 k as (select x, sum(fxy)::bigint as top_k from (select *, row_number() over (partition by x order by fxy desc, y) as r from c) where r <= 3 group by x)
 select c.x, c.y, c.fxy, f.fx, k.top_k from c join f on f.x = c.x join k on k.x = c.x where (fxy - 1) * 10 >= fx""",
)
def _(spark, d) -> DataFrame:
    return baselines.x_only(streams.planted(spark, d), T)


@query("one_sided_y", ORACLES["frequent_publishers_per_ip"])
def _(spark, d) -> DataFrame:
    return baselines.y_only(streams.planted(spark, d), T)


@query(
    "lift",
    f"""with s as ({SQL["N"]}), c as (select x, y, count(*) as observed from s group by x, y), fx as (select x, count(*) as a from s group by x), fy as (select y, count(*) as b from s group by y), n as (select count(*) as n from s)
 select c.x, c.y, observed, cast(a * b as double) / n as expected, cast(observed * n as double) / (a * b) as lift from c join fx on fx.x = c.x join fy on fy.y = c.y, n""",
)
def _(spark, d) -> DataFrame:
    return baselines.lift(streams.nation_supplier(spark, d))


@query(
    "duplicates_within",
    f"""with s as ({SQL["E"]}), m as (select x, y, ts, lag(ts) over (partition by x, y order by ts, seq) as before from s)
 select x, count(*) as hits, cast(sum(case when epoch_us(ts) - epoch_us(before) <= 86400000000 then 1 else 0 end) as bigint) as repeats from m group by x""",
)
def _(spark, d) -> DataFrame:
    return baselines.duplicates(streams.events(spark, d), "y", 86400)


@query(
    "cookieless_outliers",
    f"""with p as (select x, count(*) as hits, cast(sum(case when cookie is null then 1 else 0 end) as bigint) as bare from ({SQL["PF"]}) group by x),
 n as (select avg(bare / hits) as mean, stddev_pop(bare / hits) as dev from p) select x, hits, bare from p, n where bare / hits > mean + 2.0 * dev""",
)
def _(spark, d) -> DataFrame:
    return baselines.cookieless_outliers(streams.planted(spark, d, full=True), 2.0)


@query("virtual_ip_share", f"with s as ({SQL['P']}) select x, count(*) as hits, cast(sum(case when y between 0 and 999 or y between 5000 and 5999 then 1 else 0 end) as bigint) as virtual from s group by x")
def _(spark, d) -> DataFrame:
    ranges = spark.range(2).selectExpr("id * 5000 as lo", "id * 5000 + 999 as hi", "concat('isp', id) as isp")
    return baselines.virtual_ip_share(streams.planted(spark, d), ranges)


@query("all_publishers", f"select distinct x from ({SQL['P']})")
def _(spark, d) -> DataFrame:
    return baselines.all_publishers(streams.planted(spark, d))


@query("meager_sales", f"select x, count(*) as hits, cast(sum(sale_cents) as bigint) as sales from ({SQL['PF']}) group by x having sum(sale_cents) < count(*) * 1000000")
def _(spark, d) -> DataFrame:
    return baselines.meager_sales(streams.planted(spark, d, full=True), 1_000_000)


@query("sparse_matrix_exact", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    return baselines.sparse_matrix(streams.planted(spark, d), T)


@query("dense_matrix_exact", _exact_sql("N", 1, 10))
def _(spark, d) -> DataFrame:
    return baselines.dense_matrix(streams.nation_supplier(spark, d), T)


# ---- experiments --------------------------------------------------------------------------------


def _sweep_sql(first: str, second: str) -> str:
    return f"""with s as (select x, y, (seq - 1) * 15 // (select count(*) from ({SQL["PS"]})) as sl from ({SQL["PS"]})), c as (select sl, x, y, count(*) as f from s group by all),
 a as (select sl, x, count(*) as fx from s group by all), b as (select sl, y, count(*) as fy from s group by all), g as (select unnest(range(1, 11)) as k)
 select g.k::int as k, count(*) as correct from g, c join a on a.sl = c.sl and a.x = c.x join b on b.sl = c.sl and b.y = c.y
 where (f - 1) * 10 >= {first} and (f - 1) * 10 >= {second} group by g.k"""


for _vary, _sql in (("phi", _sweep_sql("g.k * fx", "fy")), ("psi", _sweep_sql("fx", "g.k * fy"))):
    query(f"vary_{_vary}")(lambda spark, d, v=_vary: workloads.sweep(streams.planted_ordered(spark, d), v))

    def _two(spark, d, v=_vary) -> DataFrame:
        # the pairs that both passes found on each slice, counted per setting
        found = workloads.slice_pairs(streams.planted_ordered(spark, d), v)["two_pass_exact"][0]
        return found.groupBy((F.col("g") + 1).alias("k")).agg(F.count("*").alias("correct"))

    query(f"vary_{_vary}_two_pass", _sql)(_two)

def _nations(spark, d) -> DataFrame:
    return streams.with_seq(streams.nation_supplier(spark, d), ["x", "y"]).select("x", "y", "seq")


for _name, _load in (("doc_lines", lambda spark, d: streams.doc_arrivals(spark, d, "\n")), ("nations", _nations)):

    def _other(spark, d, load=_load) -> DataFrame:
        return workloads.sweep(load(spark, d), "phi")

    query(f"vary_phi_{_name}")(_other)


@query("vary_phi_doc_words")
def _(spark, d) -> DataFrame:
    return workloads.sweep_words(streams.doc_texts(spark, d), "phi")


@query("method_timings")
def _(spark, d) -> DataFrame:
    s = storage.written(streams.planted_ordered(spark, d).select("x", "y", "seq"), "stream")
    return workloads.timings(s, [Thresholds(), Thresholds("0.5", "0.1"), Thresholds("0.1", "0.5")])


@query("onlineness_time")
def _(spark, d) -> DataFrame:
    return workloads.onlineness_time(storage.written(streams.planted_ordered(spark, d).select("x", "y", "seq"), "stream"), T)


@query(
    "onlineness_exact_space",
    f"""with s as ({SQL["PS"]}), n as (select count(*) as n from s), f as (select min(seq) as seq from s group by x, y), p as (select unnest(range(0, 27)) as point)
 select p.point, (select count(*) from s, n where (seq - 1) * 27 // n.n <= p.point) as entries, (select count(*) from f, n where (seq - 1) * 27 // n.n <= p.point) as exact_counters from p""",
)
def _(spark, d) -> DataFrame:
    return workloads.onlineness(streams.planted_ordered(spark, d))


@query("onlineness_counters")
def _(spark, d) -> DataFrame:
    return workloads.onlineness_counters(streams.planted_ordered(spark, d), T)


@query(
    "onlineness_counters_wide",
    f"""with {_intervals_sql("PS", 1, 20)}, n as (select count(*) as n from s), e as (select y, island, min(lo) as lo, max(hi) as hi from i group by y, island),
 f as (select x, y, min(seq) as seq from s group by x, y),
 g as (select e.y, e.island, e.hi, s.x, min(s.seq) as seq from e join s on s.y = e.y and s.seq >= e.lo and s.seq < e.hi group by all),
 c as (select seq, 1 as d from g union all select hi, -1 from g where hi < 9223372036854775807),
 w as (select lo as seq, 1 as d from e union all select hi, -1 from e where hi < 9223372036854775807), p as (select unnest(range(0, 27)) as point)
 select p.point, (select count(*) from s, n where (seq - 1) * 27 // n.n <= p.point) as entries, (select count(*) from f, n where (seq - 1) * 27 // n.n <= p.point) as exact_counters,
 (select count(*) from f, n where (seq - 1) * 27 // n.n <= p.point) as x_counters, (select coalesce(sum(d), 0) from c, n where (seq - 1) * 27 // n.n <= p.point)::bigint as y_counters,
 (select coalesce(sum(d), 0) from w, n where (seq - 1) * 27 // n.n <= p.point)::bigint as monitored from p""",
)
def _(spark, d) -> DataFrame:
    return workloads.onlineness_counters(streams.planted_ordered(spark, d), T, m=AMPLE, n=AMPLE)


def _tradeoff_sql(pick: str, less: int = 1) -> str:
    return f"""with s as ({SQL["PF"]}), c as (select x, y, count(*) as f from s group by x, y), a as (select x, count(*) as fx, max(case when planted then 1 else 0 end) as bad from s group by x), b as (select y, count(*) as fy from s group by y),
 g as (select unnest(range(1, 11)) as k), q as (select g.k, a.x, a.bad from g, a where a.fx * g.k >= 100),
 r as (select distinct g.k, c.x from g, c join a on a.x = c.x join b on b.y = c.y where (f - {less}) * 10 >= g.k * fx and (f - {less}) * 10 >= g.k * fy)
 select q.k::int as k, {pick} from q left join r on r.k = q.k and r.x = q.x group by q.k"""


@query("tradeoff_suspect_rate", _tradeoff_sql("count(*) as qualified, count(r.x) as reported"))
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return workloads.tradeoff(s.select("x", "y"), s.select("x", "planted")).select("k", "qualified", "reported")


@query("tradeoff_suspect_rate_inclusive", _tradeoff_sql("count(*) as qualified, count(r.x) as reported", 0))
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return workloads.tradeoff(s.select("x", "y"), s.select("x", "planted"), "inclusive").select("k", "qualified", "reported")


@query("tradeoff_honest_rate", _tradeoff_sql("count(r.x) as reported, cast(sum(case when r.x is not null and q.bad = 0 then 1 else 0 end) as bigint) as honest"))
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return workloads.tradeoff(s.select("x", "y"), s.select("x", "planted")).select("k", "reported", "honest")


@query(
    "grid_medians",
    f"""with s as ({SQL["P"]}), c as (select x, y, count(*) as f from s group by x, y), a as (select x, count(*) as fx from s group by x), b as (select y, count(*) as fy from s group by y),
 g as (select i, j from (select unnest(range(1, 11)) as i), (select unnest(range(1, 11)) as j)),
 r as (select i, j, count(distinct c.x) as n from g, c join a on a.x = c.x join b on b.y = c.y where (f - 1) * 10 >= i * fx and (f - 1) * 10 >= j * fy group by i, j)
 select cast(median(coalesce(n, 0)) as double) as median_reported, min(coalesce(n, 0)) as min_reported, max(coalesce(n, 0)) as max_reported from g left join r on r.i = g.i and r.j = g.j""",
)
def _(spark, d) -> DataFrame:
    return workloads.grid_medians(streams.planted(spark, d))


_SUSPECTS = _exact_sql("PF", 1, 10, pick="c.x, c.y")
_GRID_SHARES = f"""with s as ({SQL["PF"]}), c as (select x, y, count(*) as f from s group by x, y), a as (select x, count(*) as fx, max(case when planted then 1 else 0 end) as bad from s group by x), b as (select y, count(*) as fy from s group by y),
 g as (select i, j from (select unnest(range(1, 11)) as i), (select unnest(range(1, 11)) as j)), q as (select j, count(*) as qualified from a, (select unnest(range(1, 11)) as j) where fx * j >= 100 group by j),
 r as (select distinct i, j, c.x, a.bad from g, c join a on a.x = c.x join b on b.y = c.y where (f - 1) * 10 >= i * fx and (f - 1) * 10 >= j * fy and fx * j >= 100),
 n as (select i, j, count(*) as reported, sum(1 - bad)::bigint as honest from r group by i, j),
 t as (select g.i::int as k_phi, g.j::int as k_psi, q.qualified, coalesce(n.reported, 0) as reported, coalesce(n.honest, 0) as honest from g join q on q.j = g.j left join n on n.i = g.i and n.j = g.j),
 u as (select *, reported / qualified as reported_share, case when reported = 0 then 0.0 else honest / reported end::double as honest_share from t)"""


@query("grid_shares", f"{_GRID_SHARES} select * from u")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return workloads.grid_shares(s.select("x", "y"), s.select("x", "planted"))


@query("grid_share_medians", f"{_GRID_SHARES} select median(reported_share) as reported_share, median(honest_share) as honest_share, max(reported_share) as most_reported, max(honest_share) as most_honest from u")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    g = workloads.grid_shares(s.select("x", "y"), s.select("x", "planted"))
    return g.agg(F.median("reported_share").alias("reported_share"), F.median("honest_share").alias("honest_share"), F.max("reported_share").alias("most_reported"), F.max("honest_share").alias("most_honest"))


@query(
    "detectability",
    f"""with s as ({SQL["PF"]}), c as (select x, y, count(*) as f from s group by x, y), a as (select x, count(*) as fx from s group by x), b as (select y, count(*) as fy from s group by y),
 p as (select distinct x, y from s where planted), h as (select x, count(distinct y) as addresses, count(*) as hits from s where planted group by x)
 select h.x, h.addresses, h.hits, max(least(10, 10 * (f - 1) // fx, 10 * (f - 1) // fy)) as k_found from h join p on p.x = h.x join c on c.x = p.x and c.y = p.y join a on a.x = c.x join b on b.y = c.y group by all""",
)
def _(spark, d) -> DataFrame:
    return workloads.detectability(streams.planted(spark, d, full=True).select("x", "y", "planted"))


_PROFILE = f"with s as ({SQL['PF']}), u as ({_SUSPECTS}), k as (select s.x, s.y, count(distinct cookie) as n from s join u on u.x = s.x and u.y = s.y group by s.x, s.y), z as (select x, count(*) as addresses, sum(case when n > 1 then 1 else 0 end) as many from k group by x)"


@query(
    "attack_shares",
    f"""{_PROFILE}, t as (select count(*) as frauds, count(*) filter (addresses <= 8) as few, count(*) filter (many > 0) as several, count(*) filter (addresses <= 8 and many > 0) as few_several from z)
 select *, few / frauds as few_share, several / frauds as several_share, few_several / few as several_share_of_few from t""",
)
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return metrics.attack_shares(metrics.attack_profile(exact.correlations(s, T), s))


_SALES = f"""with s as ({SQL["PF"]}), u as (select distinct x from ({_SUSPECTS})), v as (select *, advertiser in ({", ".join(repr(b) for b in streams.VISIBLE)}) as see from s),
 p as (select v.x, count(*) as hits, sum(sale_cents)::bigint as sales, count(*) filter (see) as seen_hits, coalesce(sum(sale_cents) filter (see), 0)::bigint as seen_sales, bool_or(u.x is not null) as suspect from v left join u on u.x = v.x group by v.x),
 t as (select *, sales < hits * 1000000 as meager, case when not suspect then null when seen_hits = 0 then 'open' when seen_sales = 0 then 'fraud' else 'honest' end as verdict from p)"""


@query("sales_profile", f"{_SALES} select * from t")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return metrics.sales_profile(s, exact.correlations(s, T), 1_000_000, streams.VISIBLE)


@query("sales_verdicts", f"{_SALES} select suspect, verdict, count(*) as publishers, count(*) filter (meager) as meager from t group by all")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    per = metrics.sales_profile(s, exact.correlations(s, T), 1_000_000, streams.VISIBLE)
    return per.groupBy("suspect", "verdict").agg(F.count("*").alias("publishers"), F.count_if("meager").alias("meager"))


@query(
    "windowed_campaign_report",
    f"""with s as (select *, time_bucket(interval '1 day', ts) as start from ({SQL["PF"]})), c as (select start, x, y, count(*) as f from s group by all), a as (select start, x, count(*) as fx from s group by all), b as (select start, y, count(*) as fy from s group by all),
 u as (select c.start, c.x, c.y from c join a on a.start = c.start and a.x = c.x join b on b.start = c.start and b.y = c.y where (f - 1) * 10 >= fx and (f - 1) * 10 >= fy)
 select epoch(s.start)::bigint as start_s, advertiser, count(*) as hits, sum(sale_cents)::bigint as sales, count(*) filter (u.x is null) as charged, coalesce(sum(sale_cents) filter (u.x is null), 0)::bigint as sales_kept
 from s left join u on u.start = s.start and u.x = s.x and u.y = s.y group by s.start, advertiser""",
)
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    out = reports.by_window(s, engine.exact_windows(s, T, "1 day"), "1 day")
    return out.select(F.col("start").cast("long").alias("start_s"), "advertiser", "hits", "sales", "charged", "sales_kept")


@query(
    "duplicates_by_cookie",
    f"""with s as ({SQL["PF"]}), m as (select x, cookie, ts, lag(ts) over (partition by x, cookie order by ts) as before from s)
 select x, count(*) as hits, cast(sum(case when cookie is not null and epoch_us(ts) - epoch_us(before) <= 86400000000 then 1 else 0 end) as bigint) as repeats from m group by x""",
)
def _(spark, d) -> DataFrame:
    return baselines.duplicates(streams.planted(spark, d, full=True), "cookie", 86400)


@query("attack_profile", f"with s as ({SQL['PF']}), u as ({_SUSPECTS}), k as (select s.x, s.y, count(distinct cookie) as n from s join u on u.x = s.x and u.y = s.y group by s.x, s.y) select x, count(*) as addresses, cast(sum(case when n > 1 then 1 else 0 end) as bigint) as pairs_many_cookies from k group by x")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return metrics.attack_profile(exact.correlations(s, T), s)


@query(
    "discounted_campaign_report",
    f"""with s as ({SQL["PF"]}), u as ({_SUSPECTS}) select advertiser, count(*) as hits, cast(sum(sale_cents) as bigint) as sales,
 cast(sum(case when u.x is null then 1 else 0 end) as bigint) as charged, cast(sum(case when u.x is null then sale_cents else 0 end) as bigint) as sales_kept
 from s left join u on u.x = s.x and u.y = s.y group by advertiser""",
)
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return reports.campaign(s, exact.correlations(s, T))


@query("discounted_traffic", f"with s as ({SQL['PF']}), u as ({_SUSPECTS}) select s.x, count(*) as hits, cast(sum(sale_cents) as bigint) as sales from s where not exists (select 1 from u where u.x = s.x and u.y = s.y) group by s.x")
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    return reports.discount(s, exact.correlations(s, T)).groupBy("x").agg(F.count("*").alias("hits"), F.sum("sale_cents").alias("sales"))


@query("campaign_rollup", f"with s as (select strftime(date_trunc('month', ts), '%Y-%m-%d') as period, advertiser, sale_cents from ({SQL['PF']})) select period, advertiser, count(*) as hits, cast(sum(sale_cents) as bigint) as sales from s group by rollup (period, advertiser)")
def _(spark, d) -> DataFrame:
    return reports.rollup(streams.planted(spark, d, full=True))


@query("top_suspects", f"with e as ({_exact_sql('P', 1, 10)}) select *, least(fxy / fx, fxy / fy) as strength from e order by strength desc, fxy desc, x, y limit 5")
def _(spark, d) -> DataFrame:
    return reports.queue(exact.correlations(streams.planted(spark, d), T), 5)


@query(
    "cost_curve",
    f"""with s as ({SQL["PF"]}), p as (select x, max(case when planted then 1 else 0 end) as bad from s group by x), c as (select x, y, count(*) as f from s group by x, y), a as (select x, count(*) as fx from s group by x), b as (select y, count(*) as fy from s group by y),
 g as (select unnest(range(1, 11)) as k), r as (select distinct g.k, c.x from g, c join a on a.x = c.x join b on b.y = c.y where (f - 1) * 10 >= g.k * fx and (f - 1) * 10 >= g.k * fy),
 t as (select r.k, count(*) as suspects, sum(bad) as caught from r join p on p.x = r.x group by r.k),
 u as (select k, (select sum(bad) from p) - caught as missed, suspects, suspects - caught as honest from t),
 v as (select *, missed * 100000 as fraud_cost, suspects * 5000 + honest * 20000 as detection_cost from u)
 select k::int as k, missed::bigint as missed, suspects, honest::bigint as honest, fraud_cost::bigint as fraud_cost, detection_cost::bigint as detection_cost, (fraud_cost + detection_cost)::bigint as total_cost,
 k = (select k from v order by fraud_cost + detection_cost, k limit 1) as trough from v""",
)
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d, full=True)
    grid = workloads.reported(s.select("x", "y")).where("k_phi = k_psi").select(F.col("k_phi").alias("k"), "x")
    return economics.sweep(grid, s.groupBy("x").agg(F.max("planted").alias("planted")), 100_000, 5_000, 20_000)


@query(
    "ip_sessions",
    f"""with s as ({SQL["E"]}), m as (select y, case when lag(ts) over (partition by y order by ts) + interval '30 minutes' > ts then 0 else 1 end as fresh from s)
 select y, cast(sum(fresh) as bigint) as sessions, count(*) as hits from m group by y""",
)
def _(spark, d) -> DataFrame:
    return reports.sessions(streams.events(spark, d))


@query("ip_ratio", f"select count(*) as entries, count(distinct y) as addresses, count(distinct y) / count(*) as ratio from ({SQL['H']})")
def _(spark, d) -> DataFrame:
    return metrics.ip_ratio(streams.honest(spark, d))


@query("qualified_publishers", f"select x, count(*) as fx from ({SQL['P']}) group by x having count(*) >= 100")
def _(spark, d) -> DataFrame:
    return baselines.qualified(streams.planted(spark, d), "0.1")


@query("stationarity", f"with s as ({SQL['PS']}), c as (select x, (seq - 1) * 4 // (select count(*) from s) as part, count(*) as f from s group by all) select x, part, f, cast(sum(f) over (partition by x) as bigint) as fx from c")
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d)
    return metrics.stationarity(s, 4, s.count())


@query(
    "stationarity_of_pairs",
    f"""with s as ({SQL["PS"]}), n as (select count(*) as n from s), k as (select s.*, seq > n.n // 2 as late from s, n),
 c as (select x, y, count(*) as fxy, count(*) filter (late) as tail_xy from k group by x, y), a as (select x, count(*) as fx, count(*) filter (late) as tail_x from k group by x), b as (select y, count(*) as fy, count(*) filter (late) as tail_y from k group by y)
 select c.x, c.y, fxy, tail_xy, fx, tail_x, fy, tail_y, tail_xy / fxy - (n.n - n.n // 2) / n.n as drift from c join a on a.x = c.x join b on b.y = c.y, n where fxy >= 10""",
)
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d)
    n = s.count()
    return metrics.stationarity_of_pairs(s, n // 2, n, 10)


@query(
    "method_comparison",
    f"with e as ({_exact_sql('PS', 1, 10, pick='c.x, c.y, c.fxy')}), o as ({_one_pass_sql('PS', 1, 10, 1, 20, 'yx.x, yx.y, cnt_yx')}) select coalesce(e.x, o.x) as x, coalesce(e.y, o.y) as y, fxy, cnt_yx from e full join o on e.x = o.x and e.y = o.y",
)
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d)
    return exact.correlations(s, T).select("x", "y", "fxy").join(one_pass_sql.run(s, T).select("x", "y", "cnt_yx"), ["x", "y"], "full")


@query(
    "set_difference_methods",
    f"with e as ({_exact_sql('PS', 1, 10, pick='c.x, c.y')}), o as ({_one_pass_sql('PS', 1, 10, 1, 20, 'yx.x, yx.y')}) select 'exact_only' as side, count(*) as n from (select * from e except select * from o) union all select 'one_pass_only', count(*) from (select * from o except select * from e) union all select 'both', count(*) from (select * from e intersect select * from o)",
)
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d)
    e, o = exact.correlations(s, T).select("x", "y"), one_pass_sql.run(s, T).select("x", "y")
    count = lambda df, side: df.agg(F.count("*").alias("n")).select(F.lit(side).alias("side"), "n")
    return count(e.exceptAll(o), "exact_only").unionByName(count(o.exceptAll(e), "one_pass_only")).unionByName(count(e.intersect(o), "both"))


def _order_sql(kind: str) -> str:
    found, truth = _one_pass_sql(f"PS_{kind}", 1, 10, 1, 20, "yx.x, yx.y", psi=(1, 2)), _exact_sql("P", 1, 10, pick="c.x, c.y, c.fxy, fy.fy")
    return f"""with o as ({found}), e as (select x, y from ({truth}) where (fxy - 1) * 2 >= fy), n as (select (select count(*) from o) as found, (select count(*) from e) as truth, (select count(*) from o join e on e.x = o.x and e.y = o.y) as correct)
 select *, correct / truth as recall, correct / found as precision from n"""


for _kind in ("permuted", "dilution_first", "attack_first", "dilution_first_attack_last"):

    def _ordered(spark, d, kind=_kind) -> DataFrame:
        s = streams.reordered(streams.planted_ordered(spark, d), kind)
        truth = exact.correlations(s, Thresholds("0.1", "0.5")).select("x", "y")
        return metrics.accuracy(one_pass_sql.run(s, Thresholds("0.1", "0.5")).select("x", "y"), truth)

    query(f"order_{_kind}", _order_sql(_kind))(_ordered)


# ---- measures and surrounding operators -----------------------------------------------------------


@query("space_by_method")
def _(spark, d) -> DataFrame:
    return metrics.space(streams.planted_ordered(spark, d), T)


@query(
    "space_by_method_wide",
    f"""with {_intervals_sql("PS", 1, 20)}, c as (select x, y, count(*) as f from s group by x, y), a as (select x, sum(f) as fx from c group by x), g as (select distinct c.y from c join a on a.x = c.x where (f - 1) * 10 >= fx),
 z as (select distinct s.x, s.y from s join m on m.y = s.y where s.seq >= m.start), n as (select (select count(*) from c) as pairs, (select count(*) from c where y in (select y from g)) as two, (select count(*) from z) as one),
 t as (select 'exact' as method, pairs as counters from n union all select 'two_pass', pairs + two from n union all select 'one_pass', pairs + one from n) select method, counters, counters * 24 as bytes from t""",
)
def _(spark, d) -> DataFrame:
    s = streams.planted_ordered(spark, d)
    return metrics.space(s, summaries.ample(s, WIDE))


@query(
    "space_bounds",
    f"with a as (select count(distinct x) as a1 from ({SQL['P']})) select 'two_pass' as method, a1 * (100 + 10 * 100) as counters from a union all select 'one_pass', a1 * (100 + 20 * 100) from a",
)
def _(spark, d) -> DataFrame:
    a1 = streams.planted(spark, d).agg(F.count_distinct("x").alias("a1"))
    per = {m: metrics.space_bound(T, 1, m) for m in ("two_pass", "one_pass")}
    return a1.select(F.explode(F.array(*(F.struct(F.lit(m).alias("method"), (F.col("a1") * k).alias("counters")) for m, k in per.items()))).alias("r")).select("r.*")


@query(
    "increments",
    f"with s as ({SQL['P']}), c as (select x, y, count(*) as f from s group by x, y), g as (select distinct c.y from c join (select x, count(*) as fx from s group by x) a on a.x = c.x where (f - 1) * 10 >= fx) select (select count(*) from s) as x_side, (select count(*) from s where y in (select y from g)) as y_side",
)
def _(spark, d) -> DataFrame:
    s = streams.planted(spark, d)
    return metrics.increments(s, exact.frequent_for_x(s, T))


@query("exact_from_counts", _exact_sql("E", 2, 100))
def _(spark, d) -> DataFrame:
    c = streams.events(spark, d).groupBy("x", "y", "event_type").agg(F.count("*").alias("cnt"))
    return exact.of_counts(c, Thresholds("0.02", "0.02"))


@query("sql_table_function", _exact_sql("P", 1, 10))
def _(spark, d) -> DataFrame:
    sql.register(spark, streams.planted(spark, d))
    return spark.sql("select * from traffic_pairs(1, 10)")


@query("sql_partitioned_function", ORACLES["frequent_ips_per_publisher"].replace("c.fxy, f.fx", "c.fxy as cnt, f.fx"))
def _(spark, d) -> DataFrame:
    sql.register(spark, streams.planted(spark, d), "traffic_of_x")
    return spark.sql("select * from frequent_partners(table(traffic_of_x) partition by (x), '0.1')")


@query("as_of_last_purchase", "select e.user_id as y, e.event_id as seq, p.event_id as bought from (select * from events where event_type = 'view') e asof left join (select * from events where event_type = 'purchase') p on e.user_id = p.user_id and e.event_id >= p.event_id")
def _(spark, d) -> DataFrame:
    e = streams.load(spark, d, "events").select(F.col("user_id").alias("y"), F.col("event_id").alias("seq"), "event_type")
    bought = e.where("event_type = 'purchase'").select("y", "seq", F.col("seq").alias("bought"))
    return relational.as_of(e.where("event_type = 'view'"), bought, "y", "seq", "bought")


@query(
    "clicks_after_views",
    "select a.user_id as y, a.event_id as first_seq, b.event_id as second_seq from events a join events b on a.user_id = b.user_id where a.event_type = 'view' and b.event_type = 'click' and b.ts >= a.ts and epoch_us(b.ts) - epoch_us(a.ts) <= 1800000000",
)
def _(spark, d) -> DataFrame:
    e = streams.events(spark, d)
    return relational.follows(e.where("event_type = 'view'"), e.where("event_type = 'click'"), ["y"], 1800)


_REPORTED = f"""s as ({SQL["P"]}), c as (select x, y, count(*) as f from s group by x, y), a as (select x, count(*) as fx from s group by x), b as (select y, count(*) as fy from s group by y),
 g as (select i, j from (select unnest(range(1, 11)) as i), (select unnest(range(1, 11)) as j)),
 r as (select distinct i::int as k_phi, j::int as k_psi, c.x from g, c join a on a.x = c.x join b on b.y = c.y where (f - 1) * 10 >= i * fx and (f - 1) * 10 >= j * fy)"""


@query("grid_pivot", f"with {_REPORTED} select k_phi, " + ", ".join(f"cast(sum(case when k_psi = {k} then 1 else 0 end) as bigint) as psi_{k}" for k in range(1, 11)) + " from r group by k_phi")
def _(spark, d) -> DataFrame:
    return relational.grid_table(workloads.reported(streams.planted(spark, d)))


@query("grid_unpivot", f"with {_REPORTED} select p.k_phi, 'psi_' || q.k as setting, (select count(*) from r where r.k_phi = p.k_phi and r.k_psi = q.k) as n from (select distinct k_phi from r) p, (select unnest(range(1, 11)) as k) q")
def _(spark, d) -> DataFrame:
    return relational.grid_rows(relational.grid_table(workloads.reported(streams.planted(spark, d))))


@query("grid_report", f"with {_REPORTED} select k_phi, k_psi, count(distinct x) as publishers from r group by grouping sets ((k_phi, k_psi), (k_phi), (k_psi), ())")
def _(spark, d) -> DataFrame:
    return relational.grid_report(workloads.reported(streams.planted(spark, d)))


@query("sampled_exact", f"with s as (select x, y from ({SQL['PS']}) where seq % 4 = 0), c as (select x, y, count(*) as fxy from s group by x, y), fx as (select x, count(*) as fx from s group by x), fy as (select y, count(*) as fy from s group by y) select c.x, c.y, c.fxy, fx.fx, fy.fy from c join fx on c.x = fx.x join fy on c.y = fy.y where (c.fxy - 1) * 10 >= fx.fx and (c.fxy - 1) * 10 >= fy.fy")
def _(spark, d) -> DataFrame:
    return exact.correlations(relational.every_kth(streams.planted_ordered(spark, d), 4), T)


@query("stratified_sample", f"select x, count(*) as n from (select x, row_number() over (partition by x order by seq) as n from ({SQL['PS']})) where (n - 1) % 10 = 0 group by x")
def _(spark, d) -> DataFrame:
    return relational.stratified(streams.planted_ordered(spark, d), 10).groupBy("x").agg(F.count("*").alias("n"))


@query("top_addresses", f"select x, y, fxy, rank::int as rank from (select x, y, count(*) as fxy, row_number() over (partition by x order by count(*) desc, y) as rank from ({SQL['P']}) group by x, y) where rank <= 3")
def _(spark, d) -> DataFrame:
    return reports.top_addresses(streams.planted(spark, d), 3)


@query("approximate_profile")
def _(spark, d) -> DataFrame:
    return relational.approximate_profile(streams.planted(spark, d))
