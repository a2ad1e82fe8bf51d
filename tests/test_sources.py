"""Readers, sinks, arrival numbers, joins in time and streaming windows."""

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from paircorr.functions.thresholds import Thresholds
from paircorr.operators import baselines, exact, one_pass, relational, suspects
from paircorr.sources import io, streams
from paircorr.streaming import engine


def test_formats_give_the_same_stream(spark, tmp_path):
    df = spark.createDataFrame([(1, 2, "a"), (1, 2, "b"), (None, 3, "c"), (4, None, "d"), (1, 2, "e")], "p int, q int, r string")
    want = None
    for kind in ("parquet", "csv", "json"):
        df.write.format(kind).save(f"{tmp_path}/{kind}")
        s = io.read_log(spark, f"{tmp_path}/{kind}", kind, "p", "q", schema="p int, q int, r string", more=["r"])
        got = sorted(map(tuple, s.collect()))
        want = want or got
        assert got == want == [(1, 2, "a"), (1, 2, "b"), (1, 2, "e")]
    with pytest.raises(ValueError):
        io.read_log(spark, "x", "csv", "p", "q")


def test_dense_arrival_numbers(spark):
    r = random.Random(2)
    v = r.sample(range(10_000), 700)
    df = spark.createDataFrame([(x, x % 3) for x in v], "v int, w int").repartition(5)
    got = {x["v"]: x["seq"] for x in streams.with_seq(df, ["v"]).collect()}
    assert got == {x: i + 1 for i, x in enumerate(sorted(v))}


def test_partitioned_sink_and_upserts(spark, tmp_path):
    t = dt.datetime(2024, 1, 1, 5, 30)
    df = spark.createDataFrame([(1, t), (2, t + dt.timedelta(hours=1)), (3, t)], "x int, ts timestamp")
    io.write_by_window(df, f"{tmp_path}/w")
    back = spark.read.parquet(f"{tmp_path}/w")
    assert {(r["x"], str(r["window_start"])) for r in back.collect()} == {(1, "2024010105"), (2, "2024010106"), (3, "2024010105")}
    put = io.upsert(lambda n: f"{tmp_path}/u/{n}")
    rows = lambda *p: spark.createDataFrame(list(p), "x int, y int, fxy int")
    put(rows((1, 1, 5), (2, 2, 7)), 0), put(rows((1, 1, 9)), 1), put(rows((1, 1, 9)), 1)
    all_versions = spark.read.parquet(f"{tmp_path}/u/0", f"{tmp_path}/u/1")
    assert {(r["x"], r["fxy"]) for r in io.newest(all_versions, ["x", "y"]).collect()} == {(1, 9), (2, 7)}


def test_joins_in_time_equal_brute_force(spark):
    r = random.Random(3)
    start = dt.datetime(2024, 1, 1)
    at = lambda n: [(r.randrange(4), i, start + dt.timedelta(seconds=r.randrange(400))) for i in range(n)]
    a, b = at(60), at(60)
    fa, fb = (spark.createDataFrame(x, "k int, seq long, ts timestamp") for x in (a, b))
    got = {(x["k"], x["first_seq"], x["second_seq"]) for x in relational.follows(fa, fb, ["k"], 30).collect()}
    assert got == {(k, i, j) for k, i, t in a for q, j, u in b if k == q and 0 <= (u - t).total_seconds() <= 30}
    right = [(k, 2 * i, i) for k, i, _ in b]
    got = sorted(((x["k"], x["seq"], x["v"]) for x in relational.as_of(fa, spark.createDataFrame(right, "k int, seq long, v int"), "k", "seq", "v").collect()), key=repr)
    assert got == sorted(((k, i, max(((s, v) for q, s, v in right if q == k and s <= i), default=(0, None))[1]) for k, i, _ in a), key=repr)


def test_range_join_bounds_are_inclusive(spark):
    s = spark.createDataFrame([(1, y) for y in (0, 9, 10, 19, 20, 999, 1000, 2500)], "x int, y long")
    ranges = spark.createDataFrame([(10, 19, "a"), (990, 1000, "b")], "lo long, hi long, isp string")
    assert baselines.virtual_ip_share(s, ranges).collect()[0]["virtual"] == 4


def test_windows_of_a_stream_equal_the_batch(spark, tmp_path):
    r = random.Random(5)
    t = dt.datetime(2024, 1, 1)
    rows = sorted((t + dt.timedelta(seconds=r.randrange(36000)), r.choice([7, 7, 7, 8, 9]), r.choice([1, 1, 2, 3])) for _ in range(600))
    df = spark.createDataFrame([(i, a, x, y) for i, (a, x, y) in enumerate(rows)], "seq long, ts timestamp, x long, y long")
    for k in range(3):
        df.where(f"seq between {k * 200} and {k * 200 + 199}").coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    h = Thresholds("0.2", "0.2")
    got = engine.windows_of_files(spark, f"{tmp_path}/in/*", "seq long, ts timestamp, x long, y long", lambda d: d, h)
    want = engine.exact_windows(df, h)
    key = lambda d: sorted(map(tuple, d.select("start", "x", "y", "fxy", "fx", "fy").collect()))
    assert key(got) == key(want) and want.count() > 5


def test_late_rows_do_not_come_back(spark, tmp_path):
    t = dt.datetime(2024, 1, 1)
    mk = lambda rows, n: spark.createDataFrame(rows, "seq long, ts timestamp, x long, y long").coalesce(1).write.parquet(f"{tmp_path}/late/{n}")
    # a batch's late rows are told by the watermark of the batch before, so one more batch comes between
    mk([(1, t, 1, 1)], 0), mk([(2, t + dt.timedelta(hours=5), 1, 1)], 1), mk([(3, t + dt.timedelta(hours=5), 1, 1)], 2), mk([(4, t, 1, 1)], 3)
    raw = spark.readStream.schema("seq long, ts timestamp, x long, y long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/late/*")
    q = engine.exact_windows(raw, Thresholds()).writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/cp").start()
    q.awaitTermination()
    assert [r["fxy"] for r in spark.table("late").where(F.col("start") == F.lit(t)).collect()] == [1]


def _timed_files(spark, path, files):
    """Each list of ``(hour, minute, x, y)`` is a file, written one after the other."""
    base = dt.datetime(2024, 1, 1)
    for rows in files:
        made = [(base + dt.timedelta(hours=h, minutes=m), x, y, 100 * h + m) for h, m, x, y in rows]
        spark.createDataFrame(made, "ts timestamp, x long, y long, seq long").coalesce(1).write.mode("append").parquet(str(path))
    return spark.readStream.schema("ts timestamp, x long, y long, seq long").option("maxFilesPerTrigger", 1).parquet(str(path))


def test_two_passes_over_each_closed_window(spark, tmp_path):
    first = [(0, m, 1, 5) for m in range(8)] + [(0, m, 2, m) for m in range(6)]
    second = [(0, 50, 2, 5), (1, 1, 3, 3), (1, 2, 3, 3), (1, 3, 3, 3)]
    third = [(2, 30, 4, 4), (2, 31, 4, 4), (2, 32, 4, 4), (0, 10, 9, 9)]  # the last one is too late
    stream, got = _timed_files(spark, tmp_path / "in", [first, second, third, [(5, 0, 1, 1)]]), []
    run = engine.ClosedWindows(spark, Thresholds("0.5", "0.5"), 3600, lambda df, w: got.append((w, sorted(map(tuple, df.collect())))), delay=600)
    stream.writeStream.foreachBatch(run).trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/c").start().awaitTermination()
    zero = int(dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc).timestamp())
    assert got[:2] == [(zero, [(1, 5, 8, 8, 10)]), (zero + 3600, [(3, 3, 3, 3, 3)])] and run.late in (0, 1)
    run.close(spark)
    assert [w for w, _ in got] == [zero, zero + 3600, zero + 7200, zero + 18000] and got[2][1] == [(4, 4, 3, 3, 3)]


@pytest.fixture
def one_partition(spark):
    """Every partition of a stateful stream starts Python workers of its own: one will do."""
    many = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "1")
    yield
    spark.conf.set("spark.sql.shuffle.partitions", many)


def test_state_crosses_micro_batches_and_windows_begin_anew(spark, tmp_path, one_partition):
    r = random.Random(3)
    entries = sorted((r.randrange(2), r.randrange(60), r.choice([7, 7, 8]), r.choice([1, 1, 2, 3, 4])) for _ in range(120))
    entries = [e for i, e in enumerate(entries) if not i or e[:2] != entries[i - 1][:2]]  # one entry a minute: seq is unique
    files = [entries[: len(entries) // 3], entries[len(entries) // 3 :]]
    _timed_files(spark, tmp_path / "in", files)
    schema, h = "ts timestamp, x long, y long, seq long", Thresholds("0.2", "0.2")
    whole = spark.read.schema(schema).parquet(f"{tmp_path}/in")
    key = lambda df: {tuple(x) for x in df.select("x", "y", "cnt", "err", "total").collect()}
    snaps, mark = engine.run_files(spark, f"{tmp_path}/in/*.parquet", schema, lambda d: d, h)
    x_table, y_table, _ = one_pass.run(whole, h)
    xs, ys = engine.live_tables(spark, mark)
    assert key(xs) == key(x_table) and key(ys) == key(y_table) == key(engine.latest(snaps))
    assert snaps.where("x is null").count() < snaps.count()
    _, mark = engine.run_files(spark, f"{tmp_path}/in/*.parquet", schema, lambda d: d, h, window="1 hour")
    got = {(x["w"], x["x"], x["y"]) for x in engine.live_suspects(spark, mark, h).collect()}
    zero = int(dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc).timestamp())
    want = set()
    for hour in range(2):
        x_table, y_table, _ = one_pass.run(whole.where(F.hour("ts") == hour), h)
        want |= {(zero + 3600 * hour, x["x"], x["y"]) for x in suspects.query(x_table, y_table, h).collect()}
    assert got == want and want


def test_streams_are_joined_and_cleaned(spark, tmp_path):
    views = _timed_files(spark, tmp_path / "views", [[(0, 0, 1, 1), (0, 5, 1, 2)], [(3, 0, 1, 1)]])
    clicks = _timed_files(spark, tmp_path / "clicks", [[(0, 10, 1, 1), (0, 40, 1, 2)], [(3, 29, 1, 1), (3, 31, 1, 1)]])
    out = engine.follows(views, clicks, ["x", "y"], 1800, "5 hours")
    out.writeStream.format("memory").queryName("followed").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/c1").start().awaitTermination()
    assert sorted(map(tuple, spark.table("followed").collect())) == [(1, 1, 0, 10), (1, 1, 300, 329)]
    again = _timed_files(spark, tmp_path / "again", [[(0, 0, 1, 1), (0, 5, 1, 1), (0, 6, 1, 2)], [(0, 9, 1, 1)]])
    engine.first_hits(again, ["x", "y"], "1 hour").writeStream.format("memory").queryName("firsts").trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/c2").start().awaitTermination()
    assert sorted((r["y"], r["seq"]) for r in spark.table("firsts").collect()) in ([(1, 0), (2, 6)], [(1, 5), (2, 6)])


def test_counted_traffic(spark):
    c = spark.createDataFrame([(1, 1, 5), (1, 1, 3), (1, 2, 2), (2, 1, 1)], "x int, y int, cnt long")
    assert [tuple(r) for r in exact.of_counts(c, Thresholds("0.5", "0.5")).collect()] == [(1, 1, 8, 10, 9)]


def test_dense_matrix_refuses_large_domains(spark, monkeypatch):
    monkeypatch.setattr(baselines, "MAX_CELLS", 3)
    s = spark.createDataFrame([(1, 1), (2, 2)], "x int, y int")
    with pytest.raises(ValueError):
        baselines.dense_matrix(s, Thresholds())


def test_windows_of_files_out_of_time_order(spark, tmp_path):
    from datetime import datetime, timedelta

    from paircorr.functions.thresholds import Thresholds
    from paircorr.streaming import engine

    base, schema = datetime(2024, 1, 1), "ts timestamp, x long, y long"
    for hours in ((0, 9), (0, 8), (0, 3)):
        rows_of = [(base + timedelta(hours=h, minutes=m), h, m % 3) for h in hours for m in range(20)]
        spark.createDataFrame(rows_of, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    t = Thresholds(phi="0.1", psi="0.1")
    got = engine.windows_of_files(spark, str(tmp_path / "in"), schema, lambda s: s, t)
    want = engine.exact_windows(spark.read.parquet(str(tmp_path / "in")), t)
    assert sorted(map(tuple, got.select(want.columns).collect())) == sorted(map(tuple, want.collect())) and want.count() == 12
