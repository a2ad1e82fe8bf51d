"""The three methods on worked streams, on edge inputs and against each other."""

import random

import pytest

from paircorr.functions.thresholds import Thresholds
from paircorr.operators import exact, metrics, one_pass, one_pass_sql, suspects, two_pass
from paircorr.sources import streams

AGREE = [("a", 1), ("b", 1), ("a", 2), ("b", 3), ("a", 1), ("b", 3), ("a", 1), ("b", 3), ("b", 3)]
LATE = [("p", 1)] * 4 + [("p", 9)] + [("p", 1)] * 4 + [("p", 9), ("c", 9), ("c", 9)]


def stream(spark, pairs):
    return spark.createDataFrame([(x, y, i + 1) for i, (x, y) in enumerate(pairs)], "x string, y int, seq bigint")


def pairs(df):
    return {(r["x"], r["y"]) for r in df.collect()}


def replayed(s, t, **more):
    x, y, _ = one_pass.run(s, t, **more)
    return pairs(suspects.query(x, y, t))


HALF = Thresholds("0.5", "0.5", phi_r="0.25")


def test_all_methods_agree_on_the_first_worked_stream(spark):
    s = stream(spark, AGREE)
    want = {("a", 1), ("b", 3)}
    assert pairs(exact.correlations(s, HALF)) == want
    assert pairs(exact.correlations(s, HALF, "windows")) == want
    assert pairs(exact.correlations(s, HALF, swap=True)) == want
    for mode in ("local", "lanes", "summary"):
        assert pairs(two_pass.correlations(s, HALF, mode)) == want
    assert pairs(two_pass.correlations(s, HALF, "summary", "summary")) == want
    assert pairs(one_pass_sql.run(s, HALF)) == want
    assert replayed(s, HALF) == want
    tr = one_pass.run(s, HALF)[2].collect()
    assert sorted((r["x"], r["y"], r["seq"]) for r in tr if r["kind"] == one_pass.ON) == [("a", 1, 1), ("a", 2, 3), ("b", 1, 2), ("b", 3, 4)]
    assert [(r["x"], r["y"], r["seq"]) for r in tr if r["kind"] == one_pass.OFF] == [("b", 1, 9)]
    assert pairs(exact.correlations(s, Thresholds("0.6", "0.6", phi_r="0.3"))) == {("b", 3)}


def test_one_pass_over_reports_late_starters(spark):
    s = stream(spark, LATE)
    assert pairs(exact.correlations(s, HALF)) == {("p", 1)}
    assert pairs(one_pass_sql.run(s, HALF)) == {("p", 1), ("c", 9)} == replayed(s, HALF)
    assert pairs(two_pass.correlations(s, HALF)) == {("p", 1)}
    got = one_pass_sql.run(s, HALF)
    assert metrics.recall(got, exact.correlations(s, HALF)) == 1 and metrics.precision(got, exact.correlations(s, HALF)) == 0.5


@pytest.mark.parametrize("case", [[], [("a", 1)], [("a", i) for i in range(9)], [("a", 1)] * 12])
def test_edge_streams(spark, case):
    s = stream(spark, case)
    t = Thresholds("0.5", "0.5")
    want = {("a", 1)} if len(case) == 12 else set()
    assert pairs(exact.correlations(s, t)) == want == pairs(two_pass.correlations(s, t)) == pairs(one_pass_sql.run(s, t)) == replayed(s, t)
    assert pairs(exact.correlations(s, Thresholds("1", "1"))) == set()


def test_null_keys_are_left_out(spark):
    df = spark.createDataFrame([(None, 1), (2, None), (2, 3), (2, 3), (2, 3)], "a int, b int")
    assert pairs(exact.correlations(streams.pair_stream(df, "a", "b"), Thresholds("0.5", "0.5"))) == {(2, 3)}


@pytest.mark.parametrize("seed", range(3))
def test_replay_equals_the_sequential_loop_and_the_interval_form(spark, seed):
    r = random.Random(seed)
    entries = [(r.choice("abcde"), min(int(r.expovariate(0.25)), 20)) for _ in range(400)]
    s, t = stream(spark, entries), Thresholds("0.2", "0.2", phi_r="0.1")
    for m in (6, 1000):
        xs, ys = {}, {}
        for x, y in entries:
            stage = xs.setdefault(x, one_pass.StageX(m, 1, 10))
            moved = stage.feed(y)
            for item, kind in sorted(moved, key=lambda k: k[1]):
                ys.setdefault(item, one_pass.StageY(m)).feed(kind, x)
            ys.setdefault(y, one_pass.StageY(m)).feed(one_pass.HIT, x)
        want = {(y, x, c, e) for y, st in ys.items() if st.on > 0 for x, c, e in st.summary.counters()}
        _, y_table, _ = one_pass.run(s, t, m=m, n=m)
        assert {(q["y"], q["x"], q["cnt"], q["err"]) for q in y_table.collect()} == want
    full = replayed(s, t, m=1000, n=1000)
    assert full == pairs(one_pass_sql.run(s, t))


def test_never_misses_and_bounds(spark):
    r = random.Random(9)
    s = stream(spark, [(r.choice("ab"), min(int(r.expovariate(0.1)), 60)) for _ in range(1500)])
    t = Thresholds("0.05", "0.05")
    truth = pairs(exact.frequent_for_x(s, t))
    for mode in ("summary", "lanes", "local"):
        assert truth <= pairs(two_pass.discover(s, t, mode))
    assert truth <= pairs(two_pass.discover(s, t, "local", splits=5))
    for scheme in ("misra_gries", "lossy"):
        assert truth <= pairs(two_pass.discover(s, t, "summary", scheme=scheme))


def test_answers_shrink_as_thresholds_grow(spark, sf):
    s = streams.planted(spark, sf)
    got = [pairs(exact.correlations(s, Thresholds(t, t))) for t in ("0.1", "0.2", "0.5")]
    assert got[0] >= got[1] >= got[2]
    assert [len(g) for g in got] == [19, 7, 1]


def test_one_pass_keeps_recall_in_pinned_orders(spark, sf):
    s = streams.planted_ordered(spark, sf)
    assert s.agg({"seq": "max"}).first()[0] == s.count() == s.select("seq").distinct().count()
    for kind in ("arrival", "permuted"):
        o = streams.reordered(s, kind)
        assert metrics.recall(one_pass_sql.run(o, Thresholds()), exact.correlations(o, Thresholds())) == 1
