"""Every query with a SQL twin gives the same rows on the smallest tables; the others keep the promises of their methods."""

import pytest
from conftest import rows

from paircorr import catalog



@pytest.mark.parametrize("name", sorted(catalog.ORACLES))
def test_query(spark, duck, sf, name):
    got = catalog.QUERIES[name](spark, sf).toPandas()
    want = duck.sql(catalog.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


@pytest.fixture(scope="session")
def many_partners(tmp_path_factory):
    """Line items of one publisher: 1,200 addresses with a visit each, and 300 hits of one machine."""
    import duckdb

    d, c = tmp_path_factory.mktemp("many-partners"), duckdb.connect()
    c.sql(
        f"""copy (select 250 * i + case when i <= 1200 then 200 else 5 end as l_orderkey, 6 * i as l_partkey, 5::bigint as l_suppkey, 1::int as l_linenumber, 1.0::double as l_extendedprice,
         timestamp '1995-01-02' + interval 1 day * (i % 90) as l_shipdate from range(1, 1501) r(i)) to '{d}/lineitem.parquet'"""
    )
    c.sql(f"create view lineitem as select * from '{d}/lineitem.parquet'")
    return str(d), c


def test_two_pass_summary_verify_wide_never_evicts(spark, many_partners):
    d, duck = many_partners
    assert rows(run(spark, d, "two_pass_summary_verify_wide")) == rows(duck.sql(catalog.ORACLES["two_pass_summary_verify_wide"]).df())


def test_space_by_method_wide_counts_every_pair(spark, many_partners):
    d, duck = many_partners
    assert rows(run(spark, d, "space_by_method_wide")) == rows(duck.sql(catalog.ORACLES["space_by_method_wide"]).df())


def found(frame):
    return set(zip(frame["x"], frame["y"], strict=True))


def run(spark, sf, name):
    return catalog.QUERIES[name](spark, sf).toPandas()


def test_estimates_hold_every_true_pair(spark, duck, sf):
    """Queries whose summaries may evict: nothing is missed, and what is guaranteed is true."""
    truth = found(duck.sql(catalog.ORACLES["exact_correlations_planted"]).df())
    got = run(spark, sf, "two_pass_summary_verify")
    assert truth <= found(got) and found(got[got["guaranteed"]]) <= truth
    one = duck.sql(catalog.ORACLES["frequent_ips_per_publisher"]).df()
    for scheme in ("misra_gries", "lossy", "count_min"):
        got = run(spark, sf, f"frequent_items_{scheme}")
        assert found(one) <= set(zip(got["key"], got["item"], strict=True))
    for name in ("one_pass_replay_default", "one_pass_collect_bootstrap"):
        got = run(spark, sf, name)
        assert truth <= found(got) and (got["cnt_xy"] - got["err_xy"] <= got["fx"]).all()
    wide = found(duck.sql(catalog.ORACLES["suspect_query_snapshot_wide"]).df())
    assert wide <= found(run(spark, sf, "suspect_query_snapshot"))


@pytest.mark.parametrize("name", ["vary_phi", "vary_psi", "vary_phi_nations"])
def test_sweeps_run_the_methods(spark, sf, name):
    got = run(spark, sf, name).set_index(["method", "k"])
    assert len(got) == 40 and (got["samples"] == got.loc["exact"]["samples"].max()).all()
    for method in ("two_pass", "two_pass_exact", "one_pass"):
        one = got.loc[method]
        # counters follow from the threshold that is varied, and no summary holds more than the pairs there are
        assert (one["recall"] == 1).all() and (one["x_counters"] <= got.loc["exact"]["x_counters"]).all()
        if "phi" in name:
            assert one["x_counters"].sort_index().is_monotonic_decreasing
    assert (got.loc["two_pass_exact"]["precision"] == 1).all()
    assert (got.loc["one_pass"]["precision"] <= 1).all()


def test_doc_sweeps_write_no_texts(spark, tmp_path):
    """Tables of a sweep over long lines are a small part of the text; before, each line was written once a setting and more."""
    import os
    import random

    r = random.Random(1)
    lines = ["".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=2000)) for _ in range(1200)]
    spark.createDataFrame([(i, "\n".join(lines[6 * i : 6 * i + 6] + lines[:1] * (i % 3) + ["", " "])) for i in range(200)], "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    top = spark.conf.get("spark.checkpoint.dir").removeprefix("file://")
    size = lambda: sum(os.path.getsize(os.path.join(d, f)) for d, _, files in os.walk(top) for f in files if f.endswith(".parquet"))
    left = -size()
    got = run(spark, str(tmp_path), "vary_phi_doc_lines")
    left += size()
    assert len(got) == 40 and left < 0.5 * sum(map(len, lines))
    # the same arrivals as by text, and as many texts
    arrivals = catalog.streams.doc_arrivals(spark, str(tmp_path), "\n").orderBy("seq").collect()
    want = catalog.streams.doc_lines(spark, str(tmp_path)).orderBy("x", "y").collect()
    of = {}
    assert [(a["x"], of.setdefault(w["y"], a["y"]), a["seq"]) for a, w in zip(arrivals, want, strict=True)] == [(w["x"], bytes(a["y"]), n) for n, (a, w) in enumerate(zip(arrivals, want, strict=True), 1)]
    assert len(set(map(bytes, of.values()))) == len(of)


def _texts(spark, to, shared):
    """Documents of few and many words, words over 15 bytes, one word all over with many hits in some rows, empty and missing texts; some rows share an id."""
    import random

    r, out = random.Random(7 + shared), [(None, "a b"), (999, None), (998, ""), (997, "  ")]
    for i in range(400):
        words = [f"é{min(int(r.paretovariate(0.6)), r.choice([3, 30, 400]))}" for _ in range(r.choice([0, 1, 2, 5, 12, 30, 150, 400]))]
        words += ["w" * 20 + str(i % 3)] * r.choice([0, 0, 1]) + ["all"] * r.choice([1, 1, 1, 1, 1, 1, 1, 25 + len(words) // 4])
        r.shuffle(words)
        out.append((i // 9 if shared and i % 3 == 0 else i, r.choice([" ", "  "]).join(words) + r.choice(["", " ", "\n x"])))
    spark.createDataFrame(out, "doc_id bigint, text string").repartition(3).write.parquet(f"{to}/documents.parquet")
    return str(to)


@pytest.mark.parametrize("shared, parts, vary", [(False, 2, "phi"), (True, 3, "phi"), (False, 6, "psi")])
def test_sweep_of_words_equals_the_general_plans(spark, tmp_path, monkeypatch, shared, parts, vary):
    """The pass over whole texts finds the pairs and counters of the plans over a row per word, in every slice and setting."""
    d = _texts(spark, tmp_path, shared)
    want = catalog.workloads.slice_pairs(catalog.streams.doc_arrivals(spark, d, " "), vary, parts)
    texts = catalog.streams.doc_texts(spark, d)
    starts = catalog.streams.word_starts(texts)
    from paircorr.operators import documents

    replays = []
    monkeypatch.setattr(documents, "runs_of", lambda *a, f=documents.runs_of: replays.append(a[-1]) or f(*a))
    n = starts.agg({"n": "sum"}).first()[0]
    got = documents.slice_pairs(texts, starts, n, catalog.workloads.settings_of(vary), parts)
    for method, frames in want.items():
        for a, b, cols in zip(frames, got[method], (["x", "y"], ["n"], ["n"]), strict=True):
            one, two = (sorted(map(tuple, df.select("slice", "g", *cols).collect()), key=repr) for df in (a, b))
            assert one and one == two, method
    # summaries of a y that evict were replayed too
    assert replays and b"all" in replays[0]


def test_sweep_of_words_deals_out_no_row_per_word(spark, sf, monkeypatch):
    """Before, each word was numbered, written and replayed at ten settings in two methods, which no 1 GB ended."""
    import os

    top = spark.conf.get("spark.checkpoint.dir").removeprefix("file://")
    size = lambda: sum(os.path.getsize(os.path.join(d, f)) for d, _, files in os.walk(top) for f in files if f.endswith(".parquet"))
    monkeypatch.setattr(catalog.streams, "doc_arrivals", lambda *a: pytest.fail("a row per word"))
    left = -size()
    got = run(spark, sf, "vary_phi_doc_words").set_index(["method", "k"])
    left += size()
    assert len(got) == 40 and (got["recall"] == 1).all() and (got.loc["two_pass_exact"]["precision"] == 1).all()
    assert left < 2 * os.path.getsize(f"{sf}/documents.parquet")


def test_replay_of_settings_equals_the_loop_on_each(spark, sf):
    from paircorr.functions.thresholds import Thresholds
    from paircorr.operators import one_pass
    from paircorr.sources import streams

    s = streams.planted_ordered(spark, sf).drop("a")
    grid = [Thresholds(), Thresholds("0.3", "0.1"), Thresholds("0.1", "0.5")]
    _, got = one_pass.run_grid(s, grid)
    got = {(r["g"], r["y"], r["x"], r["cnt"], r["err"], r["total"]) for r in got.collect()}
    want = {(g, r["y"], r["x"], r["cnt"], r["err"], r["total"]) for g, t in enumerate(grid) for r in one_pass.run(s, t)[1].collect()}
    assert got and got == want


def test_measures_of_runs(spark, sf):
    space = run(spark, sf, "space_by_method").set_index("method")["counters"]
    assert space["two_pass"] < space["exact"] and space["one_pass"] < space["exact"]
    along = run(spark, sf, "onlineness_counters").sort_values("point")
    assert along["x_counters"].is_monotonic_increasing and (along["x_counters"] <= along["exact_counters"]).all() and (along["y_counters"] >= along["monitored"]).all()
    time = run(spark, sf, "method_timings")
    assert set(time["method"]) == {"exact", "two_pass", "one_pass"} and (time["seconds"] > 0).all() and time[time["method"] == "two_pass"]["second_pass"].between(0, 1).all()
    late = run(spark, sf, "onlineness_time")
    assert len(late) == 6 and late[late["method"] == "one_pass"]["suspect_query_seconds"].gt(0).all()
    sources = run(spark, sf, "one_pass_error_sources").set_index(["counters", "monitor"])
    assert sources.loc[("ample", "all")]["precision"] == 1 and (sources["recall"] == 1).all() and sources.loc[("ample", "frequent")]["precision"] < 1
    schemes = run(spark, sf, "scheme_comparison").set_index("scheme")
    assert (schemes["missed"] == 0).all() and (schemes["undercounted"] == 0).all()
    sketches = run(spark, sf, "spark_sketches")
    assert (sketches["correct"] <= sketches["truth"]).all()
    profile = run(spark, sf, "approximate_profile")
    assert (abs(profile["addresses"] - profile["theta_addresses"]) <= 0.05 * profile["addresses"] + 2).all()


def test_streaming_equals_replay(spark, sf):
    from paircorr.functions.thresholds import Thresholds
    from paircorr.operators import one_pass
    from paircorr.sources import streams

    s = streams.events(spark, sf, attack=True).select("x", "y", "seq")
    _, want, _ = one_pass.run(s, Thresholds())
    snaps, _ = catalog.engine.run_files(spark, f"{sf}/events.parquet*", catalog._EVENTS, lambda raw: catalog._pe(raw).select("x", "y", "seq"), Thresholds())
    key = lambda df: {(r["y"], r["x"], r["cnt"], r["err"], r["total"]) for r in df.collect()}
    assert key(catalog.engine.latest(snaps)) == key(want)


def test_a_lane_of_addresses_costs_one_state_call_each_way():
    """What is not monitored costs no state call: with a call for each address a long stream of them did not end."""
    import pandas as pd

    calls, kept = [], []

    class State:
        exists = lambda self: calls.append("exists") or bool(kept)
        get = lambda self: calls.append("get") or kept[-1]
        update = lambda self, v: calls.append("update") or kept.append(v)
        clear = lambda self: calls.append("clear") or kept.clear()

    class Handle:
        getValueState = lambda self, *a: State()

    side = catalog.engine.YSide(10, None)
    side.init(Handle())
    give = lambda rows: pd.concat(side.handleInputRows((0, 3), iter([pd.DataFrame(rows, columns=["w", "y", "seq", "kind", "x"])]), None)).values.tolist()
    on, off, hit = catalog.engine.ON, catalog.engine.OFF, catalog.one_pass.HIT
    assert give([(0, y, y, hit, 5) for y in range(2, 1000)] + [(0, 1, 2000, hit, 5), (0, 1, 2000, on, 5), (0, 1, 1999, hit, 6)]) == [[0, 1, 5, 1, 0, 1, 2000]]
    assert len(calls) == 2
    assert give([(0, 1, 2001, hit, 6), (0, 7, 2002, hit, 6)]) == [[0, 1, 5, 1, 0, 2, 2001], [0, 1, 6, 1, 0, 2, 2001]]
    (gone,) = give([(0, 1, 2003, off, 5)])
    assert gone[:2] == [0, 1] and pd.isna(gone[2]) and gone[3:] == [0, 0, 0, 2003] and not kept


def test_entry_and_registry():
    import __spark_entry__ as e

    q = e.queries()
    assert set(e.oracle_sql()) <= set(q) and len(q) > 100


def test_registry_without_the_optional_parts(tmp_path):
    import os
    import shutil
    import subprocess
    import sys

    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    for gone in (["paircorr/llm"], ["paircorr/llm", "corpus_pipeline.py"], ["corpus_pipeline.py"]):
        to = tmp_path / "-".join(g.replace("/", "_") for g in gone)
        shutil.copytree(top, to, ignore=shutil.ignore_patterns(".git", "__pycache__", "spark-warehouse", *(g.rsplit("/", 1)[-1] for g in gone)))
        said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"], cwd=to, env=os.environ | {"PYTHONPATH": str(to)}, capture_output=True, text=True)
        assert said.returncode == 0 and int(said.stdout.split()[0]) > 90, said.stderr[-500:]
