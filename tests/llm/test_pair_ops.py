"""Near duplicates, vectors, decontamination, context trees and the pipeline against brute force."""

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from conftest import rows

from paircorr.llm import common, ctw, decontam, line_dedup, near_dup, vector_dup

EDGE = [(901, None), (902, ""), (903, " \n "), (904, "one two"), (905, "one two"), (906, "TWO one"), (907, "w " * 5000)]


def union(n, links):
    up = list(range(n))

    def top(i):
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    for a, b in links:
        u, v = top(a), top(b)
        up[max(u, v)] = min(u, v)
    return [top(i) for i in range(n)]


def test_components_equal_union_find(spark):
    r = random.Random(4)
    links = [(r.randrange(300), r.randrange(300)) for _ in range(220)] + [(0, k) for k in range(250, 290)] + [(k, k + 1) for k in range(100, 130)]
    want = union(300, links)
    got = {x["id"]: x["root"] for x in common.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {i: want[i] for i in {x for p in links if p[0] != p[1] for x in p}}
    assert common.components(spark.createDataFrame([], "a long, b long")).collect() == []


def brute_groups(docs, words, num, den):
    docs = sorted(docs)
    sets = []
    for _, t in docs:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else ({tuple(w)} if w else set()))
    links = []
    for a in range(len(docs)):
        for b in range(a):
            n = len(sets[a] & sets[b])
            if sets[a] and den * n >= num * (len(sets[a]) + len(sets[b]) - n):
                links.append((b, a))
    top = union(len(docs), links)
    return {d[0]: (len(sets[i]), docs[top[i]][0]) for i, d in enumerate(docs)}


@pytest.mark.parametrize(("words", "similarity"), [(3, (85, 100)), (5, (80, 100))])
def test_near_duplicates_equal_brute_force(spark, words, similarity):
    r = random.Random(words)
    vocab = ["w%d" % k for k in range(400)]
    docs, n = list(EDGE), 0
    for group in range(14):
        base = r.choices(vocab, k=r.randint(30, 160))
        for _ in range(r.choice([1, 2, 5, 12])):
            w = list(base)
            for _ in range(r.choice([0, 0, 1, 1, 2, 3, 6])):
                w[r.randrange(len(w))] = r.choice(vocab)
            docs.append((n, " ".join(w)))
            n += 1
    common_line = " ".join(r.choices(vocab, k=14))
    docs += [(500 + k, common_line + " " + " ".join(r.choices(vocab, k=12))) for k in range(25)]
    got = {x["id"]: (x["n_shingles"], x["component"]) for x in near_dup.classes(spark.createDataFrame(docs, "doc_id long, text string"), words=words, similarity=similarity).collect()}
    assert got == brute_groups(docs, words, *similarity)


def test_index_meets_every_pair_within_the_radius():
    r = np.random.default_rng(6)
    for radius, symbols, chunks in ((20, 64, 16), (24, 64, 16), (5, 16, 4), (7, 12, 3), (2, 8, 8)):
        plan = near_dup.chunk_plan(radius, symbols, chunks)
        assert sum(e + 1 for _, e in plan) == radius + 1 and sorted(p for ps, _ in plan for p in ps) == list(range(symbols))
        for _ in range(60):
            a = r.integers(0, 65536, symbols).astype("<u2")
            b = a.copy()
            b[r.choice(symbols, radius, replace=False)] ^= 1
            k = near_dup.keys(np.stack([a, b]), plan)
            assert (k[0] == k[1]).any()


def test_near_duplicate_edges(spark):
    assert near_dup.classes(spark.createDataFrame([], "doc_id long, text string")).collect() == []
    df = spark.createDataFrame([(1, "a b c d e f", "q"), (1, "a b c d e f", "q"), (None, "a b c d e f", "q"), (0, "A B C D E F", "q")], "doc_id long, text string, key string")
    assert [(x["id"], x["component"]) for x in near_dup.classes(df).orderBy("id").collect()] == [(0, 0), (1, 0), (1, 0)]


def test_rows_that_share_an_id_keep_their_own_links(spark):
    r = random.Random(11)
    vocab = ["w%d" % k for k in range(900)]
    a, b = (r.choices(vocab, k=120) for _ in range(2))
    docs = [(5, " ".join(a)), (5, " ".join(b)), (8, " ".join(a[:-1])), (9, " ".join(b[:-1])), (10, "alone " * 9), (5, " ".join(a))]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    assert sorted((x["id"], x["component"]) for x in near_dup.classes(df).collect()) == [(5, 5), (5, 5), (5, 5), (8, 5), (9, 5), (10, 10)]
    left = [(x["doc_id"], x["text"]) for x in near_dup.keep_one(df).collect()]
    # one of each group: both groups have the smallest id 5, and its row that is there twice stays once
    assert sorted(left) == sorted([(5, " ".join(a)), (5, " ".join(b)), (10, "alone " * 9)])


@pytest.mark.parametrize("crowd", [0, near_dup.CROWD])
def test_crowded_keys_equal_brute_force(spark, crowd, monkeypatch):
    monkeypatch.setattr(near_dup, "BLOCK", 1024 if crowd else 48)
    r = random.Random(12)
    vocab = ["w%d" % k for k in range(3000)]
    # many unlike documents with a long passage in common; copies of one text whose smallest id is far from the rest; loose copies of another
    passage, base, loose = (r.choices(vocab, k=k) for k in (70, 150, 150))
    docs = [(1000 + k, " ".join(passage + r.choices(vocab, k=30))) for k in range(500)]
    for k in range(260):
        w = list(base)
        for _ in range(7 if k == 0 else r.choice([0, 1, 1, 2])):
            w[r.randrange(len(w))] = r.choice(vocab)
        docs.append((k, " ".join(w)))
    for k in range(160):
        w = list(loose)
        for _ in range(r.choice([3, 4, 5])):
            w[r.randrange(len(w))] = r.choice(vocab)
        docs.append((3000 + k, " ".join(w)))
    got = {x["id"]: (x["n_shingles"], x["component"]) for x in near_dup.classes(spark.createDataFrame(docs, "doc_id long, text string"), crowd=crowd).collect()}
    assert got == brute_groups(docs, 5, 80, 100)


# ---- vectors


def test_hadamard_is_orthonormal():
    h = vector_dup.hadamard(np.eye(16))
    assert np.allclose(h @ h.T, np.eye(16))


def test_vectors_equal_brute_force(spark):
    r = np.random.default_rng(7)
    data, n = [], 0
    for group in range(30):
        base = r.normal(size=24)
        for _ in range(int(r.choice([1, 2, 4, 30]))):
            v = base + r.normal(size=24) * r.choice([0.0, 0.15, 0.3, 0.42])
            data.append((n, [float(x) for x in v], int(group % 2)))
            n += 1
    data += [(9000, None, 1), (9001, [0.0] * 24, 1), (9002, [math.nan] * 24, 1), (9003, data[0][1], None), (9004, [], 0), (9005, [1.0] * 8, 0), (9006, [2.0] * 8, 0), (9007, [1.0, None], 0), (9008, [math.inf] * 24, 0)]
    got = {x["id"]: (x["n_links"], x["component"]) for x in vector_dup.near_vectors(spark.createDataFrame(data, "vec_id long, embedding array<double>, label int")).collect()}
    ok = lambda v: v and all(x is not None and math.isfinite(x) for x in v) and any(v)
    links, deg = [], Counter()
    for a in range(len(data)):
        for b in range(a):
            (_, u, p), (_, v, q) = data[a], data[b]
            if p is not None and p == q and ok(u) and ok(v) and len(u) == len(v):
                u, v = np.array(u), np.array(v)
                if u @ v / np.linalg.norm(u) / np.linalg.norm(v) >= 0.93:
                    links.append((b, a)), deg.update((a, b))
    top = union(len(data), links)
    want = {d[0]: (deg[i], data[top[i]][0]) for i, d in enumerate(data)}
    assert set(got) == set(want)
    found = sum(v[0] for v in got.values())
    assert found >= 0.99 * sum(v[0] for v in want.values()) and all(got[k][0] <= want[k][0] for k in want)
    if found == sum(v[0] for v in want.values()):
        assert got == want


def test_vector_query(spark, duck, sf):
    assert rows(vector_dup.query(spark, sf).toPandas()) == rows(duck.sql(vector_dup.ORACLE).df())
    assert vector_dup.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).collect() == []


@pytest.mark.parametrize("most", [line_dedup.BROADCAST_LINES, -1])
def test_line_query(spark, duck, sf, most, monkeypatch):
    monkeypatch.setattr(line_dedup, "BROADCAST_LINES", most)
    assert rows(line_dedup.query(spark, sf).toPandas()) == rows(duck.sql(line_dedup.ORACLE).df())


def test_crowded_buckets_of_vectors(spark, monkeypatch):
    monkeypatch.setattr(vector_dup, "BLOCK", 16)
    r = np.random.default_rng(17)
    base = r.normal(size=16)
    data = [(k, [float(v) for v in base + r.normal(size=16) * 0.1], 1, "x") for k in range(150)] + [(500 + k, [float(v) for v in r.normal(size=16)], 1, "x") for k in range(60)]
    got = {x["id"]: x["n_links"] for x in vector_dup.near_vectors(spark.createDataFrame(data, "vec_id long, embedding array<double>, label int, key string")).collect()}
    m = np.array([d[1] for d in data])
    m /= np.linalg.norm(m, axis=1, keepdims=True)
    want = (m @ m.T >= 0.93).sum(1) - 1
    assert sum(got.values()) >= 0.99 * want.sum() and all(got[d[0]] <= w for d, w in zip(data, want, strict=True))


# ---- decontamination


def brute_leaks(docs, items, least=0.8):
    words = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    shingles = lambda w: Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)])
    out = {}
    for d, t in docs:
        w = words(t)
        for i, u in items:
            u = words(u)
            if not u or len(w) < len(u):
                continue
            b = shingles(u)
            for k in range(len(w) - len(u) + 1):
                a = shingles(w[k : k + len(u)])
                n = sum((a & b).values())
                s = n / (sum(a.values()) + sum(b.values()) - n)
                if s >= least:
                    out[d, i] = max(s, out.get((d, i), 0))
    return out


def test_leaks_equal_brute_force(spark):
    r = random.Random(8)
    vocab = ["v%d" % k for k in range(300)]
    items = [(i, " ".join(r.choices(vocab, k=r.randint(12, 60)))) for i in range(20)] + [(50, None), (51, ""), (52, "lone pair"), (53, "v1 v1 v1 v1 v1 v1 v1 v1")]
    docs = list(EDGE)
    for d in range(80):
        w = r.choices(vocab, k=r.randint(0, 120))
        if d % 2:
            leak = r.choice(items[:20])[1].split()
            if d % 4 == 1:
                leak[r.randrange(2) - 1] = "changed"
            if d % 8 == 3:
                leak = [x.upper() + "," for x in leak]
            at = r.randint(0, len(w))
            w[at:at] = leak
        if d % 9 == 0:
            w += ["lone", "pair"] + ["v1"] * 9
        docs.append((d, " ".join(w)))
    docs.append((300, docs[-1][1]))
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    got = {(x["id"], x["item"]): x["similarity"] for x in decontam.search(d, b).collect()}
    want = brute_leaks(docs, items)
    assert set(got) == set(want) and all(abs(got[k] - want[k]) < 1e-12 for k in want)
    left = {x["doc_id"] for x in decontam.clean(d.withColumn("t1", d.doc_id), b).collect()}
    assert left == {i for i, _ in docs} - {k[0] for k in want}
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontam.search(d, none).collect() == [] and decontam.clean(d, none).count() == len(docs)
    assert decontam.search(spark.createDataFrame([], "doc_id long, text string"), b).collect() == []


def test_leaks_with_a_changed_end_are_found(spark):
    r = random.Random(9)
    vocab = ["v%d" % k for k in range(3000)]
    items = [(i, " ".join(r.choices(vocab, k=r.randint(50, 59)))) for i in range(200)]
    docs = []
    for i, t in items:
        w = t.split()
        k = (len(w) - 4) // 9
        docs.append((i, " ".join(r.choices(vocab, k=20) + w[:-k] + r.choices(vocab, k=20 + k))))
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    got = {(x["id"], x["item"]) for x in decontam.search(d, b).collect()}
    assert len(got) == 200 and got == set(brute_leaks(docs, items))


def test_leaks_with_clashing_columns(spark):
    d = spark.createDataFrame([(1, "one two three four five six seven eight", 1, "q"), (None, "one two three four five six seven eight", 2, "q"), (2, "quite another", 3, "q")], "doc_id long, text string, start int, item string")
    b = spark.createDataFrame([(7, "one two three four five six seven", "x"), (7, "one two three four five six seven", "x")], "item_id long, text string, h string")
    assert {(x["id"], x["item"], x["start"]) for x in decontam.search(d, b).collect()} == {(1, 7, 0), (None, 7, 0)}
    assert [(x["doc_id"], x["start"], x["item"]) for x in decontam.clean(d, b).collect()] == [(2, 3, "q")]


def test_leaks_near_the_threshold_lie_within_the_radius(spark):
    r = random.Random(10)
    vocab = ["v%d" % k for k in range(4000)]
    items = [(i, " ".join(r.choices(vocab, k=r.randint(13, 90)))) for i in range(40)]
    docs = []
    for i, t in items:
        w = t.split()
        u = list(w)
        for _ in range(12):  # change words in all places as long as the window still passes
            v = list(u)
            v[r.randrange(len(v))] = r.choice(vocab)
            if not brute_leaks([(0, " ".join(v))], [(0, t)]):
                break
            u = v
        docs.append((i, " ".join(r.choices(vocab, k=9) + u + r.choices(vocab, k=9))))
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    # items are unlike each other: each document holds its own and no other
    assert {(x["id"], x["item"]) for x in decontam.search(d, b).collect()} == {(i, i) for i in range(40)}


def test_block_bounds_cover_the_radius():
    for radius in range(8, 30):
        assert sum(e + 1 for e in decontam.block_bounds(radius)) == radius + 1


# ---- context trees


def direct_ctw(train, text, depth):
    """log10 probability by the recursive definition on dictionaries."""
    from math import exp, lgamma, log, pi

    counts = {}

    def places(t):
        d = bytes([255]) * depth + t + b"\xff"
        for k in range(depth, len(d)):
            for b in range(8):
                yield d[k - depth : k], (1 << b) | (d[k] >> (8 - b)), (d[k] >> (7 - b)) & 1

    for t in train:
        for ctx, node, one in places(t):
            for n in range(depth + 1):
                counts.setdefault((ctx[depth - n :], node), [0, 0])[one] += 1
    kids = {}
    for ctx, node in counts:
        if ctx:
            kids.setdefault((ctx[1:], node), []).append((ctx, node))
    kt, pw = {}, {}
    for k in sorted(counts, key=lambda k: -len(k[0])):
        a, b = counts[k]
        kt[k] = lgamma(a + 0.5) + lgamma(b + 0.5) - lgamma(a + b + 1) - log(pi)
        if len(k[0]) == depth:
            pw[k] = kt[k]
        else:
            low = sum(pw[c] for c in kids[k])
            m = max(kt[k], low)
            pw[k] = m + log(exp(kt[k] - m) + exp(low - m)) - log(2)
    total = 0.0
    for ctx, node, one in places(text):
        p, left, last = 0.0, 1.0, 0.5
        for n in range(depth + 1):
            k = (ctx[depth - n :], node)
            if k not in counts:
                break
            a, b = counts[k]
            last = (b + 0.5) / (a + b + 1)
            stop = 1.0 if n == depth else exp(kt[k] - pw[k]) / 2
            p += left * stop * last
            left *= 1 - stop
        p += left * last
        total += log(p if one else 1 - p)
    return total / log(10)


def test_context_tree_equals_the_definition(spark):
    train = ["abracadabra abra", "the cat the hat", "", "naïve café"]
    docs = [(i, t) for i, t in enumerate(train)] + [(10, "the abra"), (11, None), (12, "zzz"), (None, "cat")]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {x["id"]: x for x in ctw.score_texts(df, df.doc_id < 10, depth=2).collect()}
    for i, t in docs:
        want = direct_ctw([t.encode() for t in train], (t or "").encode(), 2)
        assert abs(got[i]["score"] - want) < 1e-3 * max(1, abs(want))
    c = Counter(w for t in train for w in t.encode().lower().split())
    n, v = sum(c.values()) + 4, len(c) + 1
    for i, t in docs:
        w = (t or "").encode().lower().split()
        want = sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w) + math.log10(4.5 / (n + 0.5 * (v + 1)))
        assert abs(got[i]["base_score"] - want) < 1e-9 and got[i]["train_tokens"] == n and got[i]["n_tokens"] == len(w) + 1
        assert got[i]["n_known"] == sum(x in c for x in w) + 1
    few = {x["id"]: x["base_score"] for x in ctw.score_texts(df, df.doc_id < 10, depth=1, heavy=2).collect()}
    assert all(abs(few[i] - got[i]["base_score"]) < 1e-9 for i in few)


def test_context_tree_keeps_every_node(spark):
    # so many nodes that a good part of them would meet another in 2^22 hashed slots
    r = np.random.default_rng(3)
    seen = bytes(r.integers(97, 123, 300).astype(np.uint8)).decode()
    train = [bytes(r.integers(97, 123, 1000).astype(np.uint8)).decode() for _ in range(260)] + [seen]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(train)], "doc_id long, text string").repartition(4)
    got = {x["id"]: x["score"] for x in ctw.score_texts(df, df.doc_id >= 0, depth=3).collect()}
    for i in (0, 260):
        want = direct_ctw([t.encode() for t in train], train[i].encode(), 3)
        assert abs(got[i] - want) < 1e-6 * abs(want)


def test_every_ngram_has_its_own_value(spark):
    # two hashed placements once lost nodes one after the other
    r = np.random.default_rng(5)
    keys = np.unique(r.integers(0, 1 << 32, 20000))
    counts = spark.createDataFrame([(int(k), 1 + int(k) % 3) for k in keys], "key long, n long")
    got = ctw.gram_values(counts, 3).toPandas()
    assert sorted(got["key"]) == keys.tolist() and (got["value"] < 0).all()
    ctx = int(keys[0]) >> 8
    one = spark.createDataFrame([(int(k), 1 + int(k) % 3) for k in keys if k >> 8 != ctx] + [((ctx << 8) | b, 0) for b in range(256)], "key long, n long")
    some = ctw.gram_values(one, 3).toPandas()
    assert abs((10 ** some[some["key"] // 256 == ctx]["value"]).sum() - 1) < 1e-9


def test_context_tree_edges(spark):
    assert ctw.score_texts(spark.createDataFrame([], "doc_id long, text string"), __import__("pyspark").sql.functions.lit(True)).collect() == []
    one = ctw.score_texts(spark.createDataFrame([(1, "ab"), (1, "ab")], "doc_id long, text string"), __import__("pyspark").sql.functions.lit(False)).collect()
    assert len(one) == 2 and all(abs(x["score"] - 24 * math.log10(0.5)) < 1e-6 and x["n_known"] == 0 for x in one)


def test_next_byte_probabilities_add_up():
    r = np.random.default_rng(0)
    tree = ctw.Tree(2, 1 << 12, np.array([0, 1, 1]), np.array([0, 97, 98]), np.array([1, 1, 1]), np.array([9, 5, 4]), r.uniform(0.1, 0.9, 3), r.uniform(0.1, 0.9, 3))
    for ctx in (0x6161, 0x6162, 0x7A7A):
        keys = (np.uint64(ctx) << np.uint64(8)) | np.arange(256, dtype=np.uint64)
        assert abs((10 ** tree.log10(keys)).sum() - 1) < 1e-6


# ---- pipeline


def test_pipeline_stages_equal_brute_force(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = docs.columns
    steps = {}
    for name, stage in p.STAGES:
        out = common.written(stage(spark, docs, sf), "test-stage")
        steps[name] = (docs, out)
        assert name == p.STAGES[-1][0] or out.columns == names
        docs = out
    before, after = ({x["doc_id"]: x["text"] for x in d.collect()} for d in steps["language_id"])
    assert set(after) == {i for i, t in before.items() if t and re.search(r"[^\W\d_]", t)}
    before, after = ({x["doc_id"]: x["text"] for x in d.collect()} for d in steps["minhash_near_dedup"])
    groups = brute_groups(list(before.items()), 5, 80, 100)
    assert set(after) == {i for i, (_, c) in groups.items() if i == c}
    before, after = ({x["doc_id"]: x["text"] for x in d.collect()} for d in steps["benchmark_decontamination"])
    items = [(x["item_id"], x["text"]) for x in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    # a quick necessary test keeps the brute force short
    flat = lambda t: " ".join(re.split(r"[\W_]+", (t or "").lower()))
    some = [(i, t) for i, t in before.items() if any(" ".join(flat(u).split()[k : k + 5]) in flat(t) for _, u in items for k in range(len(flat(u).split()) - 4))]
    assert set(before) - set(after) == {k[0] for k in brute_leaks(some, items)}
    before, after = steps["byte_bpe"]
    assert after.count() == before.count() and zlib.crc32(b"") == 0


def test_pipeline_stages_on_edge_inputs(spark, tmp_path):
    import corpus_pipeline as p

    long = " ".join(f"word{k}" for k in range(3000))
    item = "the quick brown fox jumps over the lazy dog near the old river bank today"
    rows_ = [(None, "a row without an id stays", "en", "s", 1), (1, None, "en", "s", 0), (2, "", "en", None, 0), (3, " \n\t", None, "s", 3), (4, long, "en", "s", None), (5, long, "en", "s", 2), (6, "short text", "en", "s", 1)]
    rows_ += [(6, "short text", "en", "s", 1), (7, "the same id twice with one text", "en", "s", 1), (7, "and quite another one under it here", "en", "s", 1), (8, f"before {item} after", "en", "s", 1), (9, "\u4f60\u597d\u4e16\u754c\u4f60\u4eec\u90fd\u597d", None, "s", 1)]
    docs = spark.createDataFrame([(*x, "clash", k, k) for k, x in enumerate(rows_)], "doc_id long, text string, lang string, source string, n_chars long, id string, component long, row long")
    spark.createDataFrame([(1, item), (2, None), (3, "")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    wanted = {
        "language_id": [None, 4, 5, 6, 6, 7, 7, 8],
        "line_dedup": [None, 4, 5, 6, 6, 7, 7, 8],
        "minhash_near_dedup": [None, 4, 6, 7, 7, 8],
        "benchmark_decontamination": [None, 4, 6, 7, 7],
        "byte_bpe": [None, 4, 6, 7, 7],
    }
    now = docs
    for name, stage in p.STAGES:
        assert stage(spark, docs.limit(0), str(tmp_path)).collect() == []
        out = common.written(stage(spark, now, str(tmp_path)), "edge")
        assert sorted((x["doc_id"] for x in out.collect()), key=repr) == sorted(wanted[name], key=repr), name
        assert name == p.STAGES[-1][0] or out.columns == docs.columns
        now = out
