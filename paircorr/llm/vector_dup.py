"""Embedding near-duplicates: cross-polytope hashing after fast Hadamard rotations, with multiprobe buckets.

Each hash rotates the vector three times (random signs, then a fast Hadamard transform) and takes the
largest coordinate with its sign. A table joins several hashes; a vector is filed under its few most likely
buckets, so near vectors meet even when a coordinate is a close second. Buckets are cut into blocks and blocks
are compared pairwise by matrix products, so no task holds a whole bucket and no list of pairs is made: a block
pair gives numbers of links per vector and a spanning forest of its links.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from paircorr.llm.common import components, ship, written

COSINE = 0.93
PROBES = 6
BLOCK = 256
#: Expected recall of a pair at the threshold, and the number of tables that may be spent on it.
RECALL = 0.997
MAX_TABLES = 48


def rotations(dim: int, tables: int, hashes: int, seed: int = 5) -> np.ndarray:
    """Signs of the three rounds of every hash: tables x hashes x 3 x padded dimension."""
    pad = 1 << max(1, (dim - 1).bit_length())
    return np.random.default_rng([seed, pad]).choice([-1.0, 1.0], size=(MAX_TABLES, 8, 3, pad))[:tables, :hashes]


def hadamard(x: np.ndarray) -> np.ndarray:
    """Fast Walsh-Hadamard transform of the rows."""
    n, d = x.shape
    h = 1
    while h < d:
        x = x.reshape(n, d // (2 * h), 2, h)
        x = np.concatenate([x[:, :, :1] + x[:, :, 1:], x[:, :, :1] - x[:, :, 1:]], axis=2).reshape(n, d)
        h *= 2
    return x / math.sqrt(d)


def bucket_codes(vectors: np.ndarray, tables: int, hashes: int, probes: int = PROBES) -> np.ndarray:
    """Codes of the ``probes`` likeliest buckets in each table: rows x tables x probes."""
    n, dim = vectors.shape
    signs = rotations(dim, tables, hashes)
    pad = signs.shape[-1]
    base = np.zeros((n, pad))
    base[:, :dim] = vectors
    out = np.zeros((n, tables, probes), np.int64)
    # choices of first or second coordinate for each hash, and what each choice loses
    picks = np.array(list(itertools.product((0, 1), repeat=hashes)))
    for t in range(tables):
        first, second, loss = [], [], []
        for k in range(hashes):
            y = base
            for r in range(3):
                y = hadamard(y * signs[t, k, r])
            two = np.argpartition(-np.abs(y), 1, axis=1)[:, :2]
            size = np.abs(np.take_along_axis(y, two, 1))
            swap = size[:, 1] > size[:, 0]
            two[swap], size[swap] = two[swap][:, ::-1], size[swap][:, ::-1]
            code = two * 2 + (np.take_along_axis(y, two, 1) < 0)
            first.append(code[:, 0]), second.append(code[:, 1]), loss.append(size[:, 0] - size[:, 1])
        both = np.stack([np.stack(first, 1), np.stack(second, 1)])  # 2 x n x hashes
        cost = np.stack(loss, 1) @ picks.T
        best = np.argsort(cost, axis=1, kind="stable")[:, :probes]
        for p in range(best.shape[1]):
            chosen = picks[best[:, p]]
            each = np.where(chosen == 0, both[0], both[1])
            code = np.zeros(n, np.int64)
            for k in range(hashes):
                code = code * (2 * pad) + each[:, k]
            out[:, t, p] = code
        for p in range(best.shape[1], probes):
            out[:, t, p] = out[:, t, 0]
    return out


def tables_for(dim: int, hashes: int, cosine: float = COSINE, probes: int = PROBES, recall: float = RECALL) -> int:
    """Tables that find a pair at the threshold with the wanted chance, from the share of tables in which trial pairs at that cosine meet."""
    r = np.random.default_rng(1)
    x = r.normal(size=(400, dim))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    if dim == 1:
        return 1
    z = r.normal(size=x.shape)
    z -= (z * x).sum(1, keepdims=True) * x
    z /= np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-12)
    y = cosine * x + math.sqrt(1 - cosine**2) * z
    trial = 8
    a, b = bucket_codes(x, trial, hashes, probes), bucket_codes(y, trial, hashes, probes)
    p = float((a[:, :, :, None] == b[:, :, None, :]).any((2, 3)).mean())
    return min(MAX_TABLES, max(1, math.ceil(math.log(1 - recall) / math.log(1 - min(p, 0.999)))))


def hashes_for(rows: int, dim: int) -> int:
    """Hashes a table, so that an even spread files a vector under about a bucket in sixteen that another one is in."""
    return max(1, min(6, math.ceil(math.log(max(2, rows) * PROBES * 16) / math.log(2 * max(2, dim)))))


def _filed(vectors: DataFrame, tables: int, hashes: int, probes: int) -> DataFrame:
    """``id, label, dim, keys`` with one 64-bit key per table and probe; the label and dimension are part of a key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, labels, rows = b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist()
            keys: list = [None] * len(ids)
            by_dim: dict[int, list[int]] = {}
            for i, v in enumerate(rows):
                by_dim.setdefault(len(v), []).append(i)
            for dim, where in by_dim.items():
                for at in range(0, len(where), 1024):
                    some = where[at : at + 1024]
                    codes = bucket_codes(np.array([rows[i] for i in some], float), tables, hashes, probes)
                    lab = np.array([hash(labels[i]) if not isinstance(labels[i], str) else int.from_bytes(labels[i].encode()[:7].ljust(7, b"\0"), "little") for i in some], np.int64)
                    with np.errstate(over="ignore"):
                        k = codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.arange(tables, dtype=np.uint64)[None, :, None] * np.uint64(0xC2B2AE3D27D4EB4F)
                        k = (k ^ (k >> np.uint64(29))) + lab.astype(np.uint64)[:, None, None] * np.uint64(0x165667B19E3779F9) + np.uint64(dim * 7919)
                        k = (k ^ (k >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
                        k ^= k >> np.uint64(30)
                    k = k.reshape(len(some), -1).view(np.int64)
                    for i, x in zip(some, k, strict=True):
                        keys[i] = x
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(keys, pa.list_(pa.int64()))], names=["id", "keys"])

    return vectors.select("id", "label", "v").mapInArrow(run, f"id {vectors.schema['id'].dataType.simpleString()}, keys array<bigint>")


def _compared(blocks: DataFrame, cosine: float) -> DataFrame:
    """``a, b, n``: of each block pair, links counted for vector a (b null), and edges of a spanning forest (n null)."""
    kind = blocks.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(list(batches))
        key, i, j = (t.column(c)[0].as_py() for c in ("key", "i", "j"))
        ids, block = t.column("id").to_pylist(), np.array(t.column("block").to_pylist())
        label = t.column("label").to_pylist()
        x, many, keys = t.column("v").to_pylist(), np.array(t.column("many").to_pylist()), np.array(t.column("keys").to_pylist())
        found: list = []
        left, right = np.flatnonzero(block == i), np.flatnonzero(block == j)
        for dim in {len(v) for v in x}:
            p, q = (np.array([r for r in s if len(x[r]) == dim], int) for s in (left, right))
            if not len(p) or not len(q):
                continue
            mat = lambda s: (lambda m: m / np.linalg.norm(m / np.abs(m).max(1, keepdims=True), axis=1, keepdims=True) / np.abs(m).max(1, keepdims=True))(np.array([x[r] for r in s], float))
            a, b = np.nonzero(mat(p) @ mat(q).T >= cosine)
            found.append(np.stack([p[a], q[b]]))
        got = np.concatenate(found, axis=1) if found else np.zeros((2, 0), int)
        a, b = got
        ok = (a < b) if i == j else np.ones(len(a), bool)
        # keys are hashes: labels are compared; a pair counts under the least key that both are filed under
        ok &= np.array([label[r] == label[s] for r, s in zip(a, b, strict=True)], bool)
        a, b = a[ok], b[ok]
        first = np.zeros(len(a), bool)
        for at in range(0, len(a), 4096):
            ka, kb = keys[a[at : at + 4096]], keys[b[at : at + 4096]]
            both = (ka[:, :, None] == kb[:, None, :]).any(2)
            first[at : at + 4096] = np.where(both, ka, np.iinfo(np.int64).max).min(1) == key
        n = np.bincount(a[first], many[b[first]], len(ids)) + np.bincount(b[first], many[a[first]], len(ids))
        up = list(range(len(ids)))

        def top(r: int) -> int:
            while up[r] != r:
                up[r] = up[up[r]]
                r = up[r]
            return r

        edges = []
        for r, s in zip(a.tolist(), b.tolist(), strict=True):
            u, w = top(r), top(s)
            if u != w:
                up[u] = w
                edges.append((ids[r], ids[s]))
        some = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays(
            [
                pa.array([ids[r] for r in some] + [e[0] for e in edges], t.schema.field("id").type),
                pa.array([None] * len(some) + [e[1] for e in edges], t.schema.field("id").type),
                pa.array(n[some].astype(int).tolist() + [None] * len(edges), pa.int64()),
            ],
            names=["a", "b", "n"],
        )

    return blocks.groupBy("key", "i", "j").applyInArrow(_typed(run), f"a {kind}, b {kind}, n bigint")


def _typed(run):
    def grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return run(batches)

    grouped.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return grouped


def near_vectors(table: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", cosine: float = COSINE, probes: int = PROBES, tables: int | None = None, hashes: int | None = None) -> DataFrame:
    """``id, n_links, component`` per row: vectors of the same label with cosine (double precision) at or over the threshold are linked.

    Null, empty and zero vectors, vectors with null or non-finite components and rows without a label
    link with nothing. Vectors of unequal length link with nothing. Equal vectors are compared once and
    counted as often as they occur. Rows without an id are left out; rows that share an id are rows of
    their own under that id. An empty table gives no row; other columns are not read.
    """
    spark = table.sparkSession
    ship(spark)
    rows = table.select(F.col(id_col).alias("id"), F.col(label_col).alias("label"), F.col(vector_col).cast("array<double>").alias("v")).where("id is not null")
    bad = F.exists("v", lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == float("inf")))
    nonzero = F.exists("v", lambda e: e != 0)
    rows = rows.withColumn("ok", F.coalesce(F.col("label").isNotNull() & ~bad & nonzero, F.lit(False)))
    rows = rows.withColumn("v", F.when(F.col("ok"), F.col("v"))).withColumn("label", F.when(F.col("ok"), F.col("label")))
    good = rows.where("ok").groupBy("label", "v").agg(F.min("id").alias("id"), F.count("*").alias("many"))
    reps = written(good.withColumn("at", F.monotonically_increasing_id()).select("at", "id", "label", "v", "many"), "vec-reps")
    size = reps.agg(F.count("*").alias("n"), F.max(F.size("v")).alias("d"), F.count_distinct("label").alias("labels")).first()
    dim = size["d"] or 1
    hashes = hashes or hashes_for(size["n"] // max(1, size["labels"]), dim)
    tables = tables or tables_for(dim, hashes, cosine, probes)
    filed = written(_filed(reps.select(F.col("at").alias("id"), "label", "v"), tables, hashes, probes), "vec-filed")
    keyed = filed.select("id", F.explode(F.array_distinct("keys")).alias("key"))
    crowd = keyed.groupBy("key").agg(F.count("*").alias("size")).where("size > 1")
    member = keyed.join(crowd, "key").withColumn("nb", F.ceil(F.col("size") / BLOCK).cast("int"))
    member = member.withColumn("block", F.pmod(F.xxhash64("id"), F.col("nb")).cast("int"))
    paired = member.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    paired = paired.select("key", "id", "block", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))
    load = reps.select(F.col("at").alias("id"), "label", "v", "many").join(filed, "id")
    compared = written(_compared(paired.join(load, "id"), cosine), "vec-compared")
    links = compared.where("n is not null").groupBy(F.col("a").alias("at")).agg(F.sum("n").alias("links"))
    name = reps.select("at", "id")
    # nodes are numbered so that the smallest number need not be the smallest id: the root's id is the least of its members'
    comp = components(compared.where("n is null").select("a", "b")).select(F.col("id").alias("at"), "root")
    least = comp.join(name, "at").groupBy("root").agg(F.min("id").alias("component"))
    of_class = reps.join(links, "at", "left").join(comp.join(least, "root").select("at", "component"), "at", "left")
    of_class = of_class.select("label", "v", (F.col("many") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("component", "id").alias("component"))
    out = rows.select("id", "label", "v").join(of_class, ["label", "v"], "left")
    return out.select("id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "id").alias("component"))


def query(spark, sf_dir: str) -> DataFrame:
    out = near_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label"))
    return out.select(F.col("id").alias("vec_id"), "n_links", F.col("component").alias("component_id"), (F.col("id") == F.col("component")).alias("kept"))


ORACLE = r"""
with n as (
  select vec_id, label, embedding,
         (embedding is not null and label is not null and len(embedding) > 0
          and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0) as ok
  from embeddings),
v as (select vec_id, label, cast(embedding as double[]) as e from n where ok),
p as (
  select a.vec_id as a, b.vec_id as b from v a join v b
  on a.label = b.label and a.vec_id <> b.vec_id and len(a.e) = len(b.e) and list_cosine_similarity(a.e, b.e) >= 0.93),
walk as (
  with recursive r(a, b) as (select a, b from p union select r.a, p.b from r join p on r.b = p.a)
  select a, min(b) as low from r group by a)
select n.vec_id, coalesce(k.links, 0) as n_links, least(n.vec_id, coalesce(walk.low, n.vec_id)) as component_id,
       least(n.vec_id, coalesce(walk.low, n.vec_id)) = n.vec_id as kept
from n left join (select a, count(*) as links from p group by a) k on k.a = n.vec_id left join walk on walk.a = n.vec_id
"""
