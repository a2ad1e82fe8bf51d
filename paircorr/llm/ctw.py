"""Text scores by context-tree weighting over bytes.

A byte is eight binary choices; each choice is predicted from contexts of the last 0 to DEPTH bytes. Every
context keeps Krichevsky-Trofimov estimates, and weighting mixes all depths by how well they coded the corpus. The tree is
counted over the whole training text: byte n-grams are counted, expanded to binary nodes and folded from the
deepest context up. Texts are scored with the finished tree; a text ends with a byte that UTF-8 never uses.

No table of nodes or words goes to one place: the keys that each batch of texts asks for (its n-grams and its words) are dealt out
by key, meet the values there, and come back to their batch. Nothing is dropped, at any input size.

Beside the tree stands the unigram baseline of words, asked for in the same way.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from paircorr.llm.common import held_remainder, ship, written

DEPTH = 5
EDGE = 255
#: Bytes of text that a worker counts and scores at a time.
FLUSH = 8 << 20
SCORED = 3 << 20
#: Bytes of text whose keys are asked for together.
BATCH = 32 << 20
CELL_BITS = 21
#: Contexts are dealt out by their last CUT bytes, and some GRAMS n-grams are worked out at a time.
CUT = 3
GRAMS = 1 << 18
REMEMBERED = 200_000


class _Words(dict):
    def __missing__(self, w: bytes) -> int:
        if len(self) > REMEMBERED:
            self.clear()
        self[w] = h = xxhash.xxh3_64_intdigest(w)
        return h


_words = _Words()


def tokens(data: bytes) -> np.ndarray:
    """64-bit hashes of the words of UTF-8 text: ASCII white space cuts, A-Z lower-cased."""
    got = data.lower().split()
    return np.fromiter(map(_words.__getitem__, got), np.uint64, len(got)).view(np.int64)


def grams(texts: list[bytes], depth: int) -> np.ndarray:
    """Each predicted byte with the ``depth`` bytes before it, as one number; a text starts and ends at an edge byte."""
    edge = bytes([EDGE]) * depth
    data = np.frombuffer(b"".join(edge + t for t in texts) + bytes([EDGE]), np.uint8)
    key = np.zeros(len(data) - depth, np.uint64)
    for i in range(depth + 1):
        key = (key << np.uint64(8)) | data[i : len(data) - depth + i]
    # all places predict a byte of a text or its end, but for the further edges of the next text
    if depth > 1:
        ends = np.cumsum([depth + len(t) for t in texts])[:-1]
        keep = np.ones(len(key), bool)
        for k in range(1, depth):
            keep[ends + k - depth] = False
        key = key[keep]
    return key


def _batched(docs: DataFrame) -> DataFrame:
    """``docs(row, id, train, text)`` with a ``batch`` of about BATCH bytes each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = 0
        for b in batches:
            row = b.column(0).to_numpy()
            n = size + np.cumsum(pc.fill_null(pc.binary_length(b.column(3)), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 1)
            size = int(n[-1]) if len(n) else size
            # the upper bits of a row's number name its task
            yield pa.RecordBatch.from_arrays([pa.array((row >> 33 << 33) + n // BATCH), *b.columns[1:]], names=["batch", "id", "train", "text"])

    return docs.mapInArrow(run, f"batch bigint, id {docs.schema['id'].dataType.simpleString()}, train boolean, text string")


def _bytes_of(texts: pa.ChunkedArray | pa.Array) -> Iterator[bytes]:
    return ((t.as_py() or "").encode("utf-8", "surrogatepass") for t in texts)


def _pack(a: np.ndarray, rising: bool = False) -> bytes:
    """Numbers byte plane by byte plane, rising ones as differences: what the writers compress well."""
    if rising:
        a = np.diff(a, prepend=a.dtype.type(0))
    return np.ascontiguousarray(a.view(np.uint8).reshape(-1, 8).T).tobytes()


def _unpack(data: bytes, rising: bool = False) -> np.ndarray:
    a = np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(8, -1).T).view(np.int64).ravel()
    return np.cumsum(a) if rising else a


def _summed(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    key, back = np.unique(np.concatenate(keys), return_inverse=True)
    return key, np.bincount(back, np.concatenate(counts), len(key)).astype(np.int64)


def _asked(held: DataFrame, depth: int, parts: int) -> DataFrame:
    """``batch, kind, part, keys, counts``: the n-grams (0) and words (1) of each batch, with their counts in training texts, packed."""

    def packed(batch: int, got: dict) -> Iterator[pa.RecordBatch]:
        rows = []
        for kind, (keys, counts) in got.items():
            if not keys:
                continue
            key, n = _summed(keys, counts)
            part = np.mod(key, parts)
            order = np.argsort(part, kind="stable")
            cuts = np.flatnonzero(np.diff(part[order])) + 1
            rows += [(batch, kind, int(part[i[0]]), _pack(key[i], True), _pack(n[i])) for i in np.split(order, cuts) if len(i)]
        for i in range(0, len(rows), 64):
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[i : i + 64], strict=True), kinds, strict=True)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, size = None, 0
        got = {0: ([], []), 1: ([], [])}
        texts = {True: [], False: []}

        def turn() -> None:
            for train, some in texts.items():
                if some:
                    for kind, values in ((0, grams(some, depth).view(np.int64)), (1, np.concatenate([tokens(t) for t in some]))):
                        key, n = np.unique(values, return_counts=True)
                        got[kind][0].append(key), got[kind][1].append(n * train)
                    some.clear()

        for b in batches:
            for k, train, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), _bytes_of(b.column(2)), strict=True):
                if k != now:
                    turn()
                    yield from packed(now, got)
                    now, size, got = k, 0, {0: ([], []), 1: ([], [])}
                texts[bool(train)].append(t)
                size += len(t)
                if size >= FLUSH:
                    turn()
                    size = 0
        turn()
        yield from packed(now, got)

    names, kinds = ["batch", "kind", "part", "keys", "counts"], [pa.int64(), pa.int32(), pa.int64(), pa.binary(), pa.binary()]
    return held.select("batch", "train", "text").mapInArrow(run, "batch bigint, kind int, part bigint, keys binary, counts binary")


def _unpacked(asked: DataFrame) -> DataFrame:
    """``kind, key, n`` of the packed rows, not yet summed up."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for kind, keys, counts in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                key = _unpack(keys, True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), kind, np.int32)), pa.array(key), pa.array(_unpack(counts))], names=["kind", "key", "n"])

    return asked.select("kind", "keys", "counts").mapInArrow(run, "kind int, key bigint, n bigint")


def _log_gamma(x: Column) -> Column:
    """Stirling's series, shifted by eight."""
    y = x + 8
    series = (y - 0.5) * F.log(y) - y + 0.9189385332046727 + 1 / (12 * y) - 1 / (360 * y * y * y) + 1 / (1260 * y * y * y * y * y)
    step = x * (x + 1) * (x + 2) * (x + 3)
    rest = (x + 4) * (x + 5) * (x + 6) * (x + 7)
    return series - F.log(step) - F.log(rest)


def tree(level: DataFrame, cut: int, depth: int) -> list[DataFrame]:
    """``ctx, node, n, stop, p1`` for each depth from 0 to ``cut``: each node of each context, with the weight of its own estimate against its children's.

    ``level(ctx, node, n0, n1, below)`` has the nodes of depth ``cut``. ``node`` is the part of the byte known so far (a leading 1,
    then its bits). Nodes that only texts to be scored have count 0 and weigh nothing.
    """
    out = []
    for d in range(cut, -1, -1):
        at = level if d == cut else written(level.groupBy("ctx", "node").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"), F.sum("below").alias("below")), "ctw-level", "zstd")
        a, b = F.col("n0").cast("double"), F.col("n1").cast("double")
        at = at.withColumn("kt", F.when(a + b == 0, 0.0).otherwise(_log_gamma(a + 0.5) + _log_gamma(b + 0.5) - _log_gamma(a + b + 1) - F.log(F.lit(np.pi))))
        if d == depth:
            at = at.withColumn("pw", F.col("kt"))
        else:
            hi, lo = F.greatest("kt", "below"), F.least("kt", "below")
            at = at.withColumn("pw", hi + F.log1p(F.exp(lo - hi)) - F.log(F.lit(2.0)))
        stop = F.exp(F.col("kt") - F.col("pw") - float(np.log(2))) if d < depth else F.lit(1.0)
        out.append(at.select("ctx", "node", (F.col("n0") + F.col("n1")).alias("n"), stop.alias("stop"), ((F.col("n1") + 0.5) / (F.col("n0") + F.col("n1") + 1)).alias("p1")))
        # the context without its oldest byte
        level = at.select(F.col("ctx").bitwiseAND(F.lit((1 << (8 * max(d - 1, 0))) - 1)).alias("ctx"), "node", "n0", "n1", F.col("pw").alias("below"))
    return out[::-1]


def mixed(levels: list[DataFrame]) -> DataFrame:
    """``ctx, node, p, told, rest`` for the deepest of ``levels``: the mixture's probability of a one where this node is the last that is known,
    and what is told and what weight is left for deeper nodes where it is not."""
    above = None
    for d, level in enumerate(levels):
        if above is None:
            at = level.withColumn("up_p", F.lit(0.5)).withColumn("told", F.lit(0.0)).withColumn("rest", F.lit(1.0))
        else:
            at = level.withColumn("up", F.col("ctx").bitwiseAND(F.lit((1 << (8 * (d - 1))) - 1))).join(above, ["up", "node"])
        part = F.col("rest") * F.col("stop")
        p = F.when(F.col("n") == 0, F.col("up_p")).otherwise(F.col("told") + F.col("rest") * F.col("p1"))
        at = at.select("ctx", "node", p.alias("p"), (F.col("told") + part * F.col("p1")).alias("told"), (F.col("rest") - part).alias("rest"))
        above = at.select(F.col("ctx").alias("up"), "node", F.col("p").alias("up_p"), "told", "rest")
    return at


def _ln_gamma(x: np.ndarray) -> np.ndarray:
    y = x + 8
    series = (y - 0.5) * np.log(y) - y + 0.9189385332046727 + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5)
    return series - np.log(x * (x + 1) * (x + 2) * (x + 3)) - np.log((x + 4) * (x + 5) * (x + 6) * (x + 7))


class _Subtree:
    """Nodes from ``depth`` up to ``cut`` of whole contexts of ``cut`` bytes; a node's name is its context, then its eight bits."""

    def __init__(self, key: np.ndarray, n: np.ndarray, depth: int, cut: int):
        ctx, byte = key >> 8, key & 255
        name = np.concatenate([(ctx << 8) | (1 << k) | (byte >> (8 - k)) for k in range(8)])
        self.one = np.concatenate([(byte >> (7 - k)) & 1 for k in range(8)])
        times = np.tile(n, 8)
        below = np.zeros(len(name))
        n0, n1 = times * (1 - self.one), times * self.one
        #: Of each depth from the deepest: where its elements are among its nodes, and the nodes' n, stop and p1.
        self.levels = []
        for d in range(depth, cut - 1, -1):
            name, at = np.unique(name, return_inverse=True)
            n0, n1, below = (np.bincount(at, w, len(name)) for w in (n0, n1, below))
            if d > cut:
                kt = np.where(n0 + n1 == 0, 0.0, _ln_gamma(n0 + 0.5) + _ln_gamma(n1 + 0.5) - _ln_gamma(n0 + n1 + 1) - np.log(np.pi))
                pw = kt if d == depth else np.logaddexp(kt, below) - np.log(2)
                self.levels.append((at, n0 + n1, np.exp(kt - pw) / 2 if d < depth else np.ones(len(kt)), (n1 + 0.5) / (n0 + n1 + 1)))
                name, below = (((name >> 8) & ((1 << (8 * (d - 1))) - 1)) << 8) | (name & 255), pw
            else:
                self.levels.append((at, None, None, None))
        self.name, self.n0, self.n1, self.below = name, n0, n1, below

    def values(self, p: np.ndarray, told: np.ndarray, rest: np.ndarray) -> np.ndarray:
        """log10 probability of each n-gram, given ``mixed`` for the nodes of depth ``cut``."""
        up = self.levels[-1][0]
        for at, n, stop, p1 in self.levels[-2::-1]:
            p, told, rest = p[up], told[up], rest[up]
            part = rest * stop
            p, told, rest = np.where(n == 0, p, told + rest * p1), told + part * p1, rest - part
            up = at
        p = p[up]
        return np.log10(np.where(self.one == 1, p, 1 - p)).reshape(8, -1).sum(0)


def _by_context(batches: Iterator[pa.RecordBatch], work) -> Iterator[pa.RecordBatch]:
    """Rows sorted by their first column are handed to ``work`` by some GRAMS at a time, equal ones together."""
    held, bound = [], GRAMS
    for b in batches:
        held.append(b)
        if sum(x.num_rows for x in held) >= bound:
            t = pa.Table.from_batches(held)
            c = t.column(0).to_numpy()
            last = int(np.searchsorted(c, c[-1]))
            if last:
                yield work(t.slice(0, last))
            held, bound = t.slice(last).to_batches(), max(GRAMS, 2 * (t.num_rows - last))
    if held:
        yield work(pa.Table.from_batches(held))


def gram_values(counts: DataFrame, depth: int = DEPTH) -> DataFrame:
    """``key, value``: log10 probability of the last byte of each n-gram of ``counts(key, n)``; those with ``n`` 0 are not learned from.

    Contexts of more than CUT bytes are worked out together with all that share their last CUT bytes, which are at most 2^24 n-grams.
    """
    cut = min(depth, CUT)
    names = ["ctx", "node", "n0", "n1", "below"]

    def fold(t: pa.Table) -> pa.RecordBatch:
        s = _Subtree(t.column("key").to_numpy(), t.column("n").to_numpy(), depth, cut)
        return pa.RecordBatch.from_arrays([pa.array(s.name >> 8), pa.array((s.name & 255).astype(np.int32)), pa.array(s.n0.astype(np.int64)), pa.array(s.n1.astype(np.int64)), pa.array(s.below)], names=names)

    def value(t: pa.Table) -> pa.RecordBatch:
        node = t.column("p").is_valid().to_numpy()
        key = t.column("key").to_numpy()
        name, order = key[node], np.argsort(key[node])
        s = _Subtree(key[~node], t.column("n").to_numpy()[~node], depth, cut)
        if not np.array_equal(name[order], s.name):
            raise ValueError("the nodes of a context are not whole")
        p, told, rest = (t.column(c).to_numpy()[node][order] for c in ("p", "told", "rest"))
        return pa.RecordBatch.from_arrays([pa.array(key[~node]), pa.array(s.values(p, told, rest))], names=["key", "value"])

    c = F.shiftright("key", 8).bitwiseAND(F.lit((1 << (8 * cut)) - 1)).alias("c")
    dealt = counts.select(c, "key", "n")
    level = written(dealt.repartition("c").sortWithinPartitions("c").mapInArrow(lambda x: _by_context(x, fold), "ctx bigint, node int, n0 bigint, n1 bigint, below double"), "ctw-level", "zstd")
    top = mixed(tree(level, cut, depth)).select(F.col("ctx").alias("c"), F.shiftleft("ctx", 8).bitwiseOR(F.col("node").cast("bigint")).alias("key"), F.lit(0).cast("bigint").alias("n"), "p", "told", "rest")
    none = F.lit(None).cast("double")
    both = dealt.select("*", none.alias("p"), none.alias("told"), none.alias("rest")).unionByName(top)
    return both.repartition("c").sortWithinPartitions("c").mapInArrow(lambda x: _by_context(x, value), "key bigint, value double")


def _place(d, ctx: np.ndarray, node: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = ctx.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + node.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) + np.asarray(d, np.uint64) * np.uint64(0x165667B19E3779F9)
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
        return x ^ (x >> np.uint64(29))


class Tree:
    """A small tree held in one table of slots; predicts n-grams. ``score_texts`` does not use it: nodes that share a slot are lost."""

    def __init__(self, depth: int, slots: int, d, ctx, node, n, stop, p1):
        self.depth, self.slots = depth, slots
        self.tag = np.zeros(slots, np.uint16)
        self.stop, self.p1 = np.zeros(slots, np.float32), np.zeros(slots, np.float32)
        order = np.lexsort((ctx, node, d, n))  # the most seen node comes last and stays; ties go by name
        for i in range(0, len(order), 1 << 18):
            some = order[i : i + (1 << 18)]
            place = _place(d[some], ctx[some], node[some])
            at = (place & np.uint64(slots - 1)).astype(np.int64)
            self.tag[at], self.stop[at], self.p1[at] = self._tag(place), stop[some], p1[some]

    @staticmethod
    def _tag(place: np.ndarray) -> np.ndarray:
        return ((place >> np.uint64(48)) | np.uint64(1)).astype(np.uint16)

    def log10(self, key: np.ndarray) -> np.ndarray:
        """log10 probability of the last byte of each n-gram after the bytes before it."""
        byte = (key & np.uint64(255)).astype(np.int64)
        total = np.zeros(len(key))
        masks = [np.uint64((1 << (8 * d)) - 1) for d in range(self.depth + 1)]
        ctxs = [(key >> np.uint64(8)) & m for m in masks]
        for k in range(8):
            node, one = (1 << k) | (byte >> (8 - k)), (byte >> (7 - k)) & 1
            p, left = np.zeros(len(key)), np.ones(len(key))
            last = np.full(len(key), 0.5)
            for d in range(self.depth + 1):
                place = _place(d, ctxs[d], node)
                at = (place & np.uint64(self.slots - 1)).astype(np.int64)
                known = self.tag[at] == self._tag(place)
                stop = np.where(known, self.stop[at] if d < self.depth else 1.0, 0.0)
                last = np.where(known, self.p1[at], last)
                p += left * stop * last
                left *= 1 - stop
            p += left * last  # no deeper context is known: the deepest known estimate
            total += np.log(np.where(one == 1, p, 1 - p))
        return total / np.log(10)


def _answered(asked: DataFrame, values: DataFrame) -> DataFrame:
    """``batch, kind, keys, vals``: what each batch asked for, with the values; both sides are dealt by kind and part."""

    def run(told: pa.Table, rows: pa.Table) -> pa.Table:
        key, value = (told.column(c).to_numpy() for c in ("key", "value"))
        order = np.argsort(key)
        key, value = key[order], value[order]
        got = [value[np.searchsorted(key, _unpack(k, True))].tobytes() for k in rows.column("keys").to_pylist()]
        return pa.table([rows.column("batch"), rows.column("kind"), rows.column("keys"), pa.array(got, pa.binary())], names=["batch", "kind", "keys", "vals"])

    return values.groupBy("kind", "part").cogroup(asked.select("batch", "kind", "part", "keys").groupBy("kind", "part")).applyInArrow(run, "batch bigint, kind int, keys binary, vals binary")


class _Values:
    """Values by key; a direct table answers most, a search the rest."""

    def __init__(self, keys: list[bytes], vals: list[bytes]):
        key, value = np.concatenate([_unpack(k, True) for k in keys]).view(np.uint64), np.frombuffer(b"".join(vals), np.float64)
        order = np.argsort(key)
        self.key, self.value = key[order], value[order]
        self.own = np.zeros(1 << CELL_BITS, np.int64)
        self.own[self._cell(self.key)] = np.arange(len(key))

    @staticmethod
    def _cell(key: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((key * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - CELL_BITS)).astype(np.int64)

    def of(self, key: np.ndarray) -> np.ndarray:
        """Every key must have been asked for."""
        if not len(key):
            return np.zeros(0)
        at = self.own[self._cell(key)]
        other = np.flatnonzero(self.key[at] != key)
        at[other] = np.searchsorted(self.key, key[other])
        if not np.array_equal(self.key[at], key):
            raise ValueError("a key has no value")
        return self.value[at]


def _scored(held: DataFrame, answered: DataFrame, depth: int) -> DataFrame:
    """A row per text ``id, n, known, base, score``."""

    def run(texts: pa.Table, told: pa.Table) -> pa.Table:
        kind = told.column("kind").to_numpy()
        keys, vals = told.column("keys").to_pylist(), told.column("vals").to_pylist()
        by = [_Values([keys[i] for i in np.flatnonzero(kind == k)], [vals[i] for i in np.flatnonzero(kind == k)]) for k in (0, 1)]
        n, known, base, score = [], [], [], []
        some, size = [], 0

        def turn() -> None:
            long = np.array([len(t) + 1 for t in some])
            score.append(np.add.reduceat(by[0].of(grams(some, depth)), np.concatenate([[0], np.cumsum(long)[:-1]])))
            for t in some:
                v = by[1].of(tokens(t).view(np.uint64))
                # log10(c + 0.5) is above zero for the words that were learned, and for no other
                n.append(len(v)), known.append(int((v > 0).sum())), base.append(float(v.sum()))
            some.clear()

        for t in _bytes_of(texts.column("text")):
            some.append(t)
            size += len(t)
            if size >= SCORED:
                turn()
                size = 0
        if some:
            turn()
        return pa.table([texts.column("id"), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array(base, pa.float64()), pa.array(np.concatenate(score))], names=["id", "n", "known", "base", "score"])

    sides = held.select("batch", "id", "text").groupBy("batch"), answered.groupBy("batch")
    return sides[0].cogroup(sides[1]).applyInArrow(run, f"id {held.schema['id'].dataType.simpleString()}, n bigint, known bigint, base double, score double")


def _parts(size: int) -> int:
    """How many parts keys are dealt to for so many bytes of text: a prime about four times the root of the megabytes, so that parts and rows per batch both grow slowly."""
    p = max(13, int(4 * (size / 1e6) ** 0.5)) | 1
    while any(p % k == 0 for k in range(3, int(p**0.5) + 1, 2)):
        p += 2
    return p


def score_texts(docs: DataFrame, train: Column, id_col: str = "doc_id", text_col: str = "text", depth: int = DEPTH, heavy: int | None = None) -> DataFrame:
    """``id, n_tokens, n_known, train_tokens, base_score, score`` for each row of ``docs``.

    ``score`` is the log10 probability of the text's bytes and its end under the tree; ``base_score`` that of its
    tokens (words, then one end) under the smoothed unigram counts. Null texts are empty: their end alone is scored.
    Rows where ``train`` is not true are not learned from; with none to learn from, each binary choice has probability one half.
    Repeated rows and rows without an id are scored as they are; other columns are not read. An empty table gives no row.
    ``heavy`` has no effect: all words are looked up in the same way.
    """
    ship(docs.sparkSession)
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).alias("id"), F.coalesce(train, F.lit(False)).alias("train"), F.col(text_col).alias("text"))
    held = written(_batched(rows), "ctw-texts", "zstd")
    sizes = held.agg(F.sum(F.octet_length("text")).alias("size"), F.count(F.when(F.col("train"), 1)).alias("ends")).first()
    ends, parts = int(sizes["ends"]), _parts(int(sizes["size"] or 0))
    asked = written(_asked(held, depth, parts), "ctw-asked", "zstd")
    counted = written(_unpacked(asked).groupBy("kind", "key").agg(F.sum("n").alias("n")), "ctw-counts", "zstd")
    words = counted.where("kind = 1").select("key", "n")
    got = words.agg(F.sum("n").alias("n"), F.count(F.when(F.col("n") > 0, 1)).alias("v")).first()
    n_train, v = int(got["n"] or 0) + ends, int(got["v"]) + (1 if ends else 0)
    values = gram_values(counted.where("kind = 0").select("key", "n"), depth).select(F.lit(0).alias("kind"), "key", "value")
    values = values.unionByName(words.select(F.lit(1).alias("kind"), "key", F.log10(F.col("n") + 0.5).alias("value")))
    answered = _answered(asked, values.withColumn("part", F.pmod("key", F.lit(parts).cast("bigint"))))
    scored = _scored(held, answered, depth)
    total = n_train + 0.5 * (v + 1)
    end = float(np.log10(ends + 0.5))
    return scored.select(
        "id",
        (F.col("n") + 1).alias("n_tokens"),
        (F.col("known") + (1 if ends else 0)).cast("long").alias("n_known"),
        F.lit(n_train).cast("long").alias("train_tokens"),
        (F.col("base") + F.lit(end) - (F.col("n") + 1) * F.log10(F.lit(float(total)))).alias("base_score"),
        "score",
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    held = held_remainder("doc_id", 5)
    out = score_texts(docs, F.coalesce(held != 1, F.lit(False)))
    return out.withColumnRenamed("id", "doc_id").select("doc_id", F.coalesce(held == 1, F.lit(False)).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
