"""MinHash near-duplicate groups by a multi-index Hamming join.

A document is the set of its distinct word shingles; its signature has one b-bit symbol per hash function.
Documents over the similarity differ in few symbols. The signature is split into chunks; by the
generalised pigeonhole principle two signatures within the distance agree on at least one chunk up to that chunk's
allowed errors, so each chunk is indexed once per way of leaving that many symbols out. Every pair within
the distance meets under some key. Pairs are then confirmed on full sets.

Equal sets are one class from the start. All members of a key are held against one of them and links found so far are
contracted to components: linear in the index. What may still join two components is then narrowed down by an exact
test, linear in the shingles: a document linked across components shares its part of the similarity
with documents of other components, so one with too few shingles that another component holds is done,
and what it alone shared with others falls away with it. Of what is left, keys that are still very crowded are held against
other members, round by round, while that finds links. At last a semi join marks the members that have a partner of another component
within the signature distance, each under the first key that both ends share, and marked members of a key are
compared on their sets by products of incidence matrices, which give a spanning forest of the components they join. Neither groups of copies nor
unlike documents that share a passage are ever spelled out as pairs.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from paircorr.llm.common import components, ship, written

SYMBOLS = 64
CHUNKS = 16
WORDS = 5
SIMILARITY = (80, 100)
#: Standard deviations between the expected distance of a pair at the threshold and the radius.
MARGIN = 3.7
#: Ids that may be broadcast (8 bytes each); beyond, the join is shuffled.
BROADCAST_IDS = 300_000
REMEMBERED = 50_000
ROWS = 1000
#: Members that a row meets under its key on average: beyond, another member is tried before they are all compared, at most so many times.
CROWD = 2048
ROUNDS = 3
PEELS = 2
#: Marked members of a key that are compared at once; a larger key is cut into blocks of which each two meet.
BLOCK = 1024
SHINGLES = 1024

_seeds = np.random.default_rng(20)
_A = (_seeds.integers(0, 1 << 31, 256, dtype=np.int64) * 2 + 1).astype(np.uint32)
_B = _seeds.integers(0, 1 << 32, 256, dtype=np.int64).astype(np.uint32)
_M = (_seeds.integers(0, 1 << 62, 64, dtype=np.int64) * 2 + 1).astype(np.uint64)


class _Words(dict):
    def __missing__(self, w: bytes) -> int:
        if len(self) > REMEMBERED:
            self.clear()
        self[w] = h = xxhash.xxh3_64_intdigest(w)
        return h


_words = _Words()


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles; words are cut at ASCII white space, A-Z lower-cased."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(tokens)
    if not n:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(_words.__getitem__, tokens), np.uint64, n)
    if n < words:
        one = np.uint64(n)
        with np.errstate(over="ignore"):
            for x in h:
                one = one * _M[63] + x
        return _mixed(np.array([one], np.uint64))
    out = np.zeros(n - words + 1, np.uint64)
    for i in range(words):
        out += h[i : n - words + 1 + i] * _M[i]
    return np.unique(_mixed(out))


def signature(shingles: np.ndarray, symbols: int = SYMBOLS) -> np.ndarray:
    """16-bit symbols of the minima under ``symbols`` hash functions."""
    low = np.full(symbols, 0xFFFFFFFF, np.uint32)
    h = shingles.astype(np.uint32)
    a, b = _A[:symbols, None], _B[:symbols, None]
    for i in range(0, len(h), 4096):
        np.minimum(low, (a * h[None, i : i + 4096] + b).min(axis=1), out=low)
    return (low & np.uint32(0xFFFF)).astype("<u2")


def radius_for(similarity: float, symbols: int = SYMBOLS, margin: float = MARGIN) -> int:
    """Signature distance that a pair at the threshold exceeds with a chance of about 1e-4."""
    q = 1 - similarity
    return min(symbols - 1, round(symbols * q + margin * math.sqrt(symbols * q * (1 - q))))


def chunk_plan(radius: int, symbols: int = SYMBOLS, chunks: int = CHUNKS) -> list[tuple[tuple[int, ...], int]]:
    """``(positions, allowed errors)`` per chunk; errors + 1 add up to radius + 1, so that one chunk of a pair within the radius keeps its bound."""
    chunks = min(chunks, radius + 1)
    cuts = [symbols * i // chunks for i in range(chunks + 1)]
    base, more = divmod(radius + 1, chunks)
    return [(tuple(range(cuts[i], cuts[i + 1])), base + (i < more) - 1) for i in range(chunks)]


def keys(signatures: np.ndarray, plan: list[tuple[tuple[int, ...], int]]) -> np.ndarray:
    """64-bit index keys, one column per chunk and way of leaving out its allowed errors."""
    cols, wide = [], signatures.astype(np.uint64)
    for c, (positions, errors) in enumerate(plan):
        for left in itertools.combinations(positions, len(positions) - min(errors, len(positions) - 1)):
            k = np.full(len(wide), c * 1009 + 1, np.uint64)
            for p in left:
                k = _mixed(k * _M[40] + wide[:, p] + np.uint64(p << 20))
            cols.append(k)
    return np.stack(cols, axis=1).view(np.int64) if cols else np.zeros((len(wide), 0), np.int64)


def _named(s: np.ndarray) -> tuple[int | None, int | None]:
    """128 bits that stand for a set; nulls for the empty one."""
    if not len(s):
        return None, None
    raw = xxhash.xxh3_128_digest(s.tobytes())
    return int.from_bytes(raw[:8], "little", signed=True), int.from_bytes(raw[8:], "little", signed=True)


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """At most ROWS rows at a time; the memo of words goes with the task."""
    try:
        for b in batches:
            for at in range(0, max(1, b.num_rows), ROWS):
                yield b.slice(at, ROWS)
    finally:
        _words.clear()


def _signed(docs: DataFrame, words: int) -> DataFrame:
    """``docs(id, text, ..)`` with ``n, h1, h2, sig, low`` in place of the text; h1 and h2 name the set."""
    kept = [c for c in docs.columns if c != "text"]
    text = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _slices(batches):
            n, h1, h2, sig, low = [], [], [], [], []
            for t in b.column(text):
                s = shingle_set(t.as_py(), words)
                one, two = _named(s)
                n.append(len(s)), h1.append(one), h2.append(two)
                symbols = signature(s) if len(s) else None
                sig.append(symbols.view("<i8") if len(s) else None), low.append(_packed(symbols) if len(s) else None)
            own = [b.column(b.schema.get_field_index(c)) for c in kept]
            yield pa.RecordBatch.from_arrays([*own, pa.array(n, pa.int64()), pa.array(h1, pa.int64()), pa.array(h2, pa.int64()), pa.array(sig, pa.list_(pa.int64())), pa.array(low, pa.list_(pa.int64()))], names=[*kept, "n", "h1", "h2", "sig", "low"])

    kinds = "".join(f"{c} {docs.schema[c].dataType.simpleString()}, " for c in kept)
    return docs.mapInArrow(run, kinds + "n bigint, h1 bigint, h2 bigint, sig array<bigint>, low array<bigint>")


def _indexed(reps: DataFrame, plan: list) -> DataFrame:
    """``key, slot, at, n``: a row for each key of each class; the slot is the key's place in the plan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for some in _slices(batches):
            if some.num_rows:
                sig = np.asarray(some.column(2).flatten()).astype("<i8").view("<u2").reshape(some.num_rows, -1)
                k = keys(sig, plan)
                times = pa.array(np.repeat(np.arange(some.num_rows), k.shape[1]))
                slot = pa.array(np.tile(np.arange(k.shape[1], dtype=np.int32), some.num_rows))
                yield pa.RecordBatch.from_arrays([pa.array(k.ravel(), pa.int64()), slot, some.column(0).take(times), some.column(1).take(times)], names=["key", "slot", "at", "n"])

    return reps.select("at", "n", "sig").mapInArrow(run, "key bigint, slot int, at bigint, n bigint")


def _sets(texts: DataFrame, words: int) -> DataFrame:
    """``h1, h2, set`` of each text that has a shingle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _slices(batches):
            got = [s for s in (shingle_set(t.as_py(), words) for t in b.column(0)) if len(s)]
            names = [_named(s) for s in got]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in names], pa.int64()), pa.array([x[1] for x in names], pa.int64()), pa.array([s.tobytes() for s in got], pa.binary())], names=["h1", "h2", "set"])

    return texts.select("text").mapInArrow(run, "h1 bigint, h2 bigint, set binary")


def _confirmed(pairs: DataFrame, sets: DataFrame, similarity: tuple[int, int]) -> DataFrame:
    """The pairs ``(a, b)`` whose full sets reach the similarity."""
    num, den = similarity

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _slices(batches):
            keep = []
            for x, y in zip(b.column(2), b.column(3), strict=True):
                x, y = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                both = np.sort(np.concatenate([x, y]))
                common = int((both[1:] == both[:-1]).sum())
                keep.append(den * common >= num * (len(x) + len(y) - common))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    with_b = pairs.join(sets.select(F.col("at").alias("b"), F.col("set").alias("set_b")), "b")
    both = with_b.join(sets.select(F.col("at").alias("a"), F.col("set").alias("set_a")), "a").select("a", "b", "set_a", "set_b")
    return both.mapInArrow(run, "a bigint, b bigint")


#: Bits of a symbol that are looked at before sets are fetched: what differs there differs, so no pair within the radius is lost.
NIBBLE = 4
LANES = SYMBOLS * NIBBLE // 64


def _packed(symbols: np.ndarray) -> np.ndarray:
    """The low bits of every symbol, sixteen to a 64-bit word."""
    low = (symbols & 15).astype(np.uint8)
    return (low[..., 0::2] | (low[..., 1::2] << 4)).astype(np.uint8).view("<i8")


def _distance(a: str, b: str) -> str:
    """Symbols whose packed bits differ between ``a0, a1, ..`` and ``b0, b1, ..``: each lane of the difference is folded to its lowest bit."""
    each = []
    for w in range(LANES):
        x = f"({a}{w} ^ {b}{w})"
        y = f"({x} | shiftrightunsigned({x}, 2))"
        each.append(f"bit_count(({y} | shiftrightunsigned({y}, 1)) & {0x1111111111111111}L)")
    return " + ".join(each)


def _exploded(held: DataFrame) -> DataFrame:
    """``at, h`` for each shingle of ``held(at, set)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at, s in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                h = np.frombuffer(s.as_py(), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(h), at, np.int64)), pa.array(h)], names=["at", "h"])

    return held.select("at", "set").mapInArrow(run, "at bigint, h bigint")


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_IDS else df


def _open(own: DataFrame, shingles: DataFrame, similarity: tuple[int, int]) -> DataFrame:
    """Rows of ``own(key, slot, at, n, c)`` that may still be linked across components ``c``, with ``k``, the shingles that other components hold.

    The ends of a link share at least ``similarity / (1 + similarity)`` of the sum of their sizes, all held by both components. The other end is no smaller than the
    least set of the key, nor than the similarity allows. A row with fewer shingles is done, and a member without a row no longer
    counts for the others; a few such rounds are taken, of which none loses a link.
    """
    num, den = similarity
    rows, many = own, -1
    for turn in range(PEELS):
        members = written(rows.select("at", "c").distinct(), "nd-open")
        left = members.count()
        if left == many or not left:
            break
        many = left
        held = shingles.join(_small(members), "at")
        across = written(held.groupBy("h").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("h"), "nd-across")
        k = held.select("at", "h").join(_small(across), "h", "left_semi").groupBy("at").agg(F.count("*").alias("k"))
        rows = rows.drop("k").join(k, "at")
        of_key = rows.groupBy("key").agg(F.min("n").alias("least"), F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("key", "least")
        rows = rows.join(of_key, "key").where(f"{num + den} * k >= {num} * (n + greatest(least, ceil({num} * n / {den})))")
        rows = written(rows.select("key", "slot", "at", "n", "c", "k"), "nd-rest")
    return rows if "k" in rows.columns else rows.withColumn("k", F.col("n"))


def _whole(plan: list) -> list[int]:
    """Chunks that may not have an error and are a 64-bit word of the signature, by their number."""
    return [c for c, (positions, errors) in enumerate(plan) if not errors and positions == tuple(range(4 * c, 4 * c + 4))]


def _turn(plan: list) -> list[int]:
    """For each slot, how many of the whole chunks come before it: a pair is looked at under the first whole chunk that its ends share, or where there is none under all its keys."""
    whole, out = _whole(plan), []
    for c, (positions, errors) in enumerate(plan):
        out += [whole.index(c) if c in whole else len(whole)] * math.comb(len(positions), min(errors, len(positions) - 1))
    return out


def _links(shared: DataFrame, reps: DataFrame, sets: DataFrame, similarity: tuple[int, int], radius: int, crowd: int) -> DataFrame:
    """``id, root`` of the components of all links between classes that meet under a key of ``shared(key, slot, at, n)``."""
    num, den = similarity
    words = lambda p: [F.col("low")[w].alias(f"{p}{w}") for w in range(LANES)]
    near = f"{_distance('p', '_p')} <= {radius}"
    left, right = reps.select(F.col("at").alias("a"), *words("p")), reps.select(F.col("at").alias("b"), *words("_p"))

    def held_against_one(rows: DataFrame, order) -> DataFrame:
        """Confirmed links of each member of a key of ``rows(key, at, n, c)`` with the key's first member by ``order``."""
        first = rows.groupBy("key").agg(F.min(F.struct(order.alias("o"), F.col("at").alias("m"), F.col("n").alias("mn"), F.col("c").alias("mc"))).alias("f")).select("key", "f.m", "f.mn", "f.mc")
        star = rows.join(first, "key").where("at <> m and c <> mc").where(f"{den} * least(n, mn) >= {num} * greatest(n, mn)")
        star = star.select(F.col("m").alias("a"), F.col("at").alias("b")).distinct()
        close = written(star.join(left, "a").join(right, "b").where(near).select("a", "b"), "nd-stars")
        return written(_confirmed(close, sets, similarity), "nd-links")

    links = held_against_one(shared.withColumn("c", F.col("at")), F.col("at"))
    comp = components(links)
    shingles, tried = None, 0
    while True:
        # keys whose members lie in more than one component
        own = shared.join(comp.select("id", F.col("root").alias("c")), F.col("at") == F.col("id"), "left").select("key", "slot", "at", "n", F.coalesce("c", "at").alias("c"))
        mixed = own.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("key")
        own = written(own.join(mixed, "key", "left_semi"), "nd-own")
        if shingles is None:
            shingles = written(_exploded(sets.join(own.select("at").distinct(), "at", "left_semi")), "nd-shingles")
        shared = _open(own, shingles, similarity)
        load = shared.groupBy("key").agg(F.count("*").alias("s")).agg(F.sum("s").alias("rows"), F.sum(F.col("s") * F.col("s")).alias("pairs")).first()
        if not load["rows"]:
            return comp
        if tried >= ROUNDS or load["pairs"] <= crowd * load["rows"]:
            break
        tried += 1
        more = held_against_one(shared, F.xxhash64("at", F.lit(tried)))
        if more.isEmpty():
            tried = ROUNDS
        else:
            links = links.unionByName(more)
            comp = components(links)
        shared = shared.select("key", "slot", "at", "n")
    plan = chunk_plan(radius)
    whole = _whole(plan)
    turn = F.element_at(F.array(*(F.lit(v) for v in _turn(plan))), F.col("slot") + 1).alias("turn")
    rows = written(shared.join(reps.select("at", *words("p"), *(F.col("sig")[c].alias(f"s{i}") for i, c in enumerate(whole))), "at").select("*", turn).drop("slot"), "nd-pairs")
    other = rows.toDF(*(f"_{c}" for c in rows.columns))
    # what both ends can share at most, then the distance, then whether no key comes before this one; a plain join, so that a crowded key is split among tasks at run time
    first = "".join(f" and (turn <= {i} or s{i} <> _s{i})" for i in range(len(whole)))
    test = f"key = _key and c <> _c and {num + den} * least(k, _k) >= {num} * (n + _n) and {near}{first}"
    marked = written(rows.join(other, F.expr(test), "left_semi").select("key", "at", "c"), "nd-marked")
    more = written(_joining(marked, sets, similarity).distinct(), "nd-links")
    return comp if more.isEmpty() else components(links.unionByName(more))


def _common(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each left with each right set, by products of incidence matrices over the shingles that occur twice."""
    words, times = np.unique(np.concatenate([*left, *right]), return_counts=True)
    words = words[times > 1]
    out = np.zeros((len(left), len(right)), np.float32)
    for at in range(0, len(words), SHINGLES):
        some = words[at : at + SHINGLES]

        def incidence(sets: list[np.ndarray], some=some) -> np.ndarray:
            m = np.zeros((len(sets), len(some)), np.float32)
            for r, s in enumerate(sets):
                s = s[np.searchsorted(s, some[0]) : np.searchsorted(s, some[-1], side="right")]
                k = np.searchsorted(some, s)
                m[r, k[some[k] == s]] = 1
            return m

        out += incidence(left) @ incidence(right).T
    return out


def _forest(at: list, comp: list, left: np.ndarray, right: np.ndarray, got: list[np.ndarray], similarity: tuple[int, int]) -> Iterator[tuple]:
    """Links between left and right members that join components: no more than there are components."""
    num, den = similarity
    size = np.array([len(s) for s in got], np.float32)
    common = _common([got[r] for r in left], [got[r] for r in right])
    a, b = np.nonzero(den * common >= num * (size[left][:, None] + size[right][None, :] - common))
    up: dict = {}

    def top(c):
        while up.get(c, c) != c:
            c = up[c]
        return c

    for r, s in zip(left[a].tolist(), right[b].tolist(), strict=True):
        if comp[r] != comp[s]:
            u, w = top(comp[r]), top(comp[s])
            if u != w:
                up[max(u, w)] = min(u, w)
                yield at[r], at[s]


def _joining(marked: DataFrame, sets: DataFrame, similarity: tuple[int, int]) -> DataFrame:
    """Links ``(a, b)`` that join components among the marked members ``(key, at, c)`` of each key."""
    size = marked.groupBy("key").agg(F.count("*").alias("size"))
    rows = marked.join(size, "key").withColumn("nb", F.ceil(F.col("size") / BLOCK).cast("int")).withColumn("block", F.pmod(F.xxhash64("at"), F.col("nb")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    rows = rows.select("key", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "at", "c").join(sets, "at")
    rows = rows.select("key", "i", "j", "block", "at", "c", "set").repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, ([], [], [], [])

        def compared() -> pa.RecordBatch:
            at, comp, block, got = held
            out = []
            if len(set(comp)) > 1:
                blocks = np.array(block)
                left, right = np.flatnonzero(blocks == now[1]), np.flatnonzero(blocks == now[2])
                if len(left) and len(right):
                    out = list(_forest(at, comp, left, right, got, similarity))
            return pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64())], names=["a", "b"])

        for b in batches:
            cols = [b.column(c).to_pylist() for c in range(6)]
            for r, s in enumerate(b.column(6)):
                group = (cols[0][r], cols[1][r], cols[2][r])
                if group != now:
                    if now is not None:
                        yield compared()
                    now, held = group, ([], [], [], [])
                held[0].append(cols[4][r]), held[1].append(cols[5][r]), held[2].append(cols[3][r]), held[3].append(np.frombuffer(s.as_py(), np.uint64))
        if now is not None:
            yield compared()

    return rows.mapInArrow(run, "a bigint, b bigint")


def _classed(docs: DataFrame, words: int, similarity: tuple[int, int], crowd: int) -> tuple[DataFrame, DataFrame]:
    """``docs(id, text, ..)`` with ``n, h1, h2`` in place of the text, and ``h1, h2, root`` of the classes."""
    ship(docs.sparkSession)
    signed = written(_signed(docs, words), "nd-signed")
    radius = radius_for(similarity[0] / similarity[1])
    reps = signed.where("n > 0").groupBy("h1", "h2").agg(F.min(F.struct("id", "n", "sig", "low")).alias("r"))
    reps = written(reps.select(F.monotonically_increasing_id().alias("at"), "h1", "h2", "r.id", "r.n", "r.sig", "r.low"), "nd-reps")
    index = written(_indexed(reps, chunk_plan(radius)), "nd-index")
    crowded = index.groupBy("key").agg(F.count("*").alias("size")).where("size > 1").select("key")
    shared = written(index.join(crowded, "key", "left_semi"), "nd-shared")
    met = written(reps.join(shared.select("at").distinct(), "at", "left_semi").select("at", "id", "h1", "h2"), "nd-met")
    # texts are sought by id; where ids repeat, the class's own text is known by its name
    texts = docs.select("id", "text").join(_small(met.select("id").distinct()), "id", "left_semi")
    sets = written(_sets(texts, words).join(_small(met.select("at", "h1", "h2")), ["h1", "h2"]).select("at", "set"), "nd-sets")
    if sets.count() > met.count():
        sets = written(sets.dropDuplicates(["at"]), "nd-sets")
    comp = _links(shared, reps, sets, similarity, radius, crowd)
    # classes are numbered anyhow: a component is named by the least of its members' ids
    root = reps.join(comp.select(F.col("id").alias("at"), "root"), "at", "left").select("h1", "h2", "id", F.coalesce("root", "at").alias("root"))
    return signed.drop("sig", "low"), root


def classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, similarity: tuple[int, int] = SIMILARITY, crowd: int = CROWD) -> DataFrame:
    """``id, n_shingles, component`` per row of ``docs`` with an id: component is the smallest id reachable over links.

    Null, empty and blank texts have no shingle and stand alone. Fewer words than a shingle make the whole
    sequence one shingle. Rows that share an id are rows of their own under that id, each linked by its own text. Rows without an id are
    left out here. Other columns are not read; an empty table gives no row. ``crowd`` only moves work between two exact ways.
    """
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where("id is not null")
    signed, root = _classed(rows, words, similarity, crowd)
    least = root.groupBy("root").agg(F.min("id").alias("component"))
    named = root.join(least, "root").select("h1", "h2", "component")
    out = signed.join(named, ["h1", "h2"], "left")
    return out.select("id", F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("component"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, similarity: tuple[int, int] = SIMILARITY, crowd: int = CROWD) -> DataFrame:
    """The rows of ``docs``, all columns, of which each group of near duplicates keeps one: that of the smallest id.

    Of rows with that id the one whose text comes first by its hashes stays, of equal texts under one id a single row. Rows without an id or
    without a shingle all stay. Further columns pass through, whatever their names; an empty table gives an empty result.
    """
    key = [F.xxhash64(F.col(text_col)), F.xxhash64(F.lit(43), F.col(text_col))]
    rows = docs.select(F.col(id_col).alias("id"), key[0].alias("t1"), key[1].alias("t2"), F.col(text_col).alias("text")).where("id is not null")
    signed, root = _classed(rows, words, similarity, crowd)
    member = written(signed.where("n > 0").join(root.select("h1", "h2", "root"), ["h1", "h2"]).select("id", "t1", "t2", "root"), "nd-member")
    first = member.groupBy("root").agg(F.min(F.struct("id", "t1", "t2")).alias("f"))
    gone = member.join(first, "root").where("struct(id, t1, t2) <> f").select(F.col("id").alias("_pc_id"), F.col("t1").alias("_pc_t1"), F.col("t2").alias("_pc_t2")).distinct()
    same = lambda: (F.col(id_col) == F.col("_pc_id")) & (key[0] == F.col("_pc_t1")) & (key[1] == F.col("_pc_t2"))
    out = docs.join(_small(written(gone, "nd-gone")), same(), "left_anti")
    again = written(member.groupBy("id", "t1", "t2").count().where("count > 1").select(F.col("id").alias("_pc_id"), F.col("t1").alias("_pc_t1"), F.col("t2").alias("_pc_t2")), "nd-again")
    if again.isEmpty():
        return out
    one = out.join(again, same(), "left_semi").withColumns({"_pc_t1": key[0], "_pc_t2": key[1]}).dropDuplicates([id_col, "_pc_t1", "_pc_t2"]).drop("_pc_t1", "_pc_t2")
    return out.join(again, same(), "left_anti").unionByName(one)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = classes(docs, words=3, similarity=(85, 100))
    return out.select(F.col("id").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"), (F.col("id") == F.col("component")).alias("kept"))
