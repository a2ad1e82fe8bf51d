"""Language identification with a blended-spectrum string kernel.

A text is the set of its byte n-grams of several orders (presence, hashed to a fixed number of
buckets); the kernel of two texts is the cosine of their sets. Nyström landmarks span the feature
space, one-versus-rest kernel ridge regression gives a weight per landmark and language. Kernel rows times
weights collapse to one bucket-by-language matrix, so a batch of texts is scored by a single product.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from paircorr.llm.common import held_remainder, ship

ORDERS = (1, 2, 3, 4)
BUCKETS = 1 << 17
#: Bounds of what the classifier is fitted on: labelled rows and landmarks. A weight matrix has a column a language: more of them are refused.
SAMPLE_ROWS = 3000
LANDMARKS = 256
MAX_LANGS = 300
#: A text is in no learned language if less than this part of its byte pairs occurs in the rows learned from (another script, mostly).
FLOOR = 0.5
#: Texts that are turned at a time.
ROWS = 128
RIDGE = 1e-3
UNKNOWN = "und"

_MIX = [np.uint32(x) for x in (0x9E3779B1, 0x85EBCA6B, 0xC2B2AE35, 0x27D4EB2F)]
_letter = re.compile(r"[^\W\d_]")


def _bytes(text: str) -> np.ndarray:
    return np.frombuffer(f" {text} ".lower().encode("utf-8", "replace"), np.uint8).astype(np.uint32)


def _pairs(text: str) -> np.ndarray:
    data = _bytes(text)
    return (data[:-1] << np.uint32(8)) | data[1:]


class Spectrum:
    """Turns texts to sorted bucket numbers of their distinct n-grams."""

    def __init__(self, orders: tuple[int, ...] = ORDERS, buckets: int = BUCKETS):
        self.orders, self.buckets, self.seen = orders, buckets, np.zeros(buckets, bool)

    def __call__(self, text: str) -> np.ndarray:
        data = _bytes(text)
        key = np.zeros(len(data), np.uint32)
        for n in range(1, max(self.orders) + 1):
            if n > len(data):
                break
            key = (key[: len(data) - n + 1] << np.uint32(8)) | data[n - 1 :] if n <= 4 else key[: len(data) - n + 1] * _MIX[3] + data[n - 1 :]
            if n in self.orders:
                mixed = (key ^ (key >> np.uint32(15))) * _MIX[n % 4] + np.uint32(n)
                self.seen[(mixed ^ (mixed >> np.uint32(13))) % np.uint32(self.buckets)] = True
        out = np.flatnonzero(self.seen)
        self.seen[out] = False
        return out


@dataclass
class Model:
    langs: list[str]
    weight: np.ndarray  # buckets x languages
    orders: tuple[int, ...]
    pairs: np.ndarray | None = None  # byte pairs of the rows learned from

    def margins(self, texts: list[str]) -> np.ndarray:
        """Texts by languages: kernel rows times weights, by one segmented product."""
        get = _spectrum(self.orders, len(self.weight))
        sets = [get(t) for t in texts]
        sizes = np.array([len(s) for s in sets])
        starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        return np.add.reduceat(self.weight[np.concatenate(sets)], starts, axis=0) / np.sqrt(sizes)[:, None]

    def familiar(self, text: str) -> bool:
        return bool(self.pairs[_pairs(text)].mean() >= FLOOR)

    def score(self, texts: list[str | None]) -> tuple[list[str], list[float], list[bool]]:
        """Language, confidence (0 to 1) and whether it looks like any learned language, of each text."""
        pred, conf, known = [UNKNOWN] * len(texts), [0.0] * len(texts), [False] * len(texts)
        rows = [i for i, t in enumerate(texts) if t and _letter.search(t)]
        if not rows or not self.langs:
            return pred, conf, known
        for some in (rows[i : i + ROWS] for i in range(0, len(rows), ROWS)):
            value = self.margins([texts[i] for i in some])
            p = np.exp(4.0 * (value - value.max(1, keepdims=True)))
            p /= p.sum(1, keepdims=True)
            for i, k, s in zip(some, value.argmax(1), p.max(1), strict=True):
                pred[i], conf[i], known[i] = self.langs[k], float(s), self.familiar(texts[i])
        return pred, conf, known


_spectra: dict = {}


def _spectrum(orders: tuple[int, ...], buckets: int) -> Spectrum:
    if (orders, buckets) not in _spectra:
        _spectra[orders, buckets] = Spectrum(orders, buckets)
    return _spectra[orders, buckets]


def fit(texts: list[str], langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE, orders: tuple[int, ...] = ORDERS, buckets: int = BUCKETS) -> Model:
    """Nyström kernel ridge regression, one language against the rest. Landmarks are spread over the rows in order."""
    names = sorted(set(langs))
    if not names:
        return Model([], np.zeros((buckets, 0), np.float32), orders)
    get = _spectrum(orders, buckets)
    # all sets end to end, as 32-bit numbers: the largest thing held while fitting
    sizes = np.zeros(len(texts), np.int64)
    flat = []
    for i, t in enumerate(texts):
        flat.append(get(t).astype(np.int32))
        sizes[i] = len(flat[-1])
    by_lang = {n: [i for i, x in enumerate(langs) if x == n] for n in names}
    each = max(1, landmarks // len(names))
    marks = [i for n in names for i in by_lang[n][:each]]
    marked = [flat[i] for i in marks]
    starts, flat = np.concatenate([[0], np.cumsum(sizes)[:-1]]), np.concatenate(flat)
    root = np.sqrt(np.maximum(1, sizes))
    kernel = np.zeros((len(texts), len(marks)))
    seen = np.zeros(buckets, np.uint8)
    for j, s in enumerate(marked):
        seen[s] = 1
        kernel[:, j] = np.add.reduceat(seen[flat], starts, dtype=np.int64)
        seen[s] = 0
    kernel /= root[:, None] * root[marks][None, :]
    value, vector = np.linalg.eigh(kernel[marks] + 1e-6 * np.eye(len(marks)))
    whiten = vector / np.sqrt(np.maximum(value, 1e-6))
    phi = kernel @ whiten
    target = np.where(np.array(langs)[:, None] == np.array(names)[None, :], 1.0, -1.0)
    # balanced rows: each language weighs the same, however many rows it has
    balance = np.array([len(langs) / (len(names) * len(by_lang[x])) for x in langs])[:, None]
    w = whiten @ np.linalg.solve(phi.T @ (balance * phi) + ridge * len(texts) * np.eye(phi.shape[1]), phi.T @ (balance * target))
    weight = np.zeros((buckets, len(names)), np.float32)
    for j, s in enumerate(marked):
        weight[s] += (w[j] / root[marks[j]]).astype(np.float32)
    pairs = np.zeros(1 << 16, bool)
    for t in texts:
        pairs[_pairs(t)] = True
    return Model(names, weight, orders, pairs)


def training_sample(docs: DataFrame, where: Column | None, id_col: str, text_col: str, lang_col: str, rows: int) -> list:
    """A bounded sample of labelled rows, about equally many of each language, chosen by a hash of the id."""
    labelled = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"))
    labelled = labelled.where("lang is not null and text is not null and id is not null")
    if where is not None:
        labelled = labelled.where(where)
    counts = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).limit(MAX_LANGS + 1).collect()}
    if not counts:
        return []
    if len(counts) > MAX_LANGS:
        raise ValueError(f"more than {MAX_LANGS} languages: group the labels")
    share = F.create_map(*(x for k, n in counts.items() for x in (F.lit(k), F.lit(min(1.0, rows / len(counts) / n)))))
    chosen = labelled.where((F.pmod(F.xxhash64("id", F.lit(3)), F.lit(1 << 20)) / F.lit(1 << 20)) < F.coalesce(share[F.col("lang")], F.lit(0.0)))
    return sorted(chosen.limit(4 * rows).collect(), key=lambda r: (str(r["id"]), r["text"]))


def train(docs: DataFrame, where: Column | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", rows: int = SAMPLE_ROWS) -> Model:
    """Fit on at most ``4 * rows`` labelled rows (about ``rows`` of them), whole texts."""
    got = [r for r in training_sample(docs, where, id_col, text_col, lang_col, rows) if _letter.search(r["text"])]
    return fit([r["text"] for r in got], [r["lang"] for r in got])


def identify(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """All rows and columns of ``docs`` plus ``_pc_lang``, ``_pc_score`` and ``_pc_known``.

    Null texts and texts without a letter (empty ones too) get ``und``, 0 and false; so does every text where
    nothing was labelled. ``_pc_known`` is false too for texts most of whose byte pairs no learned row has. Ties go to the first
    language by name. Whole texts are read, repeated rows and rows of an empty table pass as they are. Only the text goes to Python.
    """
    spark = docs.sparkSession
    ship(spark)
    told = spark.sparkContext.broadcast(model)  # buckets x languages: a fixed size

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        m = told.value
        for b in batches:
            lang, score, known = [], [], []
            for at in range(0, len(b), ROWS):
                for out, more in zip((lang, score, known), m.score(b.slice(at, ROWS).to_pylist()), strict=True):
                    out += more
            yield pa.StructArray.from_arrays([pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(known, pa.bool_())], names=["lang", "score", "known"])

    run.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    # not to be worked out again for a filter on its result
    told_of = F.arrow_udf(run, "lang string, score double, known boolean").asNondeterministic()
    out = docs.withColumn("_pc_told", told_of(F.col(text_col)))
    return out.withColumns({"_pc_lang": F.col("_pc_told.lang"), "_pc_score": F.col("_pc_told.score"), "_pc_known": F.col("_pc_told.known")}).drop("_pc_told")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    held = F.coalesce(held_remainder("doc_id", 4) == 2, F.lit(False))
    model = train(docs, F.coalesce(held_remainder("id", 4) != 2, F.lit(False)))
    out = identify(docs.select("doc_id", "text"), model)
    return out.select("doc_id", held.alias("held_out"), F.col("_pc_lang").alias("lang_pred"), F.col("_pc_score").alias("score"))
