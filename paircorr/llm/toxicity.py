"""Toxicity scores: gradient-boosted trees over dense features, calibrated by isotonic regression.

Features are densities of a learned lexicon (whole words and word beginnings), how near second-person
words stand to lexicon words, capitals, punctuation and obfuscation. The lexicon is learned on one half
of the training rows and the trees on the other, so that trees see lexicon hits as unseen texts have them.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from paircorr.llm.common import held_remainder, ship, widened

#: Bound of what the classifier is fitted on.
SAMPLE_ROWS = 8000
REMEMBERED = 500_000
PREFIXES = (4, 5, 6, 7)

#: Second-person words of the four languages, and look-alikes used to hide letters.
SECOND = frozenset("you your yours yourself u ur tu te toi ton ta tes vous votre vos du dich dir dein deine euch euer ihr sie ihnen tú ti tus usted ustedes vosotros".split())
LOOKALIKE = str.maketrans("013457@$!|", "oieastasil")

LEX_HIGH, LEX_LOW, STEM, YOU, CAPS, PUNCT, HIDDEN = (1 << i for i in range(7))
_edges = re.compile(r"^[\W_]+|[\W_]+$")
_inner = re.compile(r"[^\W\d_][\d@$!|*.\-_]+[^\W\d_]|(.)\1\1")
NAMES = ["lex_high", "n_lex_high", "lex_low", "n_lex_low", "stem", "n_stem", "near_you", "n_near_you", "you", "caps", "punct", "hidden", "log_tokens", "densest", "n_both"]


def normal(token: str) -> str:
    """Lower-cased token without outer punctuation; hidden letters restored where letters surround or meet them."""
    t = _edges.sub("", token.lower())
    if t and not t.isalpha() and any(c.isalpha() for c in t):
        t = "".join(c for c in t.translate(LOOKALIKE) if c.isalpha())
    return t


@dataclass
class Lexicon:
    high: frozenset = frozenset()
    low: frozenset = frozenset()
    stems: frozenset = frozenset()
    memo: dict = field(default_factory=dict)

    def __getstate__(self):
        return {"high": self.high, "low": self.low, "stems": self.stems, "memo": {}}

    def flag(self, token: str) -> int:
        t = normal(token)
        out = LEX_HIGH * (t in self.high) | LEX_LOW * (t in self.low) | STEM * any(t[:n] in self.stems for n in PREFIXES) | YOU * (t in SECOND)
        letters = [c for c in token if c.isalpha()]
        out |= CAPS * (len(letters) > 1 and all(c.isupper() for c in letters))
        out |= PUNCT * bool(re.search(r"[!?*#$%&]{2,}|[!?]", token)) | HIDDEN * bool(_inner.search(token))
        return out

    def features(self, text: str) -> list[float]:
        memo, flags, tokens = self.memo, [], text.split()
        try:
            flags = [memo[t] for t in tokens]
        except KeyError:
            if len(memo) > REMEMBERED:
                memo.clear()
            for t in tokens:
                if t not in memo:
                    memo[t] = self.flag(t)
            flags = [memo[t] for t in tokens]
        f = np.array(flags, dtype=np.uint8)
        n = max(1, len(f))
        has = lambda bit: np.flatnonzero(f & bit)
        high, low, stem, you = has(LEX_HIGH), has(LEX_LOW), has(STEM), has(YOU)
        marks = np.flatnonzero(f & (LEX_HIGH | STEM))
        near = 0
        if len(marks) and len(you):
            at = np.searchsorted(you, marks)
            gap = np.minimum(np.abs(marks - you[np.minimum(at, len(you) - 1)]), np.abs(marks - you[np.maximum(at - 1, 0)]))
            near = int((gap <= 5).sum())
        densest = 0
        if len(marks):
            densest = int((np.searchsorted(marks, marks + 50) - np.arange(len(marks))).max())
        return [len(high) / n, len(high), len(low) / n, len(low), len(stem) / n, len(stem), near / n, near, len(you) / n, len(has(CAPS)) / n, len(has(PUNCT)) / n, len(has(HIDDEN)) / n, math.log1p(len(f)), densest, len(np.union1d(high, stem))]


def learn_lexicon(texts: list[str], labels: list[int]) -> Lexicon:
    """Words and word beginnings whose document frequency is far higher in toxic texts (smoothed log odds, support)."""
    words, stems, size = [Counter(), Counter()], [Counter(), Counter()], [0, 0]
    for text, y in zip(texts, labels, strict=True):
        seen = {normal(t) for t in set(text.split())} - {""}
        words[y].update(seen)
        stems[y].update({w[:n] for w in seen for n in PREFIXES if len(w) > n})
        size[y] += 1
    least = max(3, size[1] // 100)

    def odds(c: list[Counter], w: str) -> float:
        return math.log((c[1][w] + 0.5) / (size[1] + 1)) - math.log((c[0][w] + 0.5) / (size[0] + 1))

    kept = {w: odds(words, w) for w, k in words[1].items() if k >= least}
    return Lexicon(
        frozenset(w for w, s in kept.items() if s >= 2.5), frozenset(w for w, s in kept.items() if 1.5 <= s < 2.5), frozenset(p for p, k in stems[1].items() if k >= least and odds(stems, p) >= 1.5)
    )


class Trees:
    """Boosted depth-limited trees on binned features with logistic loss."""

    def __init__(self, rounds: int = 80, depth: int = 3, rate: float = 0.15, bins: int = 32, ridge: float = 2.0):
        self.rounds, self.depth, self.rate, self.bins, self.ridge = rounds, depth, rate, bins, ridge

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        cuts = [np.unique(np.quantile(c[c != c.min()], np.linspace(0, 1, self.bins)) if (c != c.min()).any() else [c.min()]) for c in x.T]
        self.cuts = cuts
        code = np.stack([np.searchsorted(c, v, side="left") for c, v in zip(cuts, x.T, strict=True)], axis=1)
        mean = min(max(y.mean(), 1e-3), 1 - 1e-3)
        self.base, self.trees = math.log(mean / (1 - mean)), []
        raw, width = np.full(len(y), self.base), self.bins + 1
        flat = code + np.arange(x.shape[1])[None, :] * width
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-raw))
            g, h = y - p, p * (1 - p)
            node = np.zeros(len(y), int)
            splits = []
            for _ in range(self.depth):
                level = {}
                for k in np.unique(node):
                    rows = np.flatnonzero(node == k)
                    at = flat[rows].ravel()
                    many = x.shape[1]
                    hg = np.bincount(at, np.repeat(g[rows], many), many * width).reshape(many, width).cumsum(1)
                    hh = np.bincount(at, np.repeat(h[rows], many), many * width).reshape(many, width).cumsum(1)
                    tg, th = hg[:, -1:], hh[:, -1:]
                    gain = hg**2 / (hh + self.ridge) + (tg - hg) ** 2 / (th - hh + self.ridge) - tg**2 / (th + self.ridge)
                    gain[(hh < 1) | (th - hh < 1)] = 0
                    best = int(gain.argmax())
                    if gain.flat[best] > 1e-6:
                        level[int(k)] = divmod(best, width)
                splits.append(level)
                step = np.zeros(len(y), int)
                for k, (j, b) in level.items():
                    step[(node == k) & (code[:, j] > b)] = 1
                node = node * 2 + step
            n = 2**self.depth
            leaf = self.rate * np.bincount(node, g, n) / (np.bincount(node, h, n) + self.ridge)
            self.trees.append((splits, leaf))
            raw += leaf[node]
        return self

    def raw(self, x: np.ndarray) -> np.ndarray:
        code = np.stack([np.searchsorted(c, v, side="left") for c, v in zip(self.cuts, x.T, strict=True)], axis=1)
        out = np.full(len(x), self.base)
        for splits, leaf in self.trees:
            node = np.zeros(len(x), int)
            for level in splits:
                step = np.zeros(len(x), int)
                for k, (j, b) in level.items():
                    step[(node == k) & (code[:, j] > b)] = 1
                node = node * 2 + step
            out += leaf[node]
        return out


def isotonic(score: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the non-decreasing least-squares fit of ``y`` on ``score`` (pool adjacent violators)."""
    order = np.argsort(score, kind="stable")
    blocks: list[list[float]] = []  # weight, mean y, weighted score
    for s, t in zip(score[order], y[order], strict=True):
        blocks.append([1.0, float(t), float(s)])
        while len(blocks) > 1 and (blocks[-2][1] >= blocks[-1][1] or blocks[-2][2] == blocks[-1][2]):
            w, m, c = blocks.pop()
            v = blocks[-1]
            blocks[-1] = [v[0] + w, (v[0] * v[1] + w * m) / (v[0] + w), (v[0] * v[2] + w * c) / (v[0] + w)]
    return np.array([b[2] for b in blocks]), np.array([b[1] for b in blocks])


@dataclass
class Model:
    lexicon: Lexicon | None
    trees: Trees | None
    knots: tuple[np.ndarray, np.ndarray]
    prior: float

    def score(self, texts: list[str | None]) -> np.ndarray:
        if self.trees is None:
            return np.full(len(texts), self.prior)
        raw = self.trees.raw(np.array([self.lexicon.features(t or "") for t in texts]).reshape(-1, len(NAMES)))
        fitted = np.interp(raw, *self.knots)
        # a little of the raw order keeps ties of the calibrated steps apart
        return np.clip(0.999 * fitted + 0.001 / (1 + np.exp(-raw)), 0.0, 1.0)


def fit(texts: list[str], labels: list[int], folds: int = 5) -> Model:
    """Lexicon from the even rows, trees from the odd ones, calibration from out-of-fold scores of the odd ones."""
    y = np.array(labels, int)
    prior = float(y.mean()) if len(y) else 0.0
    half = np.arange(len(y)) % 2 == 1
    if len(y) < 20 or len(set(y[half])) < 2 or len(set(y[~half])) < 2:
        return Model(None, None, (np.zeros(1), np.zeros(1)), prior)
    lexicon = learn_lexicon([t for t, o in zip(texts, half, strict=True) if not o], list(y[~half]))
    x = np.array([lexicon.features(t) for t, o in zip(texts, half, strict=True) if o])
    y = y[half]
    fold, held = np.arange(len(y)) % folds, np.zeros(len(y))
    for k in range(folds):
        held[fold == k] = Trees().fit(x[fold != k], y[fold != k]).raw(x[fold == k])
    return Model(lexicon, Trees().fit(x, y), isotonic(held, y), prior)


def training_sample(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, rows: int) -> list:
    """A bounded sample of labelled rows, chosen by a hash of the id; rows whose label is not 0 or 1 are left out, and so are ids whose rows disagree.

    Ids are chosen before texts are joined, so only the sample's texts are shuffled.
    """
    known = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y")).where("y in (0, 1) and id is not null").groupBy("id").agg(F.min("y").alias("y"), F.max("y").alias("most")).where("y = most").select("id", "y")
    n = known.count()
    if not n:
        return []
    chosen = known.where(F.pmod(F.xxhash64("id", F.lit(11)), F.lit(1 << 20)) < F.lit(int(min(1.0, rows / n) * (1 << 20)))).limit(2 * rows)
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).where("text is not null")
    got = texts.join(F.broadcast(chosen), "id").collect()  # at most 2 * rows ids
    return sorted(got, key=lambda r: (str(r["id"]), r["text"]))


def score_texts(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """All rows and columns of ``docs`` plus ``_pc_toxic``, the calibrated probability of label 1.

    Null and empty texts are scored as texts without a token; with too few labelled rows to learn from
    every text gets their mean label (0 without any). Repeated rows and an empty table pass as they are.
    """
    spark = docs.sparkSession
    ship(spark)
    told = spark.sparkContext.broadcast(model)  # trees and lexicon of a bounded sample
    schema, at = widened(docs.schema, "_pc_toxic double"), docs.columns.index(text_col)
    names = schema.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = told.value
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(m.score(b.column(at).to_pylist()), pa.float64())], names=names)

    return docs.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    held = F.coalesce(held_remainder("doc_id", 5) == 0, F.lit(False))
    got = training_sample(docs, labels.where(~held), "doc_id", "text", "toxic", SAMPLE_ROWS)
    model = fit([r["text"] for r in got], [r["y"] for r in got])
    out = score_texts(docs, model)
    return out.select("doc_id", held.alias("held_out"), F.col("_pc_toxic").alias("score"), (F.col("_pc_toxic") >= 0.5).cast("int").alias("predicted"))
