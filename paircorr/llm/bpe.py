"""Byte-level BPE by backtracking over longest matches.

The vocabulary's byte strings, mapped to Latin-1, make one Aho-Corasick automaton. A piece is covered
left to right by the longest token that may follow the one before it; whether two tokens may stand
side by side (merging their joined bytes gives back just these two) is worked out once and remembered.
A position from which no cover continues is never tried again, so the work is linear in the piece.
"""

from __future__ import annotations

import base64
import hashlib
import itertools
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from paircorr.llm.common import ship, widened

#: Entries that a worker remembers of each kind before it starts anew, and rows it turns at a time.
REMEMBERED = 300_000
ROWS = 1000
LONGEST_REMEMBERED = 48

_codecs: dict = {}


class Codec:
    def __init__(self, path: str, pattern: str):
        import ahocorasick
        import regex

        self.pieces_of = regex.compile(pattern).findall
        with open(path, "rb") as f:
            self.rank = {base64.b64decode(t): int(r) for t, r in (line.split() for line in f if line.strip())}
        self.token = [b""] * (max(self.rank.values()) + 1)
        self.trie = ahocorasick.Automaton()
        for t, r in self.rank.items():
            self.token[r] = t
            self.trie.add_word(t.decode("latin-1"), (r, len(t)))
        self.trie.make_automaton()
        self.fits = _Fits(self)
        self.known = _Pieces(self)

    def merged(self, data: bytes) -> list[int]:
        """Ids by the definition: join the adjacent pair of lowest rank, leftmost first, while there is one."""
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > 1:
            ranks = [self.rank.get(parts[i] + parts[i + 1], 1 << 60) for i in range(len(parts) - 1)]
            low = min(ranks)
            if low == 1 << 60:
                break
            i = ranks.index(low)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return [self.rank[p] for p in parts]

    def ids(self, data: bytes) -> list[int]:
        """Ids of one piece."""
        whole = self.rank.get(data)
        if whole is not None:
            return [whole]
        n = len(data)
        starting: list = [[] for _ in range(n)]
        for last, (r, size) in self.trie.iter(data.decode("latin-1")):
            starting[last - size + 1].append((r, last + 1))
        fits, closed = self.fits, bytearray(n + 1)
        path, tried, at, k = [], [], 0, len(starting[0]) - 1
        while at < n:
            here, before = starting[at], path[-1][0] if path else None
            while k >= 0 and (closed[here[k][1]] or before is not None and not fits[before << 32 | here[k][0]]):
                k -= 1
            if k >= 0:
                path.append((here[k][0], at))
                tried.append(k)
                at = here[k][1]
                k = len(starting[at]) - 1 if at < n else 0
            else:
                closed[at] = 1
                at, k = path.pop()[1], tried.pop() - 1
        return [r for r, _ in path]

    def encode(self, text: str) -> bytes:
        """Ids of a text, each as four little-endian bytes."""
        return b"".join(map(self.known.__getitem__, self.pieces_of(text)))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.token.__getitem__, memoryview(ids).cast("I")))


class _Fits(dict):
    def __init__(self, codec: Codec):
        self.codec = codec

    def __missing__(self, pair: int) -> bool:
        """``pair``: the left id in the upper 32 bits, the right id in the lower ones."""
        if len(self) >= 2 * REMEMBERED:
            self.clear()
        left, right = pair >> 32, pair & 0xFFFFFFFF
        token = self.codec.token
        self[pair] = out = self.codec.merged(token[left] + token[right]) == [left, right]
        return out


class _Pieces(dict):
    def __init__(self, codec: Codec):
        self.codec = codec

    def __missing__(self, piece: str) -> bytes:
        out = b"".join(r.to_bytes(4, "little") for r in self.codec.ids(piece.encode("utf-8")))
        if len(piece) <= LONGEST_REMEMBERED:
            if len(self) >= REMEMBERED:
                self.clear()
            self[piece] = out
        return out


def codec(path: str, pattern: str) -> Codec:
    """One codec a worker process and vocabulary."""
    if (path, pattern) not in _codecs:
        _codecs[path, pattern] = Codec(path, pattern)
    return _codecs[path, pattern]


def _vocabulary(name: str) -> tuple[str, str]:
    from paircorr import _tokenizer_assets

    return _tokenizer_assets.path(name), _tokenizer_assets.PATTERN


VOCABULARY = "byte_bpe_50k.tiktoken"


def encode_decode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY, with_ids: bool = False) -> DataFrame:
    """One row per row of ``docs``: ``id, n_tokens, ids_sha256, decoded_sha256`` and, on request, ``ids``.

    A null text is empty: no tokens. Repeated rows, null ids and an empty table pass as they are; only
    the two named columns are read. Whole texts of any length are encoded; memory is a batch and a bounded memo.
    """
    ship(docs.sparkSession)
    path, pattern = _vocabulary(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path, pattern)
        for b in (b.slice(at, ROWS) for b in batches for at in range(0, max(1, b.num_rows), ROWS)):
            n, ids_sha, back_sha, ids = [], [], [], []
            for text in b.column(1):
                got = c.encode(text.as_py() or "")
                n.append(len(got) // 4)
                ids_sha.append(hashlib.sha256(got).hexdigest())
                back_sha.append(hashlib.sha256(c.decode(got)).hexdigest())
                if with_ids:
                    ids.append(got)
            cols = [b.column(0), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(back_sha, pa.string())]
            if with_ids:
                flat = pa.Array.from_buffers(pa.int32(), sum(n), [None, pa.py_buffer(b"".join(ids))])
                cols.append(pa.ListArray.from_arrays(pa.array(list(itertools.accumulate(n, initial=0)), pa.int32()), flat))
            yield pa.RecordBatch.from_arrays(cols, names=names)

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids
    names = ["id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * with_ids
    return docs.select(id_col, text_col).mapInArrow(run, schema)


def decode(tokens: DataFrame, ids_col: str = "ids", vocabulary: str = VOCABULARY) -> DataFrame:
    """All rows and columns of ``tokens`` plus ``_pc_decoded``: the text of the ids (null ids give null; bytes that are not UTF-8 give U+FFFD)."""
    ship(tokens.sparkSession)
    path, pattern = _vocabulary(vocabulary)
    schema, at = widened(tokens.schema, "_pc_decoded string"), tokens.columns.index(ids_col)
    names = schema.names

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        token = codec(path, pattern).token
        for b in batches:
            text = [None if x is None else b"".join(map(token.__getitem__, x)).decode("utf-8", "replace") for x in b.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(text, pa.string())], names=names)

    return tokens.mapInArrow(run, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return encode_decode(docs).withColumnRenamed("id", "doc_id")
