"""Folds of sorted rows: one state per key, carried from batch to batch, whatever the size of the key's group."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from paircorr.functions.storage import ship

#: Rows, with what their lists hold, that are gathered before a batch goes out.
FLUSH = 20_000


def _plain(column: pa.Array) -> list:
    """Python values; structs become tuples, which can be counted."""
    out = column.to_pylist()
    return [None if v is None else tuple(v.values()) for v in out] if pa.types.is_struct(column.type) else out


def batch_of(columns: list, schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


def folded(rows: DataFrame, keys: list[str], order: list[str], schema: str, start: Callable, feed: Callable, finish: Callable) -> DataFrame:
    """Fold ``rows`` per ``keys`` in ``order``: memory is one state and one batch, not a group.

    ``start(key)`` makes a state, ``feed(state, columns, emit)`` takes a run of rows of one key as lists by column name, ``finish(state, key,
    emit)`` ends it and may return how many list values it gave; ``emit`` takes a tuple per output row. Rows are dealt out by key and sorted within each task (a sort that spills).
    """
    ship(rows.sparkSession)
    names = rows.columns
    out_schema = to_arrow_schema(StructType.fromDDL(schema))

    def batch(held: list) -> pa.RecordBatch:
        return batch_of(list(zip(*held, strict=True)) if held else [()] * len(out_schema), out_schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, state, held, nested = None, None, [], 0
        for b in batches:
            cols = {c: _plain(b.column(i)) for i, c in enumerate(names)}
            k = list(zip(*(cols[c] for c in keys), strict=True))
            cuts = [0, *(i for i in range(1, len(k)) if k[i] != k[i - 1]), len(k)]
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                if lo == hi:
                    continue
                if k[lo] != now:
                    if now is not None:
                        nested += finish(state, now, held.append) or 0
                    now, state = k[lo], start(k[lo])
                feed(state, cols if hi - lo == len(k) else {c: v[lo:hi] for c, v in cols.items()}, held.append)
                if len(held) + nested >= FLUSH:
                    yield batch(held)
                    held, nested = [], 0
        if now is not None:
            finish(state, now, held.append)
        yield batch(held)

    return rows.repartition(*keys).sortWithinPartitions(*keys, *order).mapInArrow(run, schema)
