"""Rows that travel between tasks as compressed blocks of columns, and the joins they meet on the way."""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: What is sent: a view's count, or a block of rows (``_view``: null, or ``TABLE`` for a table to be joined to the rows).
SENT = pa.schema([("_to", pa.int32()), ("_view", pa.int64()), ("_n", pa.int64()), ("_block", pa.binary())])
KIND = "_to int, _view long, _n long, _block binary"
TABLE = -1
#: Rows that are cut into blocks, or joined, at once.
ROWS_A_CUT = 1_000_000


@dataclass(frozen=True)
class Joined:
    """``rows`` joined (inner) to each of ``tables`` in turn: a column of the rows so far, the
    table, and the table's column to match, which is dropped. Column names differ."""

    rows: DataFrame
    tables: tuple[tuple[str, DataFrame | Joined, str], ...]

    @property
    def columns(self) -> list[str]:
        return self.rows.columns + [c for _, t, other in self.tables for c in t.columns if c != other]

    def each(self, f: Callable[[DataFrame], DataFrame]) -> Joined:
        """The same with ``f`` of every frame."""
        return Joined(f(self.rows), tuple((k, t.each(f) if isinstance(t, Joined) else f(t), o) for k, t, o in self.tables))

    def last(self, key: str) -> Joined:
        """The same rows with the table that is joined by ``key`` last, where the order is free."""
        if not all(k in self.rows.columns for k, _, _ in self.tables):
            return self
        return Joined(self.rows, tuple(sorted(self.tables, key=lambda t: t[0] == key)))


def codes(column: pa.ChunkedArray) -> tuple[np.ndarray, pa.Array]:
    """Each row's place among the column's distinct values (null is one), and these."""
    d = pc.dictionary_encode(column.combine_chunks(), null_encoding="encode")
    d = d.combine_chunks() if isinstance(d, pa.ChunkedArray) else d
    d = d.chunk(0) if isinstance(d, pa.ChunkedArray) else d
    return d.indices.to_numpy(zero_copy_only=False).astype(np.int64), d.dictionary


def _places(values: pa.Array, tasks: int) -> tuple[np.ndarray, np.ndarray]:
    """The task that each value's rows go to, the same wherever it is asked; each value's place in order of tasks."""
    if pa.types.is_integer(values.type):
        ints = pc.fill_null(values, 0).to_numpy(zero_copy_only=False).astype(np.int64)
        h = ints.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)
    else:
        ints = np.arange(len(values))
        h = np.array([zlib.crc32(repr(v).encode()) for v in values.to_pylist()], np.uint64)
    task = (h % np.uint64(tasks)).astype(np.int32)
    place = np.empty(len(values), np.int64)
    place[np.lexsort((ints, task))] = np.arange(len(values))
    return task, place


def blocks(t: pa.Table, by: str, tasks: int, mark: int | None = None) -> pa.RecordBatch:
    """One compressed block of rows for each task that ``by`` deals any to; within it rows lie by
    ``by``, which then takes few bits, as do other columns by their range or values."""
    code, values = codes(t[by])
    task, place = _places(values, tasks)
    order = np.argsort(place[code], kind="stable")
    t, to = t.take(pa.array(order)).combine_chunks(), task[code[order]]
    dest, first = np.unique(to, return_index=True)
    ints = [f.name for f in t.schema if pa.types.is_integer(f.type)]
    how = {"compression": "zstd", "use_dictionary": [c for c in t.column_names if c not in ints], "column_encoding": dict.fromkeys(ints, "DELTA_BINARY_PACKED"), "write_statistics": False}
    out = []
    for a, b in zip(first, [*first[1:], len(to)], strict=True):
        sink = pa.BufferOutputStream()
        pq.write_table(t.slice(a, b - a), sink, **how)
        out.append(sink.getvalue().to_pybytes())
    return pa.RecordBatch.from_arrays([pa.array(dest, pa.int32()), pa.array([mark] * len(dest), pa.int64()), pa.nulls(len(dest), pa.int64()), pa.array(out, pa.binary())], schema=SENT)


def _cuts(tables: Iterator[pa.Table]) -> Iterator[pa.Table]:
    held, n = [], 0
    for t in tables:
        held.append(t)
        n += t.num_rows
        if n >= ROWS_A_CUT:
            yield pa.concat_tables(held)
            held, n = [], 0
    if n:
        yield pa.concat_tables(held)


def _opened(block: bytes) -> pa.Table:
    return pq.ParquetFile(pa.BufferReader(block)).read(use_threads=False)


def arrived(batches: Iterator[pa.RecordBatch], on: tuple[str, str] | None, keep: list[str]) -> Iterator[pa.Table]:
    """A task's rows by cuts, joined to the table that has come with them by the columns ``on``.

    Rows wait in their blocks until all have come, so that a task of many rows to a key holds
    them compressed.
    """
    mine, table = [], []
    for b in batches:
        for mark, block in zip(b.column("_view").to_pylist(), b.column("_block").to_pylist(), strict=True):
            (mine if mark is None else table).append(block)
    rows = _cuts(map(_opened, mine))
    if on is None:
        yield from (t.select(keep) for t in rows)
    elif table:
        key, other = on
        right = pa.concat_tables(map(_opened, table))
        for t in rows:
            if t.schema.field(key).type != right.schema.field(other).type:
                t, right = (x.set_column(x.column_names.index(c), c, x[c].cast(pa.int64())) for x, c in ((t, key), (right, other)))
            yield t.join(right, keys=key, right_keys=other, join_type="inner", use_threads=False).select(keep)


def dealt(source: DataFrame | Joined, keep: list[str], by: str, tasks: int, mark: int | None = None) -> DataFrame:
    """Columns ``keep`` of the source in blocks, to be dealt by ``by``, one of them."""
    if isinstance(source, Joined):
        x, on = met(source, keep, tasks)
        cut = lambda batches: arrived(batches, on, keep)
    else:
        x = source.select(*keep)
        cut = lambda batches: _cuts(pa.Table.from_batches([b]) for b in batches)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in cut(batches):
            if t.num_rows:
                yield blocks(t, by, tasks, mark)

    return x.mapInArrow(run, KIND)


def met(source: Joined, keep: list[str], tasks: int) -> tuple[DataFrame, tuple[str, str]]:
    """Blocks in the tasks where the rows meet the last of their tables, and the columns to join by there."""
    *before, (key, table, other) = source.tables
    rows = Joined(source.rows, tuple(before)) if before else source.rows
    # no row is joined by null
    rows, table = (x.where(F.col(c).isNotNull()) if isinstance(x, DataFrame) else x for x, c in ((rows, key), (table, other)))
    a = dealt(rows, [c for c in rows.columns if c in keep or c == key], key, tasks)
    b = dealt(table, [c for c in table.columns if c in keep or c == other], other, tasks, TABLE)
    return a.unionAll(b).repartitionById(tasks, "_to"), (key, other)
