"""Running byte kernels over Arrow batches of a DataFrame."""

from __future__ import annotations

import ctypes
import ctypes.util
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from vagueregion.session import importable

from . import textscan as ts

#: Bytes of text that a kernel holds at once; its working memory is some tens of bytes for each.
PORTION = 2 << 20

Batches = Iterator[pa.RecordBatch]


@lru_cache(maxsize=1)
def _trim() -> Callable[[int], int]:
    """The C library's call that gives freed memory back to the system, where it has one."""
    found = getattr(ctypes.CDLL(ctypes.util.find_library("c") or None), "malloc_trim", None)
    return found or (lambda _: 0)


def returning(run: Callable[[Batches], Batches]) -> Callable[[Batches], Batches]:
    """A kernel that hands its freed memory back when a task ends: workers live on and share an executor's memory."""

    def inner(batches: Batches) -> Batches:
        try:
            yield from run(batches)
        finally:
            _trim()(0)

    return inner


#: Gets the bytes and bounds of some rows; returns a column of values (one a row) for each output name.
Kernel = Callable[[np.ndarray, np.ndarray], dict[str, object]]


def scan_texts(docs: DataFrame, kernel_of: Callable[[], Kernel], schema: str, keep: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """Kept columns and what the kernel computes from each text; one output row an input row, no shuffle.

    ``kernel_of`` is called once a task, on the executor.
    """
    importable(docs.sparkSession)
    kept = docs.select(*keep, F.col(text).cast("string").alias("__text"))
    out = kept.select(*keep).schema
    full = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in out), schema])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = kernel_of()
        for batch in batches:
            data, bounds = ts.text_bytes(batch.column(batch.num_columns - 1))
            for lo, hi in ts.portions(bounds, PORTION):
                made = kernel(*ts.cut(data, bounds, lo, hi))
                yield pa.RecordBatch.from_pydict({n: batch.column(i).slice(lo, hi - lo) for i, n in enumerate(keep)} | {n: v if isinstance(v, pa.Array) else pa.array(v) for n, v in made.items()})

    return kept.mapInArrow(returning(run), full)


def binaries(flat: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """One binary value a row from a flat array and its row bounds (in items)."""
    flat = np.ascontiguousarray(flat)
    return pa.Array.from_buffers(pa.binary(), len(bounds) - 1, [None, pa.py_buffer((bounds * flat.itemsize).astype(np.int32).tobytes()), pa.py_buffer(flat)])


def grouped(rows: DataFrame, keys: list[str], handle: Callable[[pa.Table], Iterator[pa.RecordBatch]], schema: str, parts: int | None = None) -> DataFrame:
    """``handle`` on each group's rows, streamed in key order: one group in memory at a time; dealt over ``parts`` tasks if given."""
    importable(rows.sparkSession)
    width = len(keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [np.asarray(batch.column(k)) for k in range(width)]
            edge = np.zeros(batch.num_rows, bool)
            for c in cols:
                edge[1:] |= c[1:] != c[:-1]
            cuts = [0, *np.flatnonzero(edge).tolist(), batch.num_rows]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                key = tuple(c[lo] for c in cols)
                if held and key != last:
                    yield from handle(pa.Table.from_batches(held))
                    held = []
                last = key
                held.append(batch.slice(lo, hi - lo))
        if held:
            yield from handle(pa.Table.from_batches(held))

    return (rows.repartition(parts, *keys) if parts else rows.repartition(*keys)).sortWithinPartitions(*keys).mapInArrow(returning(run), schema)
