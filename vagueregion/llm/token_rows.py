"""Documents as rows of token ids, stored once: the common first step of token files and packing."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, functions as F

from vagueregion.session import importable

from . import textscan as ts
from .batches import PORTION, binaries, returning
from .subwords import column_encoder


def token_rows(docs: DataFrame, vocabulary: str, end_id: int = 1, key: str = "doc_id", text: str = "text", queue: Column | None = None) -> DataFrame:
    """Per document: key, its ids with ``end_id`` appended (little-endian, 16 bits where the vocabulary allows), their
    number, and its place: the task, and the ids of the same queue before it in that task.

    A last row of each task (``hist`` not null, key null) carries how often each id occurs there.
    Key stays as it is, null too; a null text is an empty one (just the end id); a null queue is a queue.
    """
    importable(docs.sparkSession)
    narrow = column_encoder(vocabulary).vocabulary.size <= 65536
    size = column_encoder(vocabulary).vocabulary.size
    queue = F.lit(0) if queue is None else queue
    source = docs.select(F.col(key).cast("long").alias("doc_id"), queue.cast("int").alias("queue"), F.col(text).cast("string").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part = column_encoder(vocabulary), TaskContext.get().partitionId()
        hist, before = np.zeros(size, np.int64), {}
        for batch in batches:
            data, bounds = ts.text_bytes(batch.column(2))
            queues = np.asarray(batch.column(1).fill_null(-1))
            for lo, hi in ts.portions(bounds, PORTION):
                ids, own = encoder.encode(*ts.cut(data, bounds, lo, hi))
                flat = np.insert(ids, own[1:], end_id)
                own = own + np.arange(len(own))
                hist += np.bincount(flat, minlength=size)
                n, q = np.diff(own), queues[lo:hi]
                ahead = np.zeros(hi - lo, np.int64)
                for x in np.unique(q):
                    at = np.flatnonzero(q == x)
                    runs = np.cumsum(n[at])
                    ahead[at] = before.get(x, 0) + runs - n[at]
                    before[x] = before.get(x, 0) + int(runs[-1])
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0).slice(lo, hi - lo), "queue": pa.array(q, pa.int32()), "part": pa.array(np.full(hi - lo, part, np.int32)), "ahead": ahead, "n": n, "ids": binaries(flat.astype("<u2" if narrow else "<u4"), own), "hist": pa.nulls(hi - lo, pa.map_(pa.int32(), pa.int64()))})
        if hist.any():
            seen = np.flatnonzero(hist)
            made = pa.MapArray.from_arrays(pa.array([0, len(seen)], pa.int32()), pa.array(seen, pa.int32()), pa.array(hist[seen]))
            yield pa.RecordBatch.from_pydict({"doc_id": pa.nulls(1, pa.int64()), "queue": pa.array([-1], pa.int32()), "part": pa.array([part], pa.int32()), "ahead": pa.array([0], pa.int64()), "n": pa.array([0], pa.int64()), "ids": pa.nulls(1, pa.binary()), "hist": made})

    return source.mapInArrow(returning(run), "doc_id long, queue int, part int, ahead long, n long, ids binary, hist map<int,long>")


def read_ids(raw: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Flat bytes and bounds of a binary column."""
    return ts.text_bytes(raw)
