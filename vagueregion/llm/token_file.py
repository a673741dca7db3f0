"""Token ids of a corpus in files of independently decodable entropy-coded blocks.

``write`` tokenises once and stores the ids, counts how often each id occurs,
orders the documents by key with one range shuffle of the ids, and codes them
with one shared table (``rans``).  A file row holds the blocks of a run of
whole documents with their keys and lengths; rows stand in key order within a
part and parts are in key order.  Parquet carries the rows, so any store that
Spark reaches will do.  ``read`` decodes the rows in parallel and gives each
document its place in the corpus, from the totals of the parts before its own.

Defined results: a null text is empty (its ids are the end id alone); null
keys come first; rows with equal keys stand in the order of their ids; an
empty table gives files without rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from vagueregion.session import importable, shared_path, stored

from . import rans
from .batches import returning
from .subwords import column_encoder
from .token_rows import read_ids, token_rows

#: Ids in one row of a file, about; a longer document has a row of its own.
ROW_IDS = 2 * rans.BLOCK * 8

_SCHEMA = "part int, seq int, before long, docs array<long>, lengths array<long>, blocks array<binary>"


@dataclass(frozen=True)
class TokenFile:
    """Where the rows lie and the shared table (a bounded array: one entry an id)."""

    path: str
    freq: np.ndarray


def write(docs: DataFrame, vocabulary: str, end_id: int = 1, path: str | None = None, key: str = "doc_id", text: str = "text", part_ids: int = 24 << 20) -> TokenFile:
    """Tokenise, order and code all documents; ``part_ids`` is the size of a part of the file in ids."""
    spark = docs.sparkSession
    importable(spark)
    rows = stored(token_rows(docs, vocabulary, end_id, key, text), "token-rows")
    size = column_encoder(vocabulary).vocabulary.size
    counts = np.zeros(size, np.int64)
    # at most one row an id comes to the driver
    for r in rows.filter(F.col("hist").isNotNull()).select(F.explode("hist").alias("id", "n")).groupBy("id").agg(F.sum("n").alias("n")).collect():
        counts[r.id] = r.n
    freq = rans.table(counts)
    shared = spark.sparkContext.broadcast(freq)
    parts = max(1, -(-int(counts.sum()) // part_ids))
    kind = "<u2" if size <= 65536 else "<u4"

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, part = rans.Coder(shared.value), TaskContext.get().partitionId()
        seq, before, keys, ids, held = 0, 0, [], [], 0

        def row() -> pa.RecordBatch:
            nonlocal seq, before, keys, ids, held
            sizes = [len(x) for x in ids]
            made = pa.RecordBatch.from_pydict(
                {"part": pa.array([part], pa.int32()), "seq": pa.array([seq], pa.int32()), "before": pa.array([before]), "docs": pa.array([keys], pa.list_(pa.int64())), "lengths": pa.array([sizes], pa.list_(pa.int64())), "blocks": pa.array([coder.encode(np.concatenate(ids))], pa.list_(pa.binary()))}
            )
            seq, before, keys, ids, held = seq + 1, before + held, [], [], 0
            return made

        for batch in batches:
            raw, bounds = read_ids(batch.column(1))
            for k, doc in enumerate(batch.column(0).to_pylist()):
                own = raw[bounds[k] : bounds[k + 1]].view(kind)
                if ids and held + len(own) > ROW_IDS:
                    yield row()
                keys.append(doc)
                ids.append(own)
                held += len(own)
        if ids:
            yield row()

    path = path or shared_path(spark, "token-file")
    ordered = rows.filter(F.col("hist").isNull()).select("doc_id", "ids")
    order = [F.col("doc_id").asc_nulls_first(), F.col("ids")]
    ordered.repartitionByRange(parts, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(*order).mapInArrow(returning(code), _SCHEMA).write.parquet(path)
    return TokenFile(path, freq)


def read(spark: SparkSession, file: TokenFile) -> DataFrame:
    """Per document, decoded: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""
    importable(spark)
    rows = spark.read.schema(_SCHEMA).parquet(file.path)
    totals = rows.select("part", F.aggregate("lengths", F.lit(0).cast("long"), lambda a, x: a + x).alias("n")).groupBy("part").agg(F.sum("n").alias("n"))
    # one row a part of the file, by the million documents
    starts = totals.select("part", F.coalesce(F.sum("n").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("origin"))
    shared = spark.sparkContext.broadcast(file.freq)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = rans.Coder(shared.value)
        for batch in batches:
            for k in range(batch.num_rows):
                lengths = np.asarray(batch.column(2)[k].values, np.int64)
                ids = coder.decode(batch.column(3)[k].as_py()).astype("<u4")
                ends = np.cumsum(lengths)
                if int(ends[-1]) != len(ids):
                    raise rans.CorruptBlock("lengths and ids differ")
                begins, flat = ends - lengths, memoryview(ids.view(np.uint8))
                crc = [zlib.crc32(flat[4 * a : 4 * b]) for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column(1)[k].values, "start": begins + batch.column(0)[k].as_py(), "n_tokens": lengths, "ids_crc32": pa.array(crc, pa.int64())})

    placed = rows.join(starts, "part").select((F.col("before") + F.col("origin")).alias("origin"), "docs", "lengths", "blocks")
    return placed.mapInArrow(returning(decode), "doc_id long, start long, n_tokens long, ids_crc32 long")


def read_ids_of(spark: SparkSession, file: TokenFile) -> DataFrame:
    """Per document: doc_id and its decoded ids."""
    importable(spark)
    shared = spark.sparkContext.broadcast(file.freq)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = rans.Coder(shared.value)
        for batch in batches:
            for k in range(batch.num_rows):
                ids = coder.decode(batch.column(2)[k].as_py()).astype(np.int32)
                bounds = np.concatenate([[0], np.cumsum(np.asarray(batch.column(1)[k].values))]).astype(np.int32)
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0)[k].values, "ids": pa.ListArray.from_arrays(pa.array(bounds), pa.array(ids))})

    return spark.read.schema(_SCHEMA).parquet(file.path).select("docs", "lengths", "blocks").mapInArrow(returning(decode), "doc_id long, ids array<int>")
