"""Mixture-controlled packing: deficit round-robin over source queues, laid out in closed form.

Every source is a queue of token ids (its documents one after another).  Each
window of ``window`` ids credits every queue with its share of the mixture;
a queue is served the whole part of its credit, free slots go one each to the
queues with the largest deficit, and what is left over is carried on.  The
quanta are whole numbers over a period of windows, so that all deficits
return to zero at its end and the state before *any* window follows from the
queue totals alone.  Hence the schedule is a small table, made once on the
driver from one number a queue, and each document finds its own pieces
without seeing another: deficits carry across windows and across partitions
without a sequential pass.  A mixture phase ends when a queue runs dry; the
next shares out what is left.  What no mixture can fill comes last, queue
after queue, so that all windows but the last are full.

Defined results: a null text is empty (the end id alone); a null source is a
queue of its own; over ``MAX_QUEUES`` sources share queues by hash, except those
that a target names, which keep their own; an empty table gives no pieces; repeated rows are packed as often as they occur.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator, Mapping
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.session import importable, stored

from . import textscan as ts
from .batches import returning
from .subwords import column_encoder
from .token_rows import read_ids, token_rows

#: Bound on the queues, and so on the size of the schedule.
MAX_QUEUES = 1024
#: Windows after which all deficits are zero again.
PERIOD = 64
#: Rows of (task, queue) totals up to which they are broadcast: 24 MB.
BROADCAST_ROWS = 1_000_000


@dataclass(frozen=True)
class Phase:
    """Windows first_window.. with the same mixture; cum[w, q] ids of queue q are served in w windows of a period."""

    first_window: int
    windows: int
    base: np.ndarray  # ids of each queue served before the phase
    cum: np.ndarray


@dataclass(frozen=True)
class Schedule:
    window: int
    phases: tuple[Phase, ...]
    tail_window: int
    tail_base: np.ndarray  # ids of each queue served before the tail
    tail_place: np.ndarray  # position in the tail where each queue begins


def deal(quanta: np.ndarray, window: int) -> np.ndarray:
    """Ids served of each queue by the end of each window of one period (first row: none)."""
    period = int(quanta.sum()) // window
    credit = np.zeros(len(quanta), np.int64)
    served = np.zeros((period + 1, len(quanta)), np.int64)
    for w in range(period):
        credit += quanta  # in units of 1/period id
        give = np.maximum(credit // period, 0)
        free = window - int(give.sum())
        while free:
            rest = credit - give * period
            if free > 0:
                at = np.argsort(-rest, kind="stable")[: min(free, len(quanta))]
                at = at[quanta[at] > 0]
                give[at] += 1
            else:
                at = np.argsort(np.where(give > 0, rest, np.iinfo(np.int64).max), kind="stable")[: min(-free, int((give > 0).sum()))]
                give[at] -= 1
            free = window - int(give.sum())
        credit -= give * period
        served[w + 1] = served[w] + give
    return served


def schedule(totals: np.ndarray, window: int, target: np.ndarray | None = None) -> Schedule:
    """The layout for queues of these many ids; ``target`` are wanted proportions, else those of the totals."""
    totals = np.asarray(totals, np.int64)
    left, base, first = totals.copy(), np.zeros(len(totals), np.int64), 0
    active, phases = left > 0, []
    while left[active].sum() >= window:
        weight = np.where(active, left if target is None else np.asarray(target, float), 0).astype(float)
        if weight.sum() <= 0:
            break
        share = weight / weight.sum() * (PERIOD * window)
        quanta = np.floor(share).astype(np.int64)
        quanta[np.argsort(quanta - share, kind="stable")[: PERIOD * window - int(quanta.sum())]] += 1
        cum = deal(quanta, window)
        used = cum[-1] > 0
        whole = int((left[used] // cum[-1][used]).min())
        rest = left - whole * cum[-1]
        windows = whole * PERIOD + int((cum <= rest).all(axis=1).sum()) - 1
        if windows == 0:
            short = active & (cum[1] > left)
            active &= ~short
            continue
        taken = whole * cum[-1] + cum[windows - whole * PERIOD]
        phases.append(Phase(first, windows, base.copy(), cum.astype(np.int32)))
        base, left, first = base + taken, left - taken, first + windows
        active &= left > 0
    return Schedule(window, tuple(phases), first, base, np.concatenate([[0], np.cumsum(left)[:-1]]))


def pieces(plan: Schedule, queue: np.ndarray, place: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, ...]:
    """Pieces of documents that lie at ``place`` in their queues: document number, start, length, window, offset."""
    out: list[tuple[np.ndarray, ...]] = []
    end, doc = place + length, np.arange(len(queue))
    for k, phase in enumerate(plan.phases):
        stop = plan.phases[k + 1].base if k + 1 < len(plan.phases) else plan.tail_base
        lo, hi = np.maximum(place, phase.base[queue]), np.minimum(end, stop[queue])
        at = np.flatnonzero(lo < hi)
        if not len(at):
            continue
        given = np.diff(phase.cum, axis=0)
        before = np.cumsum(given, axis=1) - given
        q, a, b = queue[at], lo[at] - phase.base[queue[at]], hi[at] - phase.base[queue[at]]
        first, last = _windows(phase.cum, q, a), _windows(phase.cum, q, b - 1)
        count = last - first + 1
        w, own = ts.stretch(first, count), np.repeat(np.arange(len(at)), count)
        qq = q[own]
        turn, slot = np.divmod(w, len(phase.cum) - 1)
        opens = turn * phase.cum[-1, qq] + phase.cum[slot, qq]
        closes = turn * phase.cum[-1, qq] + phase.cum[slot + 1, qq]
        x, y = np.maximum(opens, a[own]), np.minimum(closes, b[own])
        ok = x < y
        out.append((at[own][ok], (x + phase.base[qq] - place[at[own]])[ok], (y - x)[ok], w[ok] + phase.first_window, (before[slot, qq] + x - opens)[ok]))
    lo = np.maximum(place, plan.tail_base[queue])
    at = np.flatnonzero(lo < end)
    if len(at):
        a = lo[at] - plan.tail_base[queue[at]] + plan.tail_place[queue[at]]
        b = a + end[at] - lo[at]
        count = (b - 1) // plan.window - a // plan.window + 1
        w, own = ts.stretch(a // plan.window, count), np.repeat(np.arange(len(at)), count)
        x, y = np.maximum(w * plan.window, a[own]), np.minimum((w + 1) * plan.window, b[own])
        out.append((at[own], x - a[own] + (lo - place)[at[own]], y - x, w + plan.tail_window, x - w * plan.window))
    if not out:
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    cols = [np.concatenate(c) for c in zip(*out, strict=True)]
    order = np.lexsort((cols[1], cols[0]))
    return tuple(c[order] for c in cols)


def _windows(cum: np.ndarray, queue: np.ndarray, place: np.ndarray) -> np.ndarray:
    """The window of its phase in which each place of a queue is served."""
    turn, rest = np.divmod(place, cum[-1, queue])
    slot = np.zeros(len(queue), np.int64)
    for q in np.unique(queue):
        at = np.flatnonzero(queue == q)
        slot[at] = np.searchsorted(cum[:, q], rest[at], "right") - 1
    return turn * (len(cum) - 1) + slot


def _numbered(name: Column, own: set[str | None], other: Column | None) -> tuple[Column, dict[str | None, int]]:
    """The number of a row among these sources (``other`` for the rest), and the numbers."""
    named = sorted(x for x in own if x is not None)
    numbers: dict[str | None, int] = {x: k for k, x in enumerate(named)} | ({None: len(named)} if None in own else {})
    rest = F.lit(len(named)) if other is None else F.when(name.isNull(), F.lit(numbers[None])).otherwise(other) if None in own else other
    if not named:
        return rest, numbers
    return F.coalesce(F.element_at(F.create_map(*[F.lit(x) for s in named for x in (s, numbers[s])]), name), rest), numbers


def _queues(docs: DataFrame, source: str, wanted: set[str | None]) -> tuple[Column, dict[str | None, int]]:
    """The queue number of a row, and the sources that have one of their own (if too many: those wanted; the rest by hash)."""
    found = [r[0] for r in docs.select(F.col(source).cast("string").alias("s")).distinct().limit(MAX_QUEUES + 1).collect()]
    name = F.col(source).cast("string")
    if len(found) > MAX_QUEUES:
        return _numbered(name, wanted, (F.pmod(F.xxhash64(name), F.lit(MAX_QUEUES)) + F.lit(len(wanted))).cast("int"))
    return _numbered(name, set(found), None)


def pack(docs: DataFrame, vocabulary: str, window: int = 2048, end_id: int = 1, target: Mapping[str | None, float] | None = None, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """One row a piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, source_queue.

    ``target`` gives wanted token proportions by source; without it each window mirrors the corpus.
    """
    importable(docs.sparkSession)
    narrow = column_encoder(vocabulary).vocabulary.size <= 65536
    queue, numbers = _queues(docs, source, set(target or ()))
    rows = stored(token_rows(docs, vocabulary, end_id, key, text, queue), "pack-rows").filter(F.col("hist").isNull())
    by_part = stored(rows.groupBy("queue", "part").agg(F.sum("n").alias("n")), "pack-totals")
    totals = np.zeros(MAX_QUEUES + 1 + len(target or ()), np.int64)
    for r in by_part.groupBy("queue").agg(F.sum("n").alias("n")).collect():  # one row a queue
        totals[r.queue] = r.n
    totals = totals[: max(1, int(np.flatnonzero(totals).max(initial=0)) + 1)]
    wanted = None
    if target is not None:
        wanted = np.zeros(len(totals))
        for name, share in target.items():
            if name in numbers and numbers[name] < len(totals):
                wanted[numbers[name]] = share
    plan = docs.sparkSession.sparkContext.broadcast(schedule(totals, window, wanted))
    origin = by_part.select("queue", "part", (F.sum("n").over(W.partitionBy("queue").orderBy("part")) - F.col("n")).alias("origin"))
    if by_part.count() <= BROADCAST_ROWS:
        origin = F.broadcast(origin)
    placed = rows.join(origin, ["queue", "part"]).select("doc_id", "queue", (F.col("origin") + F.col("ahead")).alias("place"), "n", "ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, bounds = read_ids(batch.column(4))
            for lo, hi in ts.portions(bounds, 8 << 20):
                flat = raw[bounds[lo] : bounds[hi]].view("<u2" if narrow else "<u4").astype("<u4")
                q, place, n = (np.asarray(batch.column(i).slice(lo, hi - lo)).astype(np.int64) for i in (1, 2, 3))
                doc, start, length, seq, offset = pieces(plan.value, q, place, n)
                begin = np.concatenate([[0], np.cumsum(n)])[doc] + start
                view = memoryview(flat.view(np.uint8))
                crc = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(begin.tolist(), (begin + length).tolist(), strict=True)]
                yield pa.RecordBatch.from_pydict(
                    {"doc_id": batch.column(0).slice(lo, hi - lo).take(pa.array(doc)), "start": start, "length": length, "ids_crc32": pa.array(crc, pa.int64()), "doc_tokens": n[doc], "sequence_id": seq, "offset": offset, "source_queue": pa.array(q[doc], pa.int32())}
                )

    return placed.mapInArrow(returning(run), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, source_queue int")
