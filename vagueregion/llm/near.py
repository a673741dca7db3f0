"""N-gram Jaccard join: MinHash buckets, Bayesian pruning of candidates, exact verification of the rest.

Texts are sets of word shingles.  Texts with equal sets form a *class* and
are handled once.  The work on classes:

1. ``BANDS`` x ``ROWS`` MinHash values make buckets; classes that share a bucket are candidates.
2. In a bucket, MinHash values are compared ``STEP`` at a time.  With m of n
   equal and a uniform prior, the posterior probability that the similarity
   reaches the threshold is the binomial tail P(Bin(n+1, t) <= m); below
   ``tolerance`` the pair is dropped.  What is left joins its bucket's
   members into *neighbourhoods*; only edges of a spanning forest leave.
3. Neighbourhoods (components over all buckets) are verified exactly, pairs
   that the same pruning leaves, on the shingle sets.  Links are counted for
   each class; again only a spanning forest leaves, so no result grows with
   the square of a group.

Buckets and neighbourhoods of any size are cut into tiles of ``TILE`` members;
a task holds two tiles at a time.  No candidate, member or link is capped.

Defined results: a text with fewer words than a shingle has one shingle of all
of them; texts without words (null too) are one class, linked to nothing else;
rows with equal ids count each; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from vagueregion.graph import components
from vagueregion.session import importable, stored

from . import textscan as ts
from .batches import PORTION, binaries, grouped, returning

WIDTH = 5
BANDS, ROWS = 28, 5
STEP = 20
TILE = 1024

_A = ts.mix(np.arange(1, BANDS * ROWS + 1, dtype=np.uint64)) | np.uint64(1)
_B = ts.mix(np.arange(1001, BANDS * ROWS + 1001, dtype=np.uint64))


@dataclass(frozen=True)
class Rule:
    threshold: float = 0.8
    tolerance: float = 1e-5

    def least_equal(self) -> list[tuple[int, int]]:
        """For each n of compared values, the fewest equal ones that keep a pair alive."""
        out = []
        for n in range(STEP, BANDS * ROWS + 1, STEP):
            tail, m = 0.0, -1
            while tail < self.tolerance and m < n:
                m += 1
                tail += comb(n + 1, m) * self.threshold**m * (1 - self.threshold) ** (n + 1 - m)
            out.append((n, m))
        return out


def shingles(data: np.ndarray, bounds: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row, ascending within it, and row bounds."""
    n = len(bounds) - 1
    starts, ends, rows = ts.words(data, bounds)
    h = ts.span_hashes(data, starts, ends)
    of = ts.per_row(rows, n)
    count = np.diff(of)
    at = np.flatnonzero(rows[width - 1 :] == rows[: len(rows) - width + 1]) if len(rows) >= width else np.zeros(0, np.int64)
    made, owner = ts.chain([h[at + k] for k in range(width)]) if len(at) else np.zeros(0, np.uint64), rows[at]
    short = np.flatnonzero((count > 0) & (count < width))
    if len(short):
        whole = []
        for r in short.tolist():
            x = np.zeros(1, np.uint64)
            for v in h[of[r] : of[r + 1]]:
                x = ts.chain([x, np.array([v])])
            whole.append(x[0])
        made, owner = np.concatenate([made, np.array(whole, np.uint64)]), np.concatenate([owner, short])
    order = np.lexsort((made, owner))
    made, owner = made[order], owner[order]
    fresh = np.ones(len(made), bool)
    fresh[1:] = (made[1:] != made[:-1]) | (owner[1:] != owner[:-1])
    return made[fresh], ts.per_row(owner[fresh], n)


def signatures(made: np.ndarray, own: np.ndarray) -> np.ndarray:
    """MinHash values, one row a text; texts without shingles have zeros."""
    n = len(own) - 1
    out = np.zeros((n, BANDS * ROWS), np.uint32)
    some = np.flatnonzero(np.diff(own) > 0)
    if len(some):
        begin = own[:-1][some]
        for k in range(BANDS * ROWS):
            out[some, k] = np.minimum.reduceat(((made * _A[k] + _B[k]) >> np.uint64(32)).astype(np.uint32), begin)
    return out


def _set_sums(made: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two order-free 64-bit sums that name a set."""
    sums = []
    for salt in (0x51ED270B, 0xA24BAED4963EE407):
        total = np.concatenate([[np.uint64(0)], np.cumsum(ts.mix(made + np.uint64(salt)), dtype=np.uint64)])
        sums.append((total[own[1:]] - total[own[:-1]]).view(np.int64))
    return sums[0], sums[1]


def alive(a: np.ndarray, b: np.ndarray, rule: list[tuple[int, int]]) -> np.ndarray:
    """Pairs (row of a, row of b) that Bayesian pruning leaves; values are compared STEP at a time."""
    left = np.ones((len(a), len(b)), bool)
    equal = np.zeros((len(a), len(b)), np.int16)
    pairs: np.ndarray | None = None
    for n, least in rule:
        span = slice(n - STEP, n)
        if pairs is None:
            for k in range(n - STEP, n):
                equal += a[:, k][:, None] == b[:, k][None, :]
            left = equal >= least
            if left.mean() < 0.25:
                pairs = np.argwhere(left)
                counts = equal[pairs[:, 0], pairs[:, 1]].astype(np.int32)
        else:
            for lo in range(0, len(pairs), 200_000):
                p = pairs[lo : lo + 200_000]
                counts[lo : lo + 200_000] += (a[p[:, 0], span] == b[p[:, 1], span]).sum(axis=1)
            ok = counts >= least
            pairs, counts = pairs[ok], counts[ok]
    return np.argwhere(left) if pairs is None else pairs


def forest(n: int, pairs: np.ndarray) -> np.ndarray:
    """Edges to each component's lowest member: at most n-1 of the pairs' closure."""
    label = np.arange(n)
    if not len(pairs):
        return np.zeros((0, 2), np.int64)
    a, b = pairs[:, 0], pairs[:, 1]
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        new = new[new]
        new = np.minimum(new[label], new)
        if (new == label).all():
            break
        label = new
    moved = np.flatnonzero(label != np.arange(n))
    return np.stack([label[moved], moved], axis=1)


def _tiles(rows: DataFrame, group: str, member: str, columns: list[str]) -> DataFrame:
    """Each row once for every pair of tiles of its group that it takes part in: group, i, j, side, columns.

    Groups up to TILE have the one pair (0, 0); larger ones are dealt into tiles by a hash of the member.
    """
    size = rows.groupBy(group).agg(F.count("*").alias("__m"))
    dealt = rows.join(size, group).withColumn("__n", F.ceil(F.col("__m") / TILE).cast("int")).filter("__m > 1")
    dealt = dealt.withColumn("__t", F.when(F.col("__n") == 1, 0).otherwise(F.pmod(F.xxhash64(member, F.lit(7)), F.col("__n"))).cast("int"))
    each = dealt.withColumn("__o", F.explode(F.sequence(F.lit(0), F.col("__n") - 1)))
    return each.select(group, F.least("__t", "__o").alias("i"), F.greatest("__t", "__o").alias("j"), (F.col("__t") > F.col("__o")).alias("second"), *columns)


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    data, bounds = ts.text_bytes(column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column)
    return data[bounds[0] : bounds[-1]].view("<u4").reshape(len(bounds) - 1, -1)


def classes(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: d (key), t (hash of the text), c1 and c2 (name of its shingle set), n (its size), sig."""
    importable(docs.sparkSession)
    source = docs.select(F.col(key).cast("long").alias("d"), F.xxhash64(F.col(text).cast("string")).alias("t"), F.col(text).cast("string").alias("x"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, bounds = ts.text_bytes(batch.column(2))
            for lo, hi in ts.portions(bounds, PORTION):
                made, own = shingles(*ts.cut(data, bounds, lo, hi))
                c1, c2 = _set_sums(made, own)
                sig = signatures(made, own).astype("<u4").reshape(-1)
                yield pa.RecordBatch.from_pydict({"d": batch.column(0).slice(lo, hi - lo), "t": batch.column(1).slice(lo, hi - lo), "c1": c1, "c2": c2, "n": np.diff(own), "sig": binaries(sig, np.arange(hi - lo + 1) * BANDS * ROWS)})

    return source.mapInArrow(returning(run), "d long, t long, c1 long, c2 long, n long, sig binary")


def _buckets(reps: DataFrame) -> DataFrame:
    """bucket (hash of a band's values and number), c1: only buckets of two or more."""
    importable(reps.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            sig = _matrix(batch.column(1)).astype(np.uint64)
            for band in range(BANDS):
                h = ts.chain([np.full(len(sig), band, np.uint64), *sig[:, band * ROWS : (band + 1) * ROWS].T])
                yield pa.RecordBatch.from_pydict({"bucket": h.view(np.int64), "c1": batch.column(0)})

    rows = reps.select("c1", "sig").mapInArrow(returning(run), "bucket long, c1 long")
    return rows


def near_groups(docs: DataFrame, rule: Rule = Rule(), key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: d, t, c1, n, copies (documents of its class), n_links, n_class_links, component (of classes, by c1)."""
    least = rule.least_equal()
    threshold = rule.threshold
    rows = stored(classes(docs, key, text), "near-classes")
    reps = stored(rows.groupBy("c1", "c2").agg(F.count("*").alias("copies"), F.first("n").alias("n"), F.first("sig").alias("sig")).filter("n > 0"), "near-sets")
    banded = _buckets(reps)
    shared = banded.groupBy("bucket").agg(F.count("*").alias("m")).filter("m > 1").select("bucket")
    members = stored(banded.join(shared, "bucket"), "near-buckets")
    with_sig = members.join(reps.select("c1", "sig"), "c1")

    def candidates(table: pa.Table) -> Iterator[pa.RecordBatch]:
        ids, second, sig = np.asarray(table.column("c1")), np.asarray(table.column("second")), _matrix(table.column("sig"))
        one = np.flatnonzero(~second)
        two = np.flatnonzero(second) if table.column("i")[0].as_py() != table.column("j")[0].as_py() else one
        p = alive(sig[one], sig[two], least)
        pairs = np.stack([one[p[:, 0]], two[p[:, 1]]], axis=1)
        edges = forest(len(ids), pairs[pairs[:, 0] != pairs[:, 1]])
        if len(edges):
            yield pa.RecordBatch.from_pydict({"a": ids[edges[:, 0]], "b": ids[edges[:, 1]]})

    loose = grouped(_tiles(with_sig, "bucket", "c1", ["c1", "sig"]), ["bucket", "i", "j"], candidates, "a long, b long").distinct()
    hoods = stored(components(loose).withColumnsRenamed({"v": "c1", "component": "hood"}), "near-hoods")
    # one text stands for each class that has a neighbour
    chosen = rows.join(hoods, "c1").groupBy("c1", "hood").agg(F.min(F.struct("d", "t")).alias("r")).select("c1", "hood", "r.d", "r.t")
    source = docs.select(F.col(key).cast("long").alias("d"), F.xxhash64(F.col(text).cast("string")).alias("t"), F.col(text).cast("string").alias("x"))
    texts = source.join(chosen, source.d.eqNullSafe(chosen.d) & (source.t == chosen.t)).select("c1", "hood", "x").dropDuplicates(["c1"])
    full = texts.join(reps.select("c1", "copies", "sig"), "c1")

    def verify(table: pa.Table) -> Iterator[pa.RecordBatch]:
        ids, second, copies = (np.asarray(table.column(c)) for c in ("c1", "second", "copies"))
        sig = _matrix(table.column("sig"))
        one = np.flatnonzero(~second)
        alone = table.column("i")[0].as_py() == table.column("j")[0].as_py()
        two = one if alone else np.flatnonzero(second)
        p = alive(sig[one], sig[two], least)
        if alone:
            p = p[p[:, 0] < p[:, 1]]
        pairs = np.stack([one[p[:, 0]], two[p[:, 1]]], axis=1)
        if not len(pairs):
            return
        data, bounds = ts.text_bytes(table.column("x").combine_chunks())
        made, own = [], [0]
        for lo, hi in ts.portions(bounds, PORTION):
            m, o = shingles(*ts.cut(data, bounds, lo, hi))
            made.append(m)
            own += (own[-1] + o[1:]).tolist()
        pairs = pairs[exact(np.concatenate(made), np.array(own), pairs, threshold)]
        if not len(pairs):
            return
        links, classes_ = np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64)
        for x, y in ((0, 1), (1, 0)):
            np.add.at(links, pairs[:, x], copies[pairs[:, y]])
            np.add.at(classes_, pairs[:, x], 1)
        up = np.arange(len(ids))
        edges = forest(len(ids), pairs)
        up[edges[:, 1]] = edges[:, 0]
        some = np.flatnonzero(classes_)
        yield pa.RecordBatch.from_pydict({"c1": ids[some], "up": ids[up[some]], "links": links[some], "class_links": classes_[some]})

    found = stored(grouped(_tiles(full, "hood", "c1", ["c1", "copies", "sig", "x"]), ["hood", "i", "j"], verify, "c1 long, up long, links long, class_links long"), "near-links")
    linked = found.groupBy("c1").agg(F.sum("links").alias("links"), F.sum("class_links").alias("class_links"))
    groups = components(found.filter("c1 <> up").select(F.col("c1").alias("a"), F.col("up").alias("b"))).withColumnsRenamed({"v": "c1"})
    sizes = rows.groupBy("c1", "c2").agg(F.count("*").alias("copies"))
    told = sizes.join(linked, "c1", "left").join(groups, "c1", "left")
    told = told.select("c1", "c2", "copies", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("class_links", F.lit(0)).alias("n_class_links"), F.coalesce("component", "c1").alias("component"))
    return rows.select("d", "t", "c1", "c2", "n").join(told, ["c1", "c2"])


def exact(made: np.ndarray, own: np.ndarray, pairs: np.ndarray, threshold: float) -> np.ndarray:
    """Which pairs have a Jaccard similarity of at least the threshold, from the sorted sets themselves."""
    size = np.diff(own)
    _, code = np.unique(made, return_inverse=True)
    owner = np.repeat(np.arange(len(size)), size)
    out = np.zeros(len(pairs), bool)
    lo_size, hi_size = np.minimum(size[pairs[:, 0]], size[pairs[:, 1]]), np.maximum(size[pairs[:, 0]], size[pairs[:, 1]])
    able = np.flatnonzero(lo_size >= threshold * hi_size - 1e-9)
    order = able[np.argsort(pairs[able, 0], kind="stable")]
    mark = np.zeros(int(code.max(initial=-1)) + 1, bool)
    first = pairs[order, 0]
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(first)) + 1, [len(first)]])
    for k in range(len(cuts) - 1 if len(first) else 0):
        at = order[cuts[k] : cuts[k + 1]]
        a, partners = int(pairs[at[0], 0]), pairs[at, 1]
        mark[code[own[a] : own[a + 1]]] = True
        if len(partners) > 1:
            index = ts.stretch(own[:-1][partners], size[partners])
            hits = np.concatenate([[0], np.cumsum(mark[code[index]])])
            common = np.diff(hits[np.concatenate([[0], np.cumsum(size[partners])])])
        else:
            b = int(partners[0])
            common = np.array([int(mark[code[own[b] : own[b + 1]]].sum())])
        mark[code[own[a] : own[a + 1]]] = False
        union = size[a] + size[partners] - common
        out[at] = common >= threshold * union - 1e-9
    return out


def join(docs: DataFrame, rule: Rule = Rule(), key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document: key, class_id (lowest id of all that links connect), set_id (lowest id of its shingle set), n_links
    (other documents at or above the threshold, copies too), n_class_links (other shingle sets), n_shingles."""
    rows = stored(near_groups(docs, rule, key, text), "near-result")
    top = rows.groupBy("component").agg(F.min("d").alias("class_id"))
    own = rows.groupBy("c1", "c2").agg(F.min("d").alias("set_id"))
    out = rows.join(top, "component").join(own, ["c1", "c2"])
    return out.select(F.col("d").alias(key), "class_id", "set_id", "n_links", "n_class_links", F.col("n").alias("n_shingles"))


def keep_one(docs: DataFrame, rule: Rule = Rule(), key: str = "doc_id", text: str = "text") -> DataFrame:
    """The first document (lowest id, then text hash) of each group that links connect, with all its columns."""
    rows = stored(near_groups(docs, rule, key, text), "near-result")
    first = rows.groupBy("component").agg(F.min(F.struct("d", "t")).alias("r")).select("r.d", "r.t")
    again = rows.groupBy("d", "t").agg(F.count("*").alias("__rows"))
    kept = first.join(again, first.d.eqNullSafe(again.d) & (first.t == again.t)).select(first.d.alias("__d"), first.t.alias("__t"), "__rows")
    found = docs.withColumn("__x", F.xxhash64(F.col(text).cast("string"))).join(kept, F.col(key).cast("long").eqNullSafe(F.col("__d")) & (F.col("__x") == F.col("__t")))
    once = found.filter("__rows = 1").select(*docs.columns)
    more = found.filter("__rows > 1").dropDuplicates(["__d", "__t"]).select(*docs.columns)
    return once.unionByName(more)
