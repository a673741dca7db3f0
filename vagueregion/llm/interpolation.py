"""Language-model scoring by deleted interpolation over a sharded n-gram store.

Maximum-likelihood estimates of words after words, of words alone and the
uniform distribution are mixed; the weights depend on the bucket of the
context's frequency (powers of two) and are learned by expectation-
maximisation on the tokens of a held-out tenth of the training texts, against
the estimates from the rest.  The final estimates use all training texts.

All words and word pairs have counts of their own, whatever their frequency and
the size of the corpus.  The counts live in shards by hash and never come
together.  Texts are dealt into blocks; a block asks each shard once for every
distinct word and pair that it holds (sorted, as differences, a few bytes each)
and gets their counts in the same order, so that no key is hot: a shard reads
it once a block.  The same request may carry the block's own counts, which is
how the store is built; the store can be kept and asked again by other texts
(``train``, ``score``), and a text's score depends on the store alone.

Texts of blocks are kept in a bucketed table in the shared folder, so only
requests and answers are exchanged.  A block is ``BLOCK_BYTES`` of text (one
longer text stands alone).

Words are runs without ASCII white space, A-Z in lower case, and every text
ends with one end token, which also stands before its first word.  Words are
told apart by 64-bit hash and length.  Defined results: a null or empty text
is the end token alone; a null key is never held out and does train; repeated
rows count and are scored each; with no training text scores are uniform.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, functions as F

from vagueregion.session import importable, shared_path, stored

from . import textscan as ts
from .batches import PORTION, grouped, returning

#: Bytes of text of a block, and of the blocks whose n-grams make one shard, about.
BLOCK_BYTES, SHARD_BYTES = 8 << 20, 16 << 20
#: Training fold whose counts are held out for the weights.
TUNE_FOLD = 9
BUCKETS = 50
#: Rounds of expectation-maximisation at most; it ends where no weight moves by more than MOVED.
ROUNDS, MOVED = 40, 1e-4
END = np.uint64(0x5D0C7E11A5E0F00D)

_ASKED = "order int, shard int, block long, lo int, hi int, payload binary"
_TEXTS = "block long, pos int, d long, fold int, x string"


@dataclass(frozen=True)
class Store:
    """Stored counts (rows as in requests, block -1), their number of shards, totals of the corpus, and weights by bucket: pair, word, uniform."""

    counts: DataFrame | None
    shards: int
    tokens: int
    types: int
    weights: np.ndarray


def _fold(key: str) -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col(key).cast("string")), F.lit(10)), F.lit(1)).cast("int")


def bucket_of(counts: np.ndarray) -> np.ndarray:
    """Context-frequency bucket: 0 for no occurrence, else one more than the whole part of log2."""
    return np.where(counts > 0, np.floor(np.log2(np.maximum(counts, 1))).astype(np.int64) + 1, 0)


def _tokens(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of all rows, each with its end token, and row bounds; scanned a portion at a time."""
    out, own = [], [np.zeros(1, np.int64)]
    for lo, hi in ts.portions(bounds, PORTION):
        d, b = ts.cut(data, bounds, lo, hi)
        starts, ends, rows = ts.words(d, b)
        of = ts.per_row(rows, hi - lo)
        out.append(np.insert(ts.span_hashes(d, starts, ends, lower=True), of[1:], END))
        own.append(own[-1][-1] + of[1:] + np.arange(1, hi - lo + 1))
    return np.concatenate(out) if out else np.zeros(0, np.uint64), np.concatenate(own)


def _pairs(tokens: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Key of each token with the one before it; the end token stands before each text."""
    before = np.empty_like(tokens)
    before[1:] = tokens[:-1]
    before[own[:-1]] = END
    return ts.chain([before, tokens])


def _distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, and the place of each key among them."""
    order = np.argsort(keys)
    ranked = keys[order]
    fresh = np.ones(len(keys), bool)
    fresh[1:] = ranked[1:] != ranked[:-1]
    place = np.empty(len(keys), np.int64)
    place[order] = np.cumsum(fresh) - 1
    return ranked[fresh], place


def _cuts(keys: np.ndarray, shards: int) -> np.ndarray:
    """Bounds of each shard's part of ascending keys: shards are ranges of the hash."""
    return np.searchsorted((keys >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32), np.arange(shards + 1))


def pack(*columns: np.ndarray) -> bytes:
    """Whole numbers of aligned columns in as few bytes each as the largest needs, byte by byte across the rows."""
    n = len(columns[0])
    parts = [np.array([n], "<u4").tobytes()]
    for c in columns:
        width = (int(c.max(initial=0)).bit_length() + 7) // 8
        parts.append(bytes([width]))
        parts.append(np.ascontiguousarray(c.astype("<u8").view(np.uint8).reshape(n, 8)[:, :width].T).tobytes())
    return b"".join(parts)


def unpack(data: bytes, columns: int) -> list[np.ndarray]:
    n, at, out = int(np.frombuffer(data, "<u4", 1)[0]), 4, []
    for _ in range(columns):
        width = data[at]
        wide = np.zeros((n, 8), np.uint8)
        if n * width:
            wide[:, :width] = np.frombuffer(data, np.uint8, n * width, at + 1).reshape(width, n).T
        out.append(wide.reshape(-1).view("<u8"))
        at += 1 + n * width
    return out


def _steps(keys: np.ndarray) -> np.ndarray:
    return np.diff(keys, prepend=np.uint64(0))


def _keys(steps: np.ndarray) -> np.ndarray:
    return np.cumsum(steps, dtype=np.uint64)


def blocks(docs: DataFrame, key: str, text: str) -> tuple[DataFrame, int]:
    """Texts by block (block, pos, d, fold, x), stored in buckets by block, and a number of shards; odd blocks hold the tuning fold."""
    spark = docs.sparkSession
    importable(spark)
    source = docs.select(F.col(key).cast("long").alias("d"), _fold(key).alias("fold"), F.col(text).cast("string").alias("x"))
    size = source.agg(F.sum(F.octet_length("x")).alias("n")).first().n or 0

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        following = TaskContext.get().partitionId() << 32
        number, held, rows = [0, 0], [BLOCK_BYTES, BLOCK_BYTES], [0, 0]
        for batch in batches:
            _, bounds = ts.text_bytes(batch.column(2))
            block, pos = np.empty(batch.num_rows, np.int64), np.empty(batch.num_rows, np.int32)
            for k, (tune, n) in enumerate(zip((np.asarray(batch.column(1)) == TUNE_FOLD).tolist(), np.diff(bounds).tolist(), strict=True)):
                if held[tune] + n + 1 > BLOCK_BYTES:
                    number[tune], held[tune], rows[tune] = following * 2 + tune, 0, 0
                    following += 1
                block[k], pos[k] = number[tune], rows[tune]
                held[tune] += n + 1
                rows[tune] += 1
            yield pa.RecordBatch.from_pydict({"block": block, "pos": pos, "d": batch.column(0), "fold": batch.column(1), "x": batch.column(2)})

    buckets = min(max(-(-size // BLOCK_BYTES), int(spark.conf.get("spark.sql.shuffle.partitions"))), 100_000)
    name, path = f"vr_blocks_{uuid.uuid4().hex}", shared_path(spark, "lm-blocks")
    source.mapInArrow(returning(deal), _TEXTS).write.option("path", path).option("compression", "zstd").format("parquet").bucketBy(buckets, "block").saveAsTable(name)
    return spark.table(name), max(8, -(-size // SHARD_BYTES))


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, int, np.ndarray, np.ndarray, np.ndarray]]:
    """Consecutive rows of a block: block, first and last position, fold, and text bytes with bounds."""
    held: list[pa.RecordBatch] = []

    def flush() -> tuple[int, int, int, np.ndarray, np.ndarray, np.ndarray]:
        t = pa.Table.from_batches(held)
        pos = np.asarray(t.column("pos").combine_chunks())
        data, bounds = _bytes(t.column("x"))
        return t.column("block")[0].as_py(), int(pos[0]), int(pos[-1]), np.asarray(t.column("fold").combine_chunks()), data, bounds

    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        block, pos = np.asarray(batch.column("block")), np.asarray(batch.column("pos"))
        edge = np.flatnonzero((block[1:] != block[:-1]) | (pos[1:] != pos[:-1] + 1)) + 1
        for lo, hi in zip([0, *edge.tolist()], [*edge.tolist(), len(block)], strict=True):
            here = (int(block[lo]), int(pos[lo]))
            if held and here != last:
                yield flush()
                held = []
            held.append(batch.slice(lo, hi - lo))
            last = (int(block[hi - 1]), int(pos[hi - 1]) + 1)
    if held:
        yield flush()


def _bytes(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Text bytes and bounds of a chunked column, from 0."""
    parts = [ts.text_bytes(c) for c in column.chunks]
    data = np.concatenate([np.zeros(0, np.uint8), *(d[b[0] : b[-1]] for d, b in parts)])
    sizes = np.concatenate([np.zeros(0, np.int64), *(np.diff(b) for _, b in parts)])
    return data, np.concatenate([[0], np.cumsum(sizes)])


def requests(texts: DataFrame, shards: int, counting: bool) -> DataFrame:
    """What each block asks each shard: its distinct words (order 1) and pairs (order 2), with their counts in training texts and in the tuning fold if ``counting``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, lo, hi, fold, data, bounds in _runs(batches):
            tokens, own = _tokens(data, bounds)
            of = np.repeat(fold, np.diff(own))
            for order, keys in ((1, tokens), (2, _pairs(tokens, own))):
                distinct, place = _distinct(keys)
                trained = np.bincount(place, of != 0, len(distinct)).astype(np.uint64) if counting else np.zeros(len(distinct), np.uint64)
                tuned = np.bincount(place, of == TUNE_FOLD, len(distinct)).astype(np.uint64) if counting else trained
                cuts = _cuts(distinct, shards)
                some = np.flatnonzero(np.diff(cuts))
                payload = [pack(_steps(distinct[a:b]), trained[a:b], tuned[a:b]) for a, b in zip(cuts[some].tolist(), cuts[some + 1].tolist(), strict=True)]
                m = len(some)
                yield pa.RecordBatch.from_pydict({"order": pa.array(np.full(m, order, np.int32)), "shard": pa.array(some.astype(np.int32)), "block": np.full(m, block), "lo": np.full(m, lo, np.int32), "hi": np.full(m, hi, np.int32), "payload": pa.array(payload, pa.binary())})

    return texts.mapInArrow(returning(run), _ASKED)


def answers(asked: DataFrame, shards: int, wanted: Callable[[int], bool], keep: bool) -> DataFrame:
    """Each shard's answer to each request of the blocks that ``wanted`` takes: counts of its keys, in order (kind 0, tuning blocks 1); with ``keep`` also the shard's counts (kind 2).

    A last row a shard (kind 3) has its number of known keys and the sums of both counts.
    """

    def handle(table: pa.Table) -> Iterator[pa.RecordBatch]:
        order, shard = table.column("order")[0].as_py(), table.column("shard")[0].as_py()
        sent = [unpack(p, 3) for p in table.column("payload").to_pylist()]
        sizes = [len(s[0]) for s in sent]
        keys, place = _distinct(np.concatenate([_keys(s[0]) for s in sent]))
        trained = np.bincount(place, np.concatenate([s[1] for s in sent]).astype(float), len(keys)).astype(np.uint64)
        tuned = np.bincount(place, np.concatenate([s[2] for s in sent]).astype(float), len(keys)).astype(np.uint64)
        del sent
        cuts = np.concatenate([[0], np.cumsum(sizes)])

        def row(kind: int, block: int, lo: int, hi: int, payload: bytes) -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"kind": pa.array([kind], pa.int32()), "order": pa.array([order], pa.int32()), "shard": pa.array([shard], pa.int32()), "block": pa.array([block], pa.int64()), "lo": pa.array([lo], pa.int32()), "hi": pa.array([hi], pa.int32()), "payload": pa.array([payload], pa.binary())})

        for k, (block, lo, hi) in enumerate(zip(*(table.column(c).to_pylist() for c in ("block", "lo", "hi")), strict=True)):
            if block >= 0 and wanted(block):
                at = place[cuts[k] : cuts[k + 1]]
                tune = block % 2
                yield row(tune, block, lo, hi, pack(trained[at], tuned[at]) if tune else pack(trained[at]))
        known = np.flatnonzero(trained)
        if keep:
            yield row(2, -1, 0, 0, pack(_steps(keys[known]), trained[known], tuned[known]))
        yield row(3, -1, 0, 0, pack(np.array([len(known), trained.sum(), tuned.sum()], np.uint64)))

    return grouped(asked, ["order", "shard"], handle, f"kind int, {_ASKED}", max(2 * shards, int(asked.sparkSession.conf.get("spark.sql.shuffle.partitions"))))


def _resolved(texts: pa.Table, replies: pa.Table, tune: bool) -> Iterator[tuple[pa.Table, np.ndarray, np.ndarray, dict[str, np.ndarray]]]:
    """For each run of a block: its rows, token bounds, fold by token, and counts of each token's word, context and pair (and the tuning fold's share)."""
    texts = texts.sort_by("pos")
    pos = np.asarray(texts.column("pos").combine_chunks())
    got = replies.sort_by([("lo", "ascending"), ("order", "ascending"), ("shard", "ascending")])
    los, orders, his = (np.asarray(got.column(c).combine_chunks()) for c in ("lo", "order", "hi"))
    payloads = got.column("payload").to_pylist()
    for lo in np.unique(los).tolist():
        hi = int(his[los == lo][0])
        rows = texts.slice(*(lambda a, b: (a, b - a))(*np.searchsorted(pos, [lo, hi + 1]).tolist()))
        tokens, own = _tokens(*_bytes(rows.column("x")))
        counts = {}
        for order, name in ((1, "word"), (2, "pair")):
            of = [unpack(payloads[k], 1 + tune) for k in np.flatnonzero((los == lo) & (orders == order)).tolist()]
            counts[name] = [np.concatenate([o[j] for o in of]).astype(np.int64) for j in range(1 + tune)]
        words, place = _distinct(tokens)
        pairs, pair_at = _distinct(_pairs(tokens, own))
        if len(words) != len(counts["word"][0]) or len(pairs) != len(counts["pair"][0]):
            raise RuntimeError("a block got answers to other questions than its own")
        end = int(np.searchsorted(words, END))
        before = np.concatenate([[end], place[:-1]])
        before[own[:-1]] = end
        out = {}
        for j, suffix in enumerate(("", "_tuned")[: 1 + tune]):
            out |= {f"word{suffix}": counts["word"][j][place], f"context{suffix}": counts["word"][j][before], f"pair{suffix}": counts["pair"][j][pair_at]}
        fold = np.repeat(np.asarray(rows.column("fold").combine_chunks()), np.diff(own))
        yield rows, own, fold, out


def estimates(word: np.ndarray, context: np.ndarray, pair: np.ndarray, tokens: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximum-likelihood estimates of each token after the one before it and alone; without a context both are the latter."""
    alone = word / max(1, tokens)
    return np.where(context > 0, pair / np.maximum(context, 1), alone), alone


def learn_weights(rows: DataFrame, tokens: int, types: int) -> np.ndarray:
    """Expectation-maximisation of the mixture weights of each bucket from held-out tokens (word, context, pair, n: counts without them, and how often).

    Every round passes over all rows and adds up posteriors by bucket; a bucket without rows takes the next lower one's weights.
    """
    spark = rows.sparkSession
    uniform = 1.0 / (types + 1)
    weights = np.full((BUCKETS, 3), 1 / 3)
    known = np.zeros(BUCKETS, bool)

    def expect(current: np.ndarray) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros((BUCKETS, 4))
            for batch in batches:
                for payload in batch.column(0).to_pylist():
                    word, context, pair, n = (c.astype(np.int64) for c in unpack(payload, 4))
                    after, alone = estimates(word, context, pair, tokens)
                    b = np.minimum(bucket_of(context), BUCKETS - 1)
                    share = current[b] * np.stack([after, alone, np.full(len(b), uniform)], axis=1)
                    share *= (n / share.sum(axis=1))[:, None]
                    for j in range(3):
                        total[:, j] += np.bincount(b, share[:, j], BUCKETS)
                    total[:, 3] += np.bincount(b, n, BUCKETS)
            at = np.flatnonzero(total[:, 3])
            yield pa.RecordBatch.from_pydict({"bucket": pa.array(at.astype(np.int32)), **{f"s{j}": total[at, j] for j in range(3)}})

        return returning(run)

    for _ in range(ROUNDS):
        sums = rows.select("payload").mapInArrow(expect(weights), "bucket int, s0 double, s1 double, s2 double").groupBy("bucket").agg(*[F.sum(f"s{j}").alias(f"s{j}") for j in range(3)]).collect()  # BUCKETS rows at most
        new = weights.copy()
        for r in sums:
            x = np.array([r.s0, r.s1, r.s2])
            new[r.bucket], known[r.bucket] = np.maximum(x / x.sum(), 1e-6), True
        new /= new.sum(axis=1, keepdims=True)
        moved = float(np.abs(new - weights).max())
        weights = new
        if moved < MOVED:
            break
    for k in range(1, BUCKETS):
        if not known[k] and known[:k].any():
            weights[k] = weights[k - 1]
    return weights


def _tuning_rows(texts: DataFrame, replies: DataFrame) -> DataFrame:
    """Held-out tokens by their counts in the other training texts: payload of word, context, pair, n."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        if len(left) and len(right):
            for _, _, fold, c in _resolved(left, right, True):
                at = fold == TUNE_FOLD
                columns = np.stack([(c[k] - c[f"{k}_tuned"])[at] for k in ("word", "context", "pair")])
                distinct, n = np.unique(columns, axis=1, return_counts=True)
                out.append(pack(*distinct.astype(np.uint64), n.astype(np.uint64)))
        return pa.table({"payload": pa.array(out, pa.binary())})

    own = texts.filter("block % 2 = 1")
    return own.groupBy("block").cogroup(replies.groupBy("block")).applyInArrow(run, "payload binary")


def _scores(texts: DataFrame, replies: DataFrame, store: Store, key: str) -> DataFrame:
    """Every text's scores from the counts that its block got."""
    tokens, types, weights = store.tokens, store.types, store.weights
    unit = float(np.log10(tokens + 0.1 * (types + 1)))
    fields = ("d", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[pa.Table] = []
        for rows, own, _, c in _resolved(left, right, bool(left.column("block")[0].as_py() % 2)) if len(left) else ():
            after, alone = estimates(c["word"], c["context"], c["pair"], tokens)
            x = weights[np.minimum(bucket_of(c["context"]), BUCKETS - 1)]
            gain = np.log10(x[:, 0] * after + x[:, 1] * alone + x[:, 2] / (types + 1))
            base = np.log10(c["word"] + 0.1) - unit
            n = len(rows)
            row = np.repeat(np.arange(n), np.diff(own))
            fold = np.asarray(rows.column("fold").combine_chunks())
            made = (rows.column("d"), fold == 0, np.diff(own), np.bincount(row, c["word"] > 0, n).astype(np.int64), np.full(n, tokens, np.int64), np.bincount(row, base, n), np.bincount(row, gain, n))
            out.append(pa.table(dict(zip(fields, made, strict=True))))
        if out:
            return pa.concat_tables(out)
        return pa.table(dict(zip(fields, (pa.array([], t) for t in (pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64())), strict=True)))

    schema = "d long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return texts.groupBy("block").cogroup(replies.groupBy("block")).applyInArrow(run, schema).withColumnRenamed("d", key)


def _answered(asked: DataFrame, shards: int, wanted: Callable[[int], bool], keep: bool) -> DataFrame:
    """Answers, written by kind and read back."""
    spark = asked.sparkSession
    made = answers(asked, shards, wanted, keep)
    path = shared_path(spark, "lm-answers")
    made.write.option("compression", "zstd").partitionBy("kind").parquet(path)
    return spark.read.schema(made.schema).parquet(path)


def _fit(texts: DataFrame, got: DataFrame, shards: int, keep: bool) -> Store:
    """Totals and weights from the answers to the texts that carry counts."""
    sums = np.array([unpack(r.payload, 1)[0].tolist() for r in got.filter("kind = 3 and order = 1").select("payload").toLocalIterator()], np.int64).reshape(-1, 3).sum(axis=0)
    types, tokens, tuned = (int(v) for v in sums)
    rows = stored(_tuning_rows(texts, got.filter("kind = 1")), "lm-tuning")
    weights = learn_weights(rows, tokens - tuned, types)
    return Store(got.filter("kind = 2").drop("kind") if keep else None, shards, tokens, types, weights)


def train(docs: DataFrame, key: str = "doc_id", text: str = "text") -> Store:
    """Counts of the training texts, stored in shards, and the mixture weights."""
    texts, shards = blocks(docs, key, text)
    got = _answered(requests(texts, shards, True), shards, lambda block: block % 2 == 1, True)
    return _fit(texts, got, shards, True)


def score(docs: DataFrame, store: Store, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key, held_out, n_tokens, n_known, train_tokens, base_score, score, by the stored counts alone."""
    texts, _ = blocks(docs, key, text)
    asked = requests(texts, store.shards, False).unionByName(store.counts)
    got = _answered(asked, store.shards, lambda block: True, False)
    return _scores(texts, got.filter("kind < 2"), store, key)


def score_all(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Train on the training folds of ``docs`` and score every row: blocks send their counts and ask for the totals at once."""
    texts, shards = blocks(docs, key, text)
    got = _answered(requests(texts, shards, True), shards, lambda block: True, False)
    return _scores(texts, got.filter("kind < 2"), _fit(texts, got, shards, False), key)
