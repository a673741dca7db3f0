"""Quality rules with n-gram perplexity: modified Kneser-Ney models, one a language and fold, and perplexity bands.

A text is a string of UTF-16 units in lower case, runs of white space as one
space; an n-gram of ``ORDER`` = 4 units fills 64 bits without loss, in any
script.  Spark counts the n-grams of all *reference* texts (those that pass the
plain rules and hold few symbols and few repeated lines), by language and by
``FOLDS`` parts of the texts (by text hash, so equal texts share a part).  A
text is judged by the model of its language from the other parts: it never
vouches for itself or its copies.  All models together are one sorted array of
n-gram hashes with log probabilities and back-off weights beside it, searched
by way of the hashes' upper bits.

A text's perplexity is per unit, so it doesn't depend on length; the band of a
language is its median log perplexity plus and minus a multiple of its spread,
counted over all distinct reference texts.

The models are shared in rounds: a round takes as many languages and folds as
fit ``MAX_ENTRIES`` n-grams, which bounds what is broadcast and what comes to
the driver, and scores the texts of these; there is one round unless the
languages or their n-grams are very many.  A single model above that bound
is never in one place: its probabilities are a table made by aggregations and
joins, blocks of texts ask it for their distinct n-grams, and the answers meet
the texts of their block.  Both ways give the same model.

Defined results: a null or empty text has no words and fails the plain rules;
a null language is one of its own; texts of a language with fewer than
``least_docs`` reference texts are judged by the models and the band of all
languages together; texts that no other part can judge keep the verdict of the
plain rules; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.session import importable, stored

from . import textscan as ts
from .batches import PORTION, returning

ORDER, BITS = 4, 16
#: Bytes of text whose n-grams are held at once.
_HELD_BYTES = PORTION // 4
#: Parts of the texts; each is judged by models of the other parts.
FOLDS = 4
#: Most n-grams (rows of the counts) whose models are made and shared at once.
MAX_ENTRIES = 1_500_000
#: Bytes of text that ask a model together where it is too large to share; a longer text is a block of its own.
BLOCK_BYTES = 8 << 20
#: Reference texts hold at most this many symbols a word, and this share of repeated lines.
MOST_SYMBOLS, MOST_REPEATED = 0.1, 0.3
#: Half the width of a band in log10 perplexity a unit: this many sigma, but at least a factor of two in perplexity.
SPREAD, FLOOR = 8.0, 0.3
#: Log-perplexity histogram: bins of this width, this many (the last holds all above).
BIN, BINS = 0.002, 4000
_MASK = [np.uint64((1 << (BITS * k)) - 1) for k in range(ORDER)]

_SYMBOLS = np.zeros(256, bool)
_SYMBOLS[list(b"[#*$%&|<>]")] = True

#: Lower case of each UTF-16 unit (where that is one unit); white space as space.
_LOWER = np.array([ord(low) if len(low := chr(i).lower()) == 1 and ord(low) < 65536 else i for i in range(65536)], np.uint16)
_LOWER[list(ts.SPACES)] = 32


def plain_rules(data: np.ndarray, bounds: np.ndarray) -> dict[str, np.ndarray]:
    """Counts of words, their characters, symbols, repeated lines and words in repeated 3-word windows; the plain verdict; n_lines, lines with a word."""
    n = len(bounds) - 1
    starts, ends, rows = ts.words(data, bounds)
    of = ts.per_row(rows, n)
    n_words = np.diff(of)
    lead = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    chars = np.concatenate([[0], np.cumsum(lead[ends] - lead[starts])])
    marks = np.concatenate([[0], np.cumsum(_SYMBOLS[data])])
    # lines that hold a word and equal an earlier line of the same text
    a, b, line_row = ts.lines(data, bounds)
    filled = np.searchsorted(starts, b) > np.searchsorted(starts, a)
    a, b, line_row = a[filled], b[filled], line_row[filled]
    key = ts.chain([ts.span_hashes(data, a, b), line_row.astype(np.uint64)])
    _, first = np.unique(key, return_index=True)
    distinct_lines = np.bincount(line_row[first], minlength=n)
    n_dup = np.bincount(line_row, minlength=n) - distinct_lines
    # words covered by a window of three words that occurs twice or more in its text
    covered = np.zeros(len(starts), bool)
    if len(starts) > 2:
        h = ts.span_hashes(data, starts, ends)
        at = np.flatnonzero(rows[2:] == rows[:-2])
        if len(at):
            window = ts.chain([h[at], h[at + 1], h[at + 2], rows[at].astype(np.uint64)])
            _, back, count = np.unique(window, return_inverse=True, return_counts=True)
            hit = at[count[back] > 1]
            covered[hit] = covered[hit + 1] = covered[hit + 2] = True
    n_repeat = np.diff(np.concatenate([[0], np.cumsum(covered)])[of])
    return {
        "n_words": n_words, "word_chars": np.diff(chars[of]), "n_symbols": np.diff(marks[bounds]), "n_dup_lines": n_dup, "n_repeat_words": n_repeat,
        "base_failed": (n_words < 50) | (100 * n_repeat > 50 * n_words), "n_lines": np.bincount(line_row, minlength=n),
    }


def is_reference(rules: dict[str, np.ndarray]) -> np.ndarray:
    """Texts that may teach the models and set the bands."""
    return ~rules["base_failed"] & (rules["n_symbols"] <= MOST_SYMBOLS * rules["n_words"]) & (rules["n_dup_lines"] <= MOST_REPEATED * rules["n_lines"])


def units(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-16 units of UTF-8 texts in lower case, and row bounds in units."""
    size = np.concatenate([[0], np.cumsum(((data & 0xC0) != 0x80).astype(np.int64) + (data >= 0xF0))])[bounds]
    out = np.frombuffer(data.tobytes().decode("utf-8", "replace").encode("utf-16-le", "replace"), "<u2")
    if len(out) != size[-1]:  # not UTF-8: bytes that don't belong are one unit each, row by row
        rows = [np.frombuffer(data[a:b].tobytes().decode("utf-8", "replace").encode("utf-16-le", "replace"), "<u2") for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
        out, size = np.concatenate([np.zeros(0, "<u2"), *rows]), np.concatenate([[0], np.cumsum([len(r) for r in rows])])
    return _LOWER[out], size


def grams(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The packed n-gram ending at each unit, and its row; a text begins after ORDER-1 spaces.

    Runs of white space count once: units of a run after its first have no n-gram, nor has white space that begins a text.
    """
    code, own = units(data, bounds)
    blank = code == 32
    keep = np.ones(len(code), bool)
    keep[1:] = ~(blank[1:] & blank[:-1])
    begins = own[:-1][np.diff(own) > 0]
    keep[begins] = ~blank[begins]
    at = np.flatnonzero(keep)
    row = np.searchsorted(own, at, "right") - 1
    code = code[at].astype(np.uint64)
    n = len(code)
    out = code.copy()
    position = np.arange(n) - np.searchsorted(row, row) if n else np.zeros(0, np.int64)
    for k in range(1, ORDER):
        older = np.full(n, 32, np.uint64)
        older[k:] = np.where(position[k:] >= k, code[: n - k], np.uint64(32)) if n > k else older[k:]
        out |= older << np.uint64(BITS * k)
    return out, row


def entry_hash(packed: np.ndarray, order: int, slot: int | np.ndarray, context: bool) -> np.ndarray:
    """Hash of an n-gram (or, as context, of what stands before one) in the model numbered ``slot``."""
    salt = ts.mix(np.atleast_1d(np.asarray(slot, np.uint64)) * np.uint64(16) + np.uint64(order * 2 + context + 1))
    return ts.mix(packed ^ salt)


def _groups(keys: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.zeros(0, np.int64)


def discounts(n: list[float]) -> np.ndarray:
    """The three discounts of modified Kneser-Ney from how many counts are 1, 2, 3 and 4; fixed fractions where these are too few."""
    y = n[0] / (n[0] + 2 * n[1]) if n[0] and n[1] else 0.5
    return np.array([min(max(k + 1 - (k + 2) * y * n[k + 1] / n[k] if n[k] else 0.5 * (k + 1), 0.05), k + 0.95) for k in range(3)])


def kneser_ney(packed: np.ndarray, counts: np.ndarray) -> dict[tuple[int, bool], tuple[np.ndarray, np.ndarray]]:
    """Interpolated modified Kneser-Ney: for each order, n-grams with log10 probability (False) and contexts with log10 back-off weight (True).

    Lower orders use the numbers of distinct left neighbours; below single units all units seen and one more are equally likely.
    """
    order = np.argsort(packed)
    levels = [(packed[order], counts[order].astype(np.float64))]
    for k in range(ORDER - 1, 0, -1):
        short = np.sort(levels[-1][0] & _MASK[k])
        first = _groups(short)
        levels.append((short[first], np.diff(np.append(first, len(short))).astype(np.float64)))
    out = {}
    below, p = np.zeros(1, np.uint64), np.array([1.0 / (len(levels[-1][0]) + 1)])
    for k in range(1, ORDER + 1):
        keys, c = levels[ORDER - k]
        context = keys >> np.uint64(BITS)
        first = _groups(context)
        size = np.diff(np.append(first, len(context)))
        cut = discounts([float((c == j).sum()) for j in (1, 2, 3, 4)])[np.minimum(c, 3).astype(np.int64) - 1]
        total = np.add.reduceat(c, first)
        back = np.add.reduceat(cut, first) / total
        lower = p[np.searchsorted(below, keys & _MASK[k - 1])]
        p = (c - cut) / np.repeat(total, size) + np.repeat(back, size) * lower
        below = keys
        out[k, False] = keys, np.log10(p)
        out[k - 1, True] = context[first], np.log10(back)
    out[0, False] = np.zeros(1, np.uint64), np.log10([1.0 / (len(levels[-1][0]) + 1)])
    return out


@dataclass(frozen=True)
class Table:
    """Sorted hashes of the entries of all models of a round, and the value of each."""

    hashes: np.ndarray
    values: np.ndarray

    @staticmethod
    def of(models: dict[int, dict[tuple[int, bool], tuple[np.ndarray, np.ndarray]]]) -> Table:
        parts = [(entry_hash(keys, k, slot, context), values) for slot, m in models.items() for (k, context), (keys, values) in m.items()]
        h = np.concatenate([np.zeros(0, np.uint64), *(p[0] for p in parts)])
        v = np.concatenate([np.zeros(0), *(p[1] for p in parts)])
        order = np.argsort(h)
        return Table(h[order], v[order].astype(np.float32))

    def index(self) -> Finder:
        return Finder(self)


class Finder:
    """Search in a table: the upper bits of a hash lead to its few neighbours in the sorted array."""

    def __init__(self, table: Table):
        self.hashes, self.values = table.hashes, table.values
        bits = max(1, int(len(self.hashes)).bit_length())
        self.shift = np.uint64(64 - bits)
        self.starts = np.full((1 << bits) + 1, len(self.hashes), np.int32)
        for lo in range(0, 1 << bits, 1 << 18):  # piece by piece: a worker has little memory beside the table
            some = np.arange(lo, min(lo + (1 << 18), 1 << bits), dtype=np.uint64)
            self.starts[lo : lo + len(some)] = np.searchsorted(self.hashes, some << self.shift)

    def __call__(self, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Values, and which hashes are there."""
        b = (wanted >> self.shift).astype(np.int64)
        at, end = self.starts[b], self.starts[b + 1]
        found = np.zeros(len(wanted), bool)
        out = np.zeros(len(wanted), np.float32)
        left = np.flatnonzero(at < end)
        while len(left):
            here = at[left]
            hit = self.hashes[here] == wanted[left]
            found[left[hit]] = True
            out[left[hit]] = self.values[here[hit]]
            left = left[~hit]
            at[left] += 1
            left = left[at[left] < end[left]]
        return out, found


def log_probabilities(find: Finder, packed: np.ndarray, slot: np.ndarray) -> np.ndarray:
    """log10 probability of the last unit of each n-gram after the others; NaN where the model has nothing."""
    out, known = find(entry_hash(packed, ORDER, slot, False))
    out = out.astype(np.float64)
    left = np.flatnonzero(~known)
    for k in range(ORDER - 1, -1, -1):  # the shorter n-gram, weighed by the longer one's context
        if not len(left):
            break
        own, s = packed[left], slot[left]
        weight, _ = find(entry_hash((own >> np.uint64(BITS)) & _MASK[k], k, s, True))
        value, known = find(entry_hash(own & _MASK[k], k, s, False))
        out[left] += weight
        out[left[known]] += value[known]
        left = left[~known]
    out[left] = np.nan
    return out


@dataclass(frozen=True)
class Round:
    """Models that are shared together: slot of each (language, fold)."""

    slots: dict[tuple[str | None, int], int]
    table: Table


@dataclass(frozen=True)
class QualityModel:
    """Stored n-gram counts (lang, gram, n0...), how many reference texts each language has, and its bands.

    Languages that are in ``own`` have models of their own; all others are judged by the models of all languages.
    """

    counts: DataFrame
    entries: dict[str | None, int]
    own: frozenset[str | None]
    common: bool
    bands: dict[str | None, tuple[float, float]] = field(default_factory=dict)
    everyone: tuple[float, float] = (-np.inf, np.inf)

    def large(self) -> list[str | None]:
        """Languages whose models are too large to share."""
        return [name for name in sorted(self.own, key=_by_name) if self.entries[name] > MAX_ENTRIES]

    def rounds(self) -> Iterator[Round]:
        """The models of the languages that can be shared, some at a time."""
        held: list[str | None] = []
        size = 0
        for name in sorted(self.own - set(self.large()), key=_by_name):
            n = self.entries[name]
            if held and size + n > MAX_ENTRIES:
                yield self._of(held)
                held, size = [], 0
            held.append(name)
            size += n
        if held:
            yield self._of(held)

    def merged(self) -> DataFrame:
        """The counts of all languages together."""
        return stored(self.counts.groupBy("gram").agg(*[F.sum(f"n{f}").alias(f"n{f}") for f in range(FOLDS)]), "quality-all")

    def _of(self, names: list[str | None]) -> Round:
        some = self.counts.filter(_among("lang", names)).select("lang", "gram", *[f"n{f}" for f in range(FOLDS)]).toArrow()  # MAX_ENTRIES rows at most
        lang = some.column("lang").combine_chunks().dictionary_encode()
        at = np.asarray(lang.indices.fill_null(-1))
        known = {x: k for k, x in enumerate(lang.dictionary.to_pylist())}
        return _round({name: some.take(pa.array(np.flatnonzero(at == (-1 if name is None else known.get(name, -2))))) for name in names})


def _by_name(name: str | None) -> tuple[bool, str | None]:
    return name is not None, name


def _among(column: str, names: list[str | None]) -> Column:
    return F.coalesce(F.col(column).isin([x for x in names if x is not None]), F.lit(False)) | (F.col(column).isNull() if None in names else F.lit(False))


def _round(tables: dict[str | None, pa.Table]) -> Round:
    """For each language and fold the model of the counts of the other folds, where these have any."""
    models, slots = {}, {}
    for name, t in tables.items():
        gram = np.asarray(t.column("gram").combine_chunks()).view(np.uint64)
        each = np.stack([np.asarray(t.column(f"n{f}").combine_chunks()) for f in range(FOLDS)]) if len(t) else np.zeros((FOLDS, 0), np.int64)
        for fold in range(FOLDS):
            others = each.sum(axis=0) - each[fold]
            if (others > 0).any():
                slots[name, fold] = len(slots)
                models[slots[name, fold]] = kneser_ney(gram[others > 0], others[others > 0])
    return Round(slots, Table.of(models))


def _fold(text: Column) -> Column:
    return F.pmod(F.xxhash64(text), F.lit(FOLDS)).cast("int")


class _Tally:
    """Counts of n-grams of a task by language and fold, sent on whenever they grow large."""

    def __init__(self, limit: int = 500_000):
        self.limit, self.held, self.size, self.texts = limit, {}, 0, {}

    def add(self, lang: str | None, fold: int, keys: np.ndarray, texts: int) -> Iterator[pa.RecordBatch]:
        keys = np.sort(keys)
        first = _groups(keys)
        self.held.setdefault((lang, fold), []).append((keys[first], np.diff(np.append(first, len(keys)))))
        self.texts[lang] = self.texts.get(lang, 0) + texts
        self.size += len(first)
        if self.size > self.limit:
            self._merge()
            if self.size > self.limit // 2:
                yield from self.send()

    def _merge(self) -> None:
        self.size = 0
        for of, parts in self.held.items():
            if len(parts) > 1:
                keys, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
                order = np.argsort(keys)
                keys = keys[order]
                first = _groups(keys)
                self.held[of] = [(keys[first], np.add.reduceat(counts[order], first) if len(first) else counts)]
            self.size += len(self.held[of][0][0])

    def send(self) -> Iterator[pa.RecordBatch]:
        """Rows of n-grams, and one row without an n-gram that counts the texts."""
        self._merge()
        for lang, texts in self.texts.items():
            folds = {f: self.held.pop((lang, f))[0] for f in range(FOLDS) if (lang, f) in self.held}
            keys = np.unique(np.concatenate([np.zeros(0, np.uint64), *(k for k, _ in folds.values())]))
            counts = np.zeros((FOLDS, len(keys)), np.int64)
            for f, (own, n) in folds.items():
                counts[f, np.searchsorted(keys, own)] = n
            for lo in range(0, len(keys), 100_000):
                some = slice(lo, lo + 100_000)
                yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * len(keys[some]), pa.string()), "gram": pa.array(keys[some].view(np.int64)), **{f"n{f}": counts[f, some] for f in range(FOLDS)}})
            yield pa.RecordBatch.from_pydict({"lang": pa.array([lang], pa.string()), "gram": pa.array([None], pa.int64()), **{f"n{f}": [texts if f == 0 else 0] for f in range(FOLDS)}})
        self.held, self.texts, self.size = {}, {}, 0


def _languages(column: pa.Array) -> tuple[np.ndarray, list[str | None]]:
    """A number for each row's language, and the languages by number (null is the last)."""
    code = column.dictionary_encode()
    names = code.dictionary.to_pylist()
    return np.asarray(code.indices.fill_null(len(names))), [*names, None]


def count_grams(docs: DataFrame, lang: str = "lang", text: str = "text") -> DataFrame:
    """n-grams of all reference texts by language and fold: lang, gram, n0...; rows without a gram count the texts (n0)."""
    importable(docs.sparkSession)
    x = F.col(text).cast("string")
    names = ", ".join(f"n{f} long" for f in range(FOLDS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally = _Tally()
        for batch in batches:
            data, bounds = ts.text_bytes(batch.column(2))
            number, languages = _languages(batch.column(0))
            folds = np.asarray(batch.column(1))
            for lo, hi in ts.portions(bounds, _HELD_BYTES):
                d, b = ts.cut(data, bounds, lo, hi)
                pair = np.where(is_reference(plain_rules(d, b)), number[lo:hi] * FOLDS + folds[lo:hi], -1)
                g, row = grams(d, b)
                of = pair[row]
                for p in np.unique(pair[pair >= 0]).tolist():
                    yield from tally.add(languages[p // FOLDS], p % FOLDS, g[of == p], int((pair == p).sum()))
        yield from tally.send()

    rows = docs.select(F.col(lang).cast("string").alias("lang"), _fold(x).alias("fold"), x.alias("x")).mapInArrow(returning(run), f"lang string, gram long, {names}")
    return rows.groupBy("lang", "gram").agg(*[F.sum(f"n{f}").alias(f"n{f}") for f in range(FOLDS)])


def _scored(docs: DataFrame, model: QualityModel, lang: str, text: str, keep: tuple[str, ...], pooled: bool) -> DataFrame:
    """Kept columns, __lang, __same (hash of the text), the plain counts, __reference and log_ppl.

    Without ``pooled``, texts of languages with models of their own; with it, all texts by the models of all languages.
    """
    spark = docs.sparkSession
    importable(spark)
    x = F.col(text).cast("string")
    held = len(keep)
    source = docs.select(*[F.col(c).alias(f"__k{i}") for i, c in enumerate(keep)], F.col(lang).cast("string").alias("__lang"), F.xxhash64(x).alias("__same"), _fold(x).alias("__fold"), x.alias("__text"))
    at = held + 3
    if text in keep and docs.schema[text].dataType.simpleString() == "string":  # a kept text travels once
        source, at = source.drop("__text"), keep.index(text)
    made = "__lang string, __same long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, __reference boolean, log_ppl double"
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema[:held]), made])
    parts: list[DataFrame] = []

    def share(one: Round, rows: DataFrame) -> None:
        parts.append(rows.mapInArrow(returning(_scorer(spark.sparkContext.broadcast(one), held, at, pooled)), schema))

    if pooled:
        merged = model.merged()
        if merged.count() > MAX_ENTRIES:
            parts.append(_asking(source, merged, held, at, pooled, schema))
        else:
            share(_round({None: merged.toArrow()}), source)
    else:
        for one in model.rounds():
            share(one, source.filter(_among("__lang", sorted({name for name, _ in one.slots}, key=_by_name))))
        if large := model.large():
            parts.append(_asking(source.filter(_among("__lang", large)), model.counts.filter(_among("lang", large)), held, at, pooled, schema))
    return reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], schema)


#: Gives log10 probabilities of n-grams, by language number and fold of each (NaN: no model), for languages of these names.
Lookup = Callable[[np.ndarray, np.ndarray, np.ndarray, list[str | None]], np.ndarray]


def _score_rows(batch: pa.RecordBatch, held: int, at: int, lookup: Lookup) -> Iterator[pa.RecordBatch]:
    """The plain counts and the log perplexity of each text of a batch (kept columns, language, hash, fold; the text is column ``at``)."""
    data, bounds = ts.text_bytes(batch.column(at))
    number, languages = _languages(batch.column(held))
    folds = np.asarray(batch.column(held + 2))
    for lo, hi in ts.portions(bounds, _HELD_BYTES):
        d, b = ts.cut(data, bounds, lo, hi)
        rules = plain_rules(d, b)
        reference = is_reference(rules)
        g, row = grams(d, b)
        of = ts.per_row(row, hi - lo)
        log_p = lookup(g, number[lo:hi][row], folds[lo:hi][row], languages)
        sums, n = np.diff(np.concatenate([[0.0], np.cumsum(log_p)])[of]) if not np.isnan(log_p).any() else np.bincount(row, log_p, hi - lo), np.diff(of)
        known = (n > 0) & ~np.isnan(sums)
        ppl = np.where(known, -sums / np.maximum(n, 1), 0.0)
        del rules["n_lines"]
        cols = {f"__k{i}": batch.column(i).slice(lo, hi - lo) for i in range(held)} | {"__lang": batch.column(held).slice(lo, hi - lo), "__same": batch.column(held + 1).slice(lo, hi - lo)}
        yield pa.RecordBatch.from_pydict(cols | {k: pa.array(v) for k, v in rules.items()} | {"__reference": pa.array(reference), "log_ppl": pa.array(ppl, mask=~known)})


def _scorer(shared, held: int, at: int, pooled: bool):  # noqa: ANN001, ANN202
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one: Round = shared.value
        find = one.table.index()

        def lookup(g: np.ndarray, number: np.ndarray, fold: np.ndarray, languages: list[str | None]) -> np.ndarray:
            slot_of = np.array([[one.slots.get((None if pooled else name, f), -1) for f in range(FOLDS)] for name in languages])
            slot = slot_of[number, fold]
            return np.where(slot >= 0, log_probabilities(find, g, slot.astype(np.uint64)), np.nan)

        for batch in batches:
            yield from _score_rows(batch, held, at, lookup)

    return run


def _model_name(lang: str, pooled: bool) -> Column:
    """The model of a row as a value that is never null."""
    return F.lit("") if pooled else F.coalesce(F.concat(F.lit("="), F.col(lang)), F.lit(""))


def _asking(source: DataFrame, counts: DataFrame, held: int, at: int, pooled: bool, schema: str) -> DataFrame:
    """Scores by models that no task holds: each block of texts gets the probabilities of its distinct n-grams."""
    texts = stored(_blocks(source, at), "quality-texts")
    asked = stored(_asked(texts.withColumn("__model", _model_name("__lang", pooled)).select("__model", "__block", source.columns[at])), "quality-asked")
    known = counts.select(_model_name("lang", pooled).alias("model"), "gram", *[f"n{f}" for f in range(FOLDS)])
    replies = asked.join(probabilities(known, asked), ["model", "gram"]).withColumnRenamed("block", "__block")

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        names = right.column("model").combine_chunks().dictionary_encode()
        code, gram = np.asarray(names.indices), np.asarray(right.column("gram").combine_chunks()).view(np.uint64)
        p = np.stack([right.column(f"p{f}").combine_chunks().to_numpy(zero_copy_only=False) for f in range(FOLDS)], axis=1)
        tables = {}
        for k, name in enumerate(names.dictionary.to_pylist()):
            own = np.flatnonzero(code == k)
            own = own[np.argsort(gram[own])]
            tables[name] = gram[own], np.log10(p[own])

        def lookup(g: np.ndarray, number: np.ndarray, fold: np.ndarray, languages: list[str | None]) -> np.ndarray:
            out = np.full(len(g), np.nan)
            for k, name in enumerate(languages):
                own = np.flatnonzero(number == k)
                if not len(own):
                    continue
                keys, logs = tables["" if pooled or name is None else f"={name}"]
                place = np.minimum(np.searchsorted(keys, g[own]), len(keys) - 1)
                if not np.array_equal(keys[place], g[own]):
                    raise RuntimeError("a block got answers to other questions than its own")
                out[own] = logs[place, fold[own]]
            return out

        return pa.Table.from_batches([made for batch in left.to_batches() if batch.num_rows for made in _score_rows(batch, held, at, lookup)])

    return texts.groupBy("__block").cogroup(replies.groupBy("__block")).applyInArrow(run, schema)


def _blocks(source: DataFrame, at: int) -> DataFrame:
    """Rows with the number of their block: consecutive rows of a task, of about ``BLOCK_BYTES``."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, size = TaskContext.get().partitionId() << 32, 0
        for batch in batches:
            _, bounds = ts.text_bytes(batch.column(at))
            numbers = np.empty(batch.num_rows, np.int64)
            for k, n in enumerate(np.diff(bounds).tolist()):
                if size and size + n > BLOCK_BYTES:
                    block, size = block + 1, 0
                size += n + 1
                numbers[k] = block
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(numbers)], names=[*batch.schema.names, "__block"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema)
    return source.mapInArrow(deal, f"{fields}, __block long")


def _asked(texts: DataFrame) -> DataFrame:
    """Distinct n-grams of each block and model (parts of a block that different tasks read ask for themselves): model, gram, block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own: dict[str, np.ndarray] = {}
        current = None

        def send() -> Iterator[pa.RecordBatch]:
            for name, keys in own.items():
                for lo in range(0, len(keys), 100_000):
                    some = keys[lo : lo + 100_000]
                    yield pa.RecordBatch.from_pydict({"model": pa.array([name] * len(some), pa.string()), "gram": pa.array(some.view(np.int64)), "block": np.full(len(some), current, np.int64)})
            own.clear()

        for batch in batches:
            data, bounds = ts.text_bytes(batch.column(2))
            number, names = _languages(batch.column(0))
            blocks = np.asarray(batch.column(1))
            cuts = [0, *(np.flatnonzero(np.diff(blocks)) + 1).tolist(), batch.num_rows] if batch.num_rows else [0]
            for first, last in zip(cuts[:-1], cuts[1:], strict=True):
                if current != int(blocks[first]):
                    yield from send()
                    current = int(blocks[first])
                for lo, hi in ts.portions(bounds[first : last + 1], _HELD_BYTES):
                    g, row = grams(*ts.cut(data, bounds, first + lo, first + hi))
                    of = number[first + lo : first + hi][row]
                    for k in np.unique(of).tolist():
                        own[names[k]] = np.union1d(own.get(names[k], np.zeros(0, np.uint64)), g[of == k])
        yield from send()

    return texts.mapInArrow(returning(run), "model string, gram long, block long").distinct()


def probabilities(counts: DataFrame, asked: DataFrame) -> DataFrame:
    """Interpolated modified Kneser-Ney over tables: for each n-gram counted or asked for, its probability by the model of each fold (null: no model).

    ``counts`` has model, gram and n0...; what is only asked for counts zero.  No group of a step is larger than the number of units.
    """
    folds = range(FOLDS)
    every = reduce(lambda x, y: x + y, [F.col(f"n{f}") for f in folds])
    zero = [F.lit(0).cast("long").alias(f"c{f}") for f in folds]
    top = counts.select("model", "gram", *[(every - F.col(f"n{f}")).alias(f"c{f}") for f in folds]).unionByName(asked.select("model", "gram", *zero))
    levels = {ORDER: stored(top.groupBy("model", "gram").agg(*[F.sum(f"c{f}").alias(f"c{f}") for f in folds]), "quality-level")}
    for k in range(ORDER - 1, 0, -1):
        shorter = F.col("gram").bitwiseAND(F.lit(int(_MASK[k])))
        levels[k] = stored(levels[k + 1].groupBy("model", shorter.alias("gram")).agg(*[F.sum((F.col(f"c{f}") > 0).cast("long")).alias(f"c{f}") for f in folds]), "quality-level")
    below = None
    for k in range(1, ORDER + 1):
        sums = levels[k].groupBy("model").agg(*[F.sum((F.col(f"c{f}") == j).cast("long")).alias(f"n{f}_{j}") for f in folds for j in (1, 2, 3, 4)], *[F.sum((F.col(f"c{f}") > 0).cast("long")).alias(f"v{f}") for f in folds])
        rows = []
        for r in sums.toLocalIterator():  # one row a model
            cut = [discounts([float(r[f"n{f}_{j}"]) for j in (1, 2, 3, 4)]).tolist() for f in folds]
            rows.append((r.model, *[x for c in cut for x in c], *[1.0 / (r[f"v{f}"] + 1) if r[f"v{f}"] else None for f in folds]))
        fields = ["model string", *[f"d{f}_{j} double" for f in folds for j in (1, 2, 3)], *[f"u{f} double" for f in folds]]
        fixed = F.broadcast(counts.sparkSession.createDataFrame(rows, ", ".join(fields)))  # one row a model
        context = W.partitionBy("model", F.shiftrightunsigned("gram", BITS))
        cut = {f: F.when(F.col(f"c{f}") == 0, 0.0).when(F.col(f"c{f}") == 1, F.col(f"d{f}_1")).when(F.col(f"c{f}") == 2, F.col(f"d{f}_2")).otherwise(F.col(f"d{f}_3")) for f in folds}
        own = levels[k].join(fixed, "model")
        own = own.select("model", "gram", *[F.col(f"u{f}") for f in folds], *[(F.col(f"c{f}") - cut[f]).alias(f"a{f}") for f in folds], *[F.sum(f"c{f}").over(context).alias(f"t{f}") for f in folds], *[F.sum(cut[f]).over(context).alias(f"b{f}") for f in folds])
        if below is None:
            own = own.withColumnsRenamed({f"u{f}": f"l{f}" for f in folds})
        else:
            lower = below.select("model", F.col("gram").alias("short"), *[F.col(f"p{f}").alias(f"l{f}") for f in folds])
            own = own.withColumn("short", F.col("gram").bitwiseAND(F.lit(int(_MASK[k - 1])))).join(lower, ["model", "short"])
        mixed = [F.when(F.col(f"t{f}") > 0, (F.col(f"a{f}") + F.col(f"b{f}") * F.col(f"l{f}")) / F.col(f"t{f}")).otherwise(F.col(f"l{f}")).alias(f"p{f}") for f in folds]
        below = stored(own.select("model", "gram", *mixed), "quality-probabilities")
    return below


def _histograms(scored: DataFrame, by: Column) -> dict[str | None, np.ndarray]:
    """Reference texts by language and perplexity; equal texts count once, so a crowd of copies widens no band."""
    once = scored.filter("__reference and log_ppl is not null").select(by.alias("lang"), "__same", "log_ppl").dropDuplicates(["lang", "__same"])
    binned = once.groupBy("lang", F.least(F.floor(F.col("log_ppl") / BIN), F.lit(BINS)).cast("int").alias("bin")).agg(F.count("*").alias("n")).toArrow()  # languages with models x BINS at most
    out: dict[str | None, np.ndarray] = {}
    for r in binned.to_pylist():
        out.setdefault(r["lang"], np.zeros(BINS + 1))[r["bin"]] += r["n"]
    return out


def band(h: np.ndarray, spread: float = SPREAD, floor: float = FLOOR) -> tuple[float, float]:
    """Median plus and minus max(spread x sigma, floor); sigma is half the distance of the 16 % and 84 % quantiles."""
    c = np.cumsum(h) / h.sum()
    low, mid, high = (float(np.searchsorted(c, q)) * BIN for q in (0.16, 0.5, 0.84))
    half = max(spread * (high - low) / 2, floor)
    return mid - half, mid + half + BIN


def fit(docs: DataFrame, lang: str = "lang", text: str = "text", least_docs: int = 50) -> QualityModel:
    """Counts over all reference texts, stored; which languages have models of their own."""
    counts = stored(count_grams(docs, lang, text), "quality-grams")
    sizes = counts.groupBy("lang").agg(F.sum(F.col("gram").isNotNull().cast("long")).alias("entries"), F.sum(F.when(F.col("gram").isNull(), F.col("n0"))).alias("texts")).filter(F.col("texts") >= least_docs)
    entries = {r.lang: int(r.entries) for r in sizes.toLocalIterator()}  # a row for each language of least_docs texts or more
    return QualityModel(counts.filter("gram is not null"), entries, frozenset(entries), True)


def verdicts(docs: DataFrame, model: QualityModel, lang: str = "lang", text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Kept columns, the plain counts, base_failed, log_ppl (log10 perplexity a unit; null without units or model) and kept.

    Texts are scored once and stored; the bands come from that and turn it into verdicts.
    """
    own = stored(_scored(docs, model, lang, text, keep, False), "quality-scores")
    bands = {name: band(h) for name, h in _histograms(own, F.col("__lang")).items()}
    rest = docs.filter(~_among(lang, sorted(model.own, key=_by_name)))
    if not rest.isEmpty():
        every = _histograms(_scored(docs, model, lang, text, (), True), F.lit("")).get("")
        everyone = band(every) if every is not None else (-np.inf, np.inf)
        pooled = _scored(rest, model, lang, text, keep, True).withColumn("__low", F.lit(everyone[0])).withColumn("__high", F.lit(everyone[1]))
    else:
        pooled = None
    limits = docs.sparkSession.createDataFrame([(k, *v) for k, v in bands.items()], "__l string, __low double, __high double")
    judged = own.join(F.broadcast(limits), F.col("__lang").eqNullSafe(F.col("__l")), "left").drop("__l")  # one row a language with a model
    both = judged if pooled is None else judged.unionByName(pooled)
    inside = F.col("log_ppl").isNull() | F.col("__low").isNull() | ((F.col("log_ppl") >= F.col("__low")) & (F.col("log_ppl") <= F.col("__high")))
    out = both.withColumn("kept", ~F.col("base_failed") & inside).drop("__low", "__high", "__lang", "__same", "__reference")
    return out.withColumnsRenamed({f"__k{i}": c for i, c in enumerate(keep)})


def judge(docs: DataFrame, lang: str = "lang", text: str = "text", key: str = "doc_id") -> DataFrame:
    """Fit on all documents and judge each: key, the five counts, base_failed, log_ppl, kept."""
    own = docs.select(F.col(key).alias("__key"), F.col(lang).cast("string").alias("__in_lang"), F.col(text).cast("string").alias("__in_text"))
    return verdicts(own, fit(own, "__in_lang", "__in_text"), "__in_lang", "__in_text", ("__key",)).withColumnRenamed("__key", key)


def keep_good(docs: DataFrame, lang: str = "lang", text: str = "text") -> DataFrame:
    """The documents that are kept, with all their columns."""
    own = [f"__in{i}" for i in range(len(docs.columns))]  # names of the input may be those of the counts
    renamed = docs.toDF(*own)
    at = dict(zip(docs.columns, own, strict=True))
    judged = verdicts(renamed, fit(renamed, at[lang], at[text]), at[lang], at[text], tuple(own))
    return judged.filter("kept").select(*own).toDF(*docs.columns)
