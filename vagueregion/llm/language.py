"""Language identification by cross-parsing entropy over suffix automata.

For each language a bounded sample of labelled text is turned into a suffix
automaton (one, over all sampled texts).  A text is parsed greedily into
phrases: a phrase is the longest run of characters from its start that occurs
somewhere in the sample; the next begins behind it.  Few phrases a character
mean that the text repeats what the language has.  A phrase costs as many bits
as it takes to point into the sample, so phrases a character times log2 of the
sample's length estimate the cross-entropy; the language with the lowest wins.

Texts are parsed in blocks of ``BLOCK`` characters side by side, so that long
texts don't stall the others.  A block is first parsed as if a phrase began
with it; then the true entry, where the phrase from the block before ends, is
followed until it meets a phrase start of the first parse, from where both are
the same.  This is repeated until no entry changes, so the phrases are those of
the uncut text.

Every language has an alphabet of its own: all code points of its sample, in
any script; others match nothing.  The sample is the only bound: at most ``sample_chars`` characters a language,
from the labelled rows with the lowest hashes of their own.  Everything else
sees every document whole.

Defined results: ``und`` with score 0 for a null text, a text without a
letter, or when there is nothing to learn from; equal phrase counts go to the
alphabetically first language; repeated rows give repeated results.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window as W, functions as F

from vagueregion.session import importable

from . import textscan as ts
from .batches import PORTION, returning

BLOCK = 1024
#: Bound on all automata together: characters of samples, shared by the languages.
TOTAL_CHARS = 512_000
#: Alphabets up to this size have a full table of transitions; larger ones a hash table.
DENSE = 160


@dataclass(frozen=True)
class Automaton:
    """Transitions from state and symbol; state 0 is the start.  The symbol ``width`` - 1 stands for all that the sample lacks.

    Dense: go[state * width + symbol] is the next state, or -1.  Sparse: ``keys`` holds state * width + symbol where there is
    a transition, in slots of an open hash table, and go the next state of the same slot.
    bits: log2 of the sample's length, what one phrase costs.  letters: the sample's code points, ascending.
    """

    go: np.ndarray
    width: int
    bits: float
    letters: np.ndarray | None = None
    keys: np.ndarray | None = None

    def step(self, state: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        key = state * self.width + symbol
        if self.keys is None:
            return self.go[key]
        out = np.full(len(key), -1, np.int32)
        mask = len(self.keys) - 1
        at = (ts.mix(key.astype(np.uint64)) & np.uint64(mask)).astype(np.int64)
        left = np.arange(len(key))
        while len(left):
            found = self.keys[at]
            hit = found == key[left]
            out[left[hit]] = self.go[at[hit]]
            more = ~hit & (found >= 0)
            left, at = left[more], (at[more] + 1) & mask
        return out


@dataclass(frozen=True)
class LanguageModel:
    names: list[str]
    automata: list[Automaton]


def automaton(codes: np.ndarray, width: int, bits: float, letters: np.ndarray | None = None) -> Automaton:
    """The automaton of all substrings, with a full or a hashed table."""
    moves = suffix_automaton(codes)
    key = np.array([state * width + c for state, own in enumerate(moves) for c in own], np.int64)
    to = np.array([v for own in moves for v in own.values()], np.int32)
    if width <= DENSE:
        table = np.full(len(moves) * width, -1, np.int32)
        table[key] = to
        return Automaton(table, width, bits, letters)
    size = 1 << int(2 * len(key)).bit_length()
    keys, go = np.full(size, -1, np.int64), np.zeros(size, np.int32)
    at = (ts.mix(key.astype(np.uint64)) & np.uint64(size - 1)).astype(np.int64)
    left = np.arange(len(key))
    while len(left):
        slot = at[left]
        free = keys[slot] < 0
        _, first = np.unique(slot[free], return_index=True)  # one newcomer a slot
        won = left[free][first]
        keys[at[won]], go[at[won]] = key[won], to[won]
        lost = np.ones(len(key), bool)
        lost[won] = False
        left = left[lost[left]]
        at[left] = (at[left] + 1) & (size - 1)
    return Automaton(go, width, bits, letters, keys)


def suffix_automaton(codes: np.ndarray) -> list[dict[int, int]]:
    """Transitions of each state of the automaton of all substrings; a code of -1 ends a text (no phrase crosses it)."""
    go: list[dict[int, int]] = [{}]
    link, length, last = [-1], [0], 0
    for c in codes.tolist():
        if c < 0:
            last = 0
            continue
        if c in go[last]:
            # a text that repeats what is there already: move on, splitting where lengths differ
            q = go[last][c]
            if length[q] == length[last] + 1:
                last = q
                continue
            copy = len(go)
            go.append(go[q].copy())
            link.append(link[q])
            length.append(length[last] + 1)
            p = last
            while p >= 0 and go[p].get(c) == q:
                go[p][c] = copy
                p = link[p]
            link[q] = copy
            last = copy
            continue
        cur = len(go)
        go.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and c not in go[p]:
            go[p][c] = cur
            p = link[p]
        if p >= 0:
            q = go[p][c]
            if length[q] == length[p] + 1:
                link[cur] = q
            else:
                copy = len(go)
                go.append(go[q].copy())
                link.append(link[q])
                length.append(length[p] + 1)
                while p >= 0 and go[p].get(c) == q:
                    go[p][c] = copy
                    p = link[p]
                link[q] = link[cur] = copy
        last = cur
    return go


def _parse(a: Automaton, symbols: np.ndarray, starts: np.ndarray, stops: np.ndarray, ends: np.ndarray, known: np.ndarray, marks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Phrase starts of each block from a position on, set in ``marks``; all blocks side by side.

    A parse ends with the phrase that reaches its block's stop (or its text's end), or where it meets a start in ``known``.
    Returns where it ended: the next block's entry, or the start it met, and whether it met one.
    """
    at, state = starts.copy(), np.zeros(len(starts), np.int64)
    out, met = starts.copy(), np.zeros(len(starts), bool)
    live = np.flatnonzero(at < stops)
    while len(live):
        fresh = live[state[live] == 0]
        if len(fresh):
            same = known[at[fresh]]
            met[fresh[same]] = True
            out[fresh[same]] = at[fresh[same]]
            fresh = fresh[~same]
            live = live[~met[live]]
        marks[at[fresh]] = True
        to = a.step(state[live], symbols[at[live]])
        alone = (to < 0) & (state[live] == 0)  # a character that no sample has is a phrase
        at[live[(to >= 0) | alone]] += 1
        state[live] = np.maximum(to, 0)
        over = (at[live] >= ends[live]) | ((state[live] == 0) & (at[live] >= stops[live]))
        out[live[over]] = at[live[over]]
        live = live[~over]
    return out, met


def _sweep(a: Automaton, symbols: np.ndarray, begin: np.ndarray, stops: np.ndarray, ends: np.ndarray, marks: np.ndarray) -> np.ndarray:
    """All blocks parsed from their beginnings, in step and longest first, so that the finished ones fall away; returns the next blocks' entries."""
    order = np.argsort(begin - stops, kind="stable")
    at, left = begin[order], (stops - begin)[order]
    state = np.zeros(len(at), np.int64)
    longest = int(left.max(initial=0))
    alive = np.searchsorted(-left, -np.arange(longest), "left")  # blocks longer than each step
    marks[at] = True
    for step in range(longest):
        k = alive[step]
        here = at[:k] + step
        c = symbols[here]
        to = a.step(state[:k], c)
        stop = np.flatnonzero(to < 0)
        if len(stop):
            # a phrase ends before this character; the next begins with it, or is it alone if no sample has it
            marks[here[stop]] = True
            fresh = a.step(np.zeros(len(stop), np.int64), c[stop])
            to[stop] = np.maximum(fresh, 0)
            lone = here[stop[fresh < 0]] + 1
            marks[lone[lone < ends[order[stop[fresh < 0]]]]] = True
        state[:k] = to
    # phrases that go on beyond their block
    out = stops.copy()
    marks[stops[stops < ends]] = False
    inside = np.zeros(len(marks), bool)
    inside[begin] = True
    marks |= inside
    live = np.flatnonzero((state != 0) & (stops[order] < ends[order]))
    place = stops[order]
    while len(live):
        to = a.step(state[live], symbols[place[live]])
        state[live] = to
        live = live[to >= 0]
        place[live] += 1
        live = live[place[live] < ends[order[live]]]
    out[order] = place
    return out


def phrases(a: Automaton, symbols: np.ndarray, starts: np.ndarray, lengths: np.ndarray, block: int | None = None) -> np.ndarray:
    """Phrases of each text (its symbols stand at starts..starts+lengths, one text after the other)."""
    block = block or BLOCK
    n = -(-lengths // block)
    row = np.repeat(np.arange(len(starts)), n)
    begin = ts.stretch(np.zeros(len(starts), np.int64), n) * block + starts[row]
    ends = (starts + lengths)[row]
    stops = np.minimum(begin + block, ends)
    marks = np.zeros(len(symbols) + 1, bool)
    exits = _sweep(a, symbols, begin, stops, ends, marks)
    entry = begin.copy()
    inner = np.flatnonzero(row[1:] == row[:-1]) + 1  # blocks that go on from another
    while True:
        wrong = inner[entry[inner] != exits[inner - 1]]
        if not len(wrong):
            break
        entry[wrong] = exits[wrong - 1]
        late = wrong[entry[wrong] >= stops[wrong]]  # a phrase from before covers the whole block
        exits[late] = entry[late]
        rest = wrong[entry[wrong] < stops[wrong]]
        known = marks.copy()
        made = np.zeros(len(marks), bool)
        out, met = _parse(a, symbols, entry[rest], stops[rest], ends[rest], known, made)
        # starts before the meeting point (all, without one) are those of the new parse
        to = np.where(met, out, stops[rest])
        exits[rest[~met]] = out[~met]
        gone = np.concatenate([ts.stretch(begin[rest], to - begin[rest]), ts.stretch(begin[late], stops[late] - begin[late])])
        marks[gone] = False
        marks |= made
    total = np.concatenate([[0], np.cumsum(marks)])
    return total[starts + lengths] - total[starts]


def _points(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of UTF-8 bytes, and row bounds in code points."""
    lead = (data & 0xC0) != 0x80
    points = np.frombuffer(data.tobytes().decode("utf-8", "replace").encode("utf-32-le", "replace"), "<u4")
    own = np.concatenate([[0], np.cumsum(lead)])[bounds]
    return points, own


def _letter_table() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x30000)), bool, 0x30000)


_LETTER = _letter_table()


#: Lower case of each code point, where that is one code point.
_LOWER = np.array([ord(low) if len(low := chr(i).lower()) == 1 else i for i in range(0x110000)], np.uint32)


def learn(docs: DataFrame, lang: str = "lang", text: str = "text", key: str = "doc_id", trained: Column | None = None, sample_chars: int = 32_000, rows: int = 64) -> LanguageModel:
    """Automata from the labelled rows that ``trained`` selects (all by default).

    At most ``rows`` rows a language, those with the lowest hashes of text, give at most ``sample_chars`` characters
    (less where many languages share TOTAL_CHARS); the bound is all that comes to the driver.
    """
    importable(docs.sparkSession)
    own = docs.select(F.col(lang).cast("string").alias("lang"), F.col(text).cast("string").alias("text"), F.xxhash64(F.col(text).cast("string"), F.col(key).cast("string")).alias("h"), (F.lit(True) if trained is None else F.coalesce(trained, F.lit(False))).alias("t"))
    own = own.filter("t and lang is not null and text is not null and text rlike '[\\\\p{L}]{2}'")
    n_langs = own.agg(F.count_distinct("lang").alias("n")).first().n or 0
    each = max(1, min(sample_chars, TOTAL_CHARS // max(1, n_langs)))
    best = own.select("lang", F.substring("text", 1, each).alias("text"), "h").withColumn("r", F.row_number().over(W.partitionBy("lang").orderBy("h", "text"))).filter(F.col("r") <= rows)
    texts: dict[str, list[str]] = {}
    for r in best.orderBy("lang", "r").toLocalIterator():  # rows x TOTAL_CHARS characters at most
        texts.setdefault(r.lang, []).append(r.text)
    names = sorted(texts)
    automata = []
    for name in names:
        # rows take turns, so that no long one fills the sample
        share, got = max(256, each // max(1, len(texts[name]))), []
        for t in texts[name]:
            got.append(t[: share + max(0, each - sum(map(len, got)) - share * (len(texts[name]) - len(got)))])
        lowered = [_LOWER[np.frombuffer(t.encode("utf-32-le", "replace"), "<u4")] for t in got if t]
        letters = np.unique(np.concatenate(lowered)) if lowered else np.zeros(0, np.uint32)
        parts = [np.searchsorted(letters, x).astype(np.int64) for x in lowered]
        automata.append(automaton(_joined(parts), len(letters) + 1, float(np.log2(2 + sum(map(len, parts)))), letters))
    return LanguageModel(names, automata)


def _joined(parts: list[np.ndarray]) -> np.ndarray:
    return np.concatenate([x for p in parts for x in (p, np.array([-1]))]) if parts else np.zeros(0, np.int64)


def classify(model: LanguageModel, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index of the language of each row (-1: undetermined) and its score from 0 to 1."""
    n = len(bounds) - 1
    points, own = _points(data, bounds)
    letters = np.concatenate([[0], np.cumsum(_LETTER[np.minimum(points, len(_LETTER) - 1)])])
    known = np.diff(letters[own]) > 0
    if not model.names or not known.any():
        return np.full(n, -1), np.zeros(n)
    lowered = _LOWER[points]
    seen = np.flatnonzero(np.bincount(lowered, minlength=1))
    compact = np.zeros(0x110000, np.int32)
    compact[seen] = np.arange(len(seen), dtype=np.int32)
    place = compact[lowered]
    size = np.diff(own)
    rates = np.zeros((len(model.names), n))
    for k, a in enumerate(model.automata):
        symbol = np.minimum(np.searchsorted(a.letters, seen), max(0, len(a.letters) - 1))
        symbol = np.where(a.letters[symbol] == seen, symbol, a.width - 1) if len(a.letters) else np.zeros(len(seen), np.int64)
        rates[k] = phrases(a, symbol.astype(np.int32)[place], own[:-1], size) / np.maximum(size, 1) * a.bits
    best = np.argmin(rates, axis=0)
    low = rates.min(axis=0)
    # confidence: the best language's weight against all others, each weighed by its excess of phrases
    weight = np.exp(-12.0 * (rates / np.maximum(low, 1e-9) - 1.0))
    return np.where(known, best, -1), np.where(known, 1.0 / weight.sum(axis=0), 0.0)


def predict(docs: DataFrame, model: LanguageModel, text: str = "text", keep: tuple[str, ...] = ("doc_id",), made: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """Kept columns with the language and its score, named by ``made``; reads the text alone."""
    spark = docs.sparkSession
    importable(spark)
    shared = spark.sparkContext.broadcast(model)
    held = len(keep)
    source = docs.select(*[F.col(c).alias(f"__k{i}") for i, c in enumerate(keep)], F.col(text).cast("string").alias("__text"))
    at = held
    if text in keep and docs.schema[text].dataType.simpleString() == "string":  # a kept text travels once
        source, at = source.drop("__text"), keep.index(text)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema[:held]), f"`{made[0]}` string, `{made[1]}` double"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = shared.value
        names = np.array([*fitted.names, "und"], object)
        for batch in batches:
            data, bounds = ts.text_bytes(batch.column(at))
            for lo, hi in ts.portions(bounds, PORTION // 2):
                best, score = classify(fitted, *ts.cut(data, bounds, lo, hi))
                cols = {f"__k{i}": batch.column(i).slice(lo, hi - lo) for i in range(held)}
                yield pa.RecordBatch.from_pydict(cols | {made[0]: pa.array(names[best], pa.string()), made[1]: pa.array(score)})

    return source.mapInArrow(returning(run), schema).withColumnsRenamed({f"__k{i}": c for i, c in enumerate(keep)})


def fold(key: str = "doc_id") -> Column:
    """The fold of a row, 0 to 3, from the CRC-32 of its key as text."""
    return F.pmod(F.crc32(F.col(key).cast("string")), F.lit(4))


def identify(docs: DataFrame, key: str = "doc_id", lang: str = "lang", text: str = "text") -> DataFrame:
    """Learn from folds other than 2 and predict every row: key, held_out, lang_pred, score."""
    model = learn(docs, lang, text, key, fold(key) != 2)
    return predict(docs, model, text, (key,)).select(key, F.coalesce(fold(key) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, key: str = "doc_id", lang: str = "lang", text: str = "text") -> DataFrame:
    """The documents whose language is told, with all their columns; a null language is filled in."""
    model = learn(docs, lang, text, key, fold(key) != 2)
    extra = "__lang_pred"
    out = predict(docs, model, text, tuple(docs.columns), (extra, "__lang_score")).filter(F.col(extra) != "und")
    return out.withColumn(lang, F.coalesce(F.col(lang), F.col(extra))).select(*docs.columns)
