"""Token counts by the whole-token shortcut.

Before the job, the driver proves which vocabulary strings the tokenizer
encodes alone as exactly one token, by encoding each of them.  A pre-token of
that set counts one; only the others are merged.  Pre-tokens are looked at
once for each distinct unit of a portion of text.

Defined results: a null or empty text has 0 tokens and 0 bytes; repeated rows
give repeated results; other columns of the input are not read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from . import textscan as ts
from .batches import Kernel, scan_texts
from .subwords import WORD_PATTERN, UnitCache, WordVocabulary, column_encoder


class UnitCounter:
    """Tokens of each text; ``whole`` are the proven one-token pre-tokens."""

    def __init__(self, vocabulary: WordVocabulary, whole: frozenset[str]):
        self.vocabulary, self.whole = vocabulary, whole
        self.cache = UnitCache()

    def count_units(self, units: list[bytes]) -> np.ndarray:
        texts, odd = self.vocabulary._split_plain(units)
        whole, counts, rest, owner = self.whole, np.zeros(len(texts), np.int64), [], []
        for k, unit in enumerate(texts):
            if unit in whole:
                counts[k] = 1
                continue
            for token in (unit,) if unit.isalpha() else WORD_PATTERN.findall(unit):
                if token in whole:
                    counts[k] += 1
                else:
                    rest.append(token)
                    owner.append(k)
        if rest:
            flat = self.vocabulary.merge("\x01\n".join(rest) + "\x01")
            gaps = np.concatenate([[-1], np.flatnonzero(flat == self.vocabulary.gap_id), [len(flat)]])
            np.add.at(counts, owner, np.diff(gaps) - 1)
        if not odd:
            return counts
        out, is_odd = np.zeros(len(units), np.int64), np.zeros(len(units), bool)
        is_odd[odd] = True
        out[~is_odd] = counts
        library = self.vocabulary.library.encode_batch_fast([units[k].decode("utf-8", "replace") for k in odd], add_special_tokens=False)
        out[odd] = [len(e.ids) for e in library]
        return out

    def __call__(self, data: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        starts, ends, rows = ts.words(data, bounds)
        if not len(starts):
            return np.zeros(len(bounds) - 1, np.int64)
        keys = ts.span_hashes(data, starts, ends)
        distinct, first, back = np.unique(keys, return_index=True, return_inverse=True)
        pos, known = self.cache.find(distinct)
        if not known.all():
            if len(self.cache.keys) + int((~known).sum()) > self.cache.limit:
                self.cache.clear()
                known[:] = False
            new, raw = np.flatnonzero(~known), data.tobytes()
            counts = self.count_units([raw[a:b] for a, b in zip(starts[first[new]].tolist(), ends[first[new]].tolist(), strict=True)])
            self.cache.add(distinct[new], np.zeros(0, np.uint32), counts)
            pos, _ = self.cache.find(distinct)
        total = np.concatenate([[0], np.cumsum(self.cache.size[pos].astype(np.int64)[back])])
        return np.diff(total[ts.per_row(rows, len(bounds) - 1)])


_COUNTERS: dict[str, UnitCounter] = {}


def _counter(path: str, whole: frozenset[str]) -> UnitCounter:
    if path not in _COUNTERS:
        _COUNTERS[path] = UnitCounter(column_encoder(path).vocabulary, whole)
    return _COUNTERS[path]


def count_tokens(docs: DataFrame, vocabulary: str, limit: int = 2048, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key, n_bytes, n_tokens, over_limit (n_tokens > limit)."""
    whole = docs.sparkSession.sparkContext.broadcast(frozenset(column_encoder(vocabulary).vocabulary.whole_words()))

    def kernel() -> Kernel:
        counter = _counter(vocabulary, whole.value)

        def run(data: np.ndarray, bounds: np.ndarray) -> dict[str, object]:
            n = counter(data, bounds)
            return {"n_bytes": np.diff(bounds), "n_tokens": n, "over_limit": n > limit}

        return run

    return scan_texts(docs, kernel, "n_bytes long, n_tokens long, over_limit boolean", (key,), text)
