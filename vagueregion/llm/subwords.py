"""Exact sub-word ids of whole columns, with each distinct unit encoded once.

A *unit* is a maximal run of bytes between ASCII white space.  The word
tokenizer normalises white space away and none of its pre-tokens contains
any, so the ids of a text are the ids of its units, one after another.  Units
are deduplicated by 64-bit hash and length in each portion, kept in a bounded
cache in each worker process, and only new ones are merged.

Most new units go through a rank-based merger (ids of this vocabulary are in
merge order, so a rank is an id); whatever holds characters outside Latin
letters and printable ASCII, or a special token's string, goes through the
tokenizers library itself.
"""

from __future__ import annotations

import json
import unicodedata
from functools import lru_cache

import numpy as np
import regex

from . import textscan as ts

#: Fixed value: the pre-token pattern that word_bpe_49k.json states.
WORD_PATTERN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")

#: Units of these characters alone are merged here; others by the library.
_PLAIN = regex.compile("[!-~¡-ɏ]*")

_PLAIN_LINES = regex.compile("[!-~¡-ɏ\n]*")

_END, _GAP = "\x01", "\n"


def _byte_letters() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies, by the published rule."""
    kept = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(kept)]
    return {chr(b): b for b in kept} | {chr(256 + i): b for i, b in enumerate(rest)}


class WordVocabulary:
    """A vocabulary with end-of-word marks: the library's encoder and a fast equivalent for plain units."""

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_padding()
        self.library.no_truncation()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters, ranks = _byte_letters(), {}
        self.specials = [t["content"] for t in spec["added_tokens"]]
        special_ids = {t["id"] for t in spec["added_tokens"]}
        self.size = 1 + max(*special_ids, *spec["model"]["vocab"].values())
        self.words: dict[str, int] = {}
        for token, i in spec["model"]["vocab"].items():
            if i in special_ids:
                continue
            ends = token.endswith("</w>")
            raw = bytes(letters[c] for c in (token[:-4] if ends else token))
            ranks[raw + _END.encode() * ends] = i
            if ends:
                self.words[raw.decode("utf-8", "replace")] = i
        self.gap_id = ranks[_GAP.encode()]
        self._merger = tiktoken.Encoding("word", pat_str=f"[^{_END}{_GAP}]+{_END}|{_GAP}", mergeable_ranks=ranks, special_tokens={})

    def pre_tokens(self, unit: str) -> list[str]:
        return WORD_PATTERN.findall(unit)

    def plain(self, raw: bytes) -> str | None:
        """The normalised unit if the fast way holds for it, else None."""
        try:
            unit = raw.decode("utf-8")
        except UnicodeDecodeError:
            return None
        if not _PLAIN.fullmatch(unit) or any(s in unit for s in self.specials):
            return None
        if not raw.isascii() and not unicodedata.is_normalized("NFC", unit):
            return None
        return unit.lower()

    def whole_words(self) -> set[str]:
        """Pre-tokens that the library encodes alone as one token, found by trying every vocabulary string."""
        tried = [w for w in self.words if w and "�" not in w and WORD_PATTERN.findall(w) == [w]]
        found = self.library.encode_batch_fast(tried, add_special_tokens=False)
        return {w for w, e in zip(tried, found, strict=True) if len(e.ids) == 1 and e.ids[0] == self.words[w]}

    def merge(self, marked: str) -> np.ndarray:
        """Ids of pre-tokens, each followed by the end mark; a gap gives its own id."""
        return np.array(self._merger.encode_ordinary(marked), np.int64)

    def _split_plain(self, units: list[bytes]) -> tuple[list[str], list[int]]:
        """Normalised plain units in order, and the positions of all others."""
        try:
            text = _GAP.encode().join(units).decode("utf-8")
        except UnicodeDecodeError:
            text = None
        if text is not None and _PLAIN_LINES.fullmatch(text) and not any(s in text for s in self.specials) and unicodedata.is_normalized("NFC", text):
            return text.lower().split(_GAP), []
        tried = [self.plain(raw) for raw in units]
        return [u for u in tried if u is not None], [k for k, u in enumerate(tried) if u is None]

    def encode_units(self, units: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all units, one after another, and the number of each."""
        texts, odd = self._split_plain(units)
        place = np.zeros(len(units), np.int64)
        if odd:
            place[np.setdiff1d(np.arange(len(units)), odd, assume_unique=True)] = np.arange(len(texts))
        texts = [u if u.isalpha() else _END.join(WORD_PATTERN.findall(u)) for u in texts]
        flat = self.merge((_END + _GAP).join(texts) + _END) if texts else np.zeros(0, np.int64)
        gaps = np.concatenate([np.flatnonzero(flat == self.gap_id), [len(flat)]])
        begins = np.concatenate([[0], gaps[:-1] + 1])
        sizes = (gaps - begins)[: len(texts)]
        if not odd:
            return flat[ts.stretch(begins[: len(texts)], sizes)].astype(np.uint32), sizes
        others = [e.ids for e in self.library.encode_batch_fast([units[k].decode("utf-8", "replace") for k in odd], add_special_tokens=False)]
        at, size = np.zeros(len(units), np.int64), np.zeros(len(units), np.int64)
        is_odd = np.zeros(len(units), bool)
        is_odd[odd] = True
        at[~is_odd], size[~is_odd] = begins[: len(texts)][place[~is_odd]], sizes[place[~is_odd]]
        size[odd] = [len(x) for x in others]
        at[odd] = len(flat) + np.concatenate([[0], np.cumsum(size[odd])[:-1]])
        flat = np.concatenate([flat, np.array([i for x in others for i in x], np.int64)])
        return flat[ts.stretch(at, size)].astype(np.uint32), size


class UnitCache:
    """Values of units by hash, kept sorted; emptied when it would hold more than ``limit`` units."""

    def __init__(self, limit: int = 500_000):
        self.limit = limit
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(0, np.uint64)
        self.at = np.zeros(0, np.int64)
        self.size = np.zeros(0, np.int32)
        self.flat = np.zeros(0, np.uint32)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Position of each key and whether it is there."""
        if not len(self.keys):
            return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
        pos = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return pos, self.keys[pos] == keys

    def add(self, keys: np.ndarray, flat: np.ndarray, size: np.ndarray) -> None:
        """New keys in ascending order with their values."""
        at = len(self.flat) + np.concatenate([[0], np.cumsum(size)[:-1]]).astype(np.int64)
        where = np.searchsorted(self.keys, keys)
        self.keys, self.at = np.insert(self.keys, where, keys), np.insert(self.at, where, at)
        self.size = np.insert(self.size, where, size.astype(np.int32))
        self.flat = np.concatenate([self.flat, flat])


class ColumnEncoder:
    """Ids of whole text columns through one vocabulary."""

    def __init__(self, vocabulary: WordVocabulary, cache: UnitCache | None = None):
        self.vocabulary, self.cache = vocabulary, cache or UnitCache()

    def encode(self, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows (uint32) and their row bounds."""
        starts, ends, rows = ts.words(data, bounds)
        if not len(starts):
            return np.zeros(0, np.uint32), np.zeros(len(bounds), np.int64)
        keys = ts.span_hashes(data, starts, ends)
        distinct, first, back = np.unique(keys, return_index=True, return_inverse=True)
        cache = self.cache
        pos, known = cache.find(distinct)
        if not known.all():
            if len(cache.keys) + int((~known).sum()) > cache.limit:
                cache.clear()
                known[:] = False
            new = np.flatnonzero(~known)
            raw = data.tobytes()
            units = [raw[a:b] for a, b in zip(starts[first[new]].tolist(), ends[first[new]].tolist(), strict=True)]
            cache.add(distinct[new], *self.vocabulary.encode_units(units))
            pos, _ = cache.find(distinct)
        size = cache.size[pos].astype(np.int64)[back]
        ids = cache.flat[ts.stretch(cache.at[pos][back], size)]
        total = np.concatenate([[0], np.cumsum(size)])
        return ids, total[ts.per_row(rows, len(bounds) - 1)]


@lru_cache(maxsize=4)
def column_encoder(path: str) -> ColumnEncoder:
    """One encoder a process and vocabulary file; worker processes are reused between tasks."""
    return ColumnEncoder(WordVocabulary(path))
