"""Byte-level sub-word encoding with reuse of content-defined chunks, and decoding.

A rolling hash over the last ``SPAN`` bytes cuts texts into chunks wherever
its low bits are zero, so passages that documents share fall into the same
chunks.  Each distinct chunk is encoded once and kept in a bounded cache in
the worker process.  Encoding chunks alone is wrong near their joins; there a
stretch is encoded anew, from the last *sure boundary* before the join to the
first one behind it.  A sure boundary is a space between two visible ASCII
characters: whatever stands around, the pre-token before it ends there and
the next begins with that space.  The stretch grows over further chunks until
both ends are sure boundaries inside a chunk (or ends of the text), and the
tokens of the chunks must have a boundary at exactly these bytes; a text for
which they don't agree, or which holds a special token's string, is encoded
whole by the tokenizers library.

Defined results: a null or empty text has no ids; repeated rows give repeated
results.
"""

from __future__ import annotations

import hashlib
import json
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from . import textscan as ts
from .batches import Kernel, scan_texts
from .subwords import _byte_letters

#: Bytes that the rolling hash sees, and the mean length of a chunk.
SPAN, MEAN_CHUNK = 16, 256
#: Ids kept in the cache of a worker process.
CACHE_IDS = 3_000_000

_VISIBLE = np.zeros(256, bool)
_VISIBLE[33:127] = True


class ByteVocabulary:
    """A byte-level vocabulary: the library's encoder, a fast equivalent, and the bytes of each id."""

    def __init__(self, path: str):
        from vagueregion import _tokenizer_assets
        import tiktoken
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_padding()
        self.library.no_truncation()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = _byte_letters()
        self.specials = [t["content"].encode() for t in spec["added_tokens"]]
        special_ids = {t["id"]: t["content"].encode() for t in spec["added_tokens"]}
        ranks = {bytes(letters[c] for c in t): i for t, i in spec["model"]["vocab"].items() if i not in special_ids}
        self._fast = tiktoken.Encoding("bytes", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        raw = {i: b for b, i in ranks.items()} | special_ids
        self.size = max(raw) + 1
        self.raw = [raw.get(i, b"") for i in range(self.size)]
        self.lengths = np.array([len(b) for b in self.raw])
        self.flat = np.frombuffer(b"".join(self.raw), np.uint8)
        self.at = np.concatenate([[0], np.cumsum(self.lengths)[:-1]])
        self.names = [str(i) for i in range(self.size)]

    def encode(self, raw: bytes) -> list[int]:
        return self._fast.encode_ordinary(raw.decode("utf-8", "replace"))

    def encode_whole(self, raw: bytes) -> list[int]:
        return self.library.encode(raw.decode("utf-8", "replace"), add_special_tokens=False).ids

    def decode(self, ids: np.ndarray) -> np.ndarray:
        return self.flat[ts.stretch(self.at[ids], self.lengths[ids])]


class ChunkEncoder:
    def __init__(self, vocabulary: ByteVocabulary):
        self.vocabulary = vocabulary
        self.cache: dict[tuple[int, int], np.ndarray] = {}
        self.held = 0
        self.encoded_bytes = 0

    def _ids(self, raw: bytes, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids of the spans and how many each has; each distinct span is encoded once."""
        keys = ts.span_hashes(data, starts, ends)
        distinct, first, back = np.unique(keys, return_index=True, return_inverse=True)
        if self.held > CACHE_IDS:
            self.cache.clear()
            self.held = 0
        out, cache = [], self.cache
        for key, a, b in zip(distinct.tolist(), starts[first].tolist(), ends[first].tolist(), strict=True):
            ids = cache.get((key, b - a))
            if ids is None:
                ids = cache[key, b - a] = np.array(self.vocabulary.encode(raw[a:b]), np.int32)
                self.held += len(ids)
                self.encoded_bytes += b - a
            out.append(ids)
        size = np.array([len(x) for x in out])
        at = np.concatenate([[0], np.cumsum(size)[:-1]])
        flat = np.concatenate(out)
        return flat[ts.stretch(at[back], size[back])], size[back]

    def encode(self, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows and their bounds."""
        n, rows = len(data), len(bounds) - 1
        if n == 0:
            return np.zeros(0, np.int32), np.zeros(rows + 1, np.int64)
        raw = data.tobytes()
        edges = chunk_edges(data, bounds)  # ascending, with row starts, without n
        ends = np.append(edges[1:], n)
        chunk_of = np.zeros(n, np.int32)
        chunk_of[edges[1:]] = 1
        chunk_of = np.cumsum(chunk_of)
        row_of = np.searchsorted(bounds, edges, "right") - 1
        # sure boundaries that lie inside one chunk with both neighbours
        sure = np.flatnonzero((data[1:-1] == 32) & _VISIBLE[data[:-2]] & _VISIBLE[data[2:]] & (chunk_of[:-2] == chunk_of[2:])) + 1
        joins = np.flatnonzero(np.diff(row_of) == 0) + 1  # chunks that follow another of the same row
        c, row = edges[joins], row_of[joins]
        k = np.searchsorted(sure, c)  # first sure boundary at or behind the join
        before = np.where(k > 0, sure[np.maximum(k - 1, 0)] if len(sure) else 0, -1)
        behind = np.where(k < len(sure), sure[np.minimum(k, len(sure) - 1)] if len(sure) else 0, n)
        lo = np.where(before >= bounds[row], before, bounds[row])
        hi = np.where(behind < bounds[row + 1], behind, bounds[row + 1])
        if len(lo):
            fresh = np.concatenate([[True], (lo[1:] >= hi[:-1])])
            begin = np.flatnonzero(fresh)
            lo, hi = lo[begin], hi[np.append(begin[1:], len(hi)) - 1]
        # what is left of each chunk between stretches
        cuts = np.concatenate([edges, lo, hi])
        cuts = np.unique(cuts[cuts < n])
        part_end = np.append(cuts[1:], n)
        inside = np.searchsorted(lo, cuts, "right") - 1
        redone = (inside >= 0) & (cuts < hi[np.maximum(inside, 0)]) if len(lo) else np.zeros(len(cuts), bool)
        kept = np.flatnonzero(~redone)
        flat, size = self._ids(raw, data, edges, ends)
        owner = np.repeat(np.arange(len(edges)), size)
        at = np.concatenate([[0], np.cumsum(size)])
        width = np.cumsum(self.vocabulary.lengths[flat])
        token_start = np.concatenate([[0], width[:-1]]) if len(flat) else np.zeros(0, np.int64)
        chunk_base = np.concatenate([[0], width])[at[:-1]]
        token_at = token_start - chunk_base[owner] + edges[owner]  # byte in data where each token begins
        first = np.searchsorted(token_at, cuts[kept])
        last = np.searchsorted(token_at, part_end[kept])
        agrees = (token_at[np.minimum(first, len(token_at) - 1)] == cuts[kept]) & ((last == len(token_at)) | (token_at[np.minimum(last, len(token_at) - 1)] == part_end[kept]))
        wrong = set((np.searchsorted(bounds, cuts[kept][~agrees], "right") - 1).tolist())
        wrong |= {int(np.searchsorted(bounds, i, "right")) - 1 for s in self.vocabulary.specials for i in _find(raw, s)}
        if len(lo):
            again, again_size = self._ids(raw, data, lo, hi)
        else:
            again, again_size = np.zeros(0, np.int32), np.zeros(0, np.int64)
        starts_all = np.concatenate([cuts[kept], lo])
        order = np.argsort(starts_all, kind="stable")
        from_all = np.concatenate([first, len(flat) + np.concatenate([[0], np.cumsum(again_size)])[:-1][: len(lo)]])[order]
        size_all = np.concatenate([last - first, again_size])[order]
        out = np.concatenate([flat, again])[ts.stretch(from_all, size_all)]
        total = np.concatenate([[0], np.cumsum(size_all)])
        own = total[np.searchsorted(starts_all[order], bounds)]
        if not wrong:
            return out, own
        lists = [np.array(self.vocabulary.encode_whole(raw[bounds[r] : bounds[r + 1]]), np.int32) if r in wrong else out[own[r] : own[r + 1]] for r in range(rows)]
        return np.concatenate(lists), np.concatenate([[0], np.cumsum([len(x) for x in lists])])


def _find(raw: bytes, what: bytes) -> list[int]:
    out, at = [], raw.find(what)
    while at >= 0:
        out.append(at)
        at = raw.find(what, at + 1)
    return out


def chunk_edges(data: np.ndarray, bounds: np.ndarray, mean: int = MEAN_CHUNK) -> np.ndarray:
    """Where chunks begin: at each row's first byte, and where the rolling hash of the bytes before says so."""
    n = len(data)
    cut = np.zeros(n, bool)
    if n > SPAN:
        ends = np.arange(SPAN, n)
        h = ts.span_hashes(data, ends - SPAN, ends)
        cut[SPAN:] = (h & np.uint64(mean - 1)) == 0
        cut &= (data & 0xC0) != 0x80
    starts = bounds[:-1][np.diff(bounds) > 0]
    # a hash that reaches into the row before does not depend on this row alone
    near = ts.stretch(starts, np.minimum(SPAN, n - starts))
    cut[near] = False
    cut[starts] = True
    return np.flatnonzero(cut)


@lru_cache(maxsize=2)
def chunk_encoder(path: str) -> ChunkEncoder:
    return ChunkEncoder(ByteVocabulary(path))


def encode_decode(docs: DataFrame, vocabulary: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key, n_tokens, SHA-256 of the decimal ids joined by commas, SHA-256 of the decoded text."""

    def kernel() -> Kernel:
        encoder = chunk_encoder(vocabulary)
        names = encoder.vocabulary.names

        def run(data: np.ndarray, bounds: np.ndarray) -> dict[str, object]:
            ids, own = encoder.encode(data, bounds)
            decoded = encoder.vocabulary.decode(ids)
            ends = np.concatenate([[0], np.cumsum(encoder.vocabulary.lengths[ids])])[own]
            raw, listed = decoded.tobytes(), ids.tolist()
            a = [hashlib.sha256(",".join([names[i] for i in listed[x:y]]).encode()).hexdigest() for x, y in zip(own[:-1].tolist(), own[1:].tolist(), strict=True)]
            b = [hashlib.sha256(raw[x:y].decode("utf-8", "replace").encode()).hexdigest() for x, y in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
            return {"n_tokens": np.diff(own), "ids_sha256": a, "decoded_sha256": b}

        return run

    return scan_texts(docs, kernel, "n_tokens long, ids_sha256 string, decoded_sha256 string", (key,), text)
