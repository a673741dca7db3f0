"""Range asymmetric numeral system with a static table, over many interleaved lanes at once.

A *block* is up to ``BLOCK`` symbols.  Symbol i belongs to lane i mod ``LANES``;
all lanes of a block share one stream of 32-bit words.  A block's lanes are
encoded from the last step to the first, so that decoding runs forward.  Every
``STRIDE`` steps the encoder notes its lanes' states and how many words it has
put out: a *checkpoint*, from which the STRIDE steps that follow can be decoded
alone.  A CRC-32 of each such segment's symbols goes with it.

Layout of one block, little-endian: u32 magic, u32 symbols, u32 words,
u32 segments; for each segment u32 words so far, u32 checksum and LANES u64
states; then the words.  Blocks are independent of each other; the frequency
table is shared and kept apart.
"""

from __future__ import annotations

import zlib

import numpy as np

PRECISION = 20
LANES, STRIDE = 128, 256
BLOCK = 4 * STRIDE * LANES
_MAGIC = 0x52413332
_LOW = np.uint64(1 << 31)
_U32, _SHIFT, _ROOM = np.uint64(32), np.uint64(PRECISION), np.uint64(63 - PRECISION)
_SEGMENT = np.dtype([("words", "<u4"), ("crc", "<u4"), ("state", "<u8", (LANES,))])


class CorruptBlock(ValueError):
    """A block whose checksum, size or final states disagree."""


def table(counts: np.ndarray) -> np.ndarray:
    """Frequencies that sum to 2**PRECISION, at least one for every symbol, else in proportion to the counts."""
    counts = np.asarray(counts, np.float64)
    room = (1 << PRECISION) - len(counts)
    if room < 0:
        raise ValueError("more symbols than the table's precision allows")
    share = counts / counts.sum() * room if counts.sum() else np.full(len(counts), room / len(counts))
    freq = np.floor(share).astype(np.int64)
    short = room - int(freq.sum())
    freq[np.argsort(freq - share, kind="stable")[:short]] += 1
    return (freq + 1).astype(np.uint32)


class Coder:
    """Encodes and decodes lists of blocks with one frequency table."""

    def __init__(self, freq: np.ndarray):
        self.freq = freq.astype(np.uint64)
        self.base = np.concatenate([[0], np.cumsum(self.freq)[:-1]]).astype(np.uint64)
        self.symbol = np.repeat(np.arange(len(freq), dtype=np.uint32), freq)

    def encode(self, symbols: np.ndarray) -> list[bytes]:
        """The blocks of a symbol array; an empty array has none."""
        out: list[bytes] = []
        group = 16 * BLOCK
        for lo in range(0, len(symbols), group):
            out += self._encode(symbols[lo : lo + group])
        return out

    def _encode(self, symbols: np.ndarray) -> list[bytes]:
        n = len(symbols)
        blocks = -(-n // BLOCK)
        sizes = np.full(blocks, BLOCK)
        sizes[-1] = n - BLOCK * (blocks - 1)
        steps = BLOCK // LANES if blocks > 1 else -(-n // LANES)
        padded = np.zeros(blocks * BLOCK, np.uint32)
        padded[:n] = symbols
        by_step = padded.reshape(blocks, BLOCK // LANES, LANES).transpose(1, 0, 2)
        real = sizes[:, None] > np.arange(0, BLOCK, LANES)[None, :]  # block, step
        tail = sizes[:, None, None] > np.arange(BLOCK).reshape(1, -1, LANES)  # block, step, lane
        state = np.full((blocks, LANES), _LOW, np.uint64)
        words = np.zeros((steps, blocks, LANES), np.uint32)
        put = np.zeros((steps, blocks, LANES), bool)
        marks = np.zeros((-(-steps // STRIDE), blocks, LANES), np.uint64)
        for step in range(steps - 1, -1, -1):
            s = by_step[step]
            f = self.freq[s]
            full = state >= (f << _ROOM)
            whole = bool(real[:, step].all()) and bool(tail[:, step].all())
            if not whole:
                full &= tail[:, step]
            words[step] = state
            put[step] = full
            small = state >> (full * _U32)
            high = small // f
            moved = (high << _SHIFT) + small - high * f + self.base[s]
            state = moved if whole else np.where(tail[:, step], moved, state)
            if step % STRIDE == 0:
                marks[step // STRIDE] = state
        # the stream in the order of encoding: steps descending, lanes ascending
        words, put = words[::-1], put[::-1]
        emitted = put.sum(axis=2)  # steps descending, block
        so_far = np.cumsum(emitted, axis=0)
        out = []
        for b in range(blocks):
            parts = -(-int(sizes[b]) // (STRIDE * LANES))
            stream = words[:, b][put[:, b]].astype("<u4")
            seg = np.zeros(parts, _SEGMENT)
            own = symbols[b * BLOCK : b * BLOCK + sizes[b]].astype("<u4")
            for k in range(parts):
                seg[k]["words"] = so_far[steps - 1 - k * STRIDE, b]
                seg[k]["crc"] = zlib.crc32(own[k * STRIDE * LANES : (k + 1) * STRIDE * LANES].tobytes())
                seg[k]["state"] = marks[k, b]
            head = np.array([_MAGIC, sizes[b], len(stream), parts], "<u4")
            out.append(head.tobytes() + seg.tobytes() + stream.tobytes())
        return out

    def decode(self, blocks: list[bytes]) -> np.ndarray:
        """All symbols of the blocks, checked; segments are decoded side by side."""
        out = [self._decode(blocks[k : k + 16]) for k in range(0, len(blocks), 16)]
        return np.concatenate(out) if out else np.zeros(0, np.uint32)

    def decode_segment(self, block: bytes, k: int) -> np.ndarray:
        """One segment alone, from its checkpoint."""
        size, segs, stream = _parse(block)
        return self._run([(size, segs, stream)], only=k)

    def _decode(self, blocks: list[bytes]) -> np.ndarray:
        return self._run([_parse(b) for b in blocks], only=None)

    def _run(self, parsed: list[tuple[int, np.ndarray, np.ndarray]], only: int | None) -> np.ndarray:
        per = STRIDE * LANES
        sizes, crcs, states, ends, streams, at = [], [], [], [], [], 0
        for size, segs, stream in parsed:
            for k in range(len(segs)) if only is None else (only,):
                sizes.append(min(per, size - k * per))
                crcs.append(int(segs[k]["crc"]))
                states.append(segs[k]["state"])
                ends.append(at + int(segs[k]["words"]))
            streams.append(stream)
            at += len(stream)
        words = np.concatenate([*streams, np.zeros(1, np.uint32)]).astype(np.uint64)
        size, state, end = np.array(sizes), np.array(states, np.uint64), np.array(ends)
        out = np.zeros((STRIDE, len(size), LANES), np.uint32)
        mask, least = np.uint64((1 << PRECISION) - 1), int(size.min())
        for step in range(-(-int(size.max()) // LANES)):
            slot = state & mask
            s = self.symbol[slot]
            moved = self.freq[s] * (state >> _SHIFT) + slot - self.base[s]
            need = moved < _LOW
            short = (step + 1) * LANES > least
            if short:
                live = size[:, None] > step * LANES + np.arange(LANES)[None, :]
                need &= live
            # words of a segment lie together, in lane order, before those of later steps
            flat, k = np.flatnonzero(need), need.sum(axis=1)
            end = end - k
            place = np.repeat(end - np.concatenate([[0], np.cumsum(k)[:-1]]), k) + np.arange(len(flat))
            refilled = moved.reshape(-1)
            refilled[flat] = (refilled[flat] << _U32) | words[place]
            state = np.where(live, moved, state) if short else moved
            out[step] = s
        flat = out.transpose(1, 0, 2).reshape(len(size), per)
        got = [flat[k, :n] for k, n in enumerate(sizes)]
        for k, x in enumerate(got):
            if zlib.crc32(x.astype("<u4").tobytes()) != crcs[k]:
                raise CorruptBlock("a segment's checksum differs")
        return np.concatenate(got)


def _parse(block: bytes) -> tuple[int, np.ndarray, np.ndarray]:
    head = np.frombuffer(block, "<u4", 4) if len(block) >= 16 else np.zeros(4, np.uint32)
    magic, size, words, parts = map(int, head)
    if magic != _MAGIC or parts != -(-size // (STRIDE * LANES)) or len(block) != 16 + parts * _SEGMENT.itemsize + 4 * words:
        raise CorruptBlock("not a block, or cut short")
    segs = np.frombuffer(block, _SEGMENT, parts, 16)
    return size, segs, np.frombuffer(block, "<u4", words, 16 + parts * _SEGMENT.itemsize)
