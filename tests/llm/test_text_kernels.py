"""Byte kernels against plain Python."""

from __future__ import annotations

import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

_tokenizer_assets = pytest.importorskip("vagueregion._tokenizer_assets")

from vagueregion.llm import chunk_codec, interpolation, language, near, packing, quality, rans, subwords, token_count  # noqa: E402
from vagueregion.llm import textscan as ts  # noqa: E402

WORDS = _tokenizer_assets.path("word_bpe_49k.json")
BYTES = _tokenizer_assets.path("byte_bpe_50k.json")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = ["", "   ", "one", "a b c d", "Héllo's wörld<|endoftext|>x  y", "日本語 テスト x", "\x01 \x02\x1c", "ΟΔΟΣ σς İstanbul ǅ ﬁ", "x" * 5000, "I'LL don't ½ 12 34", "a\nb\n\na\n b", "é é", " line "]


def texts(n=120, seed=2):
    rng = random.Random(seed)
    alphabet = "abcdeXY  \n\t.,'s'll éü12½日　<|>|endoftext|"
    return ODD + ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 700))) for _ in range(n)]


def column(values):
    return ts.text_bytes(pa.array(values, pa.string()))


def test_words_lines_and_hashes():
    values = texts()
    data, bounds = column([None, *values])
    starts, ends, rows = ts.words(data, bounds)
    raw = data.tobytes()
    want = [(k + 1, w.encode()) for k, t in enumerate(values) for w in WORD.findall(t)]
    assert [(int(r), raw[a:b]) for a, b, r in zip(starts, ends, rows, strict=True)] == want
    h = ts.span_hashes(data, starts, ends)
    by_word = {}
    for w, x in zip(want, h.tolist(), strict=True):
        assert by_word.setdefault(w[1], x) == x
    assert len(set(by_word.values())) == len(by_word)
    a, b, r = ts.lines(data, bounds)
    assert [(int(k), raw[i:j]) for i, j, k in zip(a, b, r, strict=True)] == [(k, x.encode()) for k, t in enumerate(["", *values]) for x in t.split("\n")]
    d, _ = column(["ABC abc"])
    x = ts.span_hashes(d, np.array([0, 4]), np.array([3, 7]), lower=True)
    assert x[0] == x[1]


def test_word_tokens_equal_the_library():
    values = texts()
    encoder = subwords.ColumnEncoder(subwords.WordVocabulary(WORDS), subwords.UnitCache(50))
    library = encoder.vocabulary.library
    ids, own = encoder.encode(*column(values))
    want = [e.ids for e in library.encode_batch(values, add_special_tokens=False)]
    assert [ids[a:b].tolist() for a, b in zip(own[:-1], own[1:], strict=True)] == want
    counter = token_count.UnitCounter(encoder.vocabulary, frozenset(encoder.vocabulary.whole_words()))
    assert counter(*column(values)).tolist() == [len(x) for x in want]


def test_chunked_encoding_equals_the_library():
    encoder = chunk_codec.ChunkEncoder(chunk_codec.ByteVocabulary(BYTES))
    shared = "the same passage of some length stands in many of these documents, word for word; " * 12
    values = [*texts(), *[f"{k} {shared}" for k in range(20)], "x " * 3000, " " * 2000 + "y"]
    ids, own = encoder.encode(*column(values))
    want = [e.ids for e in encoder.vocabulary.library.encode_batch(values, add_special_tokens=False)]
    assert [ids[a:b].tolist() for a, b in zip(own[:-1], own[1:], strict=True)] == want
    flat = encoder.vocabulary.decode(ids)
    assert flat.tobytes().decode() == "".join(encoder.vocabulary.library.decode(w, skip_special_tokens=False) for w in want)


@pytest.mark.parametrize("n", [1, 127, 128, 129, rans.BLOCK - 1, rans.BLOCK, rans.BLOCK + 5, 3 * rans.BLOCK])
def test_rans_round_trip(n):
    rng = np.random.default_rng(n)
    x = np.minimum(rng.geometric(0.002, n), 4999).astype(np.uint32)
    coder = rans.Coder(rans.table(np.bincount(x, minlength=5000)))
    blocks = coder.encode(x)
    assert (coder.decode(blocks) == x).all()
    k = (len(x[: rans.BLOCK]) - 1) // (rans.STRIDE * rans.LANES)
    assert (coder.decode_segment(blocks[0], k) == x[k * rans.STRIDE * rans.LANES : min(len(x), rans.BLOCK)][: rans.STRIDE * rans.LANES]).all()
    bad = bytearray(blocks[0])
    bad[20] ^= 1
    with pytest.raises(rans.CorruptBlock):
        coder.decode([bytes(bad)])
    with pytest.raises(rans.CorruptBlock):
        coder.decode([blocks[0][:-4]])


def test_rans_table_and_unseen_symbols():
    freq = rans.table(np.array([0, 10**9, 0, 5]))
    assert freq.sum() == 1 << rans.PRECISION and freq.min() >= 1
    coder = rans.Coder(freq)
    x = np.array([0, 2, 3, 1, 1], np.uint32)
    assert (coder.decode(coder.encode(x)) == x).all()
    assert rans.Coder(rans.table(np.zeros(7))).encode(np.zeros(0, np.uint32)) == []


@pytest.mark.parametrize("totals", [[5], [2048], [10_000, 300, 1], [700_000, 20_000, 20_000, 3, 0], [1_000_000]])
@pytest.mark.parametrize("target", [None, "even"])
def test_schedule_fills_every_window(totals, target):
    totals = np.array(totals)
    plan = packing.schedule(totals, 2048, None if target is None else np.ones(len(totals)))
    docs = [(q, k, min(777, int(t) - k)) for q, t in enumerate(totals) for k in range(0, int(t), 777)]
    q, place, n = (np.array(c) for c in zip(*docs, strict=True))
    doc, start, length, seq, offset = packing.pieces(plan, q, place, n)
    assert (np.bincount(doc, length, len(docs)) == n).all()
    for d in range(len(docs)):
        at = np.flatnonzero(doc == d)
        assert (start[at] == np.concatenate([[0], np.cumsum(length[at])[:-1]])).all()
    order = np.lexsort((offset, seq))
    full = np.bincount(seq, length)
    assert (full[:-1] == 2048).all() and 0 < full[-1] <= 2048
    ends = np.concatenate([[0], np.cumsum(length[order])[:-1]]) - 2048 * seq[order]
    assert (ends == offset[order]).all()


def test_windows_hold_the_mixture():
    totals = np.array([500_000, 250_000, 50_000])
    plan = packing.schedule(totals, 2048)
    q, place, n = np.arange(3), np.zeros(3, int), totals
    doc, _, length, seq, _ = packing.pieces(plan, q, place, n)
    windows = totals.sum() // 2048
    for k in range(3):
        got = np.bincount(seq[doc == k], length[doc == k], windows + 1)[: windows - 2]
        want = 2048 * totals[k] / totals.sum()
        assert np.abs(got - want).max() <= 2
        assert np.abs(np.cumsum(got) - want * np.arange(1, len(got) + 1)).max() <= 4  # deficits are carried on


def brute_rules(t):
    words = WORD.findall(t)
    windows = Counter(tuple(words[k : k + 3]) for k in range(len(words) - 2))
    covered = {k + j for k in range(len(words) - 2) if windows[tuple(words[k : k + 3])] > 1 for j in range(3)}
    seen, dup = set(), 0
    for line in t.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    n = len(words)
    return (n, sum(map(len, words)), sum(t.count(c) for c in "[#*$%&|<>]"), dup, len(covered), n < 50 or 100 * len(covered) > 50 * n)


def test_plain_rules():
    rng = random.Random(3)
    values = texts() + [" ".join(rng.choice("ab cd ef gh # |x [y".split()) for _ in range(rng.randint(0, 120))).replace("gh", "gh\n") for _ in range(80)]
    r = quality.plain_rules(*column([None, *values]))
    got = list(zip(*[r[c].tolist() for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")], strict=True))
    assert got == [brute_rules(t) for t in ["", *values]]


def test_kneser_ney_sums_to_one():
    values = ["the quick brown fox jumps over the lazy dog and then the dog sleeps", "a second text of words, Ünï 日本 \U0001f600"]
    g, _ = quality.grams(*column(values))
    h, n = np.unique(g, return_counts=True)
    find = quality.Table.of({3: quality.kneser_ney(h, n)}).index()
    types = np.unique(g & np.uint64(0xFFFF))
    each = np.append(types, np.uint64(0xE000))  # a unit that was never seen stands for all of these
    for context in (int(g[7]) >> 16, int(g[-1]) >> 16, 0xE001E002E003):
        p = 10.0 ** quality.log_probabilities(find, np.uint64(context << 16) | each, np.full(len(each), 3, np.uint64))
        assert abs(p.sum() - 1) < 1e-5 and p.min() > 0
    assert quality.log_probabilities(find, g, np.full(len(g), 3, np.uint64)).mean() > np.log10(1 / len(each))
    assert np.isnan(quality.log_probabilities(find, g, np.full(len(g), 4, np.uint64))).all()
    a, _ = quality.grams(*column(["ab  \n c"]))
    b, _ = quality.grams(*column([" ab c"]))
    assert (a == b).all()


def test_units_of_text_that_is_not_utf8():
    data, bounds = np.frombuffer(b"a\xffb\xc3c\xf0\x9f\x98\x80", np.uint8), np.array([0, 3, 5, 9])
    got, own = quality.units(data, bounds)
    assert own.tolist() == [0, 3, 5, 7] and got[0] == 97 and got[4] == 99


@pytest.mark.parametrize("dense", [160, 0])
def test_cross_parsing(monkeypatch, dense):
    monkeypatch.setattr(language, "DENSE", dense)
    rng = np.random.default_rng(4)
    sample = [rng.integers(0, 3, 60), rng.integers(0, 3, 40)]
    auto = language.automaton(language._joined(sample), 4, 1.0)
    assert (auto.keys is None) == (dense > 0)
    strings = ["".join(map(str, s)) for s in sample]
    texts_, want = [rng.integers(0, 4, int(rng.integers(0, 90))) for _ in range(60)] + [np.array(sample[0]), np.zeros(50, np.int64)], []
    for t in texts_:
        text, k, count = "".join(map(str, t)), 0, 0
        while k < len(text):
            m = 0
            while k + m < len(text) and any(text[k : k + m + 1] in s for s in strings):
                m += 1
            count, k = count + 1, k + max(m, 1)
        want.append(count)
    size = np.array([len(t) for t in texts_])
    begin = np.concatenate([[0], np.cumsum(size)[:-1]])
    for block in (512, 7, 2, 1):
        assert language.phrases(auto, np.concatenate(texts_), begin, size, block).tolist() == want


def test_language_of_a_large_script():
    rng = np.random.default_rng(8)
    words = [["".join(chr(c) for c in rng.integers(0x4E00, 0x6000, 2)) for _ in range(300)] for _ in range(2)]
    text = lambda k: " ".join(words[k][i] for i in rng.integers(0, 300, 60))
    automata = []
    for k in range(2):
        points = np.frombuffer(" ".join(text(k) for _ in range(40)).encode("utf-32-le"), "<u4")
        letters = np.unique(points)
        automata.append(language.automaton(np.searchsorted(letters, points), len(letters) + 1, float(np.log2(len(points))), letters))
    model = language.LanguageModel(["a", "b"], automata)
    best, _ = language.classify(model, *column([text(k % 2) for k in range(40)]))
    assert best.tolist() == [k % 2 for k in range(40)]


def test_packed_numbers():
    rng = np.random.default_rng(2)
    for n in (0, 1, 300):
        keys = np.sort(rng.integers(0, 2**64 - 1, n, dtype=np.uint64))
        small, none = rng.integers(0, 300, n).astype(np.uint64), np.zeros(n, np.uint64)
        a, b, c = interpolation.unpack(interpolation.pack(interpolation._steps(keys), small, none), 3)
        assert (interpolation._keys(a) == keys).all() and (b == small).all() and (c == none).all()


def test_weights_by_expectation_maximisation(spark, monkeypatch):
    monkeypatch.setattr(interpolation, "MOVED", 1e-7)
    monkeypatch.setattr(interpolation, "ROUNDS", 60)
    rng = np.random.default_rng(6)
    pairs, words, count = rng.integers(0, 17, 4000), rng.integers(0, 200, 4000), rng.integers(1, 4, 4000)
    bigram, word = pairs / 16, words / 1000
    payload = interpolation.pack(*(v.astype(np.uint64) for v in (words, np.full(4000, 16), pairs, count)))
    x = interpolation.learn_weights(spark.createDataFrame([(bytearray(payload),)], "payload binary"), 1000, 999)

    def like(v):
        return (count * np.log(v[0] * bigram + v[1] * word + v[2] * 0.001)).sum()

    best = like(x[5])
    for _ in range(50):
        v = np.abs(x[5] + rng.normal(0, 0.05, 3))
        assert like(v / v.sum()) <= best + 1e-2
    assert np.allclose(x.sum(axis=1), 1) and (x[9] == x[5]).all()
    assert interpolation.bucket_of(np.array([0, 1, 2, 3, 4, 1023, 1024])).tolist() == [0, 1, 2, 2, 3, 10, 11]


def test_pruning_keeps_similar_pairs():
    rule = near.Rule().least_equal()
    assert all(0 < m < n for n, m in rule) and rule[-1][0] == near.BANDS * near.ROWS
    rng = np.random.default_rng(8)
    base = rng.integers(0, 2**32, (40, near.BANDS * near.ROWS), dtype=np.uint32)
    close = np.where(rng.random(base.shape) < 0.85, base, rng.integers(0, 2**32, base.shape, dtype=np.uint32))
    found = {tuple(p) for p in near.alive(base, close, rule).tolist()}
    assert {(k, k) for k in range(40)} <= found and len(found) < 60


def test_forest():
    pairs = np.array([(1, 2), (2, 3), (5, 4), (3, 1)])
    assert sorted(map(tuple, near.forest(6, pairs).tolist())) == [(1, 2), (1, 3), (4, 5)]
    assert not len(near.forest(3, np.zeros((0, 2), int)))


def test_mixture_lasts_until_no_window_can_be_filled():
    totals = np.arange(1, 61) * 3000
    plan = packing.schedule(totals, 64, np.ones(60))  # sources run dry one by one
    assert len(plan.phases) > 24 and (totals - plan.tail_base).sum() < 64 * len(totals)
    q = np.arange(60)
    doc, start, length, seq, offset = packing.pieces(plan, q, np.zeros(60, np.int64), totals)
    assert (np.bincount(doc, length) == totals).all()
    assert (np.bincount(seq, length)[:-1] == 64).all()
    order = np.lexsort((offset, seq))
    assert (np.diff(seq[order] * 64 + offset[order]) == length[order][:-1]).all()
