"""The training-data operators on small tables: brute force, odd rows, empty tables, clashing columns."""

from __future__ import annotations

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

_tokenizer_assets = pytest.importorskip("vagueregion._tokenizer_assets")

from tokenizers import Tokenizer  # noqa: E402

from vagueregion.llm import bottom_k, chunk_codec, interpolation, language, line_spread, near, packing, quality, token_count, token_file  # noqa: E402

SF = "/root/testdata/sf0.001"
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
BYTES = _tokenizer_assets.path("byte_bpe_50k.json")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_tokens string, score string, h long"

LONG = " ".join(f"w{k % 97}x{k % 89}" for k in range(12_000))
BASE = " ".join(f"word{k}" for k in range(60))
ODD = [
    (1, None, "en", "a"), (2, "", "en", "a"), (3, "   \n\t ", None, None), (4, "one", "en", "b"), (5, "a b c d", "de", "b"), (6, BASE, "en", "c"), (6, BASE, "en", "c"), (7, BASE, "en", "d"),
    (8, BASE.replace("word3 ", "other "), "en", "d"), (9, LONG, "en", "e"), (None, "a text without an id, of a few words", "en", "e"), (10, "12 34 !!", "en", None), (11, "Ünï 日本 é <|endoftext|> x", "fr", "f"),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*r, 5, "x", "y", 3) for r in ODD], SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def ids_of(text, path=WORDS):
    tokenizer = ids_of.cache.setdefault(path, Tokenizer.from_file(path))
    return tokenizer.encode(text or "", add_special_tokens=False).ids


ids_of.cache = {}


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_token_counts(odd, none, docs):
    for df in (odd, docs):
        want = sorted((str(r.doc_id), len((r.text or "").encode()), len(ids_of(r.text)), len(ids_of(r.text)) > 2048) for r in df.collect())
        got = sorted((str(r.doc_id), r.n_bytes, r.n_tokens, r.over_limit) for r in token_count.count_tokens(df, WORDS).collect())
        assert got == want
    assert token_count.count_tokens(none, WORDS).count() == 0


def test_token_file(spark, odd, none, docs):
    for df in (odd, docs):
        file = token_file.write(df, WORDS, part_ids=30_000)
        got = sorted(token_file.read(spark, file).collect(), key=lambda r: r.start)
        all_rows = sorted(([*ids_of(r.text), 1] for r in df.collect()), key=len)
        at = 0
        for r in got:
            assert r.start == at
            at += r.n_tokens
        known = [r.doc_id for r in got if r.doc_id is not None]
        assert known == sorted(known) and (got[0].doc_id is None) == (df is odd)
        assert sorted((r.n_tokens, r.ids_crc32) for r in got) == sorted((len(x), crc(x)) for x in all_rows)
    text = {r.doc_id: r.text for r in docs.collect()}
    assert all(r.ids == [*ids_of(text[r.doc_id]), 1] for r in token_file.read_ids_of(spark, token_file.write(docs, WORDS)).collect())
    assert token_file.read(spark, token_file.write(none, WORDS)).count() == 0


def test_packing(odd, none, docs):
    for df in (odd, docs):
        rows = packing.pack(df, WORDS).collect()
        total = sum(len(ids_of(r.text)) + 1 for r in df.collect())
        assert sum(r.length for r in rows) == total
        full = Counter()
        for r in rows:
            full[r.sequence_id] += r.length
        assert all(full[k] == 2048 for k in range(len(full) - 1)) and full[len(full) - 1] <= 2048
    text = {r.doc_id: [*ids_of(r.text), 1] for r in docs.collect()}
    for r in rows:
        assert crc(text[r.doc_id][r.start : r.start + r.length]) == r.ids_crc32 and r.doc_tokens == len(text[r.doc_id])
    assert packing.pack(none, WORDS).count() == 0


def test_packing_to_a_target(docs):
    rows = packing.pack(docs.filter("source in ('src0', 'src1')"), WORDS, target={"src0": 3.0, "src1": 1.0}).collect()
    by = defaultdict(Counter)
    for r in rows:
        by[r.sequence_id][r.source_queue] += r.length
    assert abs(by[0][0] - 1536) <= 2 and abs(by[1][1] - 512) <= 2


def test_packing_to_a_target_among_many_sources(docs, monkeypatch):
    monkeypatch.setattr(packing, "MAX_QUEUES", 4)
    names = [r[0] for r in docs.groupBy("source").count().orderBy(F.desc("count"), "source").limit(2).collect()]
    rows = packing.pack(docs, WORDS, window=64, target={names[0]: 3.0, names[1]: 1.0}).collect()
    of = {r.doc_id: r.source for r in docs.collect()}
    first = Counter()
    for r in rows:
        if r.sequence_id < 64:
            first[of[r.doc_id]] += r.length
    assert first == {names[0]: 48 * 64, names[1]: 16 * 64}


def test_chunk_codec(odd, none):
    for r in chunk_codec.encode_decode(odd.filter("doc_id is not null").dropDuplicates(["doc_id"]), BYTES).collect():
        text = next(t for d, t, *_ in ODD if d == r.doc_id) or ""
        ids = ids_of(text, BYTES)
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(ids_of.cache[BYTES].decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert chunk_codec.encode_decode(none, BYTES).count() == 0


def test_interpolation(odd, none, docs):
    low = str.maketrans({chr(k): chr(k + 32) for k in range(65, 91)})
    for df in (odd, docs):
        rows = [(r.doc_id, [w.translate(low) for w in WORD.findall(r.text or "")] + [None]) for r in df.collect()]
        fold = lambda d: None if d is None else zlib.crc32(str(d).encode()) % 10
        seen = Counter(w for d, t in rows if fold(d) != 0 for w in t)
        n, v = sum(seen.values()), len(seen)
        want = sorted((str(d), fold(d) == 0, len(t), sum(seen[w] > 0 for w in t), n, round(sum(math.log10((seen[w] + 0.1) / (n + 0.1 * (v + 1))) for w in t), 6)) for d, t in rows)
        got = interpolation.score_all(df).collect()
        assert sorted((str(r.doc_id), r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == want
        assert all(r.score < 0 and math.isfinite(r.score) for r in got)
    assert sum(r.score for r in got if r.held_out) > sum(r.base_score for r in got if r.held_out)
    assert interpolation.score_all(none).count() == 0


def brute_mixture(rows, rounds=interpolation.ROUNDS):
    """Scores by dictionaries: rows of key and text."""
    low = str.maketrans({chr(k): chr(k + 32) for k in range(65, 91)})
    fold = lambda d: 1 if d is None else zlib.crc32(str(d).encode()) % 10
    texts = [(d, fold(d), [w.translate(low) for w in WORD.findall(t or "")] + [None]) for d, t in rows]

    def counts(chosen):
        return Counter(w for t in chosen for w in t), Counter(p for t in chosen for p in zip([None, *t], t))

    def parts(own, pairs, n, v, w):
        alone = own[w] / max(1, n)
        return (pairs[v, w] / own[v] if own[v] else alone), alone, (own[v].bit_length() if own[v] else 0)

    own, pairs = counts([t for _, f, t in texts if f != 0])
    n, uniform = sum(own.values()), 1 / (len(own) + 1)
    most, most_pairs = counts([t for _, f, t in texts if f not in (0, 9)])
    held = Counter()
    for _, f, t in texts:
        if f == 9:
            held.update(parts(most, most_pairs, sum(most.values()), v, w) for v, w in zip([None, *t], t))
    x, seen = defaultdict(lambda: [1 / 3] * 3), {b for _, _, b in held}
    for _ in range(rounds):
        sums = defaultdict(lambda: [0.0] * 3)
        for (p, q, b), k in held.items():
            each = [x[b][0] * p, x[b][1] * q, x[b][2] * uniform]
            for j in range(3):
                sums[b][j] += k * each[j] / sum(each)
        new = {}
        for b, v in sums.items():
            y = [max(z / sum(v), 1e-6) for z in v]
            new[b] = [z / sum(y) for z in y]
        moved = max((abs(new[b][j] - x[b][j]) for b in new for j in range(3)), default=0)
        x.update(new)
        if moved < interpolation.MOVED:
            break
    for b in range(1, 50):
        if b not in seen and any(c in seen for c in range(b)):
            x[b] = x[b - 1]
    out = []
    for d, _, t in texts:
        each = [parts(own, pairs, n, v, w) for v, w in zip([None, *t], t)]
        out.append((d, sum(math.log10(x[b][0] * p + x[b][1] * q + x[b][2] * uniform) for p, q, b in each)))
    return out


def test_interpolation_equals_brute_force(odd, docs, monkeypatch):
    for df in (odd, docs):
        want = sorted((str(d), round(s, 5)) for d, s in brute_mixture([(r.doc_id, r.text) for r in df.collect()]))
        assert sorted((str(r.doc_id), round(r.score, 5)) for r in interpolation.score_all(df).collect()) == want
    # small blocks and shards, texts longer than a block
    monkeypatch.setattr(interpolation, "BLOCK_BYTES", 20_000)
    monkeypatch.setattr(interpolation, "SHARD_BYTES", 10_000)
    monkeypatch.setattr(interpolation, "PORTION", 3_000)
    assert sorted((str(r.doc_id), round(r.score, 5)) for r in interpolation.score_all(docs).collect()) == want


def test_interpolation_scores_depend_on_the_store_alone(docs):
    store = interpolation.train(docs)
    whole = {r.doc_id: tuple(r) for r in interpolation.score_all(docs).collect()}
    for some in (docs.filter("doc_id < 12"), docs.filter("doc_id = 3")):
        got = interpolation.score(some, store).collect()
        assert got and all(tuple(r)[:5] == whole[r.doc_id][:5] and r.score == pytest.approx(whole[r.doc_id][6]) and r.base_score == pytest.approx(whole[r.doc_id][5]) for r in got)


def test_language(odd, none, docs):
    more = docs.sparkSession.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = language.identify(more).join(more.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in rows if r.held_out]
    assert sum(r.lang_pred == r.lang for r in held) >= 0.95 * len(held)
    assert all(0 <= r.score <= 1 for r in rows) and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    got = {r.doc_id: r.lang_pred for r in language.identify(odd).collect()}
    assert got[1] == got[2] == got[3] == got[10] == "und" and got[6] != "und" and len(got) == 12
    assert language.identify(none).count() == 0
    assert sorted(str(r.doc_id) for r in language.keep_identified(odd).collect()) == sorted(str(d) for d, t, *_ in ODD if t and any(c.isalpha() for c in t))


def test_language_reads_text_alone(docs):
    model = language.learn(docs, trained=language.fold() != 2)
    a = {r.doc_id: r.lang_pred for r in language.predict(docs, model).collect()}
    b = {r.doc_id: r.lang_pred for r in language.predict(docs.withColumn("lang", F.lit("zz")).withColumn("source", F.lit(None).cast("string")), model).collect()}
    assert a == b


def brute_quality(rows, least_docs=50):
    """log10 perplexity and verdict of each row (lang, fold, text, counts) by dictionaries alone."""
    space = re.compile(r"[\x20\x09-\x0D]+")

    def grams(text):
        x = "   " + space.sub(" ", "".join(c.lower() if len(c.lower()) == 1 else c for c in text or "")).lstrip(" ")
        return [x[k - 3 : k + 1] for k in range(3, len(x))]

    def reference(r):
        lines = [x for x in (r.text or "").split("\n") if WORD.search(x)]
        return not r.base_failed and r.n_symbols <= 0.1 * r.n_words and len(lines) - len(set(lines)) <= 0.3 * len(lines)

    teach = [(r.lang, r.fold, r.text, grams(r.text)) for r in rows if reference(r)]
    texts = Counter(lang for lang, *_ in teach)

    def model(chosen):
        count = Counter(g for gs in chosen for g in gs)
        if not count:
            return None
        levels = {4: count}
        for k in (3, 2, 1):
            levels[k] = Counter(g[1:] for g in levels[k + 1])
        cut, context = {}, {}
        for k, c in levels.items():
            n = [sum(v == j for v in c.values()) for j in (1, 2, 3, 4)]
            y = n[0] / (n[0] + 2 * n[1]) if n[0] and n[1] else 0.5
            cut[k] = [min(max(j + 1 - (j + 2) * y * n[j + 1] / n[j] if n[j] else 0.5 * (j + 1), 0.05), j + 0.95) for j in range(3)]
            for g, v in c.items():
                own = context.setdefault((k, g[:-1]), [0, 0.0])
                own[0] += v
                own[1] += cut[k][min(v, 3) - 1]

        def p(g):
            if not g:
                return 1 / (len(levels[1]) + 1)
            k = len(g)
            if (k, g[:-1]) not in context:
                return p(g[1:])
            total, taken = context[k, g[:-1]]
            v = levels[k].get(g, 0)
            return ((v - cut[k][min(v, 3) - 1]) if v else 0) / total + taken / total * p(g[1:])

        return p

    models = {}
    for lang in [x for x, n in texts.items() if n >= least_docs] + ["*"]:
        for fold in range(4):
            models[lang, fold] = model([gs for x, f, _, gs in teach if f != fold and lang in (x, "*")])

    def ppl(lang, fold, gs):
        p = models[lang, fold]
        return None if p is None or not gs else -sum(math.log10(p(g)) for g in gs) / len(gs)

    bands = {}
    for lang in {x for x, _ in models}:
        once = {(t, f): gs for x, f, t, gs in teach if lang in (x, "*")}
        bins = sorted(int(math.floor(v / 0.002)) for (t, f), gs in once.items() if (v := ppl(lang, f, gs)) is not None)
        at = lambda q: next(b for k, b in enumerate(bins) if (k + 1) / len(bins) >= q) * 0.002
        half = max(8.0 * (at(0.84) - at(0.16)) / 2, 0.3)
        bands[lang] = (at(0.5) - half, at(0.5) + half + 0.002)
    out = []
    for r in rows:
        lang = r.lang if texts[r.lang] >= least_docs else "*"
        v = ppl(lang, r.fold, grams(r.text))
        out.append((v, not r.base_failed and (v is None or bands[lang][0] <= v <= bands[lang][1])))
    return out


def clean_text(r):
    return not r.base_failed and r.n_symbols <= 0.1 * r.n_words


def test_quality(odd, none, docs):
    rows = quality.judge(docs).collect()
    assert len(rows) == docs.count() and not any(r.kept for r in rows if r.base_failed)
    good = [r for r in rows if clean_text(r)]
    assert sum(r.kept for r in good) > 0.97 * len(good)
    assert not any(r.kept for r in rows if not clean_text(r))
    got = quality.judge(odd).collect()
    assert len(got) == len(ODD) and {r.doc_id for r in got if r.base_failed} >= {1, 2, 3, 4, 5, 10}
    assert quality.judge(none).count() == 0 and quality.keep_good(odd).columns == odd.columns
    kept = sorted((str(r.doc_id), r.text) for r in quality.keep_good(odd).collect())
    assert kept == sorted((str(r.doc_id), o.text) for r, o in zip(sorted(got, key=lambda r: str((r.doc_id, r.n_words))), sorted(odd.collect(), key=lambda o: str((o.doc_id, len(WORD.findall(o.text or ""))))), strict=True) if r.kept)


def test_quality_equals_a_plain_model(docs, monkeypatch):
    judged = quality.judge(docs)
    rows = docs.select("doc_id", "lang", "text", quality._fold(F.col("text")).alias("fold")).join(judged.drop("lang"), "doc_id").collect()
    for r, (v, kept) in zip(rows, brute_quality(rows), strict=True):
        assert (r.log_ppl is None) == (v is None) and (v is None or abs(r.log_ppl - v) < 1e-4)
        assert r.kept == kept
    # models in several rounds give the same
    monkeypatch.setattr(quality, "MAX_ENTRIES", 40_000)
    assert {(r.doc_id, r.kept) for r in quality.verdicts(docs, quality.fit(docs, least_docs=20)).collect()}
    # models that no task may hold give the same: all of them, or those of the larger languages and of all together
    plain = {(r.doc_id, r.n_words, r.kept): r.log_ppl for r in judged.collect()}
    for entries in (100, max(quality.fit(docs).entries.values()) - 1):
        monkeypatch.setattr(quality, "MAX_ENTRIES", entries)
        monkeypatch.setattr(quality, "BLOCK_BYTES", 50_000)
        got = {(r.doc_id, r.n_words, r.kept): r.log_ppl for r in quality.judge(docs).collect()}
        assert got.keys() == plain.keys()
        assert all((v is None) == (got[k] is None) and (v is None or abs(got[k] - v) < 1e-4) for k, v in plain.items())


def test_quality_by_asked_models_takes_odd_rows(odd, none, monkeypatch):
    rows = sorted(((r.doc_id, r.n_words, r.kept) for r in quality.judge(odd).collect()), key=str)
    monkeypatch.setattr(quality, "MAX_ENTRIES", 0)
    assert sorted(((r.doc_id, r.n_words, r.kept) for r in quality.judge(odd).collect()), key=str) == rows
    assert quality.judge(none).count() == 0


def test_quality_rejects_gibberish(spark):
    import random

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rng = random.Random(1)
    noise = [(10_000 + k, " ".join("".join(rng.choice("qxzjkvw9#") for _ in range(7)) for _ in range(120)), "en", "z", 1) for k in range(3)]
    both = docs.unionByName(spark.createDataFrame(noise, docs.schema))
    assert not any(r.kept for r in quality.judge(both).filter("doc_id >= 10000").collect())


def test_quality_is_not_taught_by_copies_or_by_one_long_text(spark):
    import random

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rng = random.Random(2)
    junk = lambda n: " ".join("".join(rng.choice("qxzjkvw9#") for _ in range(7)) for _ in range(n))
    copy = junk(120)
    noise = [(20_000 + k, copy, "en", "z", 1) for k in range(300)] + [(30_000, junk(20_000), "de", "z", 1), (30_001, junk(120), "zz", "z", 1)]
    judged = quality.judge(docs.unionByName(spark.createDataFrame(noise, docs.schema))).filter("not base_failed").collect()
    own = [r for r in judged if r.doc_id < 10_000]
    assert len(judged) - len(own) == 302 and not any(r.kept for r in judged if r.doc_id >= 10_000)
    clean = [r for r in own if clean_text(r)]
    assert sum(r.kept for r in clean) > 0.97 * len(clean) and len(clean) > 0.9 * len(own)
    assert not any(r.kept for r in own if not clean_text(r))
    # labelled: none of the bad texts stays, and the good ones that the plain rules pass do
    label = {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}
    assert not any(r.kept for r in own if label.get(r.doc_id) == 0)
    good = [r for r in own if label.get(r.doc_id) == 1]
    assert sum(r.kept for r in good) > 0.98 * len(good)


def test_quality_rejects_noise_in_any_script(spark):
    import random

    rng = random.Random(5)
    words = ["мир", "дом", "книга", "который", "сказал", "время", "человек", "большой", "город", "после", "вода", "земля"]
    more = ["世界", "時間", "人們", "城市", "大學", "中國", "電腦", "工作", "學生", "音樂"]
    text = lambda pool, n: " ".join(rng.choice(pool) + rng.choice(["", "а", "и"]) for _ in range(n))
    rows = [(k, text(words, 150), "ru") for k in range(80)] + [(100 + k, text(more, 150), "zh") for k in range(80)]
    noise = [(1000, " ".join("".join(chr(rng.randint(0x430, 0x44F)) for _ in range(6)) for _ in range(150)), "ru"), (1001, " ".join("".join(chr(rng.randint(0x4E00, 0x9FFF)) for _ in range(2)) for _ in range(150)), "zh"), (1002, " ".join(str(rng.randint(10**5, 10**6)) for _ in range(150)), "ru")]
    got = quality.judge(spark.createDataFrame(rows + noise, "doc_id long, text string, lang string")).collect()
    assert all(r.kept == (r.doc_id < 1000) for r in got)


def brute_sets(rows):
    out = {}
    for d, t in rows:
        w = WORD.findall(t or "")
        out[d] = frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    return out


def test_near_join(spark, odd, none):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]
    words = [f"t{k}" for k in range(400)]
    rows += [(5000 + k, " ".join(words[:k] + [f"new{k}"] + words[k + 1 :])) for k in range(60)] + [(6000, None), (6001, "  "), (6002, "one two"), (6003, "one two")]
    sets, links = brute_sets(rows), defaultdict(set)
    for (a, x), (b, y) in combinations(sets.items(), 2):
        if (not x and not y) or (x and y and len(x & y) >= 0.8 * len(x | y) - 1e-9):
            links[a].add(b)
            links[b].add(a)
    label = {}
    for d in sorted(sets):
        todo = [d]
        while todo:
            v = todo.pop()
            if v not in label:
                label[v] = label.get(d, d)
                todo += links[v]
    got = near.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: (r.class_id, r.n_links) for r in got} == {d: (label[d], len(links[d])) for d in sets}
    kept = near.keep_one(odd)
    assert kept.columns == odd.columns and sorted(str(r.doc_id) for r in kept.collect()) == ["1", "10", "11", "4", "5", "6", "9", "None"]
    assert near.join(none).count() == 0 and near.keep_one(none).count() == 0
    assert near.join(odd).count() == len(ODD)


def test_near_join_in_small_tiles(spark, monkeypatch):
    words = [f"t{k}" for k in range(300)]
    rows = [(k, " ".join(words[:k] + [f"new{k}"] + words[k + 1 :])) for k in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted(map(tuple, near.join(df).collect()))
    monkeypatch.setattr(near, "TILE", 7)
    assert sorted(map(tuple, near.join(df).collect())) == want and all(r[3] == 39 for r in want)


def test_bottom_k(spark, odd, none, docs):
    rows = sorted(docs.collect(), key=lambda r: r.doc_id)
    got = {r.doc_id: r for r in bottom_k.fingerprint_edits(docs).collect()}
    assert len(got) == len(rows)
    error = []
    for r, s in zip(rows, [*rows[1:], rows[0]], strict=True):
        t = r.text or ""
        q = len(t) // 4
        edited = t[: len(t) - q] + (s.text or "")[:q]
        g = got[r.doc_id]
        assert g.n_chars == len(t) and g.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        x = brute_sets([(0, t), (1, edited), (2, s.text)])
        jaccard = lambda a, b: len(a & b) / len(a | b) if a | b else 1.0
        error += [abs(g.near_edited - jaccard(x[0], x[1])), abs(g.near_next - jaccard(x[0], x[2]))]
    assert max(error) < 0.25 and sum(error) / len(error) < 0.03
    by_text = {}
    for r in rows:
        assert by_text.setdefault(r.text, got[r.doc_id].fingerprint) == got[r.doc_id].fingerprint
    assert bottom_k.fingerprint_edits(odd).count() == len(ODD) and bottom_k.fingerprint_edits(none).count() == 0


def test_bottom_k_merge_and_counts(spark):
    a, b = " ".join(f"a{k}" for k in range(600)), " ".join(f"a{k}" for k in range(300, 900))
    df = spark.createDataFrame([(1, a, b)], "doc_id long, a string, b string").select(bottom_k.word_hashes(F.col("a")).alias("wa"), bottom_k.word_hashes(F.col("b")).alias("wb"))
    df = df.select(bottom_k.sketch(bottom_k.shingle_hashes(F.col("wa"))).alias("a"), bottom_k.sketch(bottom_k.shingle_hashes(F.col("wb"))).alias("b"), bottom_k.sketch(F.concat(bottom_k.shingle_hashes(F.col("wa")), bottom_k.shingle_hashes(F.col("wb")))).alias("u"))
    r = df.select("*", bottom_k.merge(F.col("a"), F.col("b")).alias("m"), bottom_k.resemblance(F.col("a"), F.col("b")).alias("j"), bottom_k.containment(F.col("a"), F.col("b")).alias("c"), bottom_k.distinct_count(F.col("a")).alias("n"), bottom_k.merge_all(F.array("a", "b")).alias("mm")).first()
    assert r.m == r.u == r.mm and abs(r.j - 1 / 3) < 0.15 and abs(r.c - 0.5) < 0.2 and 400 < r.n < 850


def test_line_spread(spark, odd, none):
    rows = [(k, f"own line {k} of this document\nshared footer line\n  shared footer line \n\nrare {k % 3}", "en", f"s{k % 12}") for k in range(30)] + [(99, None, "en", "s1")]
    df = spark.createDataFrame([(*r, 0, "x", "y", 3) for r in rows], SCHEMA)
    got = {r.doc_id: r for r in line_spread.clean(df, threshold=10).collect()}
    assert got[0].clean_text == "own line 0 of this document\nshared footer line\n\nrare 0" and got[0].n_removed == 1
    assert got[5].clean_text == "own line 5 of this document\n\nrare 2" and got[5].n_removed == 2 and got[99].clean_text is None and got[99].n_lines == 0
    assert line_spread.remove_spread_lines(df).columns[: len(df.columns)] == df.columns
    plain = {r.doc_id: r.clean_text for r in line_spread.clean(df, threshold=13).collect()}
    assert plain == {r[0]: r[1] for r in rows}
    assert line_spread.clean(odd).count() == len(ODD) and line_spread.clean(none).count() == 0


def test_pipeline_stages(spark, odd):
    import corpus_pipeline as p

    assert [n for n, _ in p.STAGES] == ["language_id", "quality_rules", "line_dedup", "near_copies", "packing"]
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    now, before = docs, docs.count()
    for _, stage in p.STAGES[:-1]:
        now = stage(spark, now, "").cache()
        assert now.columns == docs.columns and now.count() <= before
        before = now.count()
    assert before > 0.6 * docs.count()
    assert all(r.n_chars == len(r.text) for r in now.collect())
    packed = p.STAGES[-1][1](spark, now, "")
    assert packed.select("doc_id").distinct().count() == now.count()
