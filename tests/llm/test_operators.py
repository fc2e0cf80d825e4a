"""Corpus operators against brute force on small tables with hard rows."""

import time
import hashlib
import itertools
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from hotregion.llm import components, lm_score, media, mixing, near_dedup, packing, quality_rules, queries, substring_dedup, token_file, tokens, tool_links, toxicity
from hotregion.llm.shared import Staged, documents
from tests.conftest import DATA

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(i): chr(i + 32) for i in range(65, 91)})
SCHEMA = "doc_id long, text string, lang string, starts string"


def corpus():
    rng = np.random.default_rng(1)
    vocabulary = [f"w{i}é" if i % 7 == 0 else f"Word{i}," for i in range(300)]
    base = [" ".join(rng.choice(vocabulary, int(n))) for n in rng.integers(1, 200, 30)]
    long = " ".join(rng.choice(vocabulary, 3000))
    near = base[5].split()
    texts = [None, "", "   \n\t ", "one", "One two  three", "a b c", *base, *base[:4], long, long + " more", " ".join(near[:-1] + ["changed"]), long[: len(long) // 2] + " tail", "same same same same " * 40, "same same same same " * 40, "A stop: <|endoftext|> and <|startoftext|>, é.", "<|ENDOFTEXT|>"]
    return [(i, t, "en", "x") for i, t in enumerate(texts)] + [(7, texts[7], "en", "x"), (None, base[0], None, None)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def shingles(text):
    w = WORD.findall((text or "").translate(LOWER))
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def test_near_duplicates(docs, empty):
    sets = {i: shingles(t) for i, t, *_ in corpus() if i is not None}
    up = {i: i for i in sets}
    find = lambda i: i if up[i] == i else find(up[i])
    for a, b in itertools.combinations(sorted(sets), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    rows = near_dedup.near_duplicates(docs).collect()
    assert len(rows) == len(corpus())
    for r in rows:
        if r.doc_id is None:
            assert r.component_id is None and r.kept
        else:
            assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), find(r.doc_id), find(r.doc_id) == r.doc_id), r
    assert near_dedup.near_duplicates(empty).count() == 0
    left = near_dedup.one_of_each(docs)
    assert left.columns == docs.columns and sorted(r.doc_id for r in left.where("doc_id is not null").collect()) == sorted(i for i in sets if find(i) == i)


def test_near_duplicates_under_one_number(spark):
    """Different texts under one doc_id: none of them vanishes, and no link is taken for another's."""
    rng = np.random.default_rng(8)
    a, b, c = (" ".join(f"{k}{i}" for i in rng.integers(0, 10**6, 60)) for k in "abc")
    rows = [(1, a), (2, a + " more"), (2, b), (3, b + " end"), (4, c), (5, c + " tail"), (5, c + " tail"), (6, None), (6, "x y")]
    table = spark.createDataFrame(rows, "doc_id long, text string")
    got = near_dedup.near_duplicates(table).collect()
    assert len(got) == len(rows) and {r.component_id for r in got if r.doc_id in (4, 5)} == {4}
    assert {r.component_id for r in got if r.doc_id == 1} == {1} and {r.component_id for r in got if r.doc_id == 2} <= {1, 2}
    left = [tuple(r) for r in near_dedup.one_of_each(table).select("doc_id", "text").collect()]
    for text in (a, b, c):
        assert any(text in (t or "") for _, t in left)
    assert (4, c) in left and all(i != 5 for i, _ in left) and len(left) == len(set(left))


@pytest.mark.parametrize("hot", [512, 8])
def test_near_duplicates_of_a_hot_group(spark, monkeypatch, hot):
    """Copies that differ from each other more than from the one they come from: links that no star around another copy sees; frequent shingles in salted blocks."""
    monkeypatch.setattr(near_dedup, "HOT", hot)
    monkeypatch.setattr(near_dedup, "BLOCK", hot)
    rng = np.random.default_rng(3)
    base = [f"t{i}" for i in rng.integers(0, 10**6, 200)]

    def edited(n):
        own = list(base)
        for k in rng.choice(len(base), n, replace=False):
            own[k] = f"e{rng.integers(0, 10**9)}"
        return " ".join(own)

    texts = [edited(int(n)) for n in rng.integers(0, 6, 150)] + [" ".join(base)]
    sets = [shingles(t) for t in texts]
    up = list(range(len(sets)))
    find = lambda i: i if up[i] == i else find(up[i])
    for a, b in itertools.combinations(range(len(sets)), 2):
        if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    got = near_dedup.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert {r.doc_id: r.component_id for r in got} == {i: find(i) for i in range(len(texts))}


def test_components(spark):
    rng = np.random.default_rng(0)
    links = [(int(a), int(b)) for a, b in rng.integers(0, 60, (45, 2))] + [(i, i + 1) for i in range(100, 130)]
    up = {i: i for pair in links for i in pair}
    find = lambda i: i if up[i] == i else find(up[i])
    for a, b in links:
        x, y = find(a), find(b)
        up[max(x, y)] = min(x, y)
    got = components.connected(spark.createDataFrame(links, "a long, b long"), Staged(spark, "test")).collect()
    assert {r.node: r.component for r in got} == {i: find(i) for i in up if find(i) != i}


def test_substring_dedup(docs, empty):
    rows = sorted({(i, t) for i, t, *_ in corpus() if i is not None}, key=lambda r: r[0])
    seen, want = set(), {}
    for i, t in rows:
        w = WORD.findall(t or "")
        gone = set()
        for a in range(len(w) - 19):
            key = tuple(w[a : a + 20])
            if key in seen:
                gone.update(range(a, a + 20))
            seen.add(key)
        want[i] = (len(w), len(gone), hashlib.sha256(" ".join(x for n, x in enumerate(w) if n not in gone).encode()).hexdigest())
    got = substring_dedup.dedupe(docs).collect()
    assert len(got) == len(corpus())
    for r in got:
        if r.doc_id is not None:
            assert (r.n_words, r.n_removed, r.kept_sha256) == want[r.doc_id], r.doc_id
    assert any(n for _, n, _ in want.values())
    assert substring_dedup.dedupe(empty).count() == 0
    with pytest.raises(ValueError):
        substring_dedup.dedupe(docs, texts=True)  # a column is named like the result's
    whole = substring_dedup.dedupe(docs.drop("starts"), texts=True)
    assert set(whole.columns) == {"doc_id", "n_words", "n_removed", "kept_sha256", "text", "lang"} and whole.count() == len(corpus())


def test_cut_texts_keeps_columns(spark):
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [(1, f"a {passage} b", 9, "x"), (2, f"c  {passage}", 8, None), (3, None, None, "y"), (None, passage, 7, "z")]
    table = spark.createDataFrame(rows, "doc_id int, text string, n_chars int, starts string").withColumns({"n_words": F.lit(5), "n_removed": F.lit("own"), "a b": F.array("starts")})
    got = {r.doc_id: r for r in substring_dedup.cut_texts(table, "n_chars").collect()}
    assert substring_dedup.cut_texts(table).schema.simpleString() == table.schema.simpleString()
    assert (got[1].text, got[1].n_chars, got[1].starts) == (rows[0][1], 9, "x") and (got[2].text, got[2].n_chars, got[2].n_removed) == ("c", 1, "own")
    assert (got[3].text, got[3].n_chars, got[None].text) == (None, None, passage)
    assert substring_dedup.cut_texts(table.limit(0)).count() == 0


def encoded(name, texts):
    from hotregion import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path(name))
    return [e.ids for e in t.encode_batch(texts, add_special_tokens=False)]


@pytest.mark.parametrize("name", [tokens.BYTE_BPE, tokens.WORD_BPE])
def test_encoder_is_the_tokenizer(name):
    rng = np.random.default_rng(2)
    texts = ["", " ", "a  b", "don't stop, I'm 'here'. ok", "é, à. x", "x\n\ny. z", " lead", "trail ", "a,. b", "J̌ x", "İ ΣΑΣ", "<|endoftext|> hi", "a, b<|startoftext|>c. d", "<|ENDOFTEXT|> <|endoftext|>, é  x", "<|EndOfText|>", "one\n<|endoftext|><|endoftext|>", "<|endoftext |>", "　 x, y", "×, ÷. a", "a.\nB, c.\nD", "x ́y"]
    texts += ["".join(rng.choice(list("ab .,'\n1éñ ́-sT\t"), int(n))) for n in rng.integers(1, 30, 3000)]
    for _ in range(2):
        ids, cuts = tokens.encoder(name).encode([t.encode() for t in texts])
        assert [ids[a:b].tolist() for a, b in zip(cuts, cuts[1:])] == encoded(name, texts)


def test_packing(docs, empty):
    got = packing.pack(docs.where("doc_id is not null").dropDuplicates(["doc_id"]), capacity=128).collect()
    texts = {i: t or "" for i, t, *_ in corpus() if i is not None}
    ids = dict(zip(texts, encoded(tokens.BYTE_BPE, list(texts.values()))))
    per, windows = {}, {}
    for r in got:
        per.setdefault(r.doc_id, []).append(r)
        windows.setdefault(r.sequence_id, []).append(r)
        assert zlib.crc32(np.array(r.ids, "<u4").tobytes()) == r.ids_crc32 and len(r.ids) == r.length
    for i, own in per.items():
        own.sort(key=lambda r: r.start)
        assert [t for r in own for t in r.ids] == ids[i] + [0] and all(r.doc_tokens == len(ids[i]) + 1 for r in own)
    assert set(per) == set(texts)
    total = 0
    for own in windows.values():
        own.sort(key=lambda r: r.offset)
        assert [r.offset for r in own] == [sum(x.length for x in own[:n]) for n in range(len(own))]
        assert sum(r.length for r in own) <= 128
        total += sum(r.length for r in own)
    assert total > 0.9 * 128 * len(windows)
    assert packing.pack(empty).count() == 0


@pytest.mark.parametrize("seed", range(10))
def test_differencing(seed):
    rng = np.random.default_rng(seed)
    sizes = rng.integers(1, 200, int(rng.integers(1, 60)))
    window, k = packing.fit(sizes, 256)
    assert np.bincount(window, sizes, k).max() <= 256 and sizes.sum() <= 256 * k
    got, sums = packing.difference(sizes, k)
    assert sorted(np.bincount(got, sizes, k).astype(int)) == sorted(sums)


def test_token_file(spark, docs, empty):
    own = docs.where("doc_id is not null").dropDuplicates(["doc_id"])
    blocks, table = token_file.write(own, Staged(spark, "test"))
    got = {r.doc_id: r for r in token_file.read(blocks, table, with_ids=True).collect()}
    texts = {i: t or "" for i, t, *_ in corpus() if i is not None}
    at = 0
    for i, ids in sorted(zip(texts, encoded(tokens.WORD_BPE, list(texts.values())))):
        assert (got[i].start, got[i].ids) == (at, [*ids, 1])
        at += len(ids) + 1
    blocks, table = token_file.write(empty, Staged(spark, "test"))
    assert token_file.read(blocks, table).count() == 0


@pytest.mark.parametrize("seed", range(5))
def test_code_lengths(seed):
    rng = np.random.default_rng(seed)
    counts = (rng.pareto(0.3, 3000) * 2).astype(np.int64)
    lengths = token_file.code_lengths(counts)
    used = lengths[counts > 0].astype(float)
    assert lengths.max() <= 16 and (lengths[counts == 0] == 0).all() and np.isclose((2.0**-used).sum(), 1)
    ids = rng.choice(np.flatnonzero(counts), 1000)
    payload, offsets = token_file.encode_block(ids, token_file.canonical(lengths), lengths)
    assert (token_file.decode_block(payload, offsets, 1000, token_file.decode_table(lengths)) == ids).all()
    assert token_file.code_lengths(np.array([0, 5, 0])).tolist() == [0, 1, 0]


def test_media(docs, empty):
    texts = {i: (t or "").encode() for i, t, *_ in corpus()}
    for r in media.round_trip(docs).collect():
        raw = texts[r.doc_id]
        padded = raw + bytes(-len(raw) % 64 if raw else 64)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
        pcm = media.MU_TABLE[np.frombuffer(padded, np.uint8)][::2].astype("<i2").tobytes()
        assert r.feature.endswith(f";pcm_bytes={len(padded)};pcm_crc32={zlib.crc32(pcm)}")
    assert media.round_trip(empty).count() == 0
    assert media.MU_TABLE[[0, 127, 128, 255]].tolist() == [-32124, 0, 32124, 0] and media.A_TABLE[[0x55, 0xD5]].tolist() == [-8, 8]
    bad = docs.select("doc_id", F.lit(b"noise").alias("media"))
    assert media.to_pcm(bad).where("pcm is not null").count() == 0


def test_media_query_keeps_every_sample(spark):
    """The query's PCM has all telephone samples and one between each two, and shrinking loses nothing."""
    texts = {r.doc_id: (r.text or "").encode() for r in documents(spark, DATA).collect()}
    for r in queries.QUERIES["op8_telephony_audio"](spark, DATA).collect():
        padded = texts[r.doc_id] + bytes(-len(texts[r.doc_id]) % 64 if texts[r.doc_id] else 64)
        x = [int(media.MU_TABLE[b]) for b in padded]
        pcm = np.array([v for a, b in zip(x, x[1:] + x[-1:]) for v in (a, (a + b) // 2)], "<i2").tobytes()
        assert r.feature.endswith(f";pcm_bytes={4 * len(padded)};pcm_crc32={zlib.crc32(pcm)}")
    rng = np.random.default_rng(7)
    for n in (0, 1, 2, 3, 100, 101):
        x = rng.integers(-32768, 32768, n).astype("<i2")
        assert len(media.shrink(x)) == 2 * n and media.unshrink(media.shrink(x)) == x.tobytes()


def test_pcm_of_every_format(spark):
    """WAVE files of all four formats decode to the samples written into them, are resampled, stored and read back."""
    rng = np.random.default_rng(6)
    sound = rng.integers(-32000, 32000, 480).astype("<i2")
    codes = rng.integers(0, 256, 480).astype(np.uint8)
    block = rng.integers(0, 256, (3, 64)).astype(np.uint8)
    block[:, 2] %= 89
    files = {
        1: (media.wave(media.PCM, sound.tobytes(), 480, block=2), sound),
        2: (media.wave(media.MU_LAW, codes.tobytes(), 480), media.MU_TABLE[codes]),
        3: (media.wave(media.A_LAW, codes.tobytes(), 480), media.A_TABLE[codes]),
        4: (media.wave(media.IMA, block.tobytes(), 3 * 121, block=64), media.decode_ima(block).reshape(-1)),
        5: (media.wave(media.PCM, b"", 0), np.zeros(0, "<i2")),
    }
    rows = [(i, f, "kept") for i, (f, _) in files.items()] + [(6, b"RIFF", "kept"), (7, None, None), (None, files[2][0], "again")]
    table = spark.createDataFrame(rows, "doc_id long, media binary, note string")
    for rate in (8000, 16000, 4000, 11025):
        got = Staged(spark, "test").write(media.to_pcm(table, target=rate)).collect()
        assert len(got) == len(rows)
        for r in got:
            if r.doc_id in (6, 7):
                assert r.pcm is None
                continue
            x = files[r.doc_id or 2][1].astype(int)
            want = [(x[i * 8000 // rate] * (rate - i * 8000 % rate) + x[min(i * 8000 // rate + 1, len(x) - 1)] * (i * 8000 % rate)) // rate for i in range(len(x) * rate // 8000)]
            assert np.frombuffer(r.pcm, "<i2").tolist() == want
    told = {r.doc_id: r for r in media.features(media.to_pcm(table)).collect()}
    assert told[6].payload_sha256 is None and told[6].feature is None and told[6].media_bytes == 4 and told[7].media_sha256 is None
    assert told[1].payload_sha256 == hashlib.sha256(sound.tobytes()).hexdigest() and told[1].feature is None and told[5].payload_bytes == 0
    with pytest.raises(ValueError):
        media.to_pcm(table, out="note")


def test_adpcm():
    rng = np.random.default_rng(0)
    blocks = rng.integers(0, 256, (20, 64)).astype(np.uint8)

    def one(b):
        level, index = int.from_bytes(bytes(b[:2]), "little", signed=True), min(int(b[2]), 88)
        out = [level]
        for byte in b[4:]:
            for code in (int(byte) & 15, int(byte) >> 4):
                step = int(media.IMA_STEPS[index])
                move = (step >> 3) + sum(step >> k for k, bit in ((0, 4), (1, 2), (2, 1)) if code & bit)
                level = max(-32768, min(32767, level - move if code & 8 else level + move))
                index = max(0, min(88, index + int(media.IMA_CHANGE[code & 7])))
                out.append(level)
        return out

    assert media.decode_ima(blocks).tolist() == [one(b) for b in blocks]


def test_lm_scores(docs, empty):
    rows = [(i, (t or "").encode().lower().split() + [b""]) for i, t, *_ in corpus()]
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 == 2
    c = Counter(x for i, w in rows if not held(i) for x in w)
    n, v = sum(c.values()), len(c)
    want = {i: (held(i), len(w), sum(c[x] > 0 for x in w), sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w)) for i, w in rows}
    got = lm_score.score(docs).collect()
    assert len(got) == len(rows)
    for r in got:
        h, m, k, base = want[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (h, m, k, n) and math.isclose(r.base_score, base, rel_tol=1e-9) and r.score < 0
    train = [r for r in got if not r.held_out]
    assert sum(r.score for r in train) > sum(r.base_score for r in train)
    assert lm_score.score(empty).count() == 0


def sharing(n):
    """Tokens that share a bucket."""
    return [w for w in (f"ctx{i}" for i in range(400)) if lm_score.bucket_of(w.encode()) == lm_score.OWN][:n]


def test_lm_contexts_of_every_token(spark):
    """Tokens that share a bucket are told apart as last token and as the one before it."""
    rng = np.random.default_rng(4)
    a, b, c, d = sharing(4)
    texts = [" ".join(rng.choice([f"top{i}" for i in range(120)], 60)) for _ in range(300)] + [f"{a} left", f"{b} right", f"{c} top1 left", f"{d} top1 top2"] * 30
    asked = [f"{a} left", f"{b} right", f"{a} right", f"{b} left", f"{c} top1 left", f"{d} top1 top2", f"{c} top1 top2", f"{d} top1 left"]
    held = [i for i in range(3000) if zlib.crc32(str(i).encode()) % 7 == 2]
    rows = list(zip((i for i in range(3000) if i not in held), texts)) + list(zip(held, asked))
    got = {r.doc_id: r.score for r in lm_score.score(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    s = [got[i] for i in held[: len(asked)]]
    assert s[0] + s[1] > s[2] + s[3] + 0.5
    assert s[4] + s[5] > s[6] + s[7] + 0.3


def test_lm_chances_add_up(monkeypatch):
    """After pairs of own, shared, unknown and no tokens the chances of all that may follow add up to one, with every feature there is."""
    monkeypatch.setattr(lm_score, "PAIRED", 150)
    rng = np.random.default_rng(5)
    shared = sharing(20)
    words = [b"", *(w.encode() for w in [f"top{i}" for i in range(180)] + shared)]
    v = lm_score.Vocabulary(words, np.arange(len(words), 0, -1) * 7 + 1, 40000, 500)
    training = [" ".join(rng.choice([w.decode() for w in words[1:]] + ["cold1", "cold2"], 40)) for _ in range(60)] + [f"top1 {shared[0]} top3", f"top1 top2 {shared[1]}", f"{shared[2]} cold1 top170"] * 50
    pairs = [("top1", shared[0]), (shared[2], "cold1"), ("top1", "top2"), (shared[0], "top5"), ("never", "cold2"), ("cold2", "never")]
    follow = [w.decode() for w in words] + ["never"]
    data = [f"{a} {b} {w}".strip().encode() for a, b in pairs for w in follow]

    def seen(texts):
        return lm_score.contexts(v, np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)]))

    bounds, rank, before, skip, _, _, token = seen([t.encode() for t in training])
    kind = np.where(rank >= 0, v.classes[rank], lm_score.TAIL)
    counts = np.bincount((before * lm_score.BUCKETS + skip) * lm_score.CLASSES + kind, minlength=lm_score.BUCKETS**2 * lm_score.CLASSES).reshape(-1, lm_score.CLASSES)
    classes = lm_score.ClassModel(counts)
    often = np.flatnonzero((rank >= 0) & (rank < lm_score.PAIRED))
    after = np.bincount(before[often] * lm_score.PAIRED + rank[often], minlength=lm_score.BUCKETS * lm_score.PAIRED).reshape(lm_score.BUCKETS, -1)
    model = lm_score.Model(v, classes, counts, *lm_score.fit_pairs(after, counts.reshape(lm_score.BUCKETS, lm_score.BUCKETS, -1).sum(axis=1), v))
    learned, _ = model.occurrences(rank, before, skip, token, np.full(len(rank), lm_score.TRAINED))
    bounds, rank, before, skip, _, _, token = seen(data)
    third = bounds[:-1] + 2
    x, _ = model.occurrences(rank, before, skip, token, np.arange(len(rank)))
    both = np.concatenate([learned, x])
    lift = np.bincount(x["row"], lm_score.lifts(model, both)[len(learned):], len(rank)) / np.log(10)
    assert (np.diff(bounds) >= 3).all()
    chance = (10 ** (model.hot(rank, before, skip) + lift))[third].reshape(len(pairs), len(follow))
    assert np.allclose(chance.sum(axis=1), 1, atol=1e-4)
    assert (np.abs(lift[third].reshape(len(pairs), -1)).max(axis=1)[:5] > 0.01).all()
    packed = lm_score.unpack(lm_score.pack(both), len(both))
    assert (packed == both).all()


def test_lm_keeps_frequent_tokens(spark, monkeypatch):
    """All of 200,000 distinct tokens have classes and buckets; hashes find each of them and nothing else."""
    made, whole = [], lm_score.Vocabulary

    def stop(*args):
        made.append(args)
        raise InterruptedError

    monkeypatch.setattr(lm_score, "Vocabulary", stop)
    texts = [(i, " ".join(f"t{i}é{j}" for j in range(2000))) for i in range(120)]
    with pytest.raises(InterruptedError):
        lm_score.score(spark.createDataFrame(texts, "doc_id long, text string"))
    words, v = made[0][0], whole(*made[0])
    assert v.distinct > 200_000 and v.tail_distinct == 0 and v.tail_total == 0
    found = v.find(lm_score.hashes_of([w for w in words if w] + [b"absent"]))
    assert found.tolist() == [i for i, w in enumerate(words) if w] + [-1]


def test_toxicity(spark, docs, empty):
    rng = np.random.default_rng(0)
    words = [f"plain{i}" for i in range(50)]
    rows = [(i, " ".join([*rng.choice(words, 20), *(["Rotten!"] if i % 4 == 0 else [])]), int(i % 4 == 0)) for i in range(600)]
    table = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    m = toxicity.train_split(table, table.select("doc_id", "toxic"))
    got = toxicity.score(table, m).withColumn("held_out", toxicity.held_out()).where("held_out").collect()
    assert got and all((r.score >= 0.7) == (r.doc_id % 4 == 0) == bool(r.predicted) for r in got)
    clean = toxicity.without_toxic(table, m)
    assert clean.columns == table.columns and clean.where("toxic = 1").count() == 0 and clean.where("toxic = 0").count() == 450
    assert all(0 <= r.score <= 1 for r in toxicity.score(docs, m).collect()) and toxicity.score(empty, m).count() == 0
    assert toxicity.train(empty, table.select("doc_id", "toxic").limit(0)) is None and toxicity.score(docs, None).count() == len(corpus())


def test_interactions():
    """Two terms that mean more together than their weights add up to."""
    rng = np.random.default_rng(0)
    rows = [[int(t) for t in np.flatnonzero(rng.random(2) < 0.5)] for _ in range(4000)]
    label = np.array([rng.random() < (0.95 if len(r) == 2 else 0.2 if r else 0.15) for r in rows], float)
    bounds = np.concatenate([[0], np.cumsum([len(r) for r in rows])])
    m = toxicity.fit(np.array([t for r in rows for t in r], np.int32), bounds, label, float(label.mean()))
    margin, _ = m.margins(np.array([0, 1, 0, 1]), np.array([0, 0, 1, 2, 4]))
    assert margin[3] - margin[1] - margin[2] + margin[0] > 0.3 and margin[3] > 1 > max(margin[:3])


def test_quality_rules(docs, empty):
    texts = {i: t or "" for i, t, *_ in corpus()}
    for r in quality_rules.judged(docs).collect():
        t = texts[r.doc_id]
        w = WORD.findall(t)
        lines = [x for x in t.split("\n") if WORD.search(x)]
        grams = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        covered = {i + k for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for k in range(3)}
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered)), r.doc_id
        assert r.base_failed == (len(w) < 50 or 100 * len(covered) > 50 * len(w)) and not (r.base_failed and r.kept)
    kept = quality_rules.filter_documents(docs)
    other = quality_rules.filter_documents(docs, order=list(reversed(quality_rules.RULES)))
    assert kept.columns == docs.columns and kept.count() == other.count() == quality_rules.judged(docs).where("kept").count()
    assert quality_rules.judged(empty).count() == 0
    named = docs.withColumns({c: F.lit("mine") for c in ("words", "lines", "__words", "n_words", "p")})
    assert quality_rules.filter_documents(named).columns == named.columns and quality_rules.filter_documents(named).where("words <> 'mine' or __words <> 'mine'").count() == 0


def test_quality_cascade_is_lazy(docs):
    """What only a rule needs is measured inside the cascade, and a text is cut into words and lines once."""
    plan = quality_rules.judged(docs)._jdf.queryExecution().optimizedPlan().toString().split("\n")
    lazy = [n for n, line in enumerate(plan) if "[A-Z]" in line or "[!]" in line]
    assert len(lazy) == 1 and "CASE WHEN" in plan[lazy[0]] and "[#*$%&|<>]" not in plan[lazy[0]]
    assert "[#*$%&|<>]" in plan[lazy[0] + 1] and sum(line.count("split(") for line in plan) == 2
    order = list(quality_rules.RULES)
    assert quality_rules.filter_documents(docs, order=order)._jdf.queryExecution().optimizedPlan().toString().count("split(") == 2
    planned = quality_rules.plan_order(docs)
    assert sorted(n for n, *_ in planned) == sorted(order) and all(0 <= share <= 1 and cost > 0 for _, share, cost in planned)
    assert [a[1] / a[2] for a in planned] == sorted((a[1] / a[2] for a in planned), reverse=True)


def test_mixing(spark, docs, empty):
    from pyspark.sql import SparkSession

    assert isinstance(spark, SparkSession)
    table, labels = spark.read.parquet(f"{DATA}/documents.parquet"), spark.read.parquet(f"{DATA}/labels.parquet")
    got = mixing.mix(table, labels, mixing.quality(), mixing.WEIGHTS).collect()
    p, n, r = np.array([x.posterior for x in got]), np.array([x.n_tokens for x in got]), np.array([x.rate for x in got])
    total = (p * (n * r)[:, None]).sum(axis=0)
    assert len(got) == table.count() and np.allclose(p.sum(axis=1), 1) and (r >= 0).all()
    assert abs(total[0] / total.sum() - 0.95) < 0.01
    assert all(abs(x.copies - x.rate) < 1 for x in got)
    out = mixing.repeated_to_targets(table, labels, mixing.quality(), mixing.WEIGHTS, slack=1.05, whole="1")
    good = labels.where("quality = 1").join(table, "doc_id", "left_semi")
    assert out.columns == table.columns and out.join(good, "doc_id", "left_semi").count() >= 0.97 * good.count()
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("split(") == 1 and "Filter" in plan.split("split(")[0]
    assert mixing.mix(docs, labels.limit(0), mixing.quality(), mixing.WEIGHTS).where("rate <> 1").count() == 0
    assert mixing.mix(empty, labels, mixing.quality(), mixing.WEIGHTS).count() == 0


def test_mixing_is_least_squares(spark):
    """Three domains: posteriors recomputed from counts, rates that meet every target, and the same totals as by a solver."""
    rng = np.random.default_rng(5)
    kinds = [(30, 4, 0.0), (80, 6, 0.5), (200, 9, 0.1)]
    rows, domain = [], []
    for i in range(600):
        d = int(rng.integers(0, 3))
        n, size, loud = kinds[d]
        words = ["".join(rng.choice(list("abcdefg"), size)) + ("!" if rng.random() < loud else "") for _ in range(int(rng.integers(n // 3, 3 * n)))]
        rows.append((i, " ".join(words)))
        domain.append(d)
    table = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, f"d{d}") for i, d in enumerate(domain) if i % 2], "doc_id long, kind string")
    weights = {"d0": 0.2, "d1": 0.5, "d2": 0.3}
    got, fitted = mixing.mixed(table, labels, F.col("kind"), weights, most=4.0)
    got = sorted(got.collect())
    f = dict(mixing.described(table).select("doc_id", "f").collect())
    counts = np.ones((3, 6, mixing.LEVELS))
    size = np.ones(3)
    for i, d in enumerate(domain):
        if i % 2:
            size[d] += 1
            counts[d, range(6), f[i]] += 1
    logs = np.array([np.log(size / size.sum()) + np.log(counts[:, range(6), f[i]] / counts.sum(axis=2)).sum(axis=1) for i in range(600)])
    p = np.exp(logs - logs.max(axis=1, keepdims=True))
    p /= p.sum(axis=1, keepdims=True)
    tokens, rate = np.array([len(t.split()) for _, t in rows]), np.array([r.rate for r in got])
    assert np.allclose([r.posterior for r in got], p) and [r.n_tokens for r in got] == tokens.tolist()
    there, share = (p * tokens[:, None]).sum(axis=0), np.array(list(weights.values()))
    target = share * (there / share).min()
    total = (p * (tokens * rate)[:, None]).sum(axis=0)
    assert np.allclose(fitted.target, target) and np.allclose(fitted.reached, total) and fitted.off() < 1e-4 and len(fitted.steps) < mixing.STEPS
    assert np.allclose(total, target, rtol=1e-4) and rate.min() >= 0 and rate.max() <= 4
    # a budget out of reach: as near as projected gradient gets in 20,000 plain steps
    got, fitted = mixing.mixed(table, labels, F.col("kind"), weights, budget=float(3 * there.sum()), most=1.5)
    a = p * tokens[:, None] / np.array(fitted.target)
    r = np.ones(600)
    for _ in range(20_000):
        r = np.clip(r - (p / np.array(fitted.target)) @ (a.T @ r - 1) / np.linalg.norm((p / np.array(fitted.target)).T @ a, 2), 0, 1.5)
    best = ((a.T @ r - 1) ** 2).sum()
    assert ((np.array(fitted.reached) / fitted.target - 1) ** 2).sum() <= best * 1.001 and fitted.off() > 0.1


def test_tool_links(spark):
    calls = [(1, 1, "a", "f", '{"n": 1}', None), (1, 2, "b", "f", '{"n": 2}', "a"), (1, 3, "c", "f", '{"n": "x"}', "b"), (1, 4, "d", "g", "{}", None), (1, 5, "e", "f", "{", "gone"), (2, 1, "p", "f", '{"n": 3, "s": "é"}', "q"), (2, 2, "q", "f", '{"n": 3}', "p"), (1, 9, "a", "f", '{"n": 9}', None), (None, 1, "z", "f", '{"n": 1}', None), (3, 1, "y", "f", None, None)]
    results = [(1, 2, "a", "one"), (1, 3, "b", None), (1, 4, "a", "again"), (1, 9, "nobody", "?"), (1, 5, "c", "x"), (1, 5, "d", "x")]
    tools = {"f": {"required": ["n"], "properties": {"n": {"type": "integer", "minimum": 1}, "s": {"type": "string", "maxLength": 3}}}}
    got = tool_links.link(spark.createDataFrame(calls, "conv_id long, turn long, call_id string, name string, arguments string, after string"), spark.createDataFrame(results, "conv_id long, turn long, call_id string, content string"), tools).collect()
    status = {(r.conv_id, r.turn, r.call_id, r.step): (r.status, r.level) for r in got}
    assert len(got) == len(calls) + len(results)
    assert status[1, 1, "a", 0] == ("ok", 0) and status[1, 2, "b", 0] == ("ok", 1) and status[1, 3, "c", 0] == ("bad_arguments", 2)
    assert status[1, 4, "d", 0] == ("unknown_tool", 0) and status[1, 5, "e", 0][0] == "missing_parent" and status[1, 9, "a", 0][0] == "duplicate"
    assert status[2, 1, "p", 0] == ("cycle", None) and status[None, 1, "z", 0][0] == "unlinked" and status[3, 1, "y", 0][0] == "bad_json"
    assert status[1, 2, "a", 1] == ("ok", 0) and status[1, 4, "a", 1][0] == "duplicate" and status[1, 9, "nobody", 1][0] == "unlinked"
    message = {(r.turn, r.call_id, r.step): r.message for r in got if r.conv_id in (1, 2)}
    assert message[1, "p", 0] == '{"arguments":{"n":3,"s":"é"},"id":"p","level":null,"name":"f","type":"tool_call"}'
    assert message[3, "b", 1] == '{"content":null,"id":"b","level":1,"type":"tool_result"}'


def test_long_chains_have_levels(spark):
    n = 70
    rows = [(1, i, f"c{i}", f"c{i - 1}" if i else None) for i in range(n)]
    got = tool_links.levels(spark.createDataFrame(rows, "conv_id long, turn long, call_id string, after string"), Staged(spark, "test")).collect()
    assert {r.call_id: r.level for r in got} == {f"c{i}": i for i in range(n)}


def hard_documents(spark):
    """The documents of the small table with nulls, empty and long texts, repeated rows and columns of clashing names."""
    table = spark.read.parquet(f"{DATA}/documents.parquet")
    long = " ".join(f"long{i}" for i in range(30_000))
    more = [(10**6 + n, t, None, "s", 3) for n, t in enumerate([None, "", "  ", "one", long, long, long + " end", "a <|endoftext|> b"])] + [(None, "nobody's", "en", None, None), (10**6, None, None, "s", 3)]
    extra = spark.createDataFrame(more, "doc_id long, text string, lang string, source string, n_chars long").select(*(F.col(f.name).cast(f.dataType) for f in table.schema))
    return table.unionByName(extra).withColumns({c: F.lit(c) for c in ("starts", "words", "copies", "row", "at", "n_removed", "score", "kept")})


@pytest.mark.parametrize("kind", ["given", "hard"])
def test_pipeline(spark, kind):
    import corpus_pipeline

    table = hard_documents(spark) if kind == "hard" else spark.read.parquet(f"{DATA}/documents.parquet")
    docs, counts = table, []
    staged = Staged(spark, "test")
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, staged.write(stage(spark, docs, DATA))
        counts.append(docs.count())
        if name != "packing":
            assert docs.schema.simpleString() == table.schema.simpleString(), name
            assert docs.join(before, "doc_id", "left_anti").where("doc_id is not null").isEmpty()
            assert kind == "given" or docs.where("starts <> 'starts' or kept <> 'kept' or row <> 'row'").isEmpty()
        last = before
    assert counts[0] >= counts[1] >= counts[2] >= counts[3] > 0
    assert docs.agg(F.count_distinct("doc_id")).first()[0] == last.agg(F.count_distinct("doc_id")).first()[0]


def test_pipeline_on_an_empty_table(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{DATA}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, DATA)
        assert docs.count() == 0
        docs = spark.createDataFrame([], docs.schema)


def test_pipeline_stages_by_brute_force(spark):
    """run() against its stages done one after another in plain Python, where they can be: what is rejected, linked and cut."""
    import corpus_pipeline

    table = spark.read.parquet(f"{DATA}/documents.parquet")
    labels = spark.read.parquet(f"{DATA}/labels.parquet")
    machine = toxicity.train_split(table, labels)
    scores = {r.doc_id: r.score for r in toxicity.score(table, machine).collect()}
    texts = {r.doc_id: r.text or "" for r in table.collect() if scores[r.doc_id] < 0.7}
    sets = {i: shingles(t) for i, t in texts.items()}
    up = {i: i for i in sets}
    find = lambda i: i if up[i] == i else find(up[i])
    for a, b in itertools.combinations(sorted(sets), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    seen, cut = set(), {}
    for i in sorted(i for i in texts if find(i) == i):
        w, gone = WORD.findall(texts[i]), set()
        for a in range(len(w) - 19):
            key = tuple(w[a : a + 20])
            gone |= set(range(a, a + 20)) if key in seen else set()
            seen.add(key)
        cut[i] = " ".join(x for n, x in enumerate(w) if n not in gone) if gone else texts[i]
    got = corpus_pipeline.run(spark, DATA).collect()
    ids = dict(zip(cut, encoded(tokens.BYTE_BPE, list(cut.values()))))
    per = {}
    for r in got:
        per.setdefault(r.doc_id, []).append(r)
    assert set(per) <= set(cut) and len(per) > 0.8 * len(cut)  # mixing thins the low domain
    for i, own in per.items():
        assert [t for r in sorted(own, key=lambda r: r.start) for t in r.ids] == [*ids[i], 0], i


def test_toxicity_scores_pair_by_pair(spark):
    """Scores as the definition has them: intercept, weights and a product for every pair of terms."""
    table = spark.read.parquet(f"{DATA}/documents.parquet").limit(60)
    machine = toxicity.train_split(spark.read.parquet(f"{DATA}/documents.parquet"), spark.read.parquet(f"{DATA}/labels.parquet"))
    got = {r.doc_id: r.score for r in toxicity.score(table, machine).collect()}
    for r in table.collect():
        data = np.frombuffer((r.text or "").encode(), np.uint8)
        if len(data) > 1500:
            continue
        columns, _ = toxicity.terms(data, np.array([0, len(data)]))
        v = machine.vector[:, columns].astype(float)
        margin = machine.bias + machine.weight[columns].astype(float).sum() + sum(float(v[:, i] @ v[:, j]) for i in range(len(columns)) for j in range(i))
        assert math.isclose(got[r.doc_id], 1 / (1 + math.exp(-margin)), rel_tol=1e-4, abs_tol=1e-6)


def test_pipeline_near_copies(spark):
    """The stage links from a similarity of 0.8 on: components of brute force, with pairs planted around it."""
    import corpus_pipeline

    rng = np.random.default_rng(4)
    texts = []
    for n in range(24):
        words = [f"p{n}x{i}" for i in rng.integers(0, 5000, 200)]
        texts += [" ".join(words), " ".join([*words[: 200 - 20 - n], *(f"q{n}x{i}" for i in range(20 + n))])]
        # cut ends: similarity falls from 176 / 216 to 153 / 239
    texts += [" ".join(t.split()[: 163 + 2 * n]) for n, t in enumerate(texts[:16:2])]
    sets = [shingles(t) for t in texts]
    likeness = {(a, b): len(sets[a] & sets[b]) / len(sets[a] | sets[b]) for a, b in itertools.combinations(range(len(texts)), 2)}
    assert sum(0.8 <= x < 0.85 for x in likeness.values()) >= 4 and sum(0.6 < x < 0.8 for x in likeness.values()) >= 4
    least = list(range(len(texts)))
    for _ in texts:
        for (a, b), x in likeness.items():
            if x >= 0.8:
                least[a] = least[b] = min(least[a], least[b])
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = corpus_pipeline.one_of_each_group(spark, docs, DATA)
    assert sorted(r.doc_id for r in got.select("doc_id").collect()) == [i for i in range(len(texts)) if least[i] == i]


def plain_fit(p, mass, group, counts):
    """lm_score.fit_last as a loop over all classes of all rows."""
    starts = np.flatnonzero(np.diff(group, prepend=-1))
    weight, ridge = np.zeros(counts.shape), lm_score.RIDGE
    for step in range(lm_score.STEPS + 1):
        norm = np.maximum(1 + np.einsum("ij,ij->i", p, np.expm1(weight).astype(p.dtype)[group]), 1e-12)
        if step < lm_score.STEPS:
            expected = np.add.reduceat(p * (mass / norm).astype(p.dtype)[:, None], starts) * np.exp(weight)
            weight += np.where(counts > 0, np.clip((counts - expected - ridge * weight) / (expected + ridge), -1, 1), 0)
    return weight, np.log(norm)


def test_lm_fits_only_what_was_counted():
    rng = np.random.default_rng(5)
    group = np.repeat(np.arange(4000), rng.integers(1, 9, 4000))
    p = rng.dirichlet(np.full(lm_score.CLASSES, 0.3), len(group)).astype(np.float32)
    mass = rng.integers(0, 4, len(group)).astype(float)
    counts = np.zeros((4000, lm_score.CLASSES))
    np.add.at(counts, (np.repeat(group, mass.astype(int)), rng.integers(0, lm_score.CLASSES, int(mass.sum()))), 1)
    took = []
    for fit in (plain_fit, lm_score.fit_last):
        began = time.process_time()
        weight, norm = fit(p, mass, group, counts)
        took.append((time.process_time() - began, weight, norm))
    assert np.allclose(took[0][1], took[1][1], atol=1e-5) and np.allclose(took[0][2], took[1][2], atol=1e-5)
    assert took[1][0] < 0.7 * took[0][0]  # before: the same loop
    flat, of = counts.ravel(), np.repeat(np.arange(4000), lm_score.CLASSES)
    part = rng.dirichlet(np.ones(lm_score.CLASSES), 4000).ravel()
    want = plain_fit(part.reshape(4000, -1), counts.sum(axis=1), np.arange(4000), counts)
    got = lm_score.fit_features(np.where(flat > 0, part, np.nan), flat, of)  # the others' probabilities don't matter
    assert np.allclose(got[0], want[0].ravel()) and np.allclose(got[1], want[1])
