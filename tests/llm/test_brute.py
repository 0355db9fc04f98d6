"""Operators that SQL cannot express, against plain versions written from their definitions."""

import math
import random
from collections import Counter

import numpy as np
import pyarrow as pa

from coherence.llm import bpe, common, decontam, line_dedup, media, minhash, toxicity, url_filter, warc

from .test_llm import docs, prose


def test_peaks_and_pairs_by_hand():
    """Every cell of the spectrogram against its neighbours, every peak with the peaks after it; samples after the last whole frame count."""
    r = np.random.default_rng(5)
    t = np.arange(7 * media.HOP + 90) / 8000
    x = (sum(a * np.sin(2 * np.pi * f * t) * (t > s) for f, s, a in ((440, 0.0, 0.3), (1300, 0.05, 0.2), (2600, 0.12, 0.3))) + r.normal(0, 0.02, len(t))).astype(np.float32)
    frames = []
    at = 0
    while True:
        piece = x[at : at + media.FRAME]
        frames.append(np.pad(piece, (0, media.FRAME - len(piece))))
        if at + media.FRAME >= len(x):
            break
        at += media.HOP
    m = np.array([np.abs(np.fft.rfft(f * np.hanning(media.FRAME).astype(np.float32))) for f in frames]).astype(np.float32)
    assert len(frames) == 7
    want = []
    for i in range(m.shape[0]):
        for j in range(m.shape[1]):
            near = m[max(0, i - media.TIME_REACH) : i + media.TIME_REACH + 1, max(0, j - media.FREQ_REACH) : j + media.FREQ_REACH + 1]
            if m[i, j] > 0 and m[i, j] == near.max() and m[i, j] > media.FLOOR * m.astype(np.float64).mean():
                want.append((i, j))
    assert want and [tuple(p) for p in media.peaks(x).tolist()] == want
    pairs = []
    for k, (i, f) in enumerate(want):
        later = [p for p in want if p[0] > i]
        pairs += [((f << 15 | g << 6 | (j - i)) << 32) | i for j, g in later[: media.FAN] if j - i <= media.REACH]
    assert media.fingerprint(x).tolist() == sorted(pairs)


def test_peaks_over_blocks(monkeypatch):
    r = np.random.default_rng(6)
    x = r.normal(0, 0.02, 90 * media.HOP).astype(np.float32)
    for k in range(12):
        x[k * 1800 : k * 1800 + 900] += 0.5 * np.sin(2 * np.pi * (300 + 250 * k) * np.arange(900) / 8000).astype(np.float32)
    whole = media.peaks(x).tolist()
    monkeypatch.setattr(media, "BLOCK", 16)
    assert media.peaks(x).tolist() == whole and len(whole) > 5


def test_wav_widths_and_channels():
    import io
    import wave

    x = (np.sin(np.arange(900) / 7) * 0.5).astype(np.float64)
    for width in (1, 2, 3, 4):
        top = (1 << (8 * width - 1)) - 1
        out = io.BytesIO()
        with wave.open(out, "wb") as w:
            w.setnchannels(2)
            w.setsampwidth(width)
            w.setframerate(8000)
            both = np.repeat(np.round(x * top).astype(np.int64), 2)
            w.writeframes((both + 128).astype(np.uint8).tobytes() if width == 1 else b"".join(int(v).to_bytes(width, "little", signed=True) for v in both))
        y, rate = media.read_wav(out.getvalue())
        assert rate == 8000 and len(y) == len(x) and np.abs(y - x).max() < 0.02


def test_media_tables(spark):
    one = media.write_wav((np.sin(np.arange(9000) / 3) * 0.4).astype(np.float32), 8000)
    frame = spark.createDataFrame([(1, one, "a", 1.0), (1, one, "b", 2.0), (2, None, None, None)], "vec_id long, media binary, key string, seconds double")
    out = media.fingerprints(frame, "vec_id", "media").collect()
    assert len(out) == 3 and [r.fingerprint for r in out if r.vec_id == 1][0] == [r.fingerprint for r in out if r.vec_id == 1][1]
    assert media.fingerprints(frame.limit(0), "vec_id", "media").isEmpty()
    vectors = spark.createDataFrame([(1, [0.1 * k for k in range(64)]), (2, [0.1 * k for k in range(40)] + [0.0] * 24), (3, None)], "vec_id long, embedding array<float>")
    prints = {r.vec_id: r.fingerprint for r in media.fingerprints(media.rendered(vectors), "vec_id", "wav").collect()}
    assert prints[3] is None and prints[1] != prints[2] and prints[1]


def _grams(text):
    """Words as byte runs, each byte with the five before it inside the word."""
    out, word = [], []
    for b in [*text.encode(), 32]:
        if 48 <= b < 58 or 65 <= b < 91 or b == 95 or 97 <= b < 123 or b >= 128:
            word.append(b + 32 if 65 <= b < 91 else b)
        elif word:
            full = [32] * (toxicity.ORDER - 1) + word
            out.append([tuple(full[k : k + toxicity.ORDER]) for k in range(len(word))])
            word = []
    return out


def test_kneser_ney_by_counting(spark):
    r = random.Random(2)
    rows = [(i, " ".join([*prose(r, 6, 20).split(), *(["Vilqor-é"] if i % 4 == 0 else ["mild"])])) for i in range(160)]
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i, _ in rows], "doc_id long, toxic int")
    model = toxicity.train(docs(spark, rows), labels)
    held = {x.d for x in spark.createDataFrame([(i,) for i, _ in rows], "d long").where(toxicity.F.pmod(toxicity.F.xxhash64(toxicity.F.lit(3), "d"), toxicity.F.lit(toxicity.HELD_OUT)) == 0).collect()}
    count = [Counter(), Counter()]
    for i, t in rows:
        if i not in held:
            count[i % 4 == 0].update(g for w in _grams(t) for g in w)
    level = {toxicity.ORDER: set(count[0]) | set(count[1])}
    for n in range(toxicity.ORDER - 1, 0, -1):
        level[n] = {g[1:] for g in level[n + 1]}
    lower = {n: Counter(g[1:] for g in level[n + 1]) for n in range(1, toxicity.ORDER)}
    d = toxicity.DISCOUNT

    def shared(g):
        if not g:
            return 1 / 256
        c = lower[len(g)]
        same = {k: v for k, v in c.items() if k[:-1] == g[:-1]}
        total = sum(same.values())
        return (max(c[g] - d, 0) + d * len(same) * shared(g[1:])) / total if total else shared(g[1:])

    contexts = [{}, {}]
    for k in (0, 1):
        for g, c in count[k].items():
            contexts[k].setdefault(g[:-1], []).append(c)

    def logp(k, g):
        have = contexts[k].get(g[:-1])
        return math.log((max(count[k][g] - d, 0) + d * len(have) * shared(g[1:])) / sum(have) if have else shared(g[1:]))

    texts = rows[:30] + [(900, "new unseen wörds vilq"), (901, "one"), (902, "w1 Vilqor")]
    got = {x.doc_id: x for x in toxicity.score(docs(spark, texts), model).collect()}
    for i, t in texts:
        words = [(sum(logp(1, g) - logp(0, g) for g in w), len(w)) for w in _grams(t)]
        spans = [words[k : k + toxicity.WINDOW] for k in range(max(1, len(words) - toxicity.WINDOW + 1))]
        best = max(sum(e for e, _ in s) / sum(n for _, n in s) for s in spans)
        assert abs(got[i].score - best) < 1e-4 and abs(got[i].mean_score - sum(e for e, _ in words) / sum(n for _, n in words)) < 1e-4
        assert got[i].toxic == (got[i].score >= model.threshold)
    assert sum(got[i].toxic != (i % 4 == 0) for i, _ in rows[:30]) <= 1


def test_toxicity_tables(spark):
    rows = [(i, "good plain words here" if i % 2 else "some vilqor here now") for i in range(80)] + [(200, "x " * 400_000 + "vilqor vilqor vilqor"), (201, "x " * 400_000)]
    labels = spark.createDataFrame([(i, 1 - i % 2) for i in range(80)], "doc_id long, toxic int")
    model = toxicity.train(docs(spark, rows), labels)
    out = {x.doc_id: x.toxic for x in toxicity.score(docs(spark, rows), model).collect()}
    assert out[200] and not out[201] and out[0] and not out[1]
    assert toxicity.score(docs(spark, []), model).isEmpty() and toxicity.train(docs(spark, []), labels) is None
    assert toxicity.drop_toxic(docs(spark, rows), docs(spark, rows), labels.limit(0)).count() == len(rows)


def test_logistic_regression_by_hand(spark):
    """Momentum descent on the class-balanced log loss over n-grams held in a dictionary, without hashing."""
    r = random.Random(3)
    rows = [(k, f"https://{'shop' if k % 3 else 'casino'}{r.randrange(9)}.net/{r.choice(['a', 'bb', 'sale'])}/{k}", int(k % 3 == 0)) for k in range(45)]
    table = spark.createDataFrame(rows, "page_id long, url string, label int")
    parts = {x.page_id: (x.host, x.path) for x in table.select("page_id", *[c.alias(n) for c, n in zip(url_filter.parts(url_filter.F.col("url")), ("host", "path"))]).collect()}

    def grams(k):
        out = []
        for salt, text in enumerate(parts[k]):
            s = f"^{text}$"
            out += [(salt, s[i : i + n]) for n in url_filter.SIZES for i in range(len(s) - n + 1)]
        return Counter(out), len(out)

    feats = {k: grams(k) for k, _, _ in rows}
    share = sum(y for *_, y in rows) / len(rows)
    mass = {k: (0.5 / share if y else 0.5 / (1 - share)) / len(rows) for k, _, y in rows}
    w, v, b, vb = Counter(), Counter(), 0.0, 0.0
    for _ in range(40):
        res = {k: (1 / (1 + math.exp(-(sum(w[g] * c for g, c in feats[k][0].items()) / math.sqrt(feats[k][1]) + b))) - y) * mass[k] for k, _, y in rows}
        grad = Counter()
        for k in feats:
            for g, c in feats[k][0].items():
                grad[g] += res[k] * c / math.sqrt(feats[k][1])
        for g in grad:
            v[g] = 0.9 * v[g] - 4.0 * (grad[g] + url_filter.L2 * w[g])
        for g in grad:
            w[g] += v[g]
        vb = 0.9 * vb - 4.0 * sum(res.values())
        b += vb
    base = (sum(y for *_, y in rows) + 1) / (len(rows) + 2)
    model = url_filter.train(table, steps=40, bits=22)
    got = {x.page_id: x.score for x in url_filter.score(table, model).collect()}
    for k, _, _ in rows:
        z = sum(w[g] * c for g, c in feats[k][0].items()) / math.sqrt(feats[k][1]) + b + math.log(base / (1 - base))
        assert abs(got[k] - 1 / (1 + math.exp(-z))) < 1e-4


def test_url_tables(spark):
    rows = [(1, "http://a.org/x", 1, "k", 0.5), (1, "http://a.org/x", 1, "k", 0.5), (2, "http://b.org/" + "y" * 300_000, 0, None, None), (3, None, None, None, None), (4, "", 1, None, None)]
    table = spark.createDataFrame(rows, "page_id long, url string, label int, host string, score double")
    out = url_filter.score(table, url_filter.train(table)).collect()
    assert len(out) == 5 and len({r.score for r in out if r.page_id == 1}) == 1 and {r.page_id for r in out if r.score is None} == {3, 4}
    assert url_filter.score(table.limit(0), url_filter.train(table)).isEmpty() and len(url_filter.train(table.limit(0)).weights)


def test_warc_equal_base_names(spark, tmp_path):
    import gzip

    paths = []
    for k in range(16):
        (tmp_path / f"in{k}").mkdir()
        p = tmp_path / f"in{k}" / "part.warc.gz"
        p.write_bytes(gzip.compress(warc.record(k, f"http://x/{k}", f"page {k}")) + (b"" if k % 2 else gzip.compress(warc.record(99, "u", prose(random.Random(k), 2000, 10**9)))[:-900]))
        paths.append((f"file://{p}", k))
    frame = spark.createDataFrame([*paths, (None, 7)], "path string, file int")
    index = warc.normalise(frame.unionByName(frame), f"file://{tmp_path}/out")
    found = index.collect()
    good = [r for r in found if r.error is None]
    assert len(good) == 16 and len({r.output for r in good}) == 16 and sum(r.error is not None for r in found) == 8
    for r in good:
        k = int(r.uri.rsplit("/", 1)[1])
        assert warc.read_record(r.output, r.offset, r.length)[1].endswith(f"page {k}".encode())
        data = (tmp_path / "out" / r.output.rsplit("/", 1)[1]).read_bytes()
        assert len(data) == r.length and gzip.decompress(data)
    assert sum(1 for p in index.rdd.glom().collect() if p) > 1
    assert warc.normalise(frame.limit(0), f"file://{tmp_path}/none").isEmpty()


def test_wordless_texts_group(spark):
    rows = [(1, "..."), (2, " ... "), (3, "!?"), (4, ""), (5, ""), (6, None), (7, None), (8, "a b"), (9, "A b.")]
    got = {x.doc_id: x.group_id for x in minhash.near_groups(docs(spark, rows)).collect()}
    assert got == {1: 1, 2: 1, 4: 4, 5: 4, 8: 8, 9: 8}
    assert sorted(x.doc_id for x in minhash.one_of_each(docs(spark, rows)).collect()) == [1, 3, 4, 6, 7, 8]
    two = minhash.one_of_each(docs(spark, [(1, None), (1, "kept text of some words")])).collect()
    assert [x.text for x in two] == ["kept text of some words"]


def test_hot_bucket_in_slices(spark, monkeypatch):
    """A bucket of many different documents is cut into slices; every pair in it is still tested."""
    monkeypatch.setattr(minhash, "SLICE", 7)
    r = random.Random(9)
    shared = prose(r, 60, 4000).split()
    rows = []
    for k in range(60):
        x = list(shared)
        for _ in range(12 + k % 9):
            x[r.randrange(60)] = "own" + str(r.randrange(10**6))
        rows.append((k, " ".join(x)))
    rows.append((60, "w " * 300_000))
    rows.append((61, "w " * 300_000 + "end"))
    sets = {i: set(zip(w, w[1:], w[2:])) for i, t in rows for w in [t.split()]}
    root = {i: i for i in sets}

    def find(i):
        return i if root[i] == i else find(root[i])

    pairs = [(i, j) for i in sets for j in sets if i < j and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= minhash.THRESHOLD]
    for i, j in pairs:
        a, b = sorted((find(i), find(j)))
        root[b] = a
    got = {x.doc_id: x.group_id for x in minhash.near_groups(docs(spark, rows)).collect()}
    assert all(find(i) == find(g) for i, g in got.items()) and sum(i in got and got.get(i) == got.get(j) for i, j in pairs) >= 0.9 * len(pairs)
    assert got[61] == 60


def test_hot_bucket_meets_as_joined(spark, monkeypatch):
    """Signatures that meet in blocks give the pairs of the join; only members outside the largest root are cut into slices."""
    rng = np.random.default_rng(11)
    base = rng.integers(1 << 32, size=minhash.HASHES, dtype=np.uint64).astype(np.uint32)
    sig = np.where(rng.random((90, minhash.HASHES)) < rng.choice([0.2, 0.45, 0.7], (90, 1)), base, rng.integers(1 << 32, size=(90, minhash.HASHES), dtype=np.uint64).astype(np.uint32))
    root = [0 if d < 60 else d - d % 2 for d in range(90)]
    members = spark.createDataFrame([(k, d) for k in (1, 2) for d in range(90) if k == 1 or d > 50], "key long, d long")
    roots = spark.createDataFrame(list(enumerate(root)), "d long, root long")
    sigs = spark.createDataFrame([(d, bytearray(x.tobytes())) for d, x in enumerate(sig)], "d long, sig binary")
    every = [(a, b) for a in range(90) for b in range(a + 1, 90) if root[a] != root[b]]
    a, b = np.array(every).T
    want = {every[i] for i in minhash.sequential(sig[a], sig[b], minhash.THRESHOLD, minhash.MISS).tolist()}
    assert 20 < len(want) < len(every) - 20
    joined, met, _ = minhash._open_pairs(members, roots, sigs, minhash.THRESHOLD, minhash.MISS)
    assert sorted(map(tuple, joined.collect())) == every and met.isEmpty()
    for sliced, block in ((4000, 1 << 18), (7, 64)):
        for name, x in (("JOINED", 0), ("SLICE", sliced), ("BLOCK", block)):
            monkeypatch.setattr(minhash, name, x)
        joined, met, rows = minhash._open_pairs(members, roots, sigs, minhash.THRESHOLD, minhash.MISS)
        assert joined.isEmpty() and sorted(map(tuple, met.collect())) == sorted(want)
        assert {x.key: x.slices for x in rows[1].select("key", "slices").distinct().collect()} == {1: -(-30 // sliced), 2: -(-30 // sliced)}


def test_texts_are_signed_by_bytes(monkeypatch):
    monkeypatch.setattr(minhash, "STEP_BYTES", 1000)
    texts = ["a b " * 100, None, "c", "x " * 2000, "", "d e f"]
    b = pa.record_batch([pa.array(range(6)), pa.array(texts)], names=["d", "text"])
    steps = [c["text"].to_pylist() for c in minhash._steps(b, 3)]
    assert sum(steps, []) == texts and [len(x) for x in steps] == [3, 1, 2]


def test_clashing_names(spark):
    rows = [(1, "a b c d e\nx", "p"), (2, "a b c d e\nx", "q"), (3, "other words of their own", "r")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, d string")
    for name in ("t", "m", "k", "n", "__d", "__t", "__m", "__n", "key", "root", "lo", "slices"):
        frame = frame.withColumn(name, common.F.lit("z"))
    bench = spark.createDataFrame([(1, "other words of their own")], "item_id long, text string")
    for out, left in ((line_dedup.drop_repeats(frame), 3), (line_dedup.drop_repeats(frame, drop_emptied=True), 2), (minhash.one_of_each(frame), 2), (decontam.drop_contaminated(frame, bench), 2)):
        assert out.columns == frame.columns and out.count() == left


def test_decontamination_of_long_texts_and_empty_tables(spark):
    r = random.Random(7)
    item = prose(r, 25, 900)
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    long = prose(r, 150_000, 5000) + " " + item + " " + prose(r, 50_000, 5000)
    got = decontam.matches(docs(spark, [(1, long), (2, "short"), (3, item + " " + item)]), bench).collect()
    assert {(x.doc_id, x.item_id) for x in got} == {(1, 1), (3, 1)} and next(x for x in got if x.doc_id == 1).start_word == 150_000
    assert decontam.matches(docs(spark, []), bench).isEmpty() and decontam.drop_contaminated(docs(spark, []), bench).isEmpty()


def test_line_dedup_of_long_texts_and_emptied_documents(spark):
    rows = [(1, "a\n\nb"), (2, "b\na"), (3, "\n\n"), (4, ""), (5, None), (6, "b\nnew"), (7, "z" * 2_000_000), (8, "z" * 2_000_000), (9, " \nb\n")]
    out = {x.doc_id: x.text for x in line_dedup.drop_repeats(docs(spark, rows), drop_emptied=True).collect()}
    assert set(out) == {1, 3, 4, 5, 6, 7} and out[6] == "new" and out[3] == "\n\n" and len(out[7]) == 2_000_000
    assert line_dedup.drop_repeats(docs(spark, []), drop_emptied=True).isEmpty()


def test_bpe_of_a_very_long_text(spark):
    text = "word and " * 60_000 + "é" * 5000 + "\n" * 3000
    out = bpe.encode(docs(spark, [(1, text), (2, text)])).collect()
    assert all(x.round_trip and x.n_tokens > 60_000 for x in out) and bpe.encoder().decode(out[0].tokens).decode() == text
