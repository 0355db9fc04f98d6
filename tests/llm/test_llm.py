"""Training-data operators against brute force, SQL, round trips and held-out labels; nulls, empties, ties, repeats and clashing columns."""

import gzip
import io
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from coherence.llm import bpe, chat_format, common, decontam, line_dedup, lm_score, media, minhash, toxicity, url_filter, vectext, warc

from ..oracle import check

DOC = "doc_id long, text string, lang string, source string, n_chars long, h long, d long, score double, key string"


def docs(spark, rows):
    """Rows of (id, text) with extra columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, "en", "s", None, 1, 2, None, None) for i, t in rows], DOC)


def words(t):
    return re.findall(r"[0-9a-z_\u0080-\U0010ffff]+", t.lower())


def prose(r, n, size=400):
    return " ".join("w" + str(r.randrange(size)) for _ in range(n))


def test_word_hashes():
    texts = ["Ab cd", None, "", "É,x ab", "a" * (vectext.SEG + 10) + " zz"]
    w = vectext.words(pa.array(texts))
    want = [vectext.hash_word(x) for t in texts for x in words(t or "")[:9] if len(x) < 100]
    assert [int(h) for h, r in zip(w.hashes, w.rows) if r < 4] == want[:-1] and int(w.hashes[-1]) == want[-1]
    assert np.diff(w.bounds).tolist() == [2, 0, 0, 3, 2]
    keys = np.random.default_rng(0).integers(1 << 63, size=5000).astype(np.uint64)
    table = vectext.HashTable(keys)
    assert (keys[table.find(keys)] == keys).all() and (table.find(keys + np.uint64(1)) == -1).all()


def test_line_dedup_sql(spark, sf):
    check(line_dedup.query(spark, sf), line_dedup.SQL, sf)


def test_line_dedup_cases(spark):
    rows = [(1, "a\nb\n\nb"), (2, " a \nc"), (2, " a \nc"), (3, None), (4, ""), (None, "c\nx"), (5, "\n".join(f"l{i}" for i in range(3000)) + "\na")]
    out = {(r.doc_id, r.n_lines): line_dedup.unpack(bytes(r.keep_bitmap)).tolist() for r in line_dedup.keep_bitmaps(docs(spark, rows)).collect()}
    assert out[1, 4] == [True, True, True, False] and out[2, 2] == [False, True] and out[3, 0] == [] and out[4, 1] == [True]
    assert out[None, 2] == [False, True] and out[5, 3001] == [True] * 3000 + [False]
    kept = line_dedup.drop_repeats(docs(spark, rows))
    assert kept.columns == docs(spark, rows).columns and kept.count() == 7
    assert sorted(r.text for r in kept.where("doc_id = 2").collect()) == ["c", "c"]
    assert line_dedup.keep_bitmaps(docs(spark, [])).isEmpty()


def test_line_dedup_hot_line_over_partitions(spark):
    spark.conf.set("spark.sql.shuffle.partitions", "13")
    try:
        out = line_dedup.keep_bitmaps(docs(spark, [(i, "hot\nown%d" % i) for i in range(400)])).collect()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert [r.doc_id for r in out if r.n_kept == 2] == [0] and len(out) == 400


def test_decontamination_equals_brute_force(spark):
    r = random.Random(2)
    items = [(k, prose(r, r.randrange(12, 40))) for k in range(12)] + [(90, "one"), (91, None), (92, "")]
    rows = []
    for k in range(60):
        t = prose(r, r.randrange(5, 200)).split()
        if k % 3 == 0:
            x = items[k % 12][1].upper().split()
            for _ in range(k % 4):
                x[r.randrange(len(x))] = "edit"
            at = r.randrange(len(t))
            t[at:at] = x
        rows.append((k, " ".join(t)))
    rows += [(60, None), (61, ""), (None, items[0][1]), (62, items[1][1]), (62, items[1][1])]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(x.doc_id, x.item_id): x.similarity for x in decontam.matches(docs(spark, rows), bench).collect()}
    index = decontam.Index([i for i, t in items if t], [t for i, t in items if t])
    want = {}
    for d, t in rows:
        if d is None or not t:
            continue
        g = vectext.words(pa.array([t])).ngrams(2)[0]
        known = index.table.find(g)
        for i in range(len(index.ids)):
            m = min(int(index.words[i]) - 1, len(g))
            for s in range(len(g) - m + 1):
                sums = (decontam._signs(g[s : s + m]) * np.where(known[s : s + m] >= 0, index.weight[known[s : s + m]], index.other)[:, None]).sum(0, keepdims=True)
                far = int(np.bitwise_count(decontam._pack(np.round(sums.astype(np.float64), 3))[0] ^ index.prints[i]))
                v = index.similarity(known[s : s + m], i) if m else 0
                if far <= decontam.RADIUS and v >= decontam.THRESHOLD:
                    want[d, int(index.ids[i])] = max(v, want.get((d, int(index.ids[i])), 0))
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in got) and (62, 1) in got
    assert decontam.drop_contaminated(docs(spark, rows), bench).where("doc_id is null").count() == 1
    assert decontam.matches(docs(spark, rows), bench.limit(0)).isEmpty()


def test_benchmark_slices_change_nothing(spark, monkeypatch):
    r = random.Random(12)
    common_part = prose(r, 8).split()
    items = [(k, " ".join(common_part[: k % 9] + prose(r, 20, 60).split())) for k in range(30)] + [(90, "one"), (91, None)]
    rows = []
    for k in range(120):
        x = items[k % 30][1].split()
        for _ in range(1 + k % 7):
            x[r.randrange(len(x))] = r.choice(["edit", "w" + str(r.randrange(60))])
        rows.append((k, " ".join([*prose(r, 10, 60).split(), *x, *prose(r, 10, 60).split()])))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = []
    for size in (1 << 20, sum(len(t) for _, t in items if t) // 3 + 1):
        monkeypatch.setattr(decontam, "INDEX_BYTES", size)
        got.append({(x.doc_id, x.item_id): x for x in decontam.matches(docs(spark, rows), bench).collect()})
    assert len(got[0]) > 50 and got[0] == got[1]


def test_hamming_blocks_miss_nothing():
    r = np.random.default_rng(1)
    index = decontam.Index(list(range(20)), [" ".join(f"t{x}" for x in r.integers(0, 99, 30)) for _ in range(20)])
    base = index.prints[r.integers(0, 20, 500)]
    flips = np.array([np.bitwise_or.reduce(np.uint64(1) << r.choice(64, r.integers(0, 24), replace=False).astype(np.uint64), initial=np.uint64(0)) for _ in base])
    probes = base ^ flips
    who, item = index.candidates(probes, 30)
    want = {(a, i) for a in range(500) for i in range(20) if np.bitwise_count(probes[a] ^ index.prints[i]) <= index.radius}
    assert set(zip(who.tolist(), item.tolist())) == want


def test_chat_sql(spark, sf):
    check(chat_format.query(spark, sf), chat_format.SQL, sf)


def test_chat_cases(spark):
    rows = [(1, 0, "user", "hi<|im_end|>"), (1, 1, "assistant", "yo é"), (2, None, None, None), (None, 0, "user", "x"), (3, 0, "assistant", "a" * 5_000_000), (3, 0, "assistant", "b")]
    out = {r.conv_id: r for r in chat_format.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert set(out) == {1, 2, 3} and out[2].text == "<|im_start|>unknown\n<|im_end|>\n"
    assert out[1].text == "<|im_start|>user\nhi< |im_end|><|im_end|>\n<|im_start|>assistant\nyo é<|im_end|>\n"
    a, b = out[1].loss_spans
    assert out[1].text.encode()[a:b].decode() == "yo é<|im_end|>" and out[3].n_bytes == len(out[3].text)
    assert chat_format.format_chats(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).isEmpty()


def test_near_duplicates_equal_brute_force(spark):
    r = random.Random(4)
    rows = []
    for g in range(25):
        base = prose(r, r.randrange(2, 150), 5000).split()
        for _ in range(r.choice([1, 1, 2, 3, 30])):
            x = list(base)
            for _ in range(len(x) // r.choice([5, 10, 20, 40])):
                x[r.randrange(len(x))] = "e" + str(r.randrange(999))
            rows.append((len(rows), " ".join(x)))
    rows += [(900, None), (901, ""), (902, "..."), (None, rows[0][1])]
    sets = {}
    for i, t in rows:
        w = words(t or "")
        if i is not None and w:
            sets[i] = {tuple(w[k : k + 3]) for k in range(max(1, len(w) - 2))}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    pairs = [(i, j) for i in sets for j in sets if i < j and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= minhash.THRESHOLD]
    for i, j in pairs:
        a, b = sorted((find(i), find(j)))
        root[b] = a
    got = {x.doc_id: x.group_id for x in minhash.near_groups(docs(spark, rows)).collect()}
    found = sum(got.get(i) is not None and got.get(i) == got.get(j) for i, j in pairs)
    assert found >= 0.97 * len(pairs) and all(find(i) == find(g) for i, g in got.items())
    kept = minhash.one_of_each(docs(spark, rows + [(901, ""), (0, rows[0][1])]))
    assert {x.doc_id for x in kept.collect()} == {i for i, _ in rows if got.get(i, i) == i} and kept.where("doc_id in (0, 901)").count() == 2
    assert minhash.near_groups(docs(spark, [])).isEmpty()


def test_bayesian_bounds():
    for n, t, miss in ((16, 0.5, 0.001), (96, 0.5, 0.001), (32, 0.8, 0.01)):
        k = minhash.least_matches(n, t, miss)
        tail = lambda m: sum(math.comb(n + 1, i) * t**i * (1 - t) ** (n + 1 - i) for i in range(m + 1))
        assert tail(k) >= miss and (k == 0 or tail(k - 1) < miss)


def test_media():
    t = np.arange(16000) / 8000
    x = sum(np.sin(2 * np.pi * f * t) * (t > s) * np.exp(-5 * np.maximum(0, t - s)) for f, s in ((440, 0.1), (900, 0.4), (1500, 0.8), (700, 1.2), (2000, 1.5))) * 0.3
    y, rate = media.read_wav(media.write_wav(x, 8000))
    assert rate == 8000 and np.abs(x - y).max() < 1e-3
    a = media.fingerprint(y)
    shift = 3 * media.HOP
    b = media.fingerprint(np.concatenate([np.zeros(shift, np.float32), y]))
    where = {}
    for c in b.tolist():
        where.setdefault(c >> 32, []).append(c & 0xFFFFFFFF)
    hits = sum((c & 0xFFFFFFFF) + 3 in where.get(c >> 32, []) for c in a.tolist())
    assert len(a) and hits >= 0.7 * len(a)
    frame = y[512:1024] * np.hanning(media.FRAME)
    k = np.arange(media.FRAME)
    assert np.allclose(media.spectrum(y)[2][:20], [abs(sum(frame * np.exp(-2j * np.pi * f * k / media.FRAME))) for f in range(20)], atol=1e-3)


def test_media_cases(spark):
    rows = [(1, media.write_wav(np.zeros(100), 8000)), (2, None), (3, b"junk"), (4, b""), (5, media.write_wav(np.zeros(0), 8000))]
    out = {r.k: r for r in media.fingerprints(spark.createDataFrame(rows, "k long, media binary"), "k", "media").collect()}
    assert out[1].fingerprint == [] and out[2].error is None and out[2].fingerprint is None and all(out[k].error for k in (3, 4, 5))


def test_lm_scores_equal_exact_counts(spark):
    r = random.Random(3)
    rows = [(i, prose(r, r.randrange(1, 60), 30)) for i in range(40)] + [(90, None), (91, ""), (None, "w1 w2"), (2, "w3 w4 w4")]
    target = spark.createDataFrame([(i,) for i in range(0, 40, 3)] + [(None,), (777,)], "doc_id long")
    models = lm_score.train(docs(spark, rows), target, bits=20, unigram_bits=20)
    got = [(x.doc_id, x.n_words, x.score) for x in lm_score.score(docs(spark, rows), models).collect()]
    uni, bi = [Counter(), Counter()], [Counter(), Counter()]
    for i, t in rows:
        w = words(t or "")
        for m in (0, 1) if i is not None and i < 40 and i % 3 == 0 else (0,):
            uni[m].update(w)
            bi[m].update(zip(w, w[1:]))
    known = {w for w, c in uni[0].items() if c >= lm_score.MIN_COUNT}
    total = [sum(c.values()) for c in uni]
    rare = [sum(c for w, c in u.items() if w not in known) for u in uni]

    def loss(m, w):
        out = 0.0
        for k, x in enumerate(w):
            p = ((uni[m][x] if x in known else rare[m]) + lm_score.A / (len(known) + 1)) / (total[m] + lm_score.A)
            if k and x in known and w[k - 1] in known:
                p = (bi[m][w[k - 1], x] + lm_score.K * p) / (uni[m][w[k - 1]] + lm_score.K)
            out -= math.log(p)
        return out / len(w)

    want = {(i, len(words(t))): loss(1, words(t)) - loss(0, words(t)) for i, t in rows if words(t or "")}
    assert sum(s is None for _, _, s in got) == 2 and len(got) == len(rows) and len(want) == len(rows) - 2
    assert all(abs(s - want[i, n]) < 1e-9 for i, n, s in got if s is not None)


def test_lm_models_grow_with_the_corpus(spark):
    """Far more words and bigrams than 2**6 and 2**4: counts stay exact, over many chunks and parts, for counted and for other texts."""
    r = random.Random(8)
    rows = [(i, prose(r, 40, 900)) for i in range(120)]
    corpus, target = docs(spark, rows), spark.createDataFrame([(i,) for i in range(0, 120, 4)], "doc_id long")
    uni, bi = [Counter(), Counter()], [Counter(), Counter()]
    for i, t in rows:
        for m in (0, 1) if i % 4 == 0 else (0,):
            uni[m].update(words(t))
            bi[m].update(zip(words(t), words(t)[1:]))
    known = {w for w, c in uni[0].items() if c >= lm_score.MIN_COUNT}
    rare = [sum(c for w, c in u.items() if w not in known) for u in uni]

    def loss(m, w):
        c = [uni[m][x] if x in known else rare[m] for x in w]
        p = [(x + lm_score.A / (len(known) + 1)) / (sum(uni[m].values()) + lm_score.A) for x in c]
        pairs = [(bi[m][w[k - 1], x] + lm_score.K * p[k]) / (c[k - 1] + lm_score.K) if k and x in known and w[k - 1] in known else p[k] for k, x in enumerate(w)]
        return -sum(map(math.log, pairs)) / len(w)

    models = lm_score.train(corpus, target, bits=6, unigram_bits=4)
    other = [(500, rows[0][1] + " never seen"), (501, "w1 w2 w1 w2")]
    for frame, texts in ((corpus, rows), (docs(spark, other), other)):
        got = {x.doc_id: x.score for x in lm_score.score(frame, models).collect()}
        assert len(got) == len(texts) and all(abs(got[i] - loss(1, words(t)) + loss(0, words(t))) < 1e-9 for i, t in texts)
    models = lm_score.train(corpus, target, chunk=300)
    got = {x.doc_id: x.score for x in lm_score.score(corpus, models, part=100).collect()}
    assert models.chunks.count() >= 8 and all(abs(got[i] - loss(1, words(t)) + loss(0, words(t))) < 1e-9 for i, t in rows)


def test_lm_holds_one_chunk_at_a_time(spark, monkeypatch):
    """A batch of many chunks takes the memory of one, and one Python step makes the chunks."""
    import tracemalloc

    rng = np.random.default_rng(5)
    places, sizes = rng.integers(0, 5000, 1 << 16), np.full(1 << 10, 1 << 6)
    row = {"chunk": 1, "words": 1 << 16, "ids": np.arange(1 << 10).tobytes(), "valid": np.ones(1 << 10, bool).tobytes(), "target": np.zeros(1 << 10, bool).tobytes(),
           "sizes": lm_score._pack(sizes), "places": lm_score._pack(places), "vocabulary": np.sort(rng.integers(0, 1 << 63, 5000).astype(np.uint64)).tobytes(), "counts": True, "asks": True}
    schema = pa.schema([*lm_score._CHUNK, ("counts", pa.bool_()), ("asks", pa.bool_())])
    peaks = []
    for n in (1, 40):
        batch = pa.RecordBatch.from_pylist([row] * n, schema=schema)
        tracemalloc.start()
        assert sum(1 for _ in lm_score._send(3, 2)([batch])) == n
        peaks.append(tracemalloc.get_traced_memory()[1])
        tracemalloc.stop()
    assert peaks[1] < 1.3 * peaks[0]
    plans, write = [], common.table
    monkeypatch.setattr(common, "table", lambda df, name: plans.append(df._jdf.queryExecution().executedPlan().toString()) or write(df, name))
    lm_score.train(docs(spark, [(1, "a b"), (2, "b c")]), spark.createDataFrame([(1,)], "doc_id long"))
    assert [x.count("MapInArrow") for x in plans] == [1]


def test_toxicity_held_out(spark):
    r = random.Random(6)
    rows, labels = [], []
    for i in range(600):
        w = prose(r, 40, 300).split()
        if i % 5 == 0:
            for _ in range(3):
                w[r.randrange(40)] = "vilq" + r.choice(["or", "an", "esh", "ty"])
        rows.append((i, " ".join(w)))
        if i < 400:
            labels.append((i, int(i % 5 == 0)))
    rows += [(900, None), (901, ""), (902, "...")]
    lab = spark.createDataFrame(labels + [(None, 1), (5, None)], "doc_id long, toxic int")
    model = toxicity.train(docs(spark, rows), lab)
    out = {x.doc_id: x for x in toxicity.score(docs(spark, rows), model).collect()}
    wrong = sum(out[i].toxic != (i % 5 == 0) for i in range(400, 600))
    assert wrong <= 4 and all(out[i].score is None and not out[i].toxic for i in (900, 901, 902))
    left = toxicity.drop_toxic(docs(spark, rows), docs(spark, rows), lab)
    assert left.columns == docs(spark, rows).columns and {x.doc_id for x in left.collect()} == {i for i in out if not out[i].toxic}
    assert toxicity.train(docs(spark, rows), lab.limit(0)) is None


def test_kneser_ney_sums_to_one():
    grams = np.concatenate([g for g, _, _ in toxicity.word_grams(pa.array(["abc abd abx", "abz"]))])
    keys = np.unique(grams) & np.uint64((1 << 40) - 1)
    every = (np.uint64(keys[0]) >> np.uint64(8) << np.uint64(8)) | np.arange(256, dtype=np.uint64)
    assert abs(toxicity._shared(every, toxicity.ORDER - 1, np.unique(grams)).sum() - 1) < 1e-9


def test_url_filter_held_out(spark):
    r = random.Random(8)
    rows = [(i, f"http{'s' * (i % 2)}://www.{'win-casino' if i % 3 == 0 else 'garden'}{r.randrange(99)}.example.org:80/{prose(r, 2).replace(' ', '/')}?q=1#x", int(i % 3 == 0)) for i in range(600)]
    table = spark.createDataFrame(rows + [(900, None, 1), (901, "", None)], "page_id long, url string, label int")
    model = url_filter.train(table.where("page_id < 300 or page_id >= 900"))
    out = {x.page_id: x for x in url_filter.score(table, model).collect()}
    assert sum(out[i].rejected == (i % 3 == 0) for i in range(300, 600)) >= 294
    assert out[900].score is None and not out[900].rejected and out[901].score is None
    host, path = table.where("page_id = 0").select(*url_filter.parts(common.F.col("url"))).first()
    assert host.startswith("win-casino") and "/" in path and "?" not in path and ":" not in host
    flat = url_filter.train(table.where("label = 1"))
    assert np.ptp([x.score for x in url_filter.score(table.where("page_id < 9"), flat).collect()]) == 0


def test_warc_round_trip(spark, tmp_path):
    pages = spark.createDataFrame([(i, f"http://x/{i}", None if i == 3 else "é<p>" * (i * i * 40)) for i in range(60)], "page_id long, url string, html string")
    raw, normal = f"file://{tmp_path}/raw", f"file://{tmp_path}/normal"
    files = common.table(warc.write_monolithic(pages.repartition(3), raw), "files")
    index = warc.normalise(files.union(files), normal).collect()
    assert len(index) == 60 and all(x.error is None for x in index)
    for x in index:
        f, body = warc.read_record(x.output, x.offset, x.length)
        i = int(f["warc-record-id"].strip("<>").rsplit(":", 1)[1])
        assert body == warc.record(i, f"http://x/{i}", None if i == 3 else "é<p>" * (i * i * 40))[:-4].split(b"\r\n\r\n", 1)[1]
    for p in tmp_path.glob("normal/*.gz"):
        source = tmp_path / "raw" / p.name.split("-", 1)[1]
        assert gzip.decompress(p.read_bytes()) == gzip.decompress(source.read_bytes())
        assert len((tmp_path / "normal" / (p.name + ".idx")).read_text().splitlines()) == sum(x.output.endswith(p.name) for x in index)


@pytest.mark.parametrize("cut, records, error", [(None, 2, None), (-20, 1, "truncated"), ("empty", 0, None), ("members", 2, None)])
def test_warc_streams(cut, records, error):
    two = [warc.record(1, "u", "a" * 100), warc.record(2, "v", "".join(chr(97 + i * 7 % 26) for i in range(5000)))]
    data = b"" if cut == "empty" else b"".join(gzip.compress(x) for x in two) if cut == "members" else gzip.compress(b"".join(two))
    if isinstance(cut, int):
        data = gzip.compress(b"".join(two))[:cut]
    sink = io.BytesIO()
    rows = list(warc.normalise_stream(io.BytesIO(data), sink))
    assert sum(x[4] is None for x in rows) == records and (rows and rows[-1][4] or "").startswith(error or "")
    for offset, length, size, f, e in rows:
        if e is None:
            assert zlib.decompress(sink.getvalue()[offset : offset + length], 31) == two[int(f["warc-record-id"][-2]) - 1]


def test_bpe_equals_tiktoken():
    tiktoken = pytest.importorskip("tiktoken")
    e = bpe.encoder()
    other = tiktoken.Encoding("own", pat_str=bpe.PATTERN, mergeable_ranks={t: i for i, t in enumerate(e.v.tokens)}, special_tokens={})
    r = random.Random(1)
    letters = "ab the  \n\t'sré中😀1 2!?.re ll<|endoftext|>"
    for _ in range(600):
        s = "".join(r.choice(letters) for _ in range(r.randrange(40)))
        assert e.encode(s) == other.encode_ordinary(s) and e.decode(e.encode(s)).decode() == s
        x, lo = e.open(s), r.randrange(len(s) + 1)
        hi, new = r.randrange(lo, len(s) + 1), "".join(r.choice(letters) for _ in range(r.randrange(8)))
        x.edit(lo, hi, new)
        assert x.text == s[:lo] + new + s[hi:] and x.tokens() == other.encode_ordinary(x.text)
        x.append(new)
        assert x.tokens() == other.encode_ordinary(x.text)
    p = bpe.PrefixTable(e.v, b"abcab")
    before = list(p.last)
    p.append(b"cabbage")
    assert p.last[:5] == before and p.tokens() == bpe.PrefixTable(e.v, b"abcabcabbage").tokens()
    assert len(e.encode("a" * 100_000)) > 0


def test_bpe_cases(spark):
    rows = [(1, "héllo wörld"), (1, "héllo wörld"), (2, None), (3, ""), (None, "x")]
    out = bpe.encode(docs(spark, rows))
    got = {x.doc_id: x for x in out.collect()}
    assert got[2].tokens is None and got[2].n_tokens is None and got[3].tokens == [] and got[1].round_trip
    assert sorted((x.doc_id or 0, x.text or "") for x in bpe.decode(out).collect()) == sorted((i or 0, t or "") for i, t in rows)
    assert bpe.encode(docs(spark, [])).isEmpty()


def test_pipeline(spark, sf):
    import corpus_pipeline as cp

    at = common.load(spark, sf, "documents")
    for name, stage in cp.STAGES[:-1]:
        after = common.table(stage(spark, at, sf), name)
        assert after.columns == at.columns and after.count() <= at.count()
        assert after.select("doc_id").exceptAll(at.select("doc_id")).isEmpty()
        at = after
    out = cp.STAGES[-1][1](spark, at, sf)
    assert out.count() == at.count() and out.where("not round_trip").isEmpty()
    assert minhash.near_groups(at).isEmpty() and decontam.matches(at, common.load(spark, sf, "benchmark")).isEmpty()
