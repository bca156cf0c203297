"""The training-data operators against brute force, exact round trips and held-out accuracy, and on edge inputs."""

import gzip
import hashlib
import random
import re
import struct
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tuplepack.llm import _common as C
from tuplepack.llm import decontam, entry, htmltext, langid, licenses, linededup, media, mixing, neardup, pseudolm, quality, simhash
from tuplepack.llm.graph import components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def docs_of(spark, texts, sources=None):
    return spark.createDataFrame([(i, t, "en", (sources or ["s"] * len(texts))[i], len(t or "")) for i, t in enumerate(texts)], SCHEMA)


@pytest.fixture(scope="module")
def documents(spark, sf):
    return C.read_table(spark, sf, "documents")


# Hashing.


@pytest.mark.parametrize("k", [1, 3, 5])
def test_shingle_hashes_are_xxh64(k):
    rng = random.Random(k)
    texts = [" ".join("".join(rng.choice("abÀß漢!Z") for _ in range(rng.choice([1, 3, 9, 30, 90]))) for _ in range(rng.randint(0, 9))) for _ in range(150)] + [None, "", " \t\n"]
    got, counts = C.shingle_hashes(texts, k)
    want = []
    for t in texts:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        if w:
            want += [xxhash.xxh64_intdigest(" ".join(w[i : i + k]).encode(), 42) for i in range(max(1, len(w) - k + 1))]
    assert got.tolist() == want and counts.sum() == len(want)


def test_components_match_union_find(spark):
    rng = random.Random(1)
    edges = [(rng.randint(0, 300), rng.randint(0, 300)) for _ in range(200)] + [(i, i + 1) for i in range(1000, 1100)]
    parent = {}

    def find(a):
        parent.setdefault(a, a)
        while parent[a] != a:
            parent[a] = parent[parent[a]]
            a = parent[a]
        return a

    for a, b in edges:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {a: find(a) for a in parent if any(a in e and e[0] != e[1] for e in edges)}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# 1: media.


def png():
    def chunk(kind, body):
        return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))

    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", 1, 1, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(b"\0\0")) + chunk(b"IEND", b"")


def samples():
    gif = b"GIF89a" + struct.pack("<HHBBB", 1, 1, 0x80, 0, 0) + b"\0" * 6 + b"\x2c" + struct.pack("<HHHHB", 0, 0, 1, 1, 0) + b"\x02\x02\x44\x01\x00\x3b"
    bmp = b"BM" + struct.pack("<IIIIiiHHIIIIII", 58, 0, 54, 40, 1, 1, 1, 24, 0, 4, 0, 0, 0, 0) + b"\0" * 4
    jpeg = b"\xff\xd8\xff\xe0\x00\x04ab" + b"\xff\xda\x00\x04xy" + b"12\xff\x003" + b"\xff\xd9"
    pdf = b"%PDF-1.4\nbody\nstartxref\n9\n%%EOF\n"
    empty_zip = b"PK\3\4" + b"\0" * 26 + b"PK\1\2" + b"\0" * 42 + b"PK\5\6" + struct.pack("<HHHHIIH", 0, 0, 1, 1, 46, 30, 0)
    mp4 = struct.pack(">I", 16) + b"ftypisom\0\0\0\0" + struct.pack(">I", 8) + b"moov" + struct.pack(">I", 12) + b"mdat1234"
    ogg = b"OggS\0\4" + b"\0" * 20 + b"\1\3abc"
    flac = b"fLaC\x80\0\0\x22" + b"\0" * 34 + b"\xff\xf8rest"
    return {"image/png": png(), "image/gif": gif, "image/bmp": bmp, "image/jpeg": jpeg, "application/pdf": pdf, "application/zip": empty_zip, "video/mp4": mp4, "audio/ogg": ogg, "audio/flac": flac, "application/gzip": gzip.compress(b"x" * 99), "audio/wav": media.wav_of(b"ab" * 8)}


@pytest.mark.parametrize("kind", list(samples()))
def test_signatures_are_validated_and_measured(kind):
    value = samples()[kind]
    got, corrected, size, _ = media.describe(value, "text/plain")
    assert (got, corrected, size) == (kind, True, len(value))
    assert media.describe(value[:-3], kind)[0] != kind or kind == "audio/flac"
    inner = media.describe(b"noise" + value + (b"" if kind == "audio/flac" else b"tail"), None)[3]
    assert (5, len(value), kind) in inner


def test_sniffing_edges(spark):
    rows = [(1, None, "image/png"), (2, b"", None), (3, b"BM GIF89a RIFF %PDF-", "image/gif"), (4, png(), "image/gif"), (4, png(), "image/gif")]
    df = spark.createDataFrame(rows, "id int, media binary, media_type string")
    out = media.sniff(df, "media", "media_type").collect()
    assert [r.media_type for r in out] == [x[2] for x in rows]  # the column of that name stays
    assert [(r.media_type_, r.corrected) for r in out] == [(None, False), ("application/octet-stream", True), ("application/octet-stream", True), ("image/png", True), ("image/png", True)]
    assert media.sniff(df.limit(0), "media", None).count() == 0


@pytest.mark.parametrize("piece", [b"PK\3\4", b"%PDF-1.4", b"\x1f\x8b\x08", b"OggS\0\0" + b"\0" * 20 + b"\0", b"\xff\xd8\xff", b"RIFF", b"GIF89a", b"\0\0\0\x08ftyp", b"\x89PNG\r\n\x1a\n", b"BM", b"fLaC"])
def test_sniffing_takes_linear_time(piece):
    import time

    seconds = []
    for n in (200_000, 1_600_000):
        value = piece * (n // len(piece))
        t = time.process_time()
        media.describe(value, None)
        seconds.append(time.process_time() - t)
    assert seconds[1] < 25 * seconds[0] + 0.5  # 8 times the bytes


def test_texts_round_trip_as_samples(spark):
    texts = [None, "", "a" * 64, "é" * 40, "x" * 65, "\0\0", "a" * 300_000]
    out = {r.doc_id: r for r in media.media_digest(media.sniff(media.store_texts(docs_of(spark, texts)), "media", "declared")).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        pad = raw + b"\0" * (-len(raw) % 64 or (0 if raw else 64))
        r = out[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32, r.media_bytes) == (len(raw), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-64:]), len(pad) + 44)
        assert '"audio/wav","corrected":true' in r.feature


# 2: near duplicates.


def brute_components(fp, bits):
    ids = sorted(fp)
    root = {i: i for i in ids}

    def find(a):
        while root[a] != a:
            root[a] = root[root[a]]
            a = root[a]
        return a

    for n, a in enumerate(ids):
        for b in ids[:n]:
            if bin(fp[a] ^ fp[b]).count("1") <= bits:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_covering_code_covers():
    rng = np.random.default_rng(0)
    fp = rng.integers(0, 2**64, 300, dtype=np.uint64)
    who, anchor = simhash.visited_anchors(fp, 2)
    home = simhash.home_anchor(fp)
    for i in range(300):
        mine = set(anchor[who == i].tolist())
        assert home[i] in mine
        a, b = rng.choice(64, 2, replace=False)
        near = fp[i] ^ np.uint64(1 << int(a)) ^ np.uint64(1 << int(b))
        assert simhash.home_anchor(np.array([near]))[0] in mine


def test_simhash_matches_brute_force(spark, documents):
    out = {r.doc_id: r for r in simhash.simhash_components(documents).collect()}
    fp = {}
    for r in documents.collect():
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), r.text))
        h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))] if w else []
        fp[r.doc_id] = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))
    comp = brute_components(fp, 2)
    assert {i: (r.fingerprint, r.component_id) for i, r in out.items()} == {i: (f"{fp[i]:016x}", comp[i]) for i in fp}


def test_simhash_edges(spark):
    rows = [(5, None), (3, ""), (9, "a b"), (9, "a b"), (None, "A  b"), (7, "\t\n")]
    df = spark.createDataFrame([(i, t, 1, "z") for i, t in rows], "doc_id long, text string, fp int, component_id string")
    out = sorted((r.doc_id or -1, r.fingerprint, r.component_id) for r in simhash.simhash_components(df).collect())
    zero = "0" * 16
    assert [x for x in out if x[1] == zero] == [(3, zero, 3), (5, zero, 3), (7, zero, 3)]
    assert [x[2] for x in out if x[1] != zero] == [9, 9, 9]
    assert simhash.simhash_components(df.limit(0)).count() == 0


def test_near_duplicates_keep_one(spark):
    rng = random.Random(4)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(4000)]
    base = [" ".join(rng.choice(vocab) for _ in range(300)) for _ in range(25)]
    texts = list(base)
    for t in base[:15]:
        for _ in range(3):
            w = t.split()
            w[rng.randrange(len(w))] = rng.choice(vocab)
            w[rng.randrange(len(w))] = rng.choice(vocab)
            texts.append(" ".join(w))
    texts += [base[20], base[20].upper(), "", None]
    kept = neardup.keep_one(docs_of(spark, texts)).collect()
    assert sorted(r.doc_id for r in kept) == [*range(25), len(texts) - 2]
    assert all(r.text == texts[r.doc_id] for r in kept)


def test_near_duplicate_edges(spark):
    df = spark.createDataFrame([(None, "a b c", 1), ("b", "a b c", 2), ("b", "a b c", 2), ("c", "q", 3), (None, "w", 4)], "doc_id string, text string, id int")
    df = df.withColumn("lo", F.lit(1)).withColumn("row", F.lit(2)).withColumn("key", F.lit(3))
    assert sorted((r.doc_id or "~", r.id, r.lo, r.row, r.key) for r in neardup.keep_one(df).collect()) == [("b", 2, 1, 2, 3), ("c", 3, 1, 2, 3), ("~", 4, 1, 2, 3)]
    assert neardup.keep_one(df.limit(0)).count() == 0


def test_large_groups_of_near_copies_are_connected(spark, monkeypatch):
    monkeypatch.setattr(neardup, "BLOCK", 16)
    rng = random.Random(5)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(4000)]
    texts = []
    for size in (150, 60, 3, 2):
        base = rng.choices(vocab, k=120)
        for _ in range(size):
            t = list(base)
            for _ in range(rng.randrange(4)):
                t[rng.randrange(len(t))] = rng.choice(vocab)
            texts.append(" ".join(t))
    # a family whose members share four fifths of their words but are no near duplicates
    shared = rng.choices(vocab, k=100)
    texts += [" ".join(shared + rng.choices(vocab, k=30)) for _ in range(40)]
    rng.shuffle(texts)
    grams = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, texts)]
    root = list(range(len(texts)))

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    for i in range(len(texts)):
        for j in range(i):
            if len(grams[i] & grams[j]) >= 0.8 * len(grams[i] | grams[j]):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    kept = {r.doc_id for r in neardup.keep_one(docs_of(spark, texts)).collect()}
    assert kept == {find(i) for i in range(len(texts))}


def test_pairs_of_a_family_never_become_rows(spark, monkeypatch):
    """Texts too far apart to be links and too near to be left out: few rows, and the links among them are found."""
    rng = random.Random(6)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(4000)]
    shared = rng.choices(vocab, k=200)
    texts = [" ".join(shared[:k] + rng.choices(vocab, k=40) + shared[k:]) for k in rng.choices(range(200), k=150)]
    texts += [f"{texts[i]} one" for i in (3, 50, 70)] + [f"two {texts[50]} one"]
    rows, plain = [], neardup.verified
    monkeypatch.setattr(neardup, "verified", lambda pairs, *more: rows.append(pairs.count()) or plain(pairs, *more))
    for block in (neardup.BLOCK, 40):
        rows.clear()
        monkeypatch.setattr(neardup, "BLOCK", block)
        kept = {r.doc_id for r in neardup.keep_one(docs_of(spark, texts)).collect()}
        assert kept == set(range(150)) and sum(rows) < 3 * len(texts)


def test_linking_connects_what_all_links_connect():
    rng = np.random.default_rng(3)
    base = rng.integers(1 << 40, size=60)
    grams = [np.unique(np.where(rng.random(60) < 0.11, rng.integers(1 << 40, size=60), base)) for _ in range(80)] + [base[:0]] * 2
    label = np.minimum(np.arange(82), 70)

    def parts(pairs):
        root = label.copy()
        for x, y in pairs:
            root[root == root[y]] = root[x]
        return {frozenset(np.flatnonzero(root == r).tolist()) for r in root}

    alike = lambda x, y: (n := len(np.intersect1d(grams[x], grams[y]))) and n >= 0.8 * (len(grams[x]) + len(grams[y]) - n)
    for left, right in ((np.arange(82), np.arange(82)), (np.arange(50), np.arange(50, 82)), (np.arange(20, 82), np.arange(20))):
        want = [(x, y) for x in left for y in right if x != y and alike(x, y)]
        got = list(zip(*neardup.linking(grams, label, left, right, 0.8)))
        assert 0 < len(got) < 82 and all(alike(x, y) for x, y in got) and parts(got) == parts(want)


def test_near_duplicates_on_a_whole_table(spark):
    docs = C.read_table(spark, "/root/testdata/sf0.01", "documents")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").orderBy("doc_id").collect()]
    words = [re.sub("[A-Z]", lambda m: m[0].lower(), t or "").encode().split() for _, t in rows]
    grams = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in words]
    holders, root = {}, list(range(len(rows)))

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    shared = {}
    for i, g in enumerate(grams):
        for x in g:
            for j in holders.setdefault(x, []):
                shared[j, i] = shared.get((j, i), 0) + 1
            holders[x].append(i)
    empty = [i for i, g in enumerate(grams) if not g]
    for j, i in [p for p, n in shared.items() if n >= 0.8 * (len(grams[p[0]]) + len(grams[p[1]]) - n)] + list(zip(empty, empty[1:])):
        x, y = find(i), find(j)
        root[max(x, y)] = min(x, y)
    want = {rows[i][0] for i in range(len(rows)) if find(i) == i}
    assert len(want) < len(rows) - 20
    assert {r.doc_id for r in neardup.keep_one(docs).collect()} == want


def test_near_duplicates_that_differ_in_one_piece(spark):
    rng = random.Random(8)
    vocab = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(4000)]
    weights = [1 / (i + 1) for i in range(len(vocab))]
    grams = lambda t: {tuple(t[i : i + 5]) for i in range(len(t) - 4)}
    texts, alike = [], set()
    for i in range(120):
        t = rng.choices(vocab, weights, k=rng.randrange(100, 600))
        piece = rng.choices(vocab, weights, k=int(len(t) * rng.uniform(0.15, 0.24)))
        at = rng.randrange(len(t))
        other = (t + piece, piece + t, t[:at] + piece + t[at:], t[: len(t) - int(len(piece) * 0.8)])[i % 4]
        a, b = grams(t), grams(other)
        if len(a & b) >= 0.8 * len(a | b):
            alike.add(2 * i + 1)
        texts += [" ".join(t), " ".join(other)]
    assert len(alike) > 60
    kept = {r.doc_id for r in neardup.keep_one(docs_of(spark, texts)).collect()}
    assert set(range(len(texts))) - kept == alike


# 3: quality.


def test_quality_learns_grades():
    rng = random.Random(0)
    bad, junk = ["vile", "nasty"], "!!"
    texts, grades = [], []
    for i in range(900):
        w = ["".join(rng.choice("abcdef") for _ in range(5)) for _ in range(60)]
        g = i % 3
        if g == 0:
            w[::10] = [rng.choice(bad)] * len(w[::10])
        if g == 1:
            w = [x + junk for x in w]
        texts.append(" ".join(w))
        grades.append(g)
    who, bucket, times = quality.features(texts)
    flat, lens = bucket << 2 | times, np.bincount(who, minlength=len(texts))
    half = int(np.sum(lens[:600]))
    m = quality.fit(np.array(grades[:600]), flat[:half], lens[:600])
    assert (np.diff(m.thresholds) > 0).all()
    p = m.tails(texts[600:])
    assert (p[:, 0] >= p[:, 1]).all()
    assert ((p >= 0.5).sum(1) == np.array(grades[600:])).mean() > 0.95


def test_quality_edges(spark, sf, documents):
    labels = C.read_table(spark, sf, "labels")
    model = quality.train(documents, labels.unionByName(labels.limit(3)).unionByName(spark.createDataFrame([(None, 1, 0), (1, None, 1)], labels.schema)))
    df = spark.createDataFrame([(1, None, 2.0), (None, "", 1.0), (2, "word " * 50_000, 0.0)], "doc_id long, text string, p_good double")
    out = quality.score(df, model, ["doc_id"]).collect()
    assert len(out) == 3 and all(0 <= r.p_good <= r.p_low <= 1 and abs(r.expected_grade - r.p_low - r.p_good) < 1e-9 for r in out)
    assert quality.score(df.limit(0), model, ["doc_id"]).count() == 0
    none = quality.train(documents, labels.limit(0))
    assert quality.score(documents, none, documents.columns, only_kept=True).count() == documents.count()


# 4: decontamination.


def brute_tiles(doc, item, least):
    dm, im, out = [False] * len(doc), [False] * len(item), []
    while True:
        best = None
        for i in range(len(doc)):
            for j in range(len(item)):
                n = 0
                while i + n < len(doc) and j + n < len(item) and doc[i + n] == item[j + n] and not dm[i + n] and not im[j + n]:
                    n += 1
                if n >= least and (best is None or n > best[0]):
                    best = (n, i, j)
        if best is None:
            return sum(n for n, _, _ in out)
        n, i, j = best
        dm[i : i + n] = im[j : j + n] = [True] * n
        out.append(best)


def test_tiling_matches_brute_force():
    rng = random.Random(2)
    for _ in range(60):
        item = [rng.choice("abcdef") for _ in range(rng.randint(4, 30))]
        doc = [rng.choice("abcdef") for _ in range(40)]
        a, b = sorted(rng.sample(range(len(item) + 1), 2))
        doc[10:10] = item[b:] + ["x"] + item[a:b] + ["y"] + item[:a]
        items = decontam.Items([1], [" ".join(item)], 3)
        got = sum(n for _, _, tl, _ in decontam.matches([" ".join(doc)], items) for *_, n in tl)
        want = brute_tiles(doc, item, min(3, len(item)))
        assert got == want


def test_leaks_are_found_whatever_the_order(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    item = [word() for _ in range(30)]
    noise = [word() for _ in range(200)]
    texts = [" ".join(noise[:50] + item + noise[50:]), " ".join(item[15:] + noise[:20] + item[:15]).upper() + "!", " ".join(noise), None, "", " ".join(noise * 300 + item), " ".join(item[:10] + noise)]
    bench = spark.createDataFrame([(7, " ".join(item)), (8, None), (9, ""), (10, "zz")], "item_id long, text string")
    found = {r.doc_id: r.coverage for r in decontam.find_leaks(docs_of(spark, texts), bench).collect()}
    assert found == {0: 1.0, 1: 1.0, 5: 1.0}
    assert sorted(r.doc_id for r in decontam.drop_leaky(docs_of(spark, texts), bench).collect()) == [2, 3, 4, 6]
    assert decontam.find_leaks(docs_of(spark, texts), bench.limit(0)).count() == 0
    assert decontam.find_leaks(docs_of(spark, texts).limit(0), bench).count() == 0


def test_dense_runs_are_the_runs():
    rng = np.random.default_rng(4)
    for _ in range(60):
        doc, item = rng.integers(0, 2, rng.integers(5, 40)).astype(np.uint64), rng.integers(0, 2, rng.integers(5, 20)).astype(np.uint64)
        w, v = decontam.windows(doc, 5), decontam.windows(item, 5)
        i, j = np.nonzero(w[:, None] == v[None, :])
        assert sorted(decontam.dense_runs(doc, item, 5)) == sorted(decontam.runs(doc, item, i, j, 5))


def test_texts_of_one_token_take_bounded_memory():
    import resource

    items = decontam.Items([1, 2], ["ab " * 2000, "other words that stand in this item"], 5)
    found = [(x, y, sum(z for *_, z in tl)) for x, y, tl, n in decontam.matches(["ab " * 20_000, "x ab ab ab ab ab y"], items)]
    assert sorted(found) == [(0, 0, 2000), (1, 0, 5)]
    assert resource.getrusage(resource.RUSAGE_SELF).ru_maxrss < 4e6


def test_large_benchmarks_are_joined(spark, monkeypatch):
    docs, bench = (C.read_table(spark, "/root/testdata/sf0.01", t) for t in ("documents", "benchmark"))
    key = lambda r: (r.doc_id, r.item_id, r.coverage, r.matched, [tuple(t) for t in r.tiles])
    want = sorted(map(key, decontam.find_leaks(docs, bench).collect()))
    kept = sorted(r.doc_id for r in decontam.drop_leaky(docs, bench).collect())
    monkeypatch.setattr(decontam, "BROADCAST_BYTES", 1000)
    assert len(want) > 5 and want == sorted(map(key, decontam.find_leaks(docs, bench).collect()))
    assert kept == sorted(r.doc_id for r in decontam.drop_leaky(docs, bench).collect())


# 5: pseudo-likelihood.


def test_network_gradient_and_probabilities():
    rng = np.random.default_rng(0)
    n = pseudolm.WindowNet(rng.integers(1, 9, pseudolm.VOCAB).astype(float))
    n.p = {k: v.astype(np.float64) for k, v in n.p.items()}
    ctx, t = rng.integers(0, pseudolm.VOCAB + 1, (20, 4)), rng.integers(0, pseudolm.VOCAB, 20)
    _, g = n.step(ctx, t)
    for k in g:
        i = np.unravel_index(np.abs(g[k]).argmax(), g[k].shape)
        old = n.p[k][i]
        n.p[k][i] = old + 1e-5
        a = n.step(ctx, t)[0]
        n.p[k][i] = old - 1e-5
        b = n.step(ctx, t)[0]
        n.p[k][i] = old
        assert g[k][i] == pytest.approx((a - b) / 2e-5, rel=1e-4)
    every = n.log_probs(np.repeat(ctx[:1], pseudolm.OWN + 1, 0), np.arange(pseudolm.OWN + 1))
    assert np.exp(every.astype(float)).sum() == pytest.approx(1, abs=1e-3)


def test_steps_share_memory_and_rows_score_alike_in_any_company():
    rng = np.random.default_rng(4)
    n, room = pseudolm.WindowNet(rng.integers(1, 9, pseudolm.VOCAB).astype(float)), pseudolm.Room()
    for size in (300, 40, 700):
        ctx, t = rng.integers(0, pseudolm.VOCAB + 1, (size, 4)), rng.integers(0, pseudolm.VOCAB, size)
        (a, g), (b, want) = n.step(ctx, t, room), n.step(ctx, t)
        assert a == b and all((g[k] == want[k]).all() for k in n.p)
    for scale in (1, 60):  # small logits, and logits that need their greatest taken off
        n.p["wc"], n.p["ww"] = n.p["wc"] * np.float32(scale), n.p["ww"] * np.float32(scale)
        assert n._tame() == (scale == 1)
        every = n.log_probs(ctx, t)
        assert np.isfinite(every).all() and n.step(ctx, t)[0] == pytest.approx(-every.mean(), rel=1e-4)
        for i in (0, 1, 699):
            assert n.log_probs(ctx[i : i + 1], t[i : i + 1])[0] == every[i]


def test_listed_words_are_found():
    rng = np.random.default_rng(1)
    h = np.unique(np.concatenate((rng.integers(0, 1 << 63, 5000).astype(np.uint64), np.arange(300, dtype=np.uint64), np.uint64(2**64 - 1) - np.arange(300, dtype=np.uint64))))
    rng.shuffle(h)
    vocab = pseudolm.Vocabulary(h[:4000])
    assert vocab.find(h).tolist() == [*range(4000), *[-1] * (len(h) - 4000)]
    assert pseudolm.Vocabulary(h[:0]).find(h[:3]).tolist() == [-1] * 3


def test_contexts_stay_inside_documents():
    p = pseudolm.WindowNet.PAD
    got = pseudolm.contexts(np.array([1, 2, 3, 9]), np.array([3, 0, 1]))
    assert got.tolist() == [[p, p, 2, 3], [p, 1, 3, p], [1, 2, p, p], [p, p, p, p]]


def plain_scores(texts, corpus, net):
    """Scores word by word, with a dictionary of counts."""
    counts = {}
    for t in corpus:
        for w in (t or "").lower().split():
            counts[w] = counts.get(w, 0) + 1
    hashed = {w: xxhash.xxh64_intdigest(w.encode(), 0) for w in counts}
    top = sorted(counts, key=lambda w: (-counts[w], hashed[w] - (hashed[w] >> 63 << 64)))[: pseudolm.OWN]
    number, others = {w: i for i, w in enumerate(top)}, sum(counts.values()) - sum(counts[w] for w in top)
    p = {k: v.astype(float) for k, v in net.p.items()}
    soft = lambda x: x - np.log(np.exp(x).sum())
    out = []
    for t in texts:
        words, total = (t or "").lower().split(), 0.0
        ids = [number.get(w, pseudolm.OWN + (xxhash.xxh64_intdigest(w.encode(), 0) & (pseudolm.VOCAB - pseudolm.OWN - 1))) for w in words]
        at = lambda i: ids[i] if 0 <= i < len(ids) else pseudolm.VOCAB
        for i, w in enumerate(words):
            x = np.concatenate([p["emb"][at(j)] for j in (i - 2, i - 1, i + 1, i + 2)])
            h = np.tanh(x @ p["w1"] + p["b1"])
            cls = min(ids[i] // pseudolm.WIDE, pseudolm.CLASSES - 1)
            total += soft(h @ p["wc"] + p["bc"])[cls]
            if w in number:
                total += soft(h @ p["ww"][cls] + p["bw"][cls])[ids[i] % pseudolm.WIDE]
            else:
                total += np.log(counts.get(w, 1) / others)
        out.append(total)
    return out


def test_scores_match_plain_scoring_and_any_partitioning(spark, documents, monkeypatch):
    monkeypatch.setattr(pseudolm, "LISTED", 4000)  # the rest of the words reach their documents by the join
    docs = documents.where("doc_id < 60").union(spark.createDataFrame([(900, None, "en", "s", 0), (901, "", "en", "s", 0)], documents.schema))
    rows = {r.doc_id: r.text for r in docs.collect()}
    counts, model = pseudolm.train(docs)
    got = {r.doc_id: r for r in pseudolm.score(docs, counts, model, ["doc_id"]).collect()}
    for i, want in zip(rows, plain_scores(rows.values(), rows.values(), model.net)):
        assert got[i].log_likelihood == pytest.approx(want, abs=2e-3 + 2e-6 * abs(want)) and got[i].n_tokens == len((rows[i] or "").split())
    one = {r.doc_id: r.log_likelihood for r in pseudolm.train_and_score(docs, ["doc_id"]).collect()}
    assert one == {i: r.log_likelihood for i, r in got.items()}
    monkeypatch.setattr(pseudolm, "SHARD_TOKENS", 2000)  # several slices and shards
    assert pseudolm.plan_slices(100_000) == (8, 7)
    a = {r.doc_id: r.log_likelihood for r in pseudolm.train_and_score(docs, ["doc_id"]).collect()}
    b = {r.doc_id: r.log_likelihood for r in pseudolm.train_and_score(docs.repartition(5), ["doc_id"]).collect()}
    assert a == b and a != one


def test_training_beats_word_frequencies_on_held_out_documents(spark):
    docs = C.read_table(spark, "/root/testdata/sf0.01", "documents")
    learn, held = docs.where("doc_id % 2 = 0"), docs.where("doc_id % 2 = 1")

    def mean(counts, model):
        return pseudolm.score(held, counts, model, ["doc_id"]).agg(F.sum("log_likelihood") / F.sum("n_tokens")).first()[0]

    before, after = mean(*pseudolm.train(learn, epochs=0)), mean(*pseudolm.train(learn))
    assert after > 0.95 * before  # a log-likelihood a token that is better by 5 % or more


def test_rare_words_score_by_their_counts(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(9))
    common = [word() for _ in range(3300)]
    once, twice = [[word() for _ in range(40)] for _ in range(30)], [[word() for _ in range(40)] for _ in range(30)]
    docs = docs_of(spark, [" ".join(common)] * 20 + [" ".join(t) for t in once + twice + twice])
    out = {r.doc_id: r.mean_log_likelihood for r in pseudolm.train_and_score(docs, ["doc_id"]).collect()}
    assert min(out[i] for i in range(50, 110)) > max(out[i] for i in range(20, 50))


def test_pseudo_likelihood_edges(spark, documents):
    odd = spark.createDataFrame([(1, None, 1), (2, "", 2), (None, "word", 3), (4, "w " * 60_000, 4), (4, "w " * 60_000, 4)], "doc_id long, text string, ids int")
    counts, model = pseudolm.train(documents)
    out = pseudolm.score(odd, counts, model, ["doc_id", "ids"]).collect()
    by = {r.ids: r for r in out}
    assert len(out) == 5 and by[1].log_likelihood == by[2].log_likelihood == 0 and by[1].mean_log_likelihood is None and by[3].n_tokens == 1 and by[4].n_tokens == 60_000
    assert len(pseudolm.train_and_score(odd, ["ids"]).collect()) == 5
    assert pseudolm.train_and_score(odd.limit(0), ["doc_id"]).count() == 0


def test_every_position_is_a_training_target(spark):
    cycle = " ".join(f"w{k}" for k in range(16))
    df = docs_of(spark, [" ".join([cycle] * 100)] * 130)
    mean = pseudolm.train_and_score(df, ["doc_id"]).agg(F.sum("log_likelihood") / F.sum("n_tokens")).first()[0]
    assert mean > np.log(1 / 16) + 0.5  # each word keeps to one residue of 16 and is learned nonetheless


# 6: pages.


def test_blocks_and_exclusions():
    html = (
        "<html><head><title>T</title><style>p{}</style></head><body><header>Top</header><nav><a>Menu</a></nav><div class='cookie-notice'>We use</div>"
        "<main><article><header><h1>A &amp; B</h1></header><p>one\n  two<br>three<p><b>bold</b> text<ul><li>x<li>y</ul><script>if(a<b)</script></article>"
        "<section id=comments><article class=comment><p>nice</p></article></section></main><aside>side</aside><form>f</form><footer>&copy; me</footer>"
    )
    found = htmltext.blocks(html)
    assert [found[i].text for i in htmltext.main_lines(found)] == ["A & B", "one two three", "bold text", "x", "y"]
    assert [x.text for x in found if x.marked] == ["Top", "Menu", "We use", "nice", "side", "f", "\xa9 me"]
    found = htmltext.blocks("<div class=ad>buy<article><p>real</p></article>")
    assert [tuple(found[i])[0::2] for i in htmltext.main_lines(found)] == [("real", True, False)]
    assert htmltext.blocks(None) == [] and htmltext.blocks("") == [] and [x.text for x in htmltext.blocks("plain &lt;text")] == ["plain <text"]


def test_common_subsequence_is_longest():
    rng = random.Random(5)
    for _ in range(80):
        a, b = ([rng.randint(0, 5) for _ in range(rng.randint(0, 14))] for _ in range(2))
        table = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i in range(len(a)):
            for j in range(len(b)):
                table[i + 1][j + 1] = table[i][j] + 1 if a[i] == b[j] else max(table[i][j + 1], table[i + 1][j])
        found = htmltext.common_subsequence(a, b)
        assert len(found) == table[-1][-1] and found == sorted(set(found))
        assert [htmltext._lengths(a, b)[j] for j in range(len(b) + 1)] == [table[-1][j] for j in range(len(b) + 1)]
    a = [rng.randint(0, 2) for _ in range(3000)]
    b = [rng.randint(0, 2) for _ in range(2500)]
    found = htmltext.common_subsequence(a, b)  # so many pairs that the problem is halved
    assert len(found) == htmltext._lengths(a, b)[-1]
    it = iter(b)
    assert all(a[i] in it for i in found)


def test_shared_lines_go_and_articles_stay(spark):
    def page(i, body):
        return (i, f"https://h.example/a/{i}", body)

    rows = [page(i, f"<body><div>Welcome to us</div><div>own text {i} of this page which is long enough</div><div>All about us</div></body>") for i in range(6)]
    rows += [(10, "https://h.example/b/1", "<article><p>same words</p><p>mine</p></article>"), (11, "https://h.example/b/2", "<article><p>same words</p><p>yours</p></article>")]
    rows += [(20, None, None), (21, "::bad[", ""), (None, "https://k.example", "<p>alone</p>"), (0, rows[0][1], rows[0][2])]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    out = sorted(((r.page_id if r.page_id is not None else -1), r.text, r.n_chars) for r in htmltext.extract(df).collect())
    want = [(-1, "alone")] + [(i, f"own text {i} of this page which is long enough") for i in (0, 0, 1, 2, 3, 4, 5)] + [(10, "same words\nmine"), (11, "same words\nyours"), (20, ""), (21, "")]
    assert out == [(i, t, len(t)) for i, t in want]
    assert htmltext.extract(df.limit(0)).count() == 0


def test_differencing_doesnt_depend_on_the_layout(spark, monkeypatch):
    monkeypatch.setattr(htmltext, "CHUNK", 8)
    rows = [(i, f"https://h{i % 2}.example/{'ab'[i % 3 == 0]}/{i:03}", f"<div>Line {i % 4}</div><p>own {i}</p><div>Line {i % 5}</div>" + "<ul><li>Home<li>News<li>%d</ul>" % i) for i in range(50)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = [sorted((r.page_id, r.text) for r in htmltext.extract(d).collect()) for d in (df, df.repartition(7), df.coalesce(1))]
    assert out[0] == out[1] == out[2] and all(f"own {i}" in t and "Home" not in t and "News" not in t for i, t in out[0])


def test_differencing_finds_what_pages_share(spark):
    pages = C.read_table(spark, "/root/testdata/sf0.01", "pages")
    r = htmltext.differences(pages).agg(*[F.sum(c) for c in ("n_blocks", "n_shared", "n_marked", "n_cut")]).first()
    assert r[1] > 0.08 * r[2] and r[3] == 0  # part of the boilerplate differs from page to page; of articles nothing is cut


def test_pages_give_their_articles(spark):
    from html import unescape

    sf = "/root/testdata/sf0.01"
    out = {r.page_id: r.text for r in entry.queries()["op6_htmltext"](spark, sf).collect()}
    for r in C.read_table(spark, sf, "pages").collect():
        body = re.sub(r"</?(p|h1)>", "\n", re.search(r"<article>(.*)</article>", r.html, re.S)[1])
        lines = [" ".join(unescape(re.sub(r"</?b>", "", x.replace("<br>", " "))).split()) for x in body.split("\n")]
        assert out[r.page_id] == "\n".join(x for x in lines if x)


# 7: licences.


def test_notices_and_inheritance(spark):
    files = [
        ("/p/LICENSE", "Released under the MIT License."),
        ("/p/a/x.txt", "nothing here"),
        ("/p/a/b/COPYING", "# Copyright 2020\nThis work is licensed under the GNU General Public License, version 3."),
        ("/p/a/b/y.txt", "some text\nLicensed under the Apache License, Version 2.0."),
        ("/p/a/b/c/z.txt", None),
        ("/q/w.txt", ""),
        (None, "All rights reserved."),
        ("/p/a/x.txt", "nothing here"),
        ("/s/t.c", "// SPDX-License-Identifier: BSD-3-Clause\nint x;"),
    ]
    df = spark.createDataFrame([(i, p, t, "z") for i, (p, t) in enumerate(files)], "n int, path string, text string, dir string")
    scanned = licenses.scan_files(df)
    out = {r.n: (r.own_license, r.license, r.inherited_from) for r in licenses.inherit(scanned).collect()}
    assert out == {
        0: ("MIT", "MIT", None), 1: (None, "MIT", "/p"), 2: ("GPL-3.0", "GPL-3.0", None), 3: ("Apache-2.0", "Apache-2.0", None), 4: (None, "GPL-3.0", "/p/a/b"),
        5: (None, None, None), 6: ("Proprietary", "Proprietary", None), 7: (None, "MIT", "/p"), 8: ("BSD-3-Clause", "BSD-3-Clause", None),
    }
    assert licenses.inherit(licenses.scan_files(df.limit(0))).count() == 0
    clash = df.withColumn("own_license", F.lit(1)).withColumn("license", F.lit(2)).withColumn("cosine", F.lit(3)).withColumn("folder", F.lit(4))
    got = licenses.inherit(licenses.scan_files(clash), own="own_license_", cosine="cosine_").collect()
    assert {r.n: (r.own_license_, r.license_, r.inherited_from) for r in got} == out and all((r.own_license, r.license, r.folder, r.dir) == (1, 2, 4, "z") for r in got)


def test_relative_and_deep_paths_inherit(spark):
    deep = "/".join(f"d{i}" for i in range(60))
    files = [("LICENSE", "Released under the MIT License."), ("src/a.py", "x"), ("b.py", "x"), (f"{deep}/c.py", "x"), ("/e.py", "x"), (f"/{deep}/f.py", "x"), ("src/LICENSE.txt", None)]
    df = spark.createDataFrame(files, "path string, text string")
    out = {r.path: (r.license, r.inherited_from) for r in licenses.inherit(licenses.scan_files(df)).collect()}
    assert all(out[p] == ("MIT", "") for p in ("src/a.py", "b.py", f"{deep}/c.py", "src/LICENSE.txt"))
    assert out["/e.py"] == out[f"/{deep}/f.py"] == (None, None)


def test_cosines_match_brute_force():
    import math

    model = licenses.Templates()
    texts = [t for ts in licenses.TEMPLATES.values() for t in ts]
    bags = [licenses.terms(t) for t in texts]
    n = len(bags)
    idf = lambda t: math.log((1 + n) / (1 + sum(t in b for b in bags))) + 1
    vector = lambda b: {t: b.count(t) * idf(t) for t in set(b)}
    vectors = [vector(b) for b in bags]
    dot = lambda x, y: sum(w * y.get(t, 0) for t, w in x.items())
    rng = random.Random(2)
    for _ in range(40):
        b = rng.choice(bags)[: rng.randrange(3, 60)] + ["noise", "words"] * rng.randrange(3)
        v = vector(b)
        want = max(dot(v, y) / math.sqrt(dot(v, v) * dot(y, y)) for y in vectors)
        assert model.best(" ".join(b))[1] == pytest.approx(want)


def test_full_licence_texts_are_told_apart():
    model = licenses.Templates()
    for name, texts in licenses.TEMPLATES.items():
        for t in texts:
            assert model.scan("# Copyright 2024 somebody\n" + t)[0] == name, t
    assert model.scan(licenses._GRANT + "\n" + licenses._AS_IS, True)[0] == "MIT"
    assert model.scan("// SPDX-License-Identifier: GPL-2.0\nint main;")[0] == "GPL-2.0"


def test_all_planted_notices_are_found(spark, sf, documents):
    pattern = r"(?i)licensed under|released under|all rights reserved"
    want = {r.doc_id for r in documents.where(F.col("text").rlike(pattern)).collect()}
    got = {r.doc_id for r in entry.queries()["op7_licenses"](spark, sf).where("own_license is not null").collect()}
    assert got == want


# 8: languages.


def test_recurrent_gradient():
    net = langid.BiGRU(["a", "b", "c"], 4)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    rng = np.random.default_rng(0)
    x, y = rng.integers(0, 5, (7, 6)), rng.integers(0, 3, 6)
    mask = np.ones((7, 6))
    mask[5:, 2] = 0
    _, g = net.loss_and_grad(x, mask, y)
    for k in g:
        i = np.unravel_index(np.abs(g[k]).argmax(), g[k].shape)
        old = net.p[k][i]
        net.p[k][i] = old + 1e-5
        a = net.loss_and_grad(x, mask, y)[0]
        net.p[k][i] = old - 1e-5
        b = net.loss_and_grad(x, mask, y)[0]
        net.p[k][i] = old
        assert g[k][i] == pytest.approx((a - b) / 2e-5, rel=1e-4, abs=1e-9)


def test_languages_on_held_out_documents(spark, sf, documents):
    net = langid.train(documents)
    out = langid.identify(documents, net, ["doc_id", "lang", langid.held_out().alias("held_out")]).collect()
    held = [r for r in out if r.held_out]
    assert {r.doc_id for r in held} == {r.doc_id for r in out if zlib.crc32(str(r.doc_id).encode()) % 4 == 2}
    assert np.mean([r.lang == r.lang_pred for r in held]) > 0.95
    german = max((r.text for r in documents.where("lang = 'de'").collect()), key=len)
    odd = spark.createDataFrame([(1, None), (2, "12 !?"), (3, "x"), (None, (german + " ") * 60)], "doc_id long, text string")
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.identify(odd, net, ["doc_id"]).collect()}
    assert got[1] == got[2] == ("und", 0.0) and got[None][0] == "de" and 0 <= got[3][1] <= 1
    spans = langid.label_spans("le de la des et que " * 20, net)
    assert spans[0][0] == 0 and spans[-1][1] == 400 and all(a[1] == b[0] for a, b in zip(spans, spans[1:]))
    nothing = langid.train(documents.limit(0))
    assert {r.lang_pred for r in langid.identify(documents, nothing, ["doc_id"]).collect()} == {"und"}


# 9: repeated passages.


def test_passages_stay_in_their_first_document(spark):
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    sentence = lambda: " ".join([word().capitalize(), *(word() for _ in range(8))]) + "."
    passage = " ".join(sentence() for _ in range(7))
    own = [" ".join(sentence() for _ in range(6)) for _ in range(5)]
    texts = [own[0] + " " + passage, own[1] + " glue " + passage + " tail words.\n" + own[4], passage, own[2], None, "", own[3] + "\n" + passage.upper().lower().capitalize()]
    df = docs_of(spark, texts).withColumn("removed", F.lit("x")).withColumn("units", F.lit(1)).withColumn("kh", F.lit(2)).withColumn("row", F.lit(3))
    out = {r.doc_id: r for r in linededup.cut_repeats(df).collect()}
    assert out[0].text == texts[0] and out[3].text == own[2] and out[4].text is None and out[5].text == ""
    assert len(out[2].text) < 0.4 * len(passage) and passage not in out[1].text and own[1] in out[1].text and "tail words." in out[1].text and own[4] in out[1].text
    for i, r in out.items():
        assert (r.removed, r.units, r.kh, r.row) == ("x", 1, 2, 3)
        kept, last = "", 0
        for s in r.removed_:
            kept += texts[i][last : s.start]
            last = s.end
        assert not texts[i] or kept + texts[i][last:] == r.text
    assert linededup.cut_repeats(df.limit(0)).count() == 0


def plain_units(text):
    """(first word, end word, words, is a line) of every unit, one text and one word at a time."""
    lines, at, out = [x.split() for x in text.lower().split("\n")], 0, []
    for x in lines:
        if len(x) >= linededup.LINE_WORDS:
            out.append((at, at + len(x), " ".join(x), True))
        at += len(x)
    flat = [w for x in lines for w in x]
    size = linededup.UNIT_WORDS
    m, mask = [int(p) for p in (C.P2, C.P3)], 2**64 - 1
    h = [xxhash.xxh64_intdigest(w.encode(), 42) for w in flat]
    g = []
    for i in range(len(flat) - size + 1):
        x = 0
        for y in h[i : i + size]:
            x = (x * m[0] + y) & mask
        x = ((x ^ x >> 29) * m[1]) & mask
        g.append(x ^ x >> 32)
    picks = set()
    for i in range(len(g) - linededup.WINDOW + 1):
        picks.add(min(range(i, i + linededup.WINDOW), key=lambda k: (g[k], -k)))
    return out + [(p, p + size, " ".join(flat[p : p + size]), False) for p in sorted(picks)]


def plain_cuts(texts):
    """Which words of each text go; texts in the order of their rank."""
    held, out = set(), []
    for t in texts:
        found, n = plain_units(t or ""), len((t or "").split())
        hit, whole, mine = [False] * n, [False] * n, {}
        for i, j, words, line in found:
            if (words, line) in held or (words, line) in mine:
                if i >= mine.get((words, line), 0):
                    hit[i:j] = [True] * (j - i)
                    if line:
                        whole[i:j] = [True] * (j - i)
            else:
                mine[words, line] = j
        held |= set(mine)
        s = 0
        while s < n:
            e = s
            while e < n and hit[e]:
                e += 1
            if e - s >= linededup.MIN_WORDS:
                whole[s:e] = [True] * (e - s)
            s = max(e, s + 1)
        out.append(whole)
    return out


def test_repeats_match_brute_force(spark, documents):
    rows = sorted((r.doc_id, r.text) for r in documents.collect())
    want = dict(zip((i for i, _ in rows), plain_cuts([t for _, t in rows])))
    texts, total = dict(rows), 0
    for r in linededup.cut_repeats(documents).collect():
        gone = [any(s.start <= m.start() < s.end for s in r.removed) for m in re.finditer(r"\S+", texts[r.doc_id])]
        assert gone == want[r.doc_id]
        total += sum(gone)
    assert total > 1000


def test_repeats_inside_a_document_and_in_repeated_rows_go(spark):
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    line, other, long = (" ".join(word() for _ in range(n)) for n in (20, 20, 80))
    rows = [("a", "\n".join([line, other, line.upper(), "short", "short", line]), 1), ("b", long, 2), ("b", long, 2), ("b", long, 2), ("b", long, 3), (None, "x " * 9000, 4)]
    df = spark.createDataFrame(rows, "doc_id string, text string, n int").repartition(3)
    out = sorted(((r.doc_id or "~", r.text, r.n) for r in linededup.cut_repeats(df).collect()), key=lambda x: (x[0], -len(x[1])))
    assert out[0][1] == f"{line}\n{other}\nshort\nshort\n"
    assert [len(t) for i, t, _ in out if i == "b"][0] == len(long) and all(len(t) < 0.4 * len(long) for i, t, _ in out[2:5])
    assert out[5][1].split() == ["x"] * len(out[5][1].split()) and len(out[5][1]) < 100


def test_shared_windows_of_fifty_words_are_cut(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    docs = [[word() for _ in range(rng.randrange(60, 200))] for _ in range(12)]
    for _ in range(60):  # passages that begin and end anywhere
        source, size = rng.choice([d for d in docs if len(d) >= 60]), rng.randrange(50, 60)
        at = rng.randrange(len(source) - size + 1)
        docs.append([*(word() for _ in range(rng.randrange(30))), *source[at : at + size], *(word() for _ in range(rng.randrange(30)))])
    # no marks in the first half; in the rest other capitals and line breaks than where the words come from
    texts = [" ".join(d) if i < 36 else "".join((w.title() if rng.random() < 0.1 else w) + rng.choice("    \n") for w in d) for i, d in enumerate(docs)]
    seen, checked = set(), 0
    removed = {r.doc_id: r.removed for r in linededup.cut_repeats(docs_of(spark, texts)).collect()}
    for i, t in enumerate(texts):
        at = [m.start() for m in re.finditer(r"\S+", t)]
        gone = [any(s.start <= a < s.end for s in removed[i]) for a in at]
        windows = [tuple(docs[i][k : k + 50]) for k in range(len(at) - 49)]
        for k, w in enumerate(windows):
            if w in seen:
                checked += 1
                assert sum(gone[k : k + 50]) >= 30
        seen |= set(windows)
        assert all(not x for x in removed[i]) or i >= 12
    assert checked >= 60



# 10: mixing.


def test_targets_fill_up_to_the_cap():
    got = mixing.fill_targets({"a": 100, "b": 100, "c": 100, None: 100})
    assert sum(got.values()) == pytest.approx(600) and got["a"] == 200 and all(v <= 200 for v in got.values())
    order = mixing.fill_targets({"a": 1000, "b": 1000, "c": 1000}, share=0.3)
    assert order["a"] / order["c"] == pytest.approx(5) and order["b"] / order["c"] == pytest.approx(2)


def test_mix_meets_its_targets(spark, sf, documents):
    out = mixing.op10_mixing(spark, sf).collect()
    size = {r.doc_id: len(WORD.findall(r.text or "")) for r in documents.collect()}
    source = {r.doc_id: r.source for r in documents.collect()}
    assert {r.doc_id: r.size for r in out} == size
    totals, want = {}, {}
    for i, n in size.items():
        totals[source[i]] = totals.get(source[i], 0) + n
    targets = mixing.fill_targets(totals)
    taken = {}
    for r in out:
        assert r.taken <= 2 * r.size and r.source_size == totals[source[r.doc_id]] and r.target == pytest.approx(targets[source[r.doc_id]])
        taken[source[r.doc_id]] = taken.get(source[r.doc_id], 0) + r.taken
    for s, t in targets.items():
        assert abs(taken[s] - t) <= 0.06 * t + 5, (s, taken[s], t)
    again = {r.doc_id: r.taken for r in mixing.op10_mixing(spark, sf).collect()}
    assert again == {r.doc_id: r.taken for r in out}


def test_mix_shuffles_rows_once(spark, sf, documents):
    mixed, _, _ = mixing.mix(documents, carry=True)
    plan = mixed._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "SortMergeJoin" not in plan


def test_mix_edges(spark):
    df = docs_of(spark, ["a b c"] * 40 + [None, "", " x " * 3000], sources=[["s", None, "t"][i % 3] for i in range(43)])
    df = df.unionByName(df.limit(2)).withColumn("size", F.lit("clash")).withColumn("rate", F.lit(9))
    out, sizes, targets = mixing.mix(df, carry=True)
    rows = out.select("row.*", F.col("copies").alias("k")).collect()
    assert len(rows) == 45 and set(sizes) == {"s", "t", None} and all(0 <= r.k <= 2 for r in rows)
    assert mixing.mix(df.limit(0))[0].count() == 0
