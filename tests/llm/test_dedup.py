"""Near duplicates, repeated passages, quality, media, pipeline."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest

from motifspark.llm import media, quality
from motifspark.llm.bagminhash import overlap, signatures
from motifspark.llm.neardup import BANDS, ROWS, _between_labels, classes, components, one_of_each
from motifspark.llm.recompression import blocks
from motifspark.llm.repeats import remove_repeats, without_repeats
from motifspark.llm.words import multisets, shingles, word_hashes


def corpus(seed=3):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(3000)]
    rows, k = [], 0

    def add(ws):
        nonlocal k
        rows.append((k, " ".join(ws)))
        k += 1

    passage = rng.choices(words, k=60)
    for _ in range(40):
        add(rng.choices(words, k=rng.randrange(1, 300)))
    for _ in range(6):
        base = rng.choices(words, k=200)
        for _ in range(rng.randrange(2, 12)):
            copy = list(base)
            for _ in range(rng.randrange(0, 6)):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            add(copy)
    for _ in range(5):
        add(rng.choices(words, k=50) + passage + rng.choices(words, k=30))
    add(["x"] * 100)
    add(["x"] * 60 + ["y"] * 60)
    add(["p", "q"] * 80)
    add(passage[:34])
    rows += [(k, rows[0][1]), (k + 1, rows[0][1]), (k + 1, rows[0][1]), (k + 2, None), (k + 3, ""), (k + 4, " \t "), (None, rows[1][1]), (k + 5, rows[50][1].replace(" ", "\n", 7))]
    return rows


def bags(texts):
    doc, x, c = multisets(*shingles(*word_hashes(texts)))
    e = np.searchsorted(doc, np.arange(len(texts) + 1))
    return [(x[e[i] : e[i + 1]], c[e[i] : e[i + 1]]) for i in range(len(texts))]


def test_bagminhash_is_unbiased():
    rng = np.random.default_rng(1)
    errors = []
    for _ in range(40):
        x = np.sort(rng.integers(0, 2**63, 30).astype(np.uint64))
        a, b = rng.integers(0, 20, 30), rng.integers(0, 20, 30)
        b = np.where(rng.random(30) < 0.5, a, b)
        sets = [(x[w > 0], w[w > 0]) for w in (a, b)]
        s = signatures(np.repeat([0, 1], [len(v[0]) for v in sets]), np.concatenate([v[0] for v in sets]), np.concatenate([v[1] for v in sets]), 2, 512)
        errors.append((s[0] == s[1]).mean() - overlap(*sets))
    assert abs(np.mean(errors)) < 0.012


def test_classes_match_brute_force(spark):
    rows = corpus()
    texts = sorted({t or "" for _, t in rows})
    sets, at = bags(texts), {t: i for i, t in enumerate(texts)}
    low = {}
    for i, t in rows:
        key = at[t or ""]
        low[key] = min(low.get(key, 1 << 60), -1 if i is None else i)
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            if overlap(sets[i], sets[j]) >= 0.8:
                root[find(i)] = find(j)
    best = {}
    for i in range(len(texts)):
        best[find(i)] = min(best.get(find(i), 1 << 60), low[i])
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = classes(docs).collect()
    assert len(found) == len(rows)
    for r in found:
        own = [best[find(at[t or ""])] for i, t in rows if i == r.doc_id]
        assert (-1 if r.class_id is None else r.class_id) in own
    kept = one_of_each(docs).collect()
    assert len(kept) == len(set(best.values()))
    assert classes(docs.limit(0)).count() == 0


@pytest.mark.parametrize("doc_id", [None, 7])
def test_unlike_texts_under_one_id_are_kept(spark, doc_id):
    rng = random.Random(12)
    text = lambda: " ".join(f"w{rng.randrange(10**5)}" for _ in range(60))
    clean, near = [text() for _ in range(30)], [text() for _ in range(4)]
    rows = [(doc_id, t, "s") for t in clean] + [(doc_id, t, "s") for t in clean[:5]] + [(doc_id, near[0] + " a", "s"), (doc_id, near[1] + " a", "s")]
    rows += [(100 + i, t + " b", "s") for i, t in enumerate(near)] + [(200 + i, t + " c", "s") for i, t in enumerate(near)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    kept = [(r.doc_id, r.text) for r in one_of_each(docs).collect()]
    want = [(doc_id, t) for t in clean] + [(doc_id, near[0] + " a"), (doc_id, near[1] + " a"), (102, near[2] + " b"), (103, near[3] + " b")]
    assert sorted(kept, key=str) == sorted(want, key=str)
    ids = Counter((r.doc_id, r.class_id) for r in classes(docs).collect())
    assert ids == Counter({(doc_id, doc_id): 37} | {(k + i, doc_id if i < 2 else 100 + i): 1 for k in (100, 200) for i in range(4)})


def test_first_shared_band_is_read_from_the_keys(spark):
    # Sketches agree in all five bytes of band 2 by chance, but the texts share no bucket before band 10.
    sketches, keys = [bytearray(range(BANDS * ROWS)) for _ in range(2)], [[100 * k + b for b in range(BANDS)] for k in range(2)]
    for b in (0, 1, 3, 4):
        sketches[1][b * ROWS] ^= 1
    for k in keys:
        k[10:] = range(1000, 1000 + BANDS - 10)
    text = "a b c d e f g h"
    rows = [(1000, 10, 0, 0, 0, n, n, 4, sketches[n], keys[n], text) for n in (0, 1)]
    rows = spark.createDataFrame(rows, "key long, band int, i int, j int, side int, node long, label long, weight long, sketch binary, keys array<long>, text string")
    assert [tuple(r) for r in _between_labels(rows.coalesce(1)).collect()] == [(0, 1)]


def test_components_of_a_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(100)] + [(500, 400), (400, 500), (7, 7)], "a long, b long")
    got = {r.node: r.label for r in components(links).collect()}
    assert all(got[i] == 0 for i in range(101)) and got[500] == got[400] == 400


def brute(rows, size=35):
    words = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for _, t in rows]
    n = Counter(tuple(w[i : i + size]) for w in words for i in range(len(w) - size + 1))
    out = []
    for (i, _), w in zip(rows, words, strict=True):
        gone = [False] * len(w)
        for k in range(len(w) - size + 1):
            if n[tuple(w[k : k + size])] > 1:
                gone[k : k + size] = [True] * size
        out.append((i, len(w), sum(gone), hashlib.sha256(" ".join(x for x, g in zip(w, gone, strict=True) if not g).encode()).hexdigest()))
    return out


@pytest.mark.parametrize("seed", [3, 4])
def test_repeats_match_brute_force(spark, seed):
    rows = corpus(seed)
    got = [tuple(r) for r in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()]
    key = lambda r: (r[0] is not None, *map(str, r))
    assert sorted(got, key=key) == sorted(brute(rows), key=key)


@pytest.mark.parametrize("doc_id", [None, 7])
def test_repeats_of_many_texts_under_one_id(spark, doc_id):
    rng = random.Random(8)
    word = lambda n: [f"u{rng.randrange(10**6)}" for _ in range(n)]
    passages = [word(50) for _ in range(50)]
    rows = [(doc_id, " ".join(word(rng.randrange(1, 60)) + (passages[i // 2 % 50] if i % 2 else []) + word(5))) for i in range(2000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(tuple(r)[1:] for r in remove_repeats(docs).collect()) == sorted(r[1:] for r in brute(rows))
    kept = Counter(hashlib.sha256(" ".join(r.text.split()).encode()).hexdigest() for r in without_repeats(docs).collect())
    assert kept == Counter(r[3] for r in brute(rows))


def test_sql_of_repeats_matches_brute_force():
    import duckdb
    import pandas as pd

    from motifspark.llm.repeats import REMOVED_SQL

    rng = random.Random(5)
    passage = " ".join(f"p{i}" for i in range(50))
    rows = [(i, " ".join(rng.choice("abcdef") * rng.randint(1, 3) for _ in range(rng.randint(0, 90)))) for i in range(30)]
    rows += [(40, passage), (41, f"x {passage}  y"), (42, "same " * 80), (43, None), (44, ""), (45, "\u00e4\u2003b\x0bc"), (None, passage), (41, f"x {passage}  y")]
    con = duckdb.connect()
    con.register("documents", pd.DataFrame({"doc_id": pd.array([r[0] for r in rows], "Int64"), "text": pd.array([r[1] for r in rows], "string")}))
    key = lambda r: tuple(str(x) for x in r)
    assert sorted(con.execute(REMOVED_SQL).fetchall(), key=key) == sorted(brute(rows), key=key)


def test_repeats_keep_columns(spark):
    docs = spark.createDataFrame([(1, "a b", 3, "q"), (2, None, None, "r"), (3, "p " * 50, 100, "s"), (4, "p " * 50 + "end", 103, "t")], "doc_id long, text string, n_chars long, spans string")
    got = {r.doc_id: r for r in without_repeats(docs).collect()}
    assert got[1].text == "a b" and got[2].text is None and got[3].text == "" and got[3].n_chars == 0 and got[4].text == "end" and got[4].n_chars == 3 and got[4].spans == "t"
    assert without_repeats(docs.limit(0)).count() == 0 and remove_repeats(docs.limit(0)).count() == 0


def test_anchors_depend_on_the_window_alone():
    rng = random.Random(9)
    words = [f"v{i}" for i in range(50)]
    texts = [" ".join(rng.choices(words, k=200)) for _ in range(30)]
    shared = " ".join(rng.choices(words, k=80))
    texts += [f"{a} {shared} {b}" for a, b in zip(texts[:10], texts[10:20], strict=True)]
    name, _, doc, lo, hi = blocks(*word_hashes(texts), 35, 4)
    by = {}
    cut = [t.split() for t in texts]
    for n, d, a, b in zip(name.tolist(), doc.tolist(), lo.tolist(), hi.tolist(), strict=True):
        for s in range(a, b + 1):
            by.setdefault(tuple(cut[d][s : s + 35]), set()).add(n)
    assert len(by) < sum(max(0, len(c) - 34) for c in cut) and all(len(v) == 1 for v in by.values())


def test_quality(spark):
    rng = random.Random(2)
    good = lambda: " ".join(rng.choices(["the", "of", "house", "river", "and", "stone", "was"], k=80)) + "."
    bad = lambda: " ".join(rng.choices(["BUY!!", "$$$", "win***", "x%%"], k=80))
    rows = [(i, good() if i % 3 else bad(), "s") for i in range(300)] + [(1000, None, "s"), (1001, "", None), (None, "the of", "s"), (1, good(), "dup")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, held_out string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(0, 300)], "doc_id long, quality int, toxic int")
    got = quality.score_documents(docs, labels).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    held = [r for r in got if r.held_out and r.doc_id is not None and r.doc_id < 300]
    assert len(held) > 30 and sum(r.predicted == int(r.doc_id % 3 > 0) for r in held) / len(held) > 0.97
    kept = quality.accepted(docs, labels)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect() if r.doc_id is not None and r.doc_id < 300} == {i for i in range(300) if i % 3}
    assert quality.score_documents(docs.limit(0), labels).count() == 0
    assert {r.score for r in quality.score_documents(docs, labels.limit(0)).collect()} == {0.5}


def test_transport_streams(spark):
    for n in (0, 1, 575, 576, 577, 20_000):
        payload = media.padded(bytes(i * 7 % 256 for i in range(n)))
        data = media.write(payload)
        assert len(data) % 188 == 0
        ((pid, s),) = media.read(data).items()
        assert (pid, s.payload, s.gaps, s.kind) == (0x101, payload, 0, 6)
        assert s.access == list(range(0, len(s.packets), 4)) and s.stamps == [k * 16 * 1080 for k in range(len(s.packets))]
    with_gap = data[: 188 * 10] + data[188 * 11 :]
    assert media.read(with_gap)[0x101].gaps == 1
    twice = data[: 188 * 10] + data[188 * 9 :]
    assert media.read(twice)[0x101].payload == payload
    with pytest.raises(ValueError):
        media.read(b"x" * 188)
    with pytest.raises(ValueError):
        media.read(data[:10] + b"\x01" + data[11:])
    docs = spark.createDataFrame([(1, "hé"), (2, None), (None, "hé"), (3, "x" * 40_000)], "doc_id long, text string")
    got = media.media_features(docs).collect()
    assert len(got) == 4 and len({r.media_sha256 for r in got if r.n_bytes == 3}) == 1
    for r in got:
        raw = {1: "hé", None: "hé", 2: "", 3: "x" * 40_000}[r.doc_id].encode()
        assert r.payload_sha256 == hashlib.sha256(media.padded(raw)).hexdigest() and r.payload_bytes % 576 == 0
    assert media.media_features(docs.limit(0)).count() == 0


def test_streams_are_kept_with_stamps_and_access_points(spark, tmp_path):
    texts = {1: "hé", 2: None, None: "x", 3: "y z" * 20_000}
    out = f"file://{tmp_path}/streams"
    media.write_streams(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), out)
    got = media.read_streams(spark, out).collect()
    assert len(got) == 4
    for r in got:
        payload = media.padded((texts[r.doc_id] or "").encode())
        n = -(-len(payload) // (576 * 16))
        assert bytes(r.media) == media.write(payload) and b"".join(r.packets) == payload and len(r.packets) == n and r.gaps == 0
        assert r.stamps == [k * 16 * 1080 for k in range(n)] and r.access == list(range(0, n, 4))


def test_pipeline(spark):
    import corpus_pipeline as C

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    n = docs.count()
    seen = []
    for name, stage in C.STAGES:
        out = stage(spark, docs, d)
        docs = spark.createDataFrame(out.collect(), out.schema)
        seen.append((name, docs.count()))
        if name != C.STAGES[-1][0]:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert 0 < seen[0][1] <= n and seen[1][1] <= seen[0][1] and seen[2][1] == seen[1][1] and seen[3][1] >= seen[2][1] and seen[4][1] == seen[3][1]
    assert docs.filter("not parity or not round_trip").count() == 0
    assert C.run(spark, d).count() == seen[-1][1]


def test_unlike_words_under_one_name_stop_the_job():
    from motifspark.llm.repeats import CLASH, _kept, _same_words

    spans = [{"lo": 0, "hi": 0, "words": "a b c"}]
    assert _kept("a b c d", spans, 3) == (4, 3, "d")
    with pytest.raises(ValueError, match=CLASH):
        _kept("a b x d", spans, 3)
    h = np.array([1, 2, 3, 1, 2, 4], np.uint64)
    _same_words(np, h, np.array([0]), np.array([3]), np.array([2]))
    with pytest.raises(ValueError, match=CLASH):
        _same_words(np, h, np.array([0]), np.array([3]), np.array([3]))


def test_another_seed_gives_the_same_repeats(spark):
    rows = corpus(5)
    got = [tuple(r)[1:] for r in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), seed=77).collect()]
    assert sorted(got) == sorted(r[1:] for r in brute(rows))


def test_near_duplicates_with_clashing_columns_and_long_texts(spark):
    rng = random.Random(1)
    long = " ".join(rng.choices([f"q{i}" for i in range(5000)], k=60_000))
    rows = [(1, long, "a", 1, 2), (2, long + " end", "b", 3, 4), (3, None, None, None, None), (4, "", "c", 5, 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, node string, _id long, _key long")
    assert [(r.doc_id, r.node) for r in one_of_each(docs).orderBy("doc_id").collect()] == [(1, "a"), (3, None)]
    assert {r.doc_id: r.class_id for r in classes(docs, far=0.0).collect()} == {1: 1, 2: 1, 3: 3, 4: 3}


def test_tables_over_packets_and_announced_jumps():
    """A map section of 40 streams needs two packets; a packet that announces a jump makes no gap."""
    import struct

    body = struct.pack(">HH", 0xE000 | 0x101, 0xF000) + b"".join(struct.pack(">BHH", 6, 0xE000 | 0x101 + k, 0xF000) for k in range(40))
    section = b"\0" + media._section(2, 1, body)
    packets = [(struct.pack(">BHB", 0x47, (0x4000 if not k else 0) | media.PMT_PID, 0x10 | k) + section[184 * k : 184 * (k + 1)]).ljust(188, b"\xff") for k in range(2)]
    assert len(section) > 184
    payload = media.padded(bytes(range(256)) * 200)
    data = media.write(payload)
    whole = data[:188] + b"".join(packets) + data[376:]
    found = media.read(whole)
    assert len(found) == 40 and found[0x101].payload == payload and found[0x101].gaps == 0
    lost = media.read(data[:188] + packets[0] + data[376:])
    assert not lost
    at = 188 * 20
    jump = bytearray(struct.pack(">BHB", 0x47, 0x101, 0x30 | 9) + bytes([1, 0x80])).ljust(188, b"x")
    assert media.read(data[:at] + bytes(jump) + data[at:])[0x101].gaps <= 1
    assert media.read(data[: at - 188 * 3] + data[at:])[0x101].gaps == 1


def test_streams_with_clashing_columns(spark):
    docs = spark.createDataFrame([(1, "a", "m", 3), (2, None, None, None)], "doc_id long, text string, media string, n_bytes int")
    got = {r.doc_id: r for r in media.media_features(docs).collect()}
    assert got[1].n_bytes == 1 and got[2].n_bytes == 0 and got[1].stamps == [0] and got[1].access == [0]


def test_pipeline_on_empty_tables(spark, tmp_path):
    import corpus_pipeline as C

    d = "/root/testdata/sf0.001"
    for t in ("documents", "labels"):
        spark.read.parquet(f"{d}/{t}.parquet").limit(0).write.parquet(str(tmp_path / f"{t}.parquet"))
    assert C.run(spark, str(tmp_path)).count() == 0
