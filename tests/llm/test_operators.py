"""Each training-data operator against brute force, and on nulls, blanks, repeated rows, clashing columns and empty tables."""

import collections
import gzip
import hashlib
import random
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from distsky.llm import avi_clips, html_main, language_id, mixing, packing, quality, shared, simhash_dedup, substring_dedup, token_counts, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words string, size string, mx_copy string"


def corpus(seed=0, n=60):
    rng = random.Random(seed)
    vocab = ["".join(rng.choices("abcdeé", k=rng.randint(1, 6))) for _ in range(400)]
    shared = " ".join(rng.choices(vocab, k=60))
    rows = []
    for i in range(n):
        text = " ".join(rng.choices(vocab, k=rng.randint(0, 120)))
        if i % 5 == 0:
            text += " \n" + shared + "\t" + " ".join(rng.choices(vocab, k=10))
        rows.append((i, text, rng.choice(["en", "fr", None]), rng.choice(["a", "b", "c", None]), len(text), "x", "y", "z"))
    rows += [rows[3], rows[5], (100, None, None, None, None, None, None, None), (101, "", "en", "a", 0, "", "", ""), (None, "a b c", "en", "a", 5, "", "", ""), (102, "a " * 90, "en", "b", 180, "", "", ""), (103, "x" * 5000, "fr", "b", 5000, "", "", "")]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(text):
    return WORD.findall(text or "")


def brute_removed(rows, window):
    split = [words(r[1]) for r in rows]
    count = collections.Counter(tuple(w[i : i + window]) for w in split for i in range(len(w) - window + 1))
    out = []
    for w in split:
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if count[tuple(w[i : i + window])] > 1:
                gone[i : i + window] = [True] * window
        out.append((len(w), sum(gone), hashlib.sha256(" ".join(x for x, g in zip(w, gone) if not g).encode()).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("limit", [5000, 3, 1])  # 3: some prefixes are extended; 1: all are, to the window
def test_substring_dedup(docs, limit):
    found = substring_dedup.remove_repeats(docs, group_limit=limit)
    assert "lang" in found.columns and found.columns.count("n_words") == 1
    assert sorted((r.n_words, r.n_removed, r.kept_sha256) for r in found.collect()) == brute_removed(corpus(), 35)


def test_subtree_nodes_are_the_maximal_repeats():
    rng = random.Random(7)
    for trial in range(30):
        contexts = []
        for _ in range(rng.randint(1, 12)):
            words = [rng.choice([b"a", b"b"]) for _ in range(rng.randint(6, 14))]
            contexts.append((len(words) - 5, words))
        suffixes = {(c, i): words[i:] for c, (starts, words) in enumerate(contexts) for i in range(starts)}
        lcp = lambda u, v: next((k for k, (x, y) in enumerate(zip(u, v)) if x != y), min(len(u), len(v)))
        want = {}
        for u in suffixes:
            for v in suffixes:
                if u != v and (k := lcp(suffixes[u], suffixes[v])) >= 6:
                    want[tuple(suffixes[u][:k])] = {w for w in suffixes if suffixes[w][:k] == suffixes[u][:k]}
        nodes = []
        masks = substring_dedup.subtree(contexts, 6, nodes)
        got = {tuple(suffixes[leaves[0]][:depth]): set(leaves) for depth, _, leaves in nodes}
        assert got == want and all(n == len(leaves) for _, n, leaves in nodes)
        deep = set().union(*want.values())
        assert {(c, i) for c, m in enumerate(masks) for i in range(m.bit_length()) if m >> i & 1} == deep


def test_groups_hold_whole_prefixes():
    rows = [(p, p, 100 * p + k, 0, 1, b" ".join(b"p%d" % p if k < 2 else b"k%d-%d" % (p, k) for _ in range(6))) for p in range(9) for k in range(4)]
    batches = [pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[i : i + 5]), (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()))], names=substring_dedup._TEXTS.names) for i in range(0, len(rows), 5)]
    for most in (1, 60, 10_000):
        found = list(substring_dedup._subtrees(6, most)(iter(batches)))
        assert sorted((r["anchor"], r["context"], r["mask"]) for b in found for r in b.to_pylist()) == [(p, 100 * p + k, 1) for p in range(9) for k in range(2)]
        assert len(found) == (9 if most == 1 else 1 if most == 10_000 else len(found))


def test_substring_dedup_of_hot_keys(spark, monkeypatch):
    monkeypatch.setattr(shared, "HOT_ROWS", 3)
    monkeypatch.setattr(shared, "HOT_SHARE", 50)
    rng = random.Random(5)
    line = [f"w{rng.randint(0, 10**6)}" for _ in range(70)]
    rows = [(i, " ".join([*line[: rng.randint(30, 70)], *[f"x{rng.randint(0, 50)}" for _ in range(rng.randint(0, 60))]])) for i in range(60)] + [(7, " ".join(line))] * 5 + [(None, " ".join(line[5:50])), (None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as anchor", "2 as size", "3 as sd_k1", "4 as kept_text")
    for limit in (5000, 4):
        found = substring_dedup.remove_repeats(df, group_limit=limit).collect()
        assert sorted((r.n_words, r.n_removed, r.kept_sha256) for r in found) == brute_removed(rows, 35) and found[0].anchor == 1
    assert substring_dedup.remove_repeats(df.limit(0)).count() == 0


def test_minimizer_contexts_cover_every_window():
    rng = np.random.default_rng(1)
    for n in (34, 35, 36, 90, 300):
        h = rng.integers(0, 3 if n == 90 else 2**62, n).astype(np.uint64)
        lo, count, _, _ = substring_dedup.contexts_of(h, np.zeros(n, np.int64), 35, 12)
        assert sorted(s for a, c in zip(lo.tolist(), count.tolist()) for s in range(a, a + c)) == list(range(max(0, n - 34)))


def brute_components(prints, distance=4):
    keys = sorted(prints, key=lambda r: (r[0] is None, r[0] or 0))
    parent = list(range(len(keys)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(keys)):
        for j in range(i):
            if bin(keys[i][1] ^ keys[j][1]).count("1") <= distance:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return sorted((str(k[0]), k[1], str(keys[root(i)][0])) for i, k in enumerate(keys))


def simhash(text):
    w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 4]).encode(), 42) for i in range(max(1, len(w) - 3))] if w else []
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(docs):
    found = simhash_dedup.near_duplicates(docs).collect()
    want = brute_components([(r[0], simhash(r[1])) for r in corpus()])
    assert sorted((str(r.doc_id), int(r.fingerprint, 16), str(r.component_id)) for r in found) == want


def test_simhash_of_hot_keys(docs, empty, monkeypatch):
    monkeypatch.setattr(shared, "HOT_ROWS", 3)
    monkeypatch.setattr(shared, "HOT_SHARE", 40)
    found = simhash_dedup.near_duplicates(docs).collect()
    want = brute_components([(r[0], simhash(r[1])) for r in corpus()])
    assert sorted((str(r.doc_id), int(r.fingerprint, 16), str(r.component_id)) for r in found) == want
    assert simhash_dedup.near_duplicates(empty).count() == 0


def test_more_fingerprints_link_more(spark):
    rng = random.Random(6)
    rows = []
    for i in range(60):
        text = [f"w{rng.randint(0, 10**6)}" for _ in range(rng.randint(60, 200))]
        edited = [f"e{rng.randint(0, 10**6)}" if rng.random() < 0.012 else w for w in text]
        rows += [(2 * i, " ".join(text)), (2 * i + 1, " ".join(edited))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    texts = {i: t.split() for i, t in rows}

    def want(count):
        prints = {i: simhash_dedup.fingerprints_of([w.encode() for w in t], 5, count) for i, t in texts.items()}
        return {i for i in range(0, 120, 2) if any((a ^ b).bit_count() <= 4 for a, b in zip(prints[i], prints[i + 1], strict=True))}

    caught = {}
    for count in (1, 4):
        found = {r.doc_id: r.component_id for r in simhash_dedup.near_duplicates(df, shingle=5, count=count).collect()}
        assert all(found[i] in (i, i - 1) for i in found)
        caught[count] = {i for i in range(0, 120, 2) if found[i + 1] == i}
        assert caught[count] == want(count)
    assert caught[1] < caught[4]


@pytest.mark.parametrize("limit", [4000, 5, 2])
def test_links_of_dense_balls(spark, limit):
    rng = random.Random(2)
    base = [rng.getrandbits(64) for _ in range(4)]
    prints = {b ^ sum(1 << rng.randrange(64) for _ in range(rng.randint(0, 5))) & (2**64 - 1) for b in base for _ in range(30)}
    prints = sorted(prints)
    df = spark.createDataFrame([(int(np.uint64(p).view(np.int64)),) for p in prints], "print long")
    roots = {r.node: r.root for r in simhash_dedup.components(simhash_dedup.links(df, list_limit=limit)).collect()}
    signed = [int(np.uint64(p).view(np.int64)) for p in prints]
    groups = collections.defaultdict(set)
    for _, p, c in brute_components([(i, p) for i, p in enumerate(prints)]):
        groups[c].add(int(np.uint64(p).view(np.int64)))
    got = collections.defaultdict(set)
    for s in signed:
        got[roots.get(s, s)].add(s)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, groups.values()))


def test_language_forward_equals_enumeration():
    pieces = language_id.Pieces([b" a", b" ab", b"b", b"c", b"bc", b" ", b"a"])
    p = np.random.default_rng(0).random((pieces.count + 2, 2))
    p[0] = 0

    def total(word, k):
        if not word:
            return 1.0
        return sum(p[pieces.number.get(word[:n], pieces.count + 1 if n == 1 else 0), k] * total(word[n:], k) for n in range(1, len(word) + 1))

    for w in (b"a", b"abc", b"abcz", b"zz"):
        assert np.allclose(language_id.word_scores([w], pieces, p)[0], [np.log(total(b" " + w, k)) for k in (0, 1)])
    for w in (b" " + b"abc" * 40, b" " + b"zabbca" * 9):
        assert np.allclose(language_id._long_forward(w, pieces, np.log(np.maximum(p, 1e-300)))[-1], np.log(language_id.forward(pieces.lattice([w]), p)[0, -1]))
    blocks = [np.concatenate(x) for x in zip(*language_id.arcs(b"abcab" * 9, pieces, 7))]
    assert all((a == b).all() for a, b in zip(blocks, next(language_id.arcs(b"abcab" * 9, pieces))))


def test_language_long_words_count():
    path = language_id.vocabulary_path()
    real = language_id.load_pieces(path)
    assert max(map(len, real)) > 16
    pieces = language_id.Pieces(real)
    counts = {"a": {b"abcd" * 20: 5, b"ab": 1}, "b": {b"wxyz" * 20: 5, b"wx": 1}}
    langs, p = language_id.fit(counts, pieces)
    assert langs == ["a", "b"] and (p[1:] >= 1e-8).all()
    table = language_id.WordTable(lambda ws: language_id.word_scores(ws, pieces, p))
    assert language_id.classify([b"abcd" * 30, b"wxyz" * 500, b"abcd" * 11], langs, table)[0] == ["a", "b", "a"]
    scores = language_id.word_scores(["አማርኛ".encode() * 6, b"x" * 3000], pieces, p)
    assert np.isfinite(scores).all() and (scores < -700).any() and scores[1, 0] != scores[1, 1]
    one = {"a": {b"abcabdab" * 5: 3}}  # the counts of a long word are those of the plain pass
    log_p = np.log(np.maximum(p[:, :1], 1e-300))
    word = b" " + b"abcabdab" * 3
    expected, plain = np.zeros((len(p), 1)), np.zeros(len(p))
    language_id._long_counts(word, pieces, log_p, 1.0, expected)
    lattice = pieces.lattice([word])
    f, g = language_id.forward(lattice, p[:, :1])[0, :, 0], language_id.backward(lattice, p[:, :1])[0, :, 0]
    for size, found in enumerate(lattice, 1):
        plain += np.bincount(found[0], f[: len(f) - size] * p[found[0], 0] * g[size:] / f[-1], len(p))
    assert np.allclose(expected[1:, 0], plain[1:]) and language_id.fit(one, pieces)[0] == ["a"]


def test_language_accuracy(spark):
    rng = random.Random(1)
    rows = [(i, " ".join(rng.choices(["the", "thing", "with", "other"] if i % 2 else ["der", "nicht", "und", "schon"], k=12)), "en" if i % 2 else "de") for i in range(80)]
    rows += [(100, None, "en"), (101, "12 34 !", "de"), (102, "the thing", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    path = language_id.vocabulary_path()
    model = language_id.train(df, F.col("doc_id") % 4 < 2, path)
    found = {r.doc_id: r for r in language_id.predict(df, model, path).collect()}
    assert all(found[i].lang_pred == ("en" if i % 2 else "de") for i in range(80))
    assert found[100].lang_pred == found[101].lang_pred == "und" and found[101].score == 0 and found[102].lang_pred == "en"
    clash = df.union(df.limit(5)).select("*", *[F.lit("x").alias(c) for c in ("i", "l", "h", "w", "n", "score")])
    again = language_id.predict(clash, language_id.train(clash, F.lit(True), path), path).collect()
    assert len(again) == 88 and all(isinstance(r.score, float) and r.i == "x" for r in again)
    assert language_id.predict(df.limit(0), model, path).count() == 0 and language_id.train(df.limit(0), F.lit(True), path)[0] == []
    none = language_id.predict(df, language_id.train(df, F.lit(False), path), path)
    assert {r.lang_pred for r in none.collect()} == {"und"}


def test_longest_match(spark, docs):
    rng = random.Random(0)
    pieces = [bytes([b]) for b in range(256)] + [bytes(rng.choices(b"ab ", k=rng.randint(2, 5))) for _ in range(40)]
    automaton = token_counts.LongestMatch(pieces)
    known = set(pieces)

    def greedy(w):
        n = 0
        while w:
            k = max(k for k in range(1, 6) if w[:k] in known)
            w, n = w[k:], n + 1
        return n

    for _ in range(300):
        w = bytes(rng.choices(b"ab c", k=rng.randint(0, 30)))
        assert automaton.count(w) == greedy(w)
    rows = token_counts.count_tokens(docs).collect()
    assert len(rows) == len(corpus()) and token_counts.count_tokens(docs.limit(0)).count() == 0
    real = set(token_counts.load_pieces(token_counts.vocabulary_path()))
    longest = max(map(len, real))

    def count(text):
        n = 0
        for w in words(text):
            w = b" " + w.encode()
            while w:
                k = next(k for k in range(min(longest, len(w)), 0, -1) if w[:k] in real)
                w, n = w[k:], n + 1
        return n

    assert sorted(r.n_tokens for r in rows) == sorted(count(r[1]) for r in corpus())


@pytest.mark.parametrize("form", ["none", "gzip"])
def test_warc_round_trip(spark, tmp_path, form):
    big = "é" * 600
    tricky = "a\r\n\r\nWARC/1.1\r\nWARC-Type: x\r\n\r\n" + "b" * 20
    rows = [(1, "http://a.example/x", big), (2, None, big), (3, "http://b.example/WARC/1.1", "short"), (4, "http://b.example/2", "short"), (5, "http://c.example", tricky), (6, "u", "ends WARC/1.1"), (7, "u", ""), (8, "u", None), (9, "http://a b.example", big), (9, "http://a b.example", big)]
    df = spark.createDataFrame(rows, "id long, url string, payload string")
    warc.write_archive(df, str(tmp_path / "w"), compression=form)
    found = warc.assemble(warc.read_records(spark, str(tmp_path / "w"), members=form == "gzip")).collect()
    if form == "gzip":  # any reader of gzip sees the same records
        raw = b"".join(gzip.decompress(f.read_bytes()) for f in (tmp_path / "w").glob("part-*") if f.stat().st_size)
        assert raw.count(b"WARC-Type: response") + raw.count(b"WARC-Type: revisit") == len(rows) and b"WARC-Type: warcinfo" in raw
    assert sorted(int(r.capture_key) for r in found) == sorted(r[0] for r in rows)
    for r in found:
        payload = next(p for i, _, p in rows if i == int(r.capture_key)) or ""
        revisit = int(r.capture_key) in (1, 2)
        assert r.main.record_type == ("revisit" if revisit else "response")
        side = r.original if revisit else r.main
        assert bytes(side.payload) == payload.encode() and side.payload_digest == hashlib.sha1(payload.encode()).hexdigest()
        assert r.request.record_id and r.metadata.record_id and not r.main.truncated
        assert not revisit or r.original.capture_key == "9"
    warc.write_archive(df.limit(0), str(tmp_path / "e"))
    assert warc.assemble(warc.read_records(spark, str(tmp_path / "e"))).count() == 0


def test_warc_of_repeated_ids(spark, tmp_path):
    a, b = "a" * 1500, "b" * 1500
    rows = [(5, "u", a, 1), (5, "u", b, 2), (9, "u", a, 3), (None, "u", a, 4), *[(10 + i, "u", "c" * 1200, i) for i in range(200)]]
    warc.write_archive(spark.createDataFrame(rows, "id long, url string, payload string, key int"), str(tmp_path / "w"))
    found = warc.assemble(warc.read_records(spark, str(tmp_path / "w"))).collect()
    kinds = collections.Counter((r.capture_key, r.main.record_type, (r.original.payload_digest if r.main.record_type == "revisit" else r.main.payload_digest) == hashlib.sha1(a.encode()).hexdigest()) for r in found)
    assert len(found) == len(rows) and kinds["5", "revisit", True] == 1 and kinds["5", "response", False] == 1 and kinds["9", "response", True] == 1 and kinds["", "response", True] == 1
    assert {r.original.capture_key for r in found if r.capture_key.startswith("1") and r.main.record_type == "revisit"} == {"209"}


def test_mixing(docs, empty):
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(corpus())
    by = collections.defaultdict(list)
    for r in rows:
        assert r["size"] == len(words(r.text)) and 0 <= r.copies <= 2
        by[r.source].append(r)
    total = sum(r["size"] for r in rows)
    order = sorted((s for s in by if s is not None)) + [None]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    cap, left, target, free = {s: 2 * sum(r["size"] for r in by[s]) for s in by}, 1.5 * total, {}, set(by)
    while free:
        part = {s: left * weight[s] / sum(weight[t] for t in free) for s in free}
        over = [s for s in free if part[s] > cap[s]]
        if not over:
            target |= part
            break
        for s in over:
            target[s] = cap[s]
            left -= cap[s]
            free.remove(s)
    for s, rs in by.items():
        assert rs[0].target == pytest.approx(target[s])
        assert abs(sum(r["size"] * r.copies for r in rs) - target[s]) <= max(r["size"] for r in rs) * 2 + 1
    assert mixing.mix(empty).count() == 0


def test_mixing_of_ties_and_clashing_names(spark):
    rows = [(None, "w " * 100, "a" if i < 10 else "b", i, "x", "y", "z") for i in range(60)] + [(7, "v " * 100, "b", i, "x", "y", "z") for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, last int, whole string, edge string, t_source string")
    found = mixing.mix(df, seed=5).collect()
    assert sorted((r.source, r.last, r.whole) for r in found) == sorted((r[2], r[3], r[4]) for r in rows)
    taken, target = collections.Counter(), {}
    for r in found:
        taken[r.source] += r["size"] * r.copies
        target[r.source] = r.target
    assert all(abs(taken[s] - target[s]) <= 100 for s in target)
    named = spark.createDataFrame([("a", 1.0), ("b", 3.0)], "source string, weight double")
    assert {r.source: r.target for r in mixing.mix(df, weights=named, share=0.5, keep_text=False).collect()} == {"a": pytest.approx(1000), "b": pytest.approx(3000)}
    assert mixing.bucket_digits(10**11) > mixing.bucket_digits(10**6) == 3


def test_avi_round_trip(spark, docs):
    rng = np.random.default_rng(3)
    for n in (64, 640, 64 * 32, 64 * 33, 64 * 200):
        payload = rng.integers(0, 256, n).astype(np.uint8).tobytes()
        found = avi_clips.read_avi(avi_clips.write_avi(payload))
        frames = [avi_clips.decode_frame(f) for f in found["frames"]]
        assert found["indexed"] and np.concatenate([f.ravel() for f in frames])[:n].tobytes() == payload
    image = avi_clips.encode_frame(np.arange(64, dtype=np.uint8).reshape(1, 64))
    assert b"\xff" not in image[len(avi_clips.frame_header(1, 64)) : -2]
    pixels = avi_clips.decode_image(image)
    assert pixels.shape == (8, 512) and (pixels == np.arange(64, dtype=np.uint8).repeat(8)[None, :]).all()
    dark, light = np.full((4, 64), 10, np.uint8), np.full((4, 64), 200, np.uint8)
    assert avi_clips.shots([dark] * 6 + [light] * 5) == [(0, 6), (6, 5)]
    rows = avi_clips.stored_features(docs).collect()
    for r in rows:
        assert r.payload_bytes % 64 == 0 and r.payload_bytes >= max(64, r.n_bytes)
    by_text = {r[0]: avi_clips.padded((r[1] or "").encode()) for r in corpus()}
    for r in rows:
        assert r.payload_sha256 == hashlib.sha256(by_text[r.doc_id]).hexdigest() and r.tail_crc32 == zlib.crc32(by_text[r.doc_id][-64:])
    clips = avi_clips.clips(avi_clips.store(docs)).collect()
    assert {r.doc_id for r in clips} == {r[0] for r in corpus()}
    named = docs.select("doc_id", "text", *[F.lit("x").alias(c) for c in ("clip", "feature", "problem", "media_bytes", "kind")])
    assert avi_clips.stored_features(named).where("kind = 'x' and feature <> 'x'").count() == len(corpus())
    assert avi_clips.stored_features(docs.limit(0)).count() == avi_clips.clips(avi_clips.store(docs.limit(0))).count() == 0
    broken = spark.createDataFrame([(1, bytearray(b"RIFF\0\0\0\0AVI LIST")), (2, None), (3, bytearray(b"x"))], "id long, media binary")
    assert {r.id: bool(r.problem) for r in avi_clips.clips(broken).collect()}[3]


def java_image(spark, array):
    """A numpy image as a JPEG of the JVM's own encoder, and what its decoder sees (both independent of this package)."""
    jvm, (high, across) = spark._jvm, array.shape[:2]
    colour = array.ndim == 3
    kind = getattr(jvm.java.awt.image.BufferedImage, "TYPE_INT_RGB" if colour else "TYPE_BYTE_GRAY")
    image = jvm.java.awt.image.BufferedImage(across, high, kind)
    flat = spark.sparkContext._gateway.new_array(jvm.int, array.size)
    for i, v in enumerate(array.ravel().tolist()):
        flat[i] = v
    image.getRaster().setPixels(0, 0, across, high, flat)
    out = jvm.java.io.ByteArrayOutputStream()
    assert jvm.javax.imageio.ImageIO.write(image, "jpg", out)
    data = bytes(out.toByteArray())
    seen = jvm.javax.imageio.ImageIO.read(jvm.java.io.ByteArrayInputStream(data)).getRaster()
    found = seen.getPixels(0, 0, across, high, spark.sparkContext._gateway.new_array(jvm.int, array.size))
    return data, np.array(list(found)).reshape(array.shape)


def test_baseline_images_as_another_decoder_sees_them(spark):
    y, x = np.mgrid[0:43, 0:37]
    grey = ((np.sin(x / 5) + np.cos(y / 7)) * 60 + 128).astype(np.uint8)
    data, seen = java_image(spark, grey)
    mine = avi_clips.decode_image(data)
    assert mine.shape == grey.shape and np.abs(mine.astype(int) - seen).max() <= 1
    bare, at = b"", 2  # without its Huffman tables, as motion-JPEG has it
    while data[at + 1] != 0xDA:
        length = 2 + int.from_bytes(data[at + 2 : at + 4], "big")
        bare += b"" if data[at + 1] == 0xC4 else data[at : at + length]
        at += length
    bare = data[:2] + bare + data[at:]
    assert len(bare) < len(data) and (avi_clips.decode_image(bare) == mine).all()
    colour = np.stack([grey, 255 - grey, (x * 3 + y).clip(0, 255).astype(np.uint8)], axis=-1)
    data, seen = java_image(spark, colour)
    mine = avi_clips.decode_image(data)
    assert mine.shape == colour.shape and np.abs(mine.astype(int) - seen).max() <= 3 and (avi_clips.decode_image(data, luma_only=True).shape == grey.shape)
    for broken in (data[: len(data) // 2], data[:40], data.replace(b"\xff\xc0", b"\xff\xc2")):
        with pytest.raises((ValueError, KeyError, IndexError)):
            avi_clips.decode_image(broken)
    dark, light = (java_image(spark, np.full((16, 24), v, np.uint8))[0] for v in (20, 200))
    movie = avi_clips._list(b"movi", *[avi_clips._chunk(b"00dc", f) for f in [dark] * 7 + [light] * 6])
    film = avi_clips._chunk(b"RIFF", b"AVI " + avi_clips._list(b"hdrl", avi_clips._chunk(b"avih", (40_000).to_bytes(4, "little") + bytes(52))) + movie)
    assert [(c["start_ms"], c["end_ms"]) for c in avi_clips.clips_of(film)] == [(0, 280), (280, 520)]


def test_feature_has_all_clips():
    payload = b"".join(bytes([10 if k % 2 else 120]) * 2048 * 12 for k in range(12))
    media = avi_clips.write_avi(payload)
    back, feature = avi_clips.features_of(media)
    found = avi_clips.read_avi(media)
    runs = avi_clips.shots([avi_clips.decode_frame(f) for f in found["frames"]])
    times = dict(x.split("=") for x in feature.split(";"))["times"].split(",")
    assert back == payload and len(runs) > 8
    assert times == [f"{round(a * 1000 / found['rate'])}-{round((a + n) * 1000 / found['rate'])}" for a, n in runs]


def test_quality_base(docs, empty):
    rows = quality.apply_rules(docs).collect()
    want = []
    for r in corpus():
        w = words(r[1])
        count = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        hit = [False] * len(w)
        for i in range(len(w) - 4):
            if count[tuple(w[i : i + 5])] > 1:
                hit[i : i + 5] = [True] * 5
        lines = [x for x in (r[1] or "").split("\n") if WORD.search(x)]
        want.append((len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", r[1] or "")), len(lines) - len(set(lines)), sum(hit)))
    assert sorted((r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in rows) == sorted(want)
    assert all(not r.kept for r in rows if r.base_failed) and quality.apply_rules(empty).count() == 0


def test_quantile_sketch(spark):
    df = spark.range(1, 1001).selectExpr("'g' as g", "1L as n_words", "id as word_chars", "0L as n_symbols", "0L as n_dup_lines", "0L as n_repeat_words")
    parts = quality.sketches(df, ["g"])
    q = {r.signal: r.q for r in quality.quantiles(quality.merged(parts.unionByName(parts), ["g"]), ["g"]).collect()}
    assert q["chars_per_word"] == pytest.approx([250, 750], rel=2.5 * quality.SKETCH_ERROR) and q["symbols_per_100_words"] == [0, 0]


def test_quality_verdict(spark):
    """Fences from quantiles of the whole group, by hand: a group of its own is judged by itself, a small one by its language."""
    rng = random.Random(3)
    plain = lambda: " ".join("".join(rng.choices("abcdefgh", k=rng.randint(3, 6))) for _ in range(60))
    long_words = lambda: " ".join("".join(rng.choices("abcdefgh", k=rng.randint(16, 20))) for _ in range(60))
    marks = lambda: " ".join(w + "#" * 3 for w in plain().split())
    rows = [(i, plain(), "en", "a") for i in range(150)] + [(200 + i, long_words(), "en", "b") for i in range(150)] + [(400, long_words(), "en", "a"), (401, marks(), "en", "a"), (402, plain(), "en", "b"), (403, plain(), "en", None), (404, "too short", "en", "a"), (405, None, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn("kept", F.lit("clash"))
    kept = {r.doc_id: r.kept for r in quality.apply_rules(df).collect()}
    assert all(kept[i] for i in [*range(150), *range(200, 350)]) and kept[403]
    assert not any(kept[i] for i in (400, 401, 402, 404, 405))


def test_packing(docs, empty):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.tokenizer_path())
    rows = packing.pack(docs, shard_bytes=4000).collect()
    ids = {r[0]: [*tokenizer.encode(r[1] or "", add_special_tokens=False).ids, 2] for r in corpus()}
    by_sequence, pieces = collections.defaultdict(list), collections.Counter()
    for r in rows:
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length and r.doc_tokens == len(ids[r.doc_id]) and r.ids_crc32 == zlib.crc32(np.array(part, "<u4").tobytes())
        by_sequence[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id] += r.length
    assert pieces == {d: len(ids[d]) * n for d, n in collections.Counter(r[0] for r in corpus()).items()}
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at == 4096 or at & (at - 1) == 0
    assert packing.pack(empty).count() == 0


def distances(pieces, shares):
    """Total-variation distance of each full window from the target; ``pieces``: (window, source, tokens)."""
    windows = collections.defaultdict(lambda: [0] * len(shares))
    for q, s, n in pieces:
        windows[q][s] += n
    return [sum(abs(a / 4096 - b) for a, b in zip(w, shares)) / 2 for w in windows.values() if sum(w) == 4096]


def test_schedule_keeps_the_proportions():
    lengths, sources = [50] * 400, [0] * 200 + [1] * 200
    served, seen = 0, 0
    for d, _, n, q, _ in packing.schedule(lengths, sources, [0.75, 0.25], [0.0, 0.0], 512):
        if q < 20:
            served, seen = served + n * (sources[d] == 0), seen + n
    assert abs(served / seen - 0.75) < 0.02
    rng = random.Random(3)
    lengths = [min(30_000, int(rng.lognormvariate(5, 1.5)) + 1) for _ in range(4000)]
    sources = [0 if rng.random() < 0.33 else rng.randint(1, 9) for _ in lengths]
    shares = [sum(n for n, s in zip(lengths, sources) if s == k) / sum(lengths) for k in range(10)]
    pieces = packing.schedule(lengths, sources, shares, [0.0] * 10)
    assert max(distances([(q, sources[d], n) for d, _, n, q, _ in pieces], shares)) < 0.02
    owed = packing.schedule(lengths, sources, shares, [20_000.0, -20_000.0, *[0.0] * 8])
    early = [(sources[d], n) for d, _, n, q, _ in owed if q < 50]
    assert sum(n for s, n in early if s == 0) / sum(n for _, n in early) > shares[0] + 10_000 / sum(lengths)


def test_windows_keep_the_proportions_across_shards(spark):
    rng = random.Random(8)
    rows = [(None if i % 7 == 0 else i % 500, " ".join(rng.choices("abcdefgh", k=min(3000, int(rng.lognormvariate(4, 1.2)) + 1))), "s0" if rng.random() < 0.35 else f"s{rng.randint(1, 4)}", "x", "y") for i in range(12_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, start string, pk_id string")
    total = collections.Counter()
    for r in rows:
        total[r[2]] += len(r[1].split()) + 1
    names = sorted(total)
    shares = [total[s] / sum(total.values()) for s in names]
    marked = df.withColumn("doc_id", F.struct("doc_id", "source"))  # the id carries the source through
    found = packing.pack(marked, shard_bytes=1_000_000).collect()  # some 4,000 documents a shard, as in production
    assert len({r.sequence_id >> 32 for r in found}) > 1 and sum(r.length for r in found) == sum(total.values())
    far = distances([(r.sequence_id, names.index(r.doc_id.source), r.length) for r in found], shares)
    assert sum(far) / len(far) < 0.05


def test_html(spark):
    pages = [
        (1, "u", "<html><body><nav><ul><li><a href=/>Home</a></ul></nav><article><h1>A &amp; B</h1><p>One  <b>two</b>\nthree.<p>Four, five six seven.</article><footer>&copy; x</footer>"),
        (2, "u", None), (3, None, ""), (4, "u", "<div class='comments'><p>Reader says no.</p></div>"), (5, "u", "<" * 2000 + "<p>" * 2000), (6, "u", "<article><p>Fine text here, and more of it.</p><script>if (a<b) x('</p>')</script></article>"),
    ]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    found = {r.page_id: r.text for r in html_main.extract(df).collect()}
    assert html_main.extract(df.limit(0)).count() == 0 and html_main.extract(df.union(df)).count() == 2 * len(pages)
    assert found[1] == "A & B One two three. Four, five six seven." and found[2] == found[3] == "" and found[6] == "Fine text here, and more of it."
    held = html_main.labelled_pages(60, seed=123)
    texts, right, all_ = html_main.extract_batch([p for p, _ in held], html_main.default_model()), 0, 0
    for (_, truth), text in zip(held, texts):
        right, all_ = right + sum(t in text for t in truth if len(t) > 20), all_ + sum(len(t) > 20 for t in truth)
    assert right / all_ > 0.9


def test_html_hides_by_attribute_name_only():
    texts = html_main.extract_batch(
        [
            "<article><p title='the hidden cost'>First one stays here, as it is shown.</p><p class='card hidden-xs'>Second one stays as well, for the class is a name.</p></article>",
            "<article><p hidden>Gone is this text.</p><p>Only this is left of it all.</p><p style='color:red; display: none'>Gone too.</p><p aria-hidden='true'>And this.</p></article>",
        ],
        html_main.default_model(),
    )
    assert texts == ["First one stays here, as it is shown. Second one stays as well, for the class is a name.", "Only this is left of it all."]


def test_html_of_any_depth_is_linear():
    began = time.perf_counter()
    for page in ("<div>" * 20_000 + "</i>" * 20_000, "<i>" + "<table><tr><td>" + "<div>" * 20_000 + "</i>" * 20_000, "<p>" * 20_000 + "</p>" * 40_000, "<table>" + "<tr><td>" * 20_000, "<li>" * 20_000 + "</ul>" * 20_000):
        nodes, _ = html_main.parse(page)
        assert len(nodes) > 19_000
    assert time.perf_counter() - began < 20


def other_layouts(seed):
    """Pages built by hand after common site kinds, unlike the training generator: (html, content texts, other texts)."""
    rng = random.Random(seed)
    some = lambda n: " ".join("".join(rng.choices("aeioulnrst", k=rng.randint(2, 8))) for _ in range(n)).capitalize()
    good, bad = [some(rng.randint(25, 60)) + "." for _ in range(6)], [some(rng.randint(3, 12)) for _ in range(12)]
    yield (
        f"<html><body class='home'><div id='top-nav'><a href=/a>{bad[0]}</a> | <a href=/b>{bad[1]}</a></div><div id='wrap'><div class='entry-content'><h1>{good[0]}</h1><p>{good[1]}</p><p>{good[2]} <a href=x>{good[3]}</a></p><ul><li>{good[4]}</li><li>{good[5]}</li></ul></div>"
        f"<div class='sidebar'><h4>{bad[2]}</h4><ul><li><a href=1>{bad[3]}</a></li><li><a href=2>{bad[4]}</a></li></ul></div></div><div id='footer'><p>{bad[5]}</p></div></body></html>",
        good, bad[:6],
    )
    yield (
        f"<body><header><a href=/ class=logo>{bad[0]}</a><nav><ul><li><a href=1>{bad[1]}</a><li><a href=2>{bad[2]}</a></ul></nav></header><main><article><h1>{good[0]}</h1>" + "".join(f"<p>{g}</p>" for g in good[1:]) + f"</article></main>"
        f"<section id='comments'><h2>{bad[3]}</h2><div class='comment'><p>{bad[4]} {bad[5]}</p></div><div class='comment'><p>{bad[6]}</p></div></section><footer><ul><li><a href=3>{bad[7]}</a></ul>&copy; {bad[8]}</footer></body>",
        good, bad[:9],
    )
    yield (
        f"<body><div class='cookie-banner'>{bad[0]} <button>Ok</button></div><table width=100%><tr><td class='menu'><a href=1>{bad[1]}</a><br><a href=2>{bad[2]}</a></td><td class='content'><h2>{good[0]}</h2>{good[1]}<br><br>{good[2]}<p>{good[3]}</p><blockquote>{good[4]}</blockquote><p>{good[5]}</td>"
        f"<td class='ads'>{bad[3]}</td></tr></table><form action=/s><label>{bad[4]}</label><input name=q></form><div class='copyright'>{bad[5]}</div></body>",
        good, bad[:6],
    )
    yield (
        f"<body><nav class=breadcrumb><a href=/>{bad[0]}</a> / <a href=/x>{bad[1]}</a></nav><div role=main id=doc><h1>{good[0]}</h1><p>{good[1]}<div class='ad-slot'>{bad[2]}</div><p>{good[2]}</p><pre>{good[3]}</pre><h2>{good[4]}</h2><p>{good[5]}</p></div><aside class='related'><h3>{bad[3]}</h3><a href=y>{bad[4]}</a></aside></body>",
        good, bad[:5],
    )


def test_html_on_other_layouts():
    kept = lost = leaked = held_back = 0
    for seed in range(12):
        pages = list(other_layouts(seed))
        for (_, good, bad), text in zip(pages, html_main.extract_batch([p for p, _, _ in pages], html_main.default_model()), strict=True):
            have = collections.Counter(text.split())
            for line in good:
                found = line in text
                kept, lost = kept + found, lost + (not found)
            for line in bad:
                found = line in text
                leaked, held_back = leaked + found, held_back + (not found)
            assert sum(have.values()) <= sum(len(x.split()) for x in (*good, *bad)) + 4
    assert kept / (kept + lost) > 0.9 and leaked / (leaked + held_back) < 0.1, (kept, lost, leaked, held_back)


def test_html_precision():
    held = html_main.labelled_pages(80, seed=321)
    texts, words_kept, words_right = html_main.extract_batch([p for p, _ in held], html_main.default_model()), 0, 0
    for (_, truth), text in zip(held, texts):
        known = collections.Counter(w for t in truth for w in t.split())
        mine = collections.Counter(text.split())
        words_kept, words_right = words_kept + sum(mine.values()), words_right + sum((mine & known).values())
    assert words_right / words_kept > 0.93


def test_sum_product_equals_enumeration():
    rng = np.random.default_rng(0)
    parent, depth = np.array([-1, 0, 0, 1, 1]), np.array([0, 1, 1, 2, 2])
    unary, edge = rng.normal(size=(5, 2)), rng.normal(size=(5, 2, 2))
    total, node = 0.0, np.zeros((5, 2))
    for code in range(32):
        y = [code >> i & 1 for i in range(5)]
        w = np.exp(sum(unary[i, y[i]] for i in range(5)) + sum(edge[i, y[parent[i]], y[i]] for i in range(1, 5)))
        total += w
        for i in range(5):
            node[i, y[i]] += w
    got, _, log_z = html_main.sum_product(unary, parent, edge, depth)
    assert np.allclose(got, node / total) and np.isclose(log_z, np.log(total))
