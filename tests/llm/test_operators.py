import base64
import hashlib
import math
import random
import re
import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from windowcount.llm import best_fit_packing, language_id, license_scan, line_dedup, media_jpeg, quality_rules, secret_scan, sentencepiece_codec, sharding, simhash_dedup

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(sf):
    return pq.read_table(f"{sf}/documents.parquet").to_pylist()


# -- 1 -------------------------------------------------------------------------------------------------------------------
def _library():
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=sentencepiece_codec.default_model())


def test_op1_equals_the_library(spark, sf, docs):
    lib = _library()
    got = {r.doc_id: r for r in sentencepiece_codec.op1_sentencepiece(spark, sf).collect()}
    assert len(got) == len(docs)
    for d in docs:
        ids = lib.encode(d["text"] or "")
        r = got[d["doc_id"]]
        assert r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(lib.decode(ids).encode()).hexdigest()


def test_op1_chunks_equal_the_library_on_odd_texts():
    lib, table = _library(), sentencepiece_codec.Segmenter(sentencepiece_codec.default_model())
    assert table.separable
    rnd = random.Random(1)
    alphabet = " ▁a\nb\tcé漢😀<>0x</s> ﬁ́\r"
    for _ in range(3000):
        s = "".join(rnd.choice(alphabet) for _ in range(rnd.randrange(14)))
        assert np.frombuffer(b"".join(table.segment(table.chunks(s))), "<i4").tolist() == lib.encode(s), repr(s)


def test_op1_worker_table_is_bounded(monkeypatch):
    monkeypatch.setattr(sentencepiece_codec, "TABLE_ROWS", 50)
    lib, table = _library(), sentencepiece_codec.ChunkTable(sentencepiece_codec.default_model())
    for i in range(400):
        text = f"word{i % 130} and word{i} {'y' * 80}"
        assert np.frombuffer(table.ids(text), "<i4").tolist() == lib.encode(text)
        assert len(table) <= 50 and len(table.old) <= 50


def test_pieces_segmenter_starts_no_threads():
    """Lists given to the library start a pool of threads for every call, ten times the cost of the words themselves."""
    table = sentencepiece_codec.ChunkTable(sentencepiece_codec.default_model())
    model = table.segmenter.model

    class OneText:
        def encode(self, given, **options):
            assert isinstance(given, str) and not options
            return model.encode(given)

    table.segmenter.model = OneText()
    text = " two  words and  more "
    assert table.ids(text) == b"".join(i.to_bytes(4, "little") for i in model.encode(text))


def test_op1_each_distinct_chunk_is_segmented_once(spark, monkeypatch):
    """Small blocks: words that all of them share come from one row of the table, and blocks without words stay."""
    monkeypatch.setattr(sentencepiece_codec, "BLOCK_BYTES", 200)
    lib, rnd = _library(), random.Random(6)
    words = ["the", "of", "shingle", "漢字", "ﬁn", "x" * 90, "", "\n"]
    rows = [(i, None if i % 9 == 0 else "" if i % 7 == 0 else " ".join(rnd.choice(words) for _ in range(rnd.randrange(40)))) for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    split = sentencepiece_codec.blocks(docs, sentencepiece_codec.default_model(), "text", ["doc_id"])
    heads = split.where("__wc_chunks IS NOT NULL")
    assert heads.count() == heads.select("__wc_block").distinct().count() > 20
    for r in sentencepiece_codec.round_trip(docs, table="corpus").collect():
        text = dict(rows)[r.doc_id] or ""
        assert list(r.ids) == lib.encode(text) and r.decoded == lib.decode(lib.encode(text) or [])
    plan = sentencepiece_codec.segmented(split, sentencepiece_codec.default_model())._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1


def test_op1_odd_rows(odd, empty):
    lib = _library()
    by_corpus = sentencepiece_codec.encode(odd, table="corpus")
    assert by_corpus.columns == sentencepiece_codec.encode(odd).columns
    assert Counter((r.doc_id, r.text, tuple(r.ids)) for r in by_corpus.collect()) == Counter((r.doc_id, r.text, tuple(r.ids)) for r in sentencepiece_codec.encode(odd).collect())
    assert sentencepiece_codec.encode(empty, table="corpus").count() == 0
    back = sentencepiece_codec.decode(sentencepiece_codec.encode(odd))
    assert set(back.columns) == set(odd.columns)
    rows = back.collect()
    assert len(rows) == odd.count()
    for r in rows:
        assert list(r.ids) == lib.encode(r.text or "") and r.decoded == lib.decode(list(r.ids) or [])
    assert sentencepiece_codec.round_trip(empty).count() == 0


# -- 2 -------------------------------------------------------------------------------------------------------------------
def _brute_lines(rows, least):
    """Lines covered by a run that occurs earlier, from the definition."""
    texts = sorted({(d if d is not None else -(2**63), t) for d, t in rows}, key=lambda r: (r[0], _signed(r[1])))
    seqs = [[x.strip(" \t\v\f\r") for x in t.split("\n") if x.strip(" \t\v\f\r")] for _, t in texts]
    at = defaultdict(list)
    for i, s in enumerate(seqs):
        for p, x in enumerate(s):
            at[x].append((i, p))
    dead = {}
    for i, s in enumerate(seqs):
        n = [len(x.encode().split()) for x in s]
        mine = set()
        for p in range(len(s)):
            for j, q in at[s[p]]:
                if (j, q) >= (i, p):
                    break
                k = 0
                while p + k < len(s) and q + k < len(seqs[j]) and s[p + k] == seqs[j][q + k]:
                    k += 1
                if sum(n[p : p + k]) >= least:
                    mine.update(range(p, p + k))
        dead[texts[i]] = mine
    return dead


def _signed(text):
    import xxhash

    h = xxhash.xxh64_intdigest(text.encode(), seed=42)
    return h if h < 2**63 else h - 2**64


def _lines_of(runs):
    return {x for r in runs for x in range(r.start, r.stop)}


def test_op2_equals_brute_force(spark, sf, docs):
    want = _brute_lines([(d["doc_id"], d["text"] or "") for d in docs], line_dedup.MIN_WORDS)
    got = line_dedup.dedup_lines(spark.read.parquet(f"{sf}/documents.parquet")).collect()
    original = {d["doc_id"]: d["text"] for d in docs}
    assert len(got) == len(docs) and any(want.values())
    for r in got:
        assert _lines_of(r.runs) == want[(r.doc_id, original[r.doc_id] or "")]
        assert r.n_deleted == len(_lines_of(r.runs))


@pytest.mark.parametrize("seed", range(3))
def test_op2_random_sequences(spark, seed):
    rnd = random.Random(seed)
    lines = ["a", "b b", "c c c", "d", "e e"]
    rows = [(i, "\n".join(rnd.choice(lines) for _ in range(rnd.randrange(14)))) for i in range(12)]
    want = _brute_lines(rows, 6)
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"), min_words=6).collect()
    texts = dict(rows)
    for r in got:
        assert _lines_of(r.runs) == want[(r.doc_id, texts[r.doc_id])]
        kept = [x for i, x in enumerate(x for x in texts[r.doc_id].split("\n") if x) if i not in _lines_of(r.runs)]
        assert (r.text or "").split("\n") == (kept or [""])


def test_op2_repeated_rows_and_ids_of_other_types(spark):
    """Of rows with one id and text, ids null too, one keeps its lines; string ids order by their hash."""
    run = "\n".join(f"line {i} of a run" for i in range(4))
    rows = [(None, run), (None, run), (None, run), (3, "own words here"), (3, "own words here"), (4, run + "\nmore")]
    got = sorted((r.doc_id or 0, r.n_deleted, r.text) for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"), min_words=12).collect())
    assert got == sorted([(0, 0, run), (0, 4, ""), (0, 4, ""), (3, 0, "own words here"), (3, 0, "own words here"), (4, 4, "more")])
    named = line_dedup.dedup_lines(spark.createDataFrame([("a", run), ("b-7", run), ("ü", "x\n" + run)], "doc_id string, text string"), min_words=12).collect()
    assert sorted(r.n_deleted for r in named) == [0, 4, 4] and {r.doc_id for r in named} == {"a", "b-7", "ü"}


def test_op2_odd_rows(spark, odd, empty):
    out = line_dedup.dedup_lines(odd.drop("n_lines", "n_deleted", "runs"), min_words=8)
    rows = {(r.doc_id, i): r for i, r in enumerate(out.collect())}
    assert len(rows) == 11
    by_id = {r.doc_id: r for r in rows.values()}
    assert by_id[2].text is None and by_id[3].text == "" and by_id[4].n_lines == 0
    assert by_id[1].n_deleted == 0
    assert [(r.n_deleted, r.text) for r in rows.values() if r.doc_id == 9] == [(2, "")] * 2
    assert line_dedup.dedup_lines(empty.select("doc_id", "text")).count() == 0


# -- 3 -------------------------------------------------------------------------------------------------------------------
def _slow_jpeg(data):
    """A plain sequential baseline decoder: (coefficients, thumbnail)."""
    head = media_jpeg.Header(data)
    tables = {}
    for key, (counts, symbols) in head.huffman.items():
        code, k, out = 0, 0, {}
        for bits, n in enumerate(counts, 1):
            for _ in range(n):
                out[(bits, code)] = symbols[k]
                code, k = code + 1, k + 1
            code <<= 1
        tables[key] = out
    body = data[head.data_at : -2]
    blocks, previous, unit = [], [0] * len(head.scan), 0
    at, bit = 0, 0

    def take():
        nonlocal at, bit
        b = body[at] >> (7 - bit) & 1
        bit += 1
        if bit == 8:
            at, bit = at + (2 if body[at] == 255 else 1), 0
        return b

    def symbol(table):
        code = 0
        for n in range(1, 17):
            code = code * 2 + take()
            if (n, code) in table:
                return table[(n, code)]
        raise AssertionError("no code")

    def extra(n):
        v = 0
        for _ in range(n):
            v = v * 2 + take()
        return v if n == 0 or v >> (n - 1) else v - (1 << n) + 1

    for unit in range(head.units):
        if unit and head.restart and unit % head.restart == 0:
            if bit:
                at, bit = at + (2 if body[at] == 255 else 1), 0
            assert body[at] == 0xFF and body[at + 1] == 0xD0 + (unit // head.restart - 1) % 8
            at, previous = at + 2, [0] * len(head.scan)
        for c, (_, t) in enumerate(head.scan):
            block = [0] * 64
            previous[c] += extra(symbol(tables[t >> 4]))
            block[0], k = previous[c], 1
            while k < 64:
                s = symbol(tables[0x10 | t & 15])
                if s == 0:
                    break
                k += s >> 4
                if s != 0xF0:
                    block[k] = extra(s & 15)
                k += 1
            blocks.append(block)
    return np.array(blocks)


def test_op3_files_are_baseline_and_lossless(docs):
    rnd = random.Random(4)
    payloads = [media_jpeg.padded(d["text"] or "")[0] for d in docs[:12]]
    payloads += [bytes(rnd.randrange(256) for _ in range(192 * 3)), bytes([128]) * 384, bytes([255]) * 192, bytes(192), bytes([128] * 100 + [7] * 92)]
    files = [media_jpeg.write_jpeg(p) for p in payloads]
    fast = media_jpeg.read_coefficients(files)
    for p, f, c in zip(payloads, files, fast):
        assert f[:2] == b"\xff\xd8" and f[-2:] == b"\xff\xd9"
        slow = _slow_jpeg(f)
        assert (slow == c.reshape(-1, 64)).all()
        assert bytes((slow.reshape(-1)[: len(p)] + 128).astype(np.uint8)) == p


def test_op3_reads_files_without_restart_markers():
    """A gray image coded in one interval, DC prediction from block to block."""
    dc, ac = media_jpeg._canonical(media_jpeg.DC_BITS), media_jpeg._canonical(media_jpeg.AC_BITS)
    levels, bits, last = [5, -9, 30, 30, 0, -77], "", 0
    for v in levels:
        d = v - last
        n = abs(d).bit_length()
        code, size = dc[n]
        bits += format(code, f"0{size}b") + (format(d if d >= 0 else d + (1 << n) - 1, f"0{n}b") if n else "") + format(ac[0][0], f"0{ac[0][1]}b")
        last = v
    bits += "1" * (-len(bits) % 8)
    seg = media_jpeg._segment
    data = b"\xff\xd8" + seg(0xDB, b"\x00" + bytes([4]) * 64) + seg(0xC0, struct.pack(">BHHB", 8, 16, 24, 1) + bytes([1, 0x11, 0])) + media_jpeg._huffman_segment(0, media_jpeg.DC_BITS) + media_jpeg._huffman_segment(16, media_jpeg.AC_BITS)
    data += seg(0xDA, b"\x01\x01\x00\x00\x3f\x00") + int(bits, 2).to_bytes(len(bits) // 8, "big").replace(b"\xff", b"\xff\x00") + b"\xff\xd9"
    (c,) = media_jpeg.read_coefficients([data])
    assert c[:, 0, 0].tolist() == levels
    assert media_jpeg.thumbnail(c, media_jpeg.Header(data)).tolist() == [[130, 123, 143], [143, 128, 89]]


def test_op3_hash_sees_every_pixel():
    """A change of pixels that no fixed grid of samples reads."""
    rnd = np.random.default_rng(3)
    picture = rnd.integers(90, 110, (37, 41)).astype(np.uint8)
    hashes = {media_jpeg.difference_hash(picture)}
    for at in [(r, c) for r in (1, 2, 3) for c in (1, 2, 3)]:
        changed = picture.copy()
        changed[at[0] :: 5, at[1] :: 5] = 255
        hashes.add(media_jpeg.difference_hash(changed))
    assert len(hashes) > 5
    cells = media_jpeg._means(media_jpeg._means(picture.astype(float), 8, 0), 9, 1)
    assert cells[2, 3] == pytest.approx(picture[37 * 2 // 8 : 37 * 3 // 8, 41 * 3 // 9 : 41 * 4 // 9].mean())


def test_op3_contract(spark, sf, docs):
    got = {r.doc_id: r for r in media_jpeg.op3_media_jpeg(spark, sf).collect()}
    for d in docs:
        raw = (d["text"] or "").encode()
        payload = raw + b" " * (max(1, -(-len(raw) // 192)) * 192 - len(raw))
        r = got[d["doc_id"]]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert r.media_sha256 == hashlib.sha256(media_jpeg.write_jpeg(payload)).hexdigest()


def test_op3_odd_rows(odd, empty):
    rows = media_jpeg.describe(media_jpeg.store(odd)).collect()
    assert len(rows) == 11
    by = defaultdict(set)
    for r in rows:
        by[r.payload_sha256].add((r.media_sha256, r.feature))
    assert all(len(v) == 1 for v in by.values())
    assert media_jpeg.describe(media_jpeg.store(empty)).count() == 0


# -- 4 -------------------------------------------------------------------------------------------------------------------
def _slow_stats(text):
    words = WORD.findall(text)
    grams = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    covered = {i + k for i in range(len(words) - 2) if grams[tuple(words[i : i + 3])] > 1 for k in range(3)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered)


def test_op4_statistics_and_base(spark, sf, docs):
    got = {r.doc_id: r for r in quality_rules.op4_quality_rules(spark, sf).collect()}
    for d in docs:
        r, (n, chars, symbols, dup, repeated) = got[d["doc_id"]], _slow_stats(d["text"] or "")
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, dup, repeated)
        assert r.base_failed == (n < 50 or 100 * repeated > 50 * n)
        assert not (r.base_failed and r.kept)


def test_op4_keeps_good_and_drops_bad(spark):
    """Labels of the larger table, which the method never sees."""
    sf = "/root/testdata/sf0.01"
    got = {r.doc_id: r for r in quality_rules.op4_quality_rules(spark, sf).collect()}
    labels = pq.read_table(f"{sf}/labels.parquet").to_pylist()
    good = [got[x["doc_id"]] for x in labels if x["quality"] == 1]
    bad = [got[x["doc_id"]] for x in labels if x["quality"] == 0]
    assert sum(r.kept for r in good if not r.base_failed) >= 0.99 * sum(not r.base_failed for r in good)
    assert sum(r.kept for r in bad) <= 0.05 * len(bad)


def test_op4_em_finds_planted_accuracies():
    rnd = random.Random(9)
    patterns = Counter()
    for _ in range(20_000):
        good = rnd.random() < 0.8
        votes = []
        for hit in (0.9, 0.7, 0.5):
            votes.append(int(rnd.random() > (0.003 if good else hit)))
        patterns[tuple(votes)] += 1
    model = quality_rules.fit(list(patterns.items()), 3)
    assert abs(model["good"] - 0.8) < 0.03
    for (bad, _), hit in zip(model["vote"], (0.9, 0.7, 0.5)):
        assert abs(bad[0] - hit) < 0.08  # pseudo-counts pull towards their own rate
    assert all(a > 0.75 for a in quality_rules.accuracies(model))


def _posteriors(model, patterns):
    """P(good) of vote patterns, straight from the model."""
    out = {}
    for votes in patterns:
        odds = math.log(model["good"] / (1 - model["good"]))
        for (bad, good), v in zip(model["vote"], votes):
            odds += math.log(good[v] / bad[v]) if v >= 0 else 0
        out[votes] = 1 / (1 + math.exp(-odds))
    return out


def test_op4_verdict_beats_all_must_pass_on_noisy_rules():
    """Two strict rules, four that fire on one good document of twelve: a lone weak vote is outweighed, two that meet are not."""
    rnd = random.Random(10)
    truth = []
    for _ in range(20_000):
        good = rnd.random() < 0.85
        strict = [int(rnd.random() > (0.0005 if good else 0.5)) for _ in range(2)]
        weak = [int(rnd.random() > (0.08 if good else 0.7)) for _ in range(4)]
        truth.append((tuple(v if rnd.random() > 0.05 else -1 for v in strict + weak), good))
    patterns = Counter(v for v, _ in truth)
    post = _posteriors(quality_rules.fit(list(patterns.items()), 6), patterns)
    right = sum((post[v] >= 0.5) == good for v, good in truth) / len(truth)
    all_pass = sum((0 not in v) == good for v, good in truth) / len(truth)
    assert right > 0.97 > 0.85 > all_pass
    assert post[(1, 1, 0, 1, 1, 1)] > 0.9  # kept despite a bad vote
    assert post[(1, 1, 0, 0, 0, 1)] < 0.5  # dropped on weak ones alone
    assert post[(0, 0, 1, 1, 1, 1)] < 0.5


def test_op4_keeps_documents_with_a_bad_vote_and_drops_on_weak_ones(spark):
    votes = quality_rules.rules()
    rows = quality_rules.assess(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).where("NOT base_failed")
    got = rows.select("kept", F.array(*[v for v in votes.values()]).alias("v")).collect()
    assert sum(r.kept and 0 in r.v for r in got) >= 10
    assert sum(not r.kept for r in got) >= 10
    assert not any(not r.kept and 0 not in r.v for r in got)


def test_op4_odd_rows(odd, empty):
    rows = quality_rules.assess(odd).collect()
    assert len(rows) == 11 and all(r.base_failed for r in rows if r.doc_id in (2, 3, 4, 5))
    assert quality_rules.assess(empty).count() == 0
    text = "a b c a b c " + "d " * 40
    assert quality_rules.text_stats(text)[:5] == _slow_stats(text)


# -- 5 -------------------------------------------------------------------------------------------------------------------
def test_op5_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    langs = {d["doc_id"]: d["lang"] for d in pq.read_table(f"{sf}/documents.parquet", columns=["doc_id", "lang"]).to_pylist()}
    rows = language_id.op5_language_id(spark, sf).collect()
    assert len(rows) == len(langs)
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1
    held = [r for r in rows if r.held_out]
    assert sum(r.lang_pred == langs[r.doc_id] for r in held) >= 0.98 * len(held)


def test_op5_backoff():
    model = {"langs": ["a", "b"], "known": {"=hello": 0, "<h": 1, "o": 2}, "rows": [(-1.0, -3.0), (-2.0, -1.0), (-1.0, -2.0)]}
    assert language_id.word_evidence(model, "hello") == [1.0, -1.0]
    assert language_id.word_evidence(model, "hi") == pytest.approx([-0.5 * 0.16, 0.5 * 0.16])  # two steps down, to order 2
    assert language_id.word_evidence(model, "zzz") == [0.0, 0.0]
    assert language_id.predict_text(model, "12 34 !") == ("und", 0.0)
    assert language_id.predict_text(model, "10² ½") == ("und", 0.0)
    assert language_id.predict_text(model, "zzz") == ("a", 0.5)  # a tie goes to the first


def test_op5_odd_rows(spark, sf, odd, empty):
    model = language_id.train(spark.read.parquet(f"{sf}/documents.parquet"))
    rows = language_id.predict(odd, model).collect()
    assert len(rows) == 11
    assert all(r.lang_pred == "und" and r.score == 0 for r in rows if r.doc_id in (2, 3, 4))
    assert all(r.lang_pred != "und" for r in rows if r.doc_id in (1, 7, 9))
    assert language_id.predict(empty, model).count() == 0
    none = language_id.train(odd.where("lang = 'zz'"))
    assert {r.lang_pred for r in language_id.predict(odd, none).collect()} == {"und"}


# -- 6 -------------------------------------------------------------------------------------------------------------------
def _slow_print(text, k=4):
    import xxhash

    text = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)
    w = WORD.findall(text)
    shingles = [" ".join(w[i : i + k]) for i in range(len(w) - k + 1)] if len(w) >= k else ([" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def _slow_components(prints, bits=4):
    ids = sorted(prints)
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    values = np.array([prints[i] for i in ids], np.uint64)
    for k, i in enumerate(ids):
        for j in np.flatnonzero(np.bitwise_count(values[k + 1 :] ^ values[k]) <= bits):
            a, b = find(i), find(ids[k + 1 + j])
            parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_op6_equals_brute_force(spark, sf, docs):
    prints = {d["doc_id"]: _slow_print(d["text"] or "") for d in docs}
    want = _slow_components(prints)
    got = {r.doc_id: r for r in simhash_dedup.op6_simhash(spark, sf).collect()}
    assert {i: r.fingerprint for i, r in got.items()} == {i: f"{p:016x}" for i, p in prints.items()}
    assert {i: r.component_id for i, r in got.items()} == want


@pytest.mark.parametrize("hot", [8192, 40])
def test_op6_dense_and_chained_fingerprints(spark, monkeypatch, hot):
    """Balls, chains of four-bit steps and noise; small parts force hot tries to be cut."""
    monkeypatch.setattr(simhash_dedup, "HOT", hot)
    rnd = random.Random(8)
    values = [rnd.getrandbits(64) for _ in range(300)]
    for _ in range(3):
        centre = rnd.getrandbits(64)
        values += [centre ^ sum(1 << b for b in rnd.sample(range(64), rnd.randrange(5))) for _ in range(150)]
        for _ in range(25):
            centre ^= sum(1 << b for b in rnd.sample(range(64), 4))
            values.append(centre)
    values = sorted(set(values))
    signed = [v - 2**64 if v >= 2**63 else v for v in values]
    nodes = spark.createDataFrame([(v,) for v in signed], "fp long")
    found = {r.node: r.root for r in simhash_dedup.components(simhash_dedup.links(nodes, len(values))).collect()}
    groups = defaultdict(set)
    for v in signed:
        groups[found.get(v, v)].add(v)
    want = defaultdict(set)
    for i, root in _slow_components(dict(enumerate(values))).items():
        want[root].add(signed[i])
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, want.values()))


@pytest.mark.parametrize("n", [10, 100, 1000])
def test_op6_rounds_grow_with_the_logarithm_of_a_chain(spark, monkeypatch, n):
    """Ascending numbers along a path are the worst case of taking the smallest neighbour: one edge a round."""
    labels = []
    real = simhash_dedup.written
    monkeypatch.setattr(simhash_dedup, "written", lambda df, label: labels.append(label) or real(df, label))
    edges = spark.createDataFrame([(i, i + 1) for i in range(n - 1)] + [(10**6 + i, 10**6) for i in range(1, 30)], "u long, v long")
    found = simhash_dedup.components(edges).collect()
    assert len(found) == len({r.node for r in found}) == n + 30
    assert len({r.root for r in found if r.node < 10**6}) == 1 and len({r.root for r in found}) == 2
    assert labels.count("map") <= math.log2(n) + 5


def test_op6_forests_have_no_hub(spark):
    centre = random.Random(4).getrandbits(63)
    values = [centre] + [centre ^ (1 << a) ^ (1 << b) for a in range(60) for b in range(a)]
    nodes = spark.createDataFrame([(v,) for v in values], "fp long")
    pairs = simhash_dedup.links(nodes, len(values)).distinct().collect()
    degree = Counter(x for r in pairs for x in r)
    tries = len(simhash_dedup.block_scheme(len(values))[0])
    assert max(degree.values()) <= 2 * tries
    assert len({r.root for r in simhash_dedup.components(spark.createDataFrame(pairs, "u long, v long")).collect()}) == 1


def test_op6_more_blocks_find_the_same_links(spark):
    rnd = random.Random(2)
    values = [rnd.getrandbits(63) for _ in range(200)]
    values += [v ^ sum(1 << b for b in rnd.sample(range(60), 4)) for v in values[:80]]
    nodes = spark.createDataFrame([(v,) for v in set(values)], "fp long")
    classes = lambda n: {frozenset(r.node for r in g) for g in _by_root(simhash_dedup.components(simhash_dedup.links(nodes, n)).collect())}
    want = classes(10)
    assert len(want) >= 79
    for n in (10**8, 10**10, 10**12):
        assert simhash_dedup.block_scheme(n)[1] > 1
        assert classes(n) == want


def _by_root(rows):
    out = defaultdict(list)
    for r in rows:
        out[r.root].append(r)
    return out.values()


def test_op6_odd_rows(odd, empty):
    rows = simhash_dedup.near_duplicates(odd).collect()
    assert len(rows) == 11
    by = {r.doc_id: r for r in rows}
    assert by[2].fp == by[3].fp == by[4].fp == 0 and by[2].component_id == by[4].component_id
    assert by[9].component_id == 1 and by[None].component_id is None
    assert simhash_dedup.near_duplicates(empty).count() == 0


# -- 7 -------------------------------------------------------------------------------------------------------------------
def _check_packing(rows, ids_of, capacity=2048):
    sequences, pieces = defaultdict(list), defaultdict(list)
    for r in rows:
        sequences[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id].append(r)
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    for doc, parts in pieces.items():
        ids = np.array(ids_of[doc], "<u4")
        assert sum(p.length for p in parts) == len(ids) * (len(parts) // max(1, len({p.piece for p in parts})))
        for p in parts:
            assert p.start == capacity * p.piece and zlib.crc32(ids[p.start : p.start + p.length].tobytes()) == p.ids_crc32
    return len(sequences)


def _tokens(texts):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(best_fit_packing.default_tokenizer())
    return [e.ids + [0] for e in tok.encode_batch(texts, add_special_tokens=False)]


def test_op7_whole_and_near_the_bound(spark, sf, docs):
    ids = dict(zip([d["doc_id"] for d in docs], _tokens([d["text"] or "" for d in docs])))
    rows = best_fit_packing.op7_best_fit_packing(spark, sf).collect()
    used = _check_packing(rows, ids)
    bound = -(-sum(map(len, ids.values())) // 2048)
    assert used <= bound + 1 + bound // 100


@pytest.mark.parametrize("kind", ["uniform", "short", "large", "one"])
def test_op7_plan_uses_every_piece_once(kind):
    rng = np.random.default_rng(3)
    lengths = {"uniform": rng.integers(1, 2049, 20_000), "short": rng.geometric(0.01, 20_000).clip(1, 2048), "large": rng.integers(1025, 2049, 3_000), "one": np.full(5_000, 700)}[kind]
    histogram = np.bincount(lengths, minlength=2049)
    rows, sequences = best_fit_packing.plan(histogram)
    seen, fill = defaultdict(list), Counter()
    for v, a, b, s, o in rows:
        seen[v].append((a, b))
        for k in range(b - a):
            fill[s + k] += v
    for v, spans in seen.items():
        spans.sort()
        assert spans[0][0] == 0 and spans[-1][1] == histogram[v] and all(x[1] == y[0] for x, y in zip(spans, spans[1:]))
    assert len(fill) == sequences and max(fill.values()) <= 2048
    least = max(-(-int(lengths.sum()) // 2048), int((lengths > 1024).sum()))
    if kind == "one":
        least = -(-len(lengths) // 2)
    assert sequences <= 1.01 * least + 2


def test_op7_nnls_against_normal_conditions():
    """The fitted repeats satisfy the optimality conditions of non-negative least squares."""
    rng = np.random.default_rng(1)
    histogram = np.bincount(rng.integers(400, 1649, 5_000), minlength=2049)
    patterns = best_fit_packing.length_patterns(histogram)
    x = best_fit_packing.fit_repeats(patterns, histogram, rounds=3000)
    used = patterns > 0
    r = np.bincount(patterns.ravel(), np.repeat(x, 4) * used.ravel(), 2049) - histogram
    r[0] = 0
    gradient = (r[patterns] * used).sum(1)
    assert x.min() >= 0 and gradient.min() > -0.5 and np.abs(gradient[x > 0.5]).max() < 0.5


def test_op7_blocks_equal_the_tokenizer():
    import pyarrow as pa

    texts = ["", "  ", "a  b \t\n c ", "x<|endoftext|>y é  z\x1cq 　w", "<|ENDOFTEXT|> A.B,C..d ...e. f.,g 'S.x it's.", "A.B,C..d 'S.x it's.T,'LL é.́ a.́", "İ. Σ, 9.5,a", "q" * 500]
    table = best_fit_packing.WordTable(best_fit_packing.default_tokenizer())
    want = [t[:-1] for t in _tokens(texts)]
    for part in (texts, texts[:4], texts[5:]):
        ids, at = table.block(pa.array(part))
        assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])] == want[texts.index(part[0]) : texts.index(part[0]) + len(part)]


def test_op7_other_tokenizers_encode_whole_texts():
    """Words are encoded apart only where the tokenizer's file allows it."""
    import pyarrow as pa
    from windowcount import _tokenizer_assets

    texts = ["Two  blanks, a Tab\tand CAPITALS.", "", " leading", "x" * 500, "ends. Here,there"]
    for name, apart in (("byte_bpe_50k.json", False), ("word_bpe_49k.json", True)):
        table = best_fit_packing.WordTable(_tokenizer_assets.path(name))
        assert table.by_word is apart
        ids, at = table.block(pa.array(texts))
        for i, t in enumerate(texts):
            assert ids[at[i] : at[i + 1]].tolist() == table.model.encode(t, add_special_tokens=False).ids


def test_op7_odd_rows(odd, empty):
    rows = best_fit_packing.pack(odd, keep_ids=True)
    want = {r.doc_id: t for r, t in zip(odd.select("doc_id", "text").collect(), _tokens([r.text or "" for r in odd.select("text").collect()]))}
    _check_packing(rows.collect(), want)
    tokens = [t for r in best_fit_packing.sequences(rows).collect() for t in r.tokens]
    assert len(tokens) == sum(r.length for r in rows.collect())
    assert best_fit_packing.pack(empty).count() == 0


# -- 8 -------------------------------------------------------------------------------------------------------------------
def test_op8_finds_planted_and_edited_licenses(spark):
    rnd = random.Random(6)
    filler = ["lorem", "ipsum", "the", "of", "software", "and", "code", "to", "in", "license"]
    rows, want = [], {}
    for i, (name, text) in enumerate(license_scan.TEMPLATES.items()):
        words = text.split()
        if len(words) >= license_scan.SHORT:
            for _ in range(len(words) // 12):
                words[rnd.randrange(len(words))] = "edited"
        around = [" ".join(rnd.choice(filler) for _ in range(40)) for _ in range(2)]
        rows.append((i, f"{around[0]}. {' '.join(words).capitalize()}, {around[1]}"))
        want[i] = name
    rows.append((99, " ".join(rnd.choice(filler) for _ in range(3000))))
    got = {r.doc_id: r for r in license_scan.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert {i: got[i].license for i in want} == want
    assert got[99].license is None and list(got[99].matches) == []


def test_op8_increasing_subsequence_by_brute_force():
    from itertools import combinations

    rnd = random.Random(0)
    for _ in range(200):
        v = [rnd.randrange(12) for _ in range(rnd.randrange(9))]
        got = [v[i] for i in license_scan.increasing(v)]
        assert all(a < b for a, b in zip(got, got[1:]))
        best = max((len(c) for n in range(len(v) + 1) for c in combinations(v, n) if all(a < b for a, b in zip(c, c[1:]))), default=0)
        assert len(got) == best


def test_op8_alignment_is_a_common_subsequence():
    rnd = random.Random(7)
    for _ in range(200):
        a = [bytes([rnd.randrange(97, 117)]) for _ in range(rnd.randrange(40))]
        b = [bytes([rnd.randrange(97, 117)]) for _ in range(rnd.randrange(30))]
        pairs = license_scan.align(a, b)
        assert all(a[i] == b[j] for i, j in pairs)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:]))


def test_op8_pruning_loses_nothing(docs):
    models = license_scan.Templates(license_scan.TEMPLATES)
    for d in docs:
        words = license_scan.words_of(d["text"] or "")
        found = {m[0] for m in models.matches(words, 0.8)}
        for name, template in models.words.items():
            pairs = license_scan.densest(license_scan.align(words, template), 2 * len(template))
            assert (len(pairs) >= len(template) * (1.0 if len(template) < license_scan.SHORT else 0.8)) == (name in found)


def test_op8_every_license_line_of_documents():
    """Brute force: the name read off each license line by hand-written patterns."""
    names = [(r"mit license", "MIT-reference"), (r"apache license, version 2\.0", "Apache-2.0-reference"), (r"gnu general public license, version 3", "GPL-3.0-reference"), (r"cc by-nc 4\.0", "CC-BY-NC-4.0-reference")]
    models, seen = license_scan.Templates(license_scan.TEMPLATES), Counter()
    for d in pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["text"]).to_pylist():
        lines = [line.lower() for line in (d["text"] or "").split("\n") if re.search("(?i)licen[sc]e", line)]
        want = {next(n for p, n in names if re.search(p, line)) for line in lines}
        found = {m[0] for m in models.matches(license_scan.words_of(d["text"] or ""), 0.8)}
        assert want <= found, lines
        assert bool(want) == bool(found)
        seen.update(want)
    assert len(seen) == len(names)


@pytest.mark.parametrize(
    "line, name",
    [
        ("Licensed under the MIT License.", "MIT-reference"),
        ("Distributed under the BSD license", "BSD-reference"),
        ("licensed under the GNU General Public License", "GPL-reference"),
        ("licensed under the GNU General Public License, version 2", "GPL-2.0-reference"),
        ("published under the GNU Lesser General Public License version 2.1", "LGPL-2.1-reference"),
        ("Licensed under CC BY 4.0.", "CC-BY-4.0-reference"),
        ("Licensed under CC BY-SA 3.0", "CC-BY-SA-3.0-reference"),
        ("released under CC BY-NC-ND", "CC-BY-NC-ND-short-reference"),
    ],
)
def test_op8_wordings_of_references(line, name):
    models = license_scan.Templates(license_scan.TEMPLATES)
    hits = models.ranked(models.matches(license_scan.words_of(f"some words before. {line}\nand after it"), 0.8))
    assert hits[0][0] == name


def _slow_common(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
        row = new
    return row[-1]


def test_op8_best_stretch_by_brute_force():
    rnd = random.Random(8)
    for _ in range(300):
        text = [bytes([rnd.randrange(97, 105)]) for _ in range(rnd.randrange(40))]
        template = [bytes([rnd.randrange(97, 109)]) for _ in range(rnd.randrange(1, 9))]
        masks = license_scan.Templates({"t": b" ".join(template).decode()}).masks["t"]
        best = max((_slow_common(text[i : i + 2 * len(template)], template) for i in range(len(text))), default=0)
        for needed in (1, 0.8 * len(template), len(template)):
            pairs = license_scan.best_stretch(text, masks, len(template), needed)
            assert len(pairs) == (best if best >= needed else 0)
            assert all(text[i] == template[j] for i, j in pairs)
            assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:]))
            assert not pairs or pairs[-1][0] - pairs[0][0] < 2 * len(template)


@pytest.mark.parametrize("copies", [2, 3, 5])
def test_op8_repeated_notices(copies):
    models = license_scan.Templates(license_scan.TEMPLATES)
    for name, words in models.words.items():
        for between in ([], [b"other", b"code"] * 30):
            hits = models.ranked(models.matches((words + between) * copies, 0.8))
            assert next(h[1] for h in hits if h[0] == name) == 1.0, name


def test_op8_notice_in_a_very_long_text():
    """Every word of the template also occurs elsewhere in 20,000 words."""
    rnd = random.Random(9)
    models = license_scan.Templates(license_scan.TEMPLATES)
    for name in ("GPL-3.0-reference", "CC-BY-NC-4.0-reference", "MIT-reference", "ISC"):
        words = models.words[name]
        filler = [rnd.choice(words) if rnd.random() < 0.02 else b"w%d" % rnd.randrange(500) for _ in range(20_000)]
        assert set(words) <= set(filler[:12_000]) and set(words) <= set(filler[12_000:]) or name == "ISC"
        without = {h[0] for h in models.matches(filler, 0.8)}
        hits = {h[0]: h for h in models.matches(filler[:12_000] + words + filler[12_000:], 0.8)}
        assert name not in without and hits[name][1] == 1.0
        assert 12_000 - len(words) < hits[name][2] <= 12_000 and 12_000 + len(words) - 1 <= hits[name][3] + len(words)


def test_op8_odd_rows(odd, empty):
    rows = license_scan.scan_licenses(odd).collect()
    assert len(rows) == 11 and all(r.license is None for r in rows)
    assert license_scan.scan_licenses(empty).count() == 0


# -- 9 -------------------------------------------------------------------------------------------------------------------
def _slow_shards(rows, limit):
    keys = [(int(hashlib.md5(str("" if d is None else d).encode()).hexdigest()[:15], 16), len((t or "").encode())) for d, t in rows]
    out = []
    for bits, _ in keys:
        for depth in range(sharding.DEEPEST + 1):
            total = sum(n for b, n in keys if b >> (60 - depth) == bits >> (60 - depth))
            if total <= limit or depth == sharding.DEEPEST:
                out.append((format(bits, "060b")[:depth], total, total > limit))
                break
    return out


@pytest.mark.parametrize("limit", [1, 3_000, 60_000, 10**9])
def test_op9_equals_brute_force(spark, sf, docs, limit):
    want = dict(zip([d["doc_id"] for d in docs], _slow_shards([(d["doc_id"], d["text"]) for d in docs], limit)))
    got = {r.doc_id: (r.shard, r.shard_bytes, r.overflow) for r in sharding.shard(spark.read.parquet(f"{sf}/documents.parquet"), limit=limit).collect()}
    assert got == want


def test_op9_hot_key_and_bounded_groups(spark, monkeypatch):
    """A third of all rows without an id: the directory's groups stay small, and the hot cell is looked up by broadcast."""
    rnd = random.Random(5)
    rows = [(None if i % 3 == 0 else i, "x" * rnd.randrange(40)) for i in range(1500)]
    groups = []
    real = sharding._step

    def watched(level, at, bits, limit, deepest):
        per = level.groupBy(F.shiftright("prefix", bits).alias("up")).agg(F.count(F.lit(1)).alias("c"))
        groups.append(per.agg(F.max("c")).first()[0] or 0)
        return real(level, at, bits, limit, deepest)

    monkeypatch.setattr(sharding, "_step", watched)
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sharding.shard(docs, limit=700)
    assert "BroadcastHashJoin" in got._jdf.queryExecution().executedPlan().toString()
    want = Counter((d, w) for (d, _), w in zip(rows, _slow_shards(rows, 700)))
    assert Counter((r.doc_id, (r.shard, r.shard_bytes, r.overflow)) for r in got.collect()) == want
    assert max(groups) <= 1 << sharding.STEP


def test_op9_is_native(spark, sf):
    plan = sharding.op9_sharding(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_op9_odd_rows(odd, empty):
    rows = sharding.shard(odd, limit=120).collect()
    assert len(rows) == 11
    assert {r.doc_id for r in rows if r.overflow} == {7, 8}  # each above the limit by itself
    assert sharding.shard(empty).count() == 0


# -- 10 ------------------------------------------------------------------------------------------------------------------
def _slow_base(text):
    out = []
    for m in re.finditer(r"([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", text):
        if len(m.group(2)) >= 12:
            out.append((m.start(), 0, m.end()))
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m.group()) >= 18]
    out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m.group()) >= 16]
    return ",".join(f"{secret_scan.KINDS[k]}:{a}:{b}" for a, k, b in sorted(out))


def test_op10_base_equals_the_patterns(spark):
    sf = "/root/testdata/sf0.01"
    texts = {d["doc_id"]: d["text"] for d in pq.read_table(f"{sf}/documents.parquet", columns=["doc_id", "text"]).to_pylist()}
    rows = secret_scan.op10_secret_scan(spark, sf).collect()
    assert len(rows) == len(texts) and sum(r.n_assign + r.n_hex + r.n_access for r in rows) > 0
    for r in rows:
        base = _slow_base(texts[r.doc_id] or "")
        assert r.base_sha256 == hashlib.sha256(base.encode()).hexdigest()
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(base.count(f"{k}:") for k in secret_scan.KINDS[:3])
        assert set(filter(None, base.split(","))) <= set(r.spans.split(","))


def test_op10_fuzzed_patterns():
    rnd = random.Random(5)
    parts = ["password", "PassWD", "secret", "toKen", "api_key", "apikey", "=", ":", " ", '"', "'", "AKIA", "ABCDEF0123456789AB", "abcdef0123456789", "xyz.-/+", "é", "ſecret", "toKen", "\n", "token=secret=aaaabbbbcccc"]
    for _ in range(3000):
        s = "".join(rnd.choice(parts) for _ in range(rnd.randrange(9)))
        got = ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(secret_scan.base_spans(s), key=lambda x: (x[0], secret_scan.KINDS.index(x[2]))))
        assert got == _slow_base(s), repr(s)


@pytest.fixture(scope="module")
def grammar():
    return secret_scan.grammar()


def test_op10_grammar_accepts_new_credentials_and_no_prose(grammar, docs):
    rnd = random.Random(77)
    fresh = lambda parts: "".join(p if isinstance(p, str) else "".join(rnd.choice(p[0]) for _ in range(rnd.randint(p[1], p[2]))) for p in parts)
    for name, parts in secret_scan.FORMATS:
        found = [grammar.accepts(fresh(parts)) for _ in range(100)]
        assert sum(f is not None for f in found) >= 97, name
    assert not any(grammar.accepts(w.strip(".-/")) for w in secret_scan.labelled_examples()[""] if len(w) >= 16)
    assert not any(s[2] == "grammar" for d in docs for s in secret_scan.all_spans(d["text"] or "", grammar))


def _covered(text, token, grammar):
    a = text.index(token)
    return any(x <= a and a + len(token) <= y for x, y, *_ in secret_scan.all_spans(text, grammar))


@pytest.mark.parametrize("around", ["see https://host/path/{} there", "in dir/{}", "name.{} end", "{}.Next word", "({})."])
def test_op10_credentials_inside_runs(grammar, around):
    rnd = random.Random(78)
    for name, parts in secret_scan.FORMATS:
        fresh = ["".join(p if isinstance(p, str) else "".join(rnd.choice(p[0]) for _ in range(rnd.randint(p[1], p[2]))) for p in parts) for _ in range(40)]
        assert sum(_covered(around.format(t), t, grammar) for t in fresh) >= 38, name


def _digest_token(i, n, alphabet=None):
    """n characters by digests: no random generator, no shared alphabet table."""
    raw = b"".join(hashlib.sha512(f"{i}/{k}".encode()).digest() for k in range(1 + n // 40))
    if alphabet:
        return "".join(alphabet[b % len(alphabet)] for b in raw)[:n]
    return "".join(c for c in base64.b64encode(raw).decode() if c.isalnum())[:n]


# as providers' own documentation writes them, apart from FORMATS
_SHAPES = {
    "code host": lambda i: "ghp_" + _digest_token(i, 36),
    "cloud": lambda i: "AKIA" + _digest_token(i, 16, "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    "payment": lambda i: "sk_live_" + _digest_token(i, 24),
    "maps": lambda i: "AIzaSy" + _digest_token(i, 33),
    "mail": lambda i: "SG." + _digest_token(i, 22) + "." + _digest_token(i + 1000, 43),
    "packages": lambda i: "npm_" + _digest_token(i, 36),
    "pipelines": lambda i: "glpat-" + _digest_token(i, 20),
    "chat": lambda i: f"xoxb-{10**11 + 7919 * i}-{10**12 + 104729 * i}-" + _digest_token(i, 24),
    "signed": lambda i: ".".join([base64.urlsafe_b64encode(b'{"alg":"HS256","typ":"JWT"}').decode().rstrip("="), base64.urlsafe_b64encode(f'{{"sub":"user{i}","name":"Someone {i}","iat":{1500000000 + i}}}'.encode()).decode().rstrip("="), _digest_token(i, 43)]),
}


@pytest.mark.parametrize("around", ["{}", "https://h/{}", "{}/x", "https://host.example/a/b/{}?c=d", "dir/{}/file.txt", "key={}&next"])
def test_op10_independent_credentials_in_addresses_and_paths(grammar, around):
    for name, shape in _SHAPES.items():
        tokens = [shape(i) for i in range(40)]
        assert sum(_covered(f"see {around.format(t)} now", t, grammar) for t in tokens) >= 38, name


def test_op10_long_tokens_and_ends_in_punctuation(grammar):
    rnd = random.Random(79)
    some = lambda n, more="": "".join(rnd.choice(secret_scan._ALNUM + more) for _ in range(n))
    for payload, signature in ((150, 43), (400, 43), (60, 86), (300, 342), (2000, 342)):
        tokens = ["eyJ" + some(33, "_-") + ".eyJ" + some(payload, "_-") + "." + some(signature, "_-") for _ in range(20)]
        assert sum(_covered(f"x {t} y", t, grammar) for t in tokens) >= 19, (payload, signature)
    for shape in (lambda: some(39) + "/", lambda: "/" + some(39), lambda: "glpat-" + some(19) + "-"):
        assert sum(_covered(f"key {t} y", t, grammar) for t in (shape() for _ in range(40))) >= 39
    # random text of the keys' own characters, cut at + and /, may hold a stretch of a key's length
    assert sum(s[2] == "grammar" for _ in range(50) for s in secret_scan.all_spans("x " + some(500, "+/") + " y", grammar)) <= 5


def test_op10_grammar_spans_that_reach_beyond_a_base_span(spark, grammar):
    key = "ghp_" + "aB3dE6gH9jK2mN5pQ8sT" + "0123456789abcdef"
    text = f"see {key} end"
    assert {(text[a:b], k) for a, b, k, _ in secret_scan.all_spans(text, grammar)} == {(key, "grammar"), ("0123456789abcdef", "hex")}
    out = secret_scan.redact(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert out.text == "see <secret> end"


def test_op10_repeated_literals_take_linear_time(grammar):
    import time

    start = time.process_time()
    for unit in ("eyJ", "ghp_", "/", "SG."):
        secret_scan.all_spans(unit * 20_000, grammar)
    assert time.process_time() - start < 60


def test_op10_merging_makes_small_automata(grammar):
    a = grammar.formats["code_host_token"]
    assert a.states < 40 < sum(len(e) for e in secret_scan.labelled_examples(20)["code_host_token"])
    ab = secret_scan.Automaton(["ab" * k for k in range(1, 9) for _ in range(2 ** (9 - k))])
    assert math.isfinite(ab.bits(ab.symbols("ab" * 3)))


def test_op10_spans_and_redaction(spark, grammar, odd, empty):
    key = "ghp_" + "aB3dE6gH9jK2mN5pQ8sT1vW4yZ7bC0eF3hJ6"
    text = f"é first {key} then token = 'abcdefghijkl12345' end"
    spans = secret_scan.all_spans(text, grammar)
    assert [(text[a:b], k) for a, b, k, _ in spans] == [(key, "grammar"), ("token = 'abcdefghijkl12345", "assign")]
    out = secret_scan.redact(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert out.text == "é first <secret> then <secret>' end" and out.n_secrets == 2
    assert secret_scan.redact(odd).count() == secret_scan.scan(odd).count() == 11
    assert all(len(r.secrets) == 0 for r in secret_scan.scan(odd).collect())
    assert secret_scan.scan(empty).count() == 0


def test_packing_splits_marks_off_letters():
    """Words that differ in the marks behind them are one word of the table; the ids stay those of whole texts."""
    import pyarrow as pa
    from windowcount.llm import best_fit_packing as packing

    table = packing.WordTable(packing.default_tokenizer())
    texts = ["café, café! café### it's l'été's end%%% a|b é. ≠", "", "<|x|> don't|café."]
    for part in (texts, texts[:1]):
        ids, at = table.block(pa.array(part))
        for i, text in enumerate(part):
            assert ids[at[i] : at[i + 1]].tolist() == table.model.encode(text, add_special_tokens=False).ids
    assert "café" in table.young and "café###" in table.young  # the latter from the block with "<|"
    fresh = packing.WordTable(packing.default_tokenizer())
    fresh.block(pa.array(texts[:1]))
    assert "café" in fresh.young and "café###" not in fresh.young
