"""Brute-force comparisons and edge cases of the operators on texts."""

import hashlib
import io
import random
import zlib

import numpy as np
from outerskew import _tokenizer_assets
import pytest
import sentencepiece
import xxhash
from pyspark.sql import functions as F

from outerskew.llm import langid, licenses, media, merges, mixing, passages, simhash, tokencount, tokenfiles

PIECES, BYTE_BPE = _tokenizer_assets.path("piece_bpe_32k.model"), _tokenizer_assets.path("byte_bpe_50k.json")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key string, size long, t string"
LONG = " ".join(f"w{i * i % 977}" for i in range(30_000))
TEXTS = [None, "", " ", "One two three.", "One two three.", "ONE two\tthree.", "x", "é ü 日本 \x00 \n\n end  ", "the MIT License and cc by-nc 4.0", LONG, LONG]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty, very long and repeated texts, repeated and null ids, and columns whose names clash."""
    rows = [(i, t, "en" if i % 2 else None, None if i % 3 == 0 else f"s{i % 2}", 0, "k", 1, "t") for i, t in enumerate(TEXTS)]
    return spark.createDataFrame([*rows, rows[3], (None, "no id", None, None, None, None, None, None)], SCHEMA)


def everything(docs):
    model = langid.fit(docs)
    return {
        "count": tokencount.count_tokens(docs, PIECES), "simhash": simhash.near_duplicates(docs), "pieces": merges.encode(docs, PIECES), "lang": langid.identify(docs, model),
        "media": media.media_digests(docs), "mix": mixing.mix(docs), "files": tokenfiles.token_file_digests(docs, BYTE_BPE, shards=3), "scan": licenses.scan(docs),
    }


def test_odd_rows_and_empty_tables(odd):
    for name, df in everything(odd).items():
        assert df.count() == len(TEXTS) + 2, name
    for name, df in everything(odd.limit(0)).items():
        assert df.count() == 0, name
    assert passages.repeated(odd.limit(0)).count() == 0
    assert {(r["doc_id"], r["kept_doc_id"], r["n_words"]) for r in passages.repeated(odd).collect()} == {(10, 9, 30_000)}
    kept = passages.remove_repeated(odd)
    assert kept.columns == odd.columns and kept.count() == len(TEXTS) + 1
    assert simhash.distinct_documents(odd).columns == odd.columns
    assert mixing.mixed_documents(odd).columns == odd.columns


def test_token_counts_by_brute_force():
    rng = random.Random(1)
    for _ in range(200):
        pieces = {"".join(rng.choice("abc_") for _ in range(rng.randint(1, 5))) for _ in range(rng.randint(1, 12))}
        auto = tokencount.LongestMatch(pieces, "_")
        for _ in range(30):
            word = "".join(rng.choice("abcdé") for _ in range(rng.randint(0, 12)))
            s, n, i = "_" + word, 0, 0
            while i < len(s):
                j = next((j for j in range(len(s), i, -1) if s[i:j] in pieces), None)
                n, i = (n + 1, j) if j else (n + len(s[i].encode()), i + 1)
            assert auto.count(word) == n, (pieces, word)


def test_simhash_by_brute_force(spark):
    def plain(t):
        w = (t or "").encode().lower().split()
        h = [xxhash.xxh64_intdigest(b" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))] if w else []
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    assert [simhash.fingerprint(t) for t in TEXTS] == [plain(t) for t in TEXTS]
    rng = random.Random(2)
    base = [rng.getrandbits(64) for _ in range(40)]
    codes = np.array([b ^ sum(1 << k for k in rng.sample(range(64), rng.randint(0, 3))) for b in base for _ in range(6)], np.uint64)
    found = {(int(a), int(b)) for q, n in simhash.BKTree(codes).within(codes, 2) for a, b in zip(q, n)}
    distances = np.bitwise_count(codes[:, None] ^ codes[None, :])
    # of equal codes a tree finds all, as each is a node of its own
    assert found == set(map(tuple, np.argwhere(distances <= 2).tolist()))
    distinct = spark.createDataFrame([(int(np.int64(np.uint64(c))), k) for k, c in enumerate(sorted(set(codes.tolist())))], "fp long, node long")
    from outerskew.llm.components import components

    for radius in (2, 6):
        got = {r["node"]: r["component"] for r in components(simhash.near_links(distinct, radius)).collect()}
        u = np.array(sorted(set(codes.tolist())), np.uint64)
        near = np.bitwise_count(u[:, None] ^ u[None, :]) <= radius
        label = np.arange(len(u))
        for _ in range(len(u)):
            label = np.array([label[near[i]].min() for i in range(len(u))])
        assert all(got.get(i, i) == label[i] for i in range(len(u)))


def test_components_by_union_find(spark):
    from outerskew.llm.components import components

    rng = random.Random(5)
    chain, hub = [(k, k + 1) for k in range(0, 90)], [(400 + k, 900) for k in range(60)]
    edges = [*chain, *chain[:5], *hub, *[(rng.randint(200, 350), rng.randint(200, 350)) for _ in range(90)], (7, 7), (None, 3), (3, None), (-5, 90)]
    rng.shuffle(edges)
    label = {x: x for e in edges if None not in e and e[0] != e[1] for x in e}
    for _ in label:
        for a, b in (e for e in edges if None not in e and e[0] != e[1]):
            label[a] = label[b] = min(label[a], label[b])
    df = spark.createDataFrame(edges, "a long, b long")
    for size in (40, 200_000):  # several contracted parts and rounds, and one part
        rows = components(df, size=size).collect()
        assert sorted(map(tuple, rows)) == sorted(label.items())
    assert components(df.filter("a = 7 and b = 7")).count() == 0


def test_merges_equal_the_library_and_decode():
    c = merges.MergeCodec(PIECES, 0.1, 3)
    sp = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    texts = [t for t in TEXTS if t] + ["  a  b ", "▁"[:0] + "a" * 300, "hello" * 60 + "   x"]
    assert [x.tolist() for x in c.encode_batch(texts)] == [sp.encode(t) for t in texts]
    varied = c.encode_batch(texts, list(range(len(texts))))
    assert [c.decode(x.tolist()) for x in varied] == texts
    assert any(len(a) != len(sp.encode(t)) for a, t in zip(varied, texts))
    # every occurrence by itself, by the agenda
    for k, (t, ids) in enumerate(zip(texts, varied)):
        words = merges._WORDS.findall("▁" + t.replace(" ", "▁"))
        assert ids.tolist() == [i for w, x in zip(words, c.keys(k, len(words))) for i in c.encode_one(w, int(x))]
    # a word that comes often has about as many segmentations as its candidates allow, at the rate asked for
    often = c.encode_batch([" ".join(["internationally"] * 5000)], [9])[0]
    cuts = {tuple(c.encode_one("▁internationally", int(x))) for x in c.keys(9, 5000)}
    assert len(cuts) > 100 and len(often) == sum(len(c.encode_one("▁internationally", int(x))) for x in c.keys(9, 5000))
    assert abs(np.bitwise_count(c.masks(np.arange(50_000, dtype=np.uint64))).mean() / 64 - 0.1) < 0.002
    other = merges.MergeCodec(PIECES, 0.1, 4).encode_batch(texts, list(range(len(texts))))
    assert any(a.tolist() != b.tolist() for a, b in zip(varied, other))


def test_languages_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    found = langid.identify(docs, langid.fit(docs)).join(docs, "doc_id").filter("held_out")
    right, n = found.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*")).head()
    assert n > 200 and right > 0.98
    assert langid.accepted(docs, langid.fit(docs)).count() > 990


def test_media_round_trips():
    rng = np.random.default_rng(0)
    image = rng.integers(0, 256, (5, 7, 3), np.uint8)
    assert (media.decode(media.encode_pnm(image)) == image).all() and (media.decode(media.encode_bmp(image)) == image).all()
    grey = image[:, :, 0]
    assert (media.decode(media.encode_pnm(grey)) == grey).all()
    assert (media.decode(b"P3 # c\n2 1\n255\n1 2 3 4 5 6") == np.array([[[1, 2, 3], [4, 5, 6]]])).all()
    assert (media.decode(b"P1\n3 1\n1 0 1") == np.array([[0, 255, 0]])).all()
    assert (media.decode(b"P4\n3 1\n\xa0") == np.array([[0, 255, 0]])).all()
    big = rng.random((12, 8))
    assert np.allclose(media.area_resize(big, 4, 4), big.reshape(4, 3, 4, 2).mean((1, 3)))
    assert np.allclose(media.area_resize(big, 5, 3).mean(), big.mean())


def test_media_values_by_hand(spark, odd, tmp_path):
    """Payloads, checks and features of stored images, computed anew from the texts; both forms occur."""
    want = {}
    for t in TEXTS:
        raw = (t or "").encode()
        full = raw + b" " * (max(192, -(-len(raw) // 192) * 192) - len(raw))
        image = np.frombuffer(full, np.uint8).reshape(-1, 64, 3)
        media_form = media.encode_bmp(image) if zlib.crc32(full) % 2 else media.encode_pnm(image)
        want[t] = (len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-16:]), len(media_form), hashlib.sha256(media_form).hexdigest())
    got = media.media_digests(odd).collect()
    assert {r["media_bytes"] - r["payload_bytes"] >= 54 for r in got} == {True, False}
    features: dict = {}
    for r in got:
        t = TEXTS[r["doc_id"]] if r["doc_id"] is not None else "no id"
        assert t == "no id" or tuple(r)[1:7] == want[t], t
        features.setdefault(t or "", set()).add(r["feature"])
    assert all(len(v) == 1 for v in features.values()) and len({x for v in features.values() for x in v}) > 5
    broken = spark.createDataFrame([(1, bytearray(b"P6 nonsense")), (2, None), (3, bytearray(media.encode_pnm(np.full((4, 4, 3), 7, np.uint8))))], "doc_id long, media binary")
    rows = {r["doc_id"]: r for r in media.write_tiles(broken, str(tmp_path / "tiles"), side=2).collect()}
    assert rows[1]["error"] and rows[2]["error"] and (np.load(io.BytesIO(rows[3]["npy"])) == np.full((2, 2, 3), 7)).all()


def test_tall_images_are_summed_in_bands():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 256, (media.BAND * 2 + 77, 6, 3), np.uint8)
    full = np.zeros((x.shape[0] + 1, 6, 3))
    np.cumsum(x, 0, out=full[1:])
    edge = np.arange(8) * (x.shape[0] / 7)
    lo = np.minimum(edge.astype(int), x.shape[0] - 1)
    rows = np.diff(full[lo] + (edge - lo)[:, None, None] * x[lo], axis=0)
    assert np.allclose(media.area_resize(x, 7, 3), rows.reshape(7, 3, 2, 3).sum(2) / (x.shape[0] / 7 * 2))


def test_token_files_by_the_library(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(BYTE_BPE)
    rng = random.Random(8)
    parts = [" ", "\n", "\t", "a", "b", "é", "ß", ".", "!", "'s", "<|endoftext|>", "日", "1", "\x00", "\x1c", "\u3000", "x y", "Word", "$$$"]
    texts = [x for x in TEXTS if x and len(x) < 1000] + ["a  b", " x", "x ", "a\tb c", "a \n b", "a <|endoftext|> b", "<|endoftext|> hi, you.", "don't  'll x", "a\x1c b c", "so, it is. Or, not.", "one.\nTwo!!\nthree &&& ", " ".join(f"w{k}." for k in range(3000))]
    texts += ["".join(rng.choice(parts) for _ in range(rng.randint(0, 60))) for _ in range(400)]
    assert t.encode("a <|endoftext|> b", add_special_tokens=False).ids == [64, 220, 50256, 275]
    docs = spark.createDataFrame([(k * 3, x) for k, x in enumerate(texts)][::-1], "doc_id long, text string")
    start = 0
    for r in sorted(tokenfiles.token_file_digests(docs, BYTE_BPE, shards=4).collect()):
        ids = t.encode(texts[r["doc_id"] // 3], add_special_tokens=False).ids + [2]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_a_reader_opens_one_frame_and_checks_it(tmp_path):
    path = tmp_path / "s.zst"
    with open(path, "wb") as f:
        w = tokenfiles.ShardWriter(f, 2)
        for k in range(50):
            w.add(k, np.full(3000, k, "<u2").tobytes())
        w.close()
    raw = bytearray(path.read_bytes())
    with open(path, "rb") as f:
        r = tokenfiles.ShardReader(f, len(raw))
        assert len(r.frames) > 3 and all((r.ids(k) == k).all() and len(r.ids(k)) == 3000 for k in (49, 0, 17))
    raw[int(r.frame_at[1]) + 12] ^= 1
    path.write_bytes(raw)
    with open(path, "rb") as f, pytest.raises(Exception):
        tokenfiles.ShardReader(f, len(raw)).frame(1)


def test_passages_inside_lines(spark):
    rng = random.Random(7)
    words = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n))
    passage, short = words(55), words(30)
    docs = {k: f"{words(rng.randint(20, 90))} {passage if k % 3 == 0 else short} {words(rng.randint(5, 60))}\n{words(30)}" for k in range(12)}
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    found = {r["doc_id"]: r for r in passages.repeated(df).collect()}
    assert set(found) == {3, 6, 9} and all(r["kept_doc_id"] == 0 and r["n_words"] == 55 for r in found.values())
    out = {r["doc_id"]: r["text"] for r in passages.remove_repeated(df).collect()}
    assert out[3] == docs[3].replace(" " + passage, "") and all(out[k] == docs[k] for k in docs if k not in found)


def test_mix_meets_targets(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    by = mixing.mix(docs).join(docs.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.first("target").alias("t"), F.sum("taken").alias("n"), F.max(F.col("taken") - 3 * F.col("size")).alias("over"))
    assert all(abs(r["t"] - r["n"]) <= 1 and r["over"] <= 0 for r in by.collect())


def test_license_labels(spark):
    texts = ["Licensed under the Apache License, Version 2.0.", "see CC BY-NC 4.0. Licensed under CC BY-NC 4.0", "All rights reserved", "a license", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: (r["base_labels"], r["labels"], r["n_base"], r["first_word"], r["last_word"]) for r in licenses.scan(df).collect()}
    assert got == {0: ("apache", "apache", 1, 3, 3), 1: ("cc-by", "cc-by,cc-by-nc", 2, 1, 8), 2: ("", "proprietary", 0, None, None), 3: ("", "", 0, None, None), 4: ("", "", 0, None, None)}


def test_notices_do_not_hide_each_other(spark):
    """Every pair of notices in one file, and all of them: each label that a notice has alone stays."""
    notices = [t if p in t else f"{p} {t}" for _, p, t in licenses.TEMPLATES]
    n = len(notices)
    texts = [*notices, *(f"{a} then {b}" for a in notices for b in notices), " then ".join(notices)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: set(r["labels"].split(",")) for r in licenses.scan(df).collect()}
    assert all(label in got[k] for k, (label, _, _) in enumerate(licenses.TEMPLATES))
    assert all(got[n + i * n + j] >= got[i] | got[j] for i in range(n) for j in range(n))
    assert got[n + n * n] == {label for label, _, _ in licenses.TEMPLATES}


def test_edited_passages(spark):
    """Near copies of 60 to 200 words, with words changed, left out or put in, between other text."""
    rng = random.Random(11)
    words = lambda n: ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n)]
    docs, spans = {}, {}
    for k in range(120):
        n, changes = ((60, 1), (80, 1), (98, 1), (200, 4))[k % 4]
        p, lead = words(n), words(rng.randint(0, 40))
        q = list(p)
        for c in range(changes, 0, -1):
            at = n * c // (changes + 1)
            q[at : at + 1] = ([words(1)[0]], [], [q[at], words(1)[0]])[k // 4 % 3]
        docs[k], docs[1000 + k] = " ".join(words(20) + p + words(20)), " ".join(lead + q + words(30))
        spans[1000 + k] = (k, len(lead), len(lead) + len(q))
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    got = {}
    for r in passages.repeated(df).collect():
        assert r["kept_doc_id"] == spans[r["doc_id"]][0] == r["cluster_id"] and r["jaccard"] >= 0.8
        got.setdefault(r["doc_id"], []).append((r["start_word"], r["end_word"]))
    for d, (k, s, e) in spans.items():  # all that is equal, and nothing that was changed
        own, kept = docs[d].split(), docs[k].split()
        assert min(x for x, _ in got[d]) == s and max(x for _, x in got[d]) == e
        assert sum(y - x for x, y in got[d]) == sum(w in set(kept) for w in own[s:e])
    assert brute_new_shingles(docs, [(d, x, y) for d, v in got.items() for x, y in v]) == 0


def brute_new_shingles(docs: dict, spans) -> int:
    """Shingles of removed words that no earlier document has."""
    grams = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    first: dict = {}
    for d in sorted(docs):
        for g in grams((docs[d] or "").lower().split()):
            first.setdefault(g, d)
    return sum(first[g] >= d for d, s, e in spans for g in grams(docs[d].lower().split()[s:e]))


def test_passages_by_brute_force(spark):
    """On given rows: no removed shingle is new, and repeats of 50 words are covered."""
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    docs = {r["doc_id"]: r["text"] for r in df.collect() if r["text"] is not None}
    words = {d: t.encode().lower().split() for d, t in docs.items()}
    spans = [(r["doc_id"], r["start_word"], r["end_word"]) for r in passages.repeated(df).collect()]
    assert brute_new_shingles({d: t.encode().lower().decode() for d, t in docs.items()}, spans) == 0
    covered = {d: np.zeros(len(w), bool) for d, w in words.items()}
    for d, s, e in spans:
        covered[d][s:e] = True
    seen, hit, total = {}, 0, 0
    for d in sorted(words):
        own = words[d]
        for i in range(len(own) - 49):
            if seen.setdefault(hash(tuple(own[i : i + 50])), d) != d:
                total += 1
                hit += covered[d][i : i + 50].all()
    assert total > 1000 and hit >= 0.99 * total, (hit, total)


def test_passages_of_ids_with_several_texts(spark):
    rng = random.Random(13)
    words = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n))
    p = words(60)
    rows = [(1, p), (2, p + " " + words(20)), (2, words(70)), (3, p + " " + words(10)), (3, p + " " + words(10)), (None, p), (5, None)]
    rows[4] = rows[3]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r["doc_id"], r["kept_doc_id"], r["start_word"], r["end_word"]) for r in passages.repeated(df).collect())
    assert got == [(2, 1, 0, 60), (3, 1, 0, 60)]
    left = sorted((r["doc_id"] or 0, len((r["text"] or "").split())) for r in passages.remove_repeated(df).collect())
    assert left == [(0, 60), (1, 60), (2, 20), (2, 70), (3, 10), (3, 10), (5, 0)]


def test_near_copies_by_brute_force(spark):
    """Classes of all pairs with a Jaccard similarity of 0.8, among copies with few and many changes, short texts and odd rows."""
    rng = random.Random(14)
    words = lambda n: ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n)]
    docs: dict = {}
    for k in range(40):
        base = words(rng.choice((6, 30, 100, 400)))
        for c in range(6):
            w = list(base)
            for _ in range(rng.randint(0, max(1, len(w) // 40))):
                w[rng.randrange(len(w))] = words(1)[0]
            docs[10 * k + c] = " ".join(w).upper() if c == 5 else " ".join(w)
    docs |= {1001: "", 1002: None, 1003: " \n", 1004: "two words", 1005: "Two\twords"}
    sets = {d: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if (w := (t or "").lower().split()) else set() for d, t in docs.items()}
    label = {d: d for d in docs}
    for _ in range(6):
        for a in docs:
            for b in docs:
                if a // 10 == b // 10 or a > 1000 < b:
                    x, y = sets[a], sets[b]
                    if not x and not y or len(x & y) >= 0.8 * len(x | y):
                        label[a] = label[b] = min(label[a], label[b])
    df = spark.createDataFrame([*docs.items(), (None, "no id"), (0, docs[0])], "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(df).collect()}
    wrong = [d for d in docs if got[d] != label[d]]
    assert all(got[d] >= label[d] for d in docs) and len(wrong) <= 0.02 * len(docs), wrong
    kept = simhash.distinct_documents(df)
    assert kept.columns == df.columns and sorted(r["doc_id"] for r in kept.collect() if r["doc_id"] is not None) == sorted(set(got.values()))
    assert kept.filter("doc_id is null").count() == 1 and simhash.near_copies(df.limit(0)).count() == 0


def test_near_copies_behind_failed_links(spark):
    """Fingerprints of a repeated phrase: all documents are candidates by the trees, and a copy's links to other documents fail; whole groups and groups in parts."""
    rng = random.Random(15)
    words = lambda n: ["".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n)]
    phrase, docs, label = words(21) * 30, {}, {}
    for k in range(12):
        tail = words(60)
        for c in range(3):
            docs[k + 100 * c], label[k + 100 * c] = " ".join([*phrase, *tail[:30], *words(c > 0), *tail[30:]]), k
    docs |= {900: "", 901: None}
    label |= {900: 900, 901: 900}
    df = spark.createDataFrame([*docs.items(), (5, "")], "doc_id long, text string")
    code = np.array([simhash.fingerprint(t) for t in docs.values()], np.uint64)[:36]
    assert (np.bitwise_count(code[:, None] ^ code[None, :]) <= 6).all()
    for part in (None, 300):
        got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(df, rows=40, recall=0.001, part=part).collect()}
        # document 5 has two texts, one of them empty, and so joins the empty ones
        assert got == label | {900: 5, 901: 5}


def test_near_copies_repeat_no_plan(spark, monkeypatch):
    """What a lookup reads more than once is materialised, so that the driver doesn't plan and track its making as often (17 exchanges in the result's plan before, 71 in all)."""
    exchanges, real = [], simhash.cut
    count = lambda df: df._jdf.queryExecution().executedPlan().toString().count("Exchange ")
    monkeypatch.setattr(simhash, "cut", lambda df: (exchanges.append(count(df)), real(df))[1])
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    last = count(simhash.near_copies(docs))
    assert last <= 4 and last + sum(exchanges) <= 56


def test_compared_by_all_pairs():
    from outerskew.llm.components import _forest

    rng = np.random.default_rng(16)
    base = [rng.choice(10**6, n, replace=False) for n in (40, 41, 60, 200) for _ in range(3)]
    sets = [np.unique(np.r_[x[rng.random(len(x)) > cut], rng.choice(10**6, 2)]) for x in base for cut in (0, 0.05, 0.1, 0.15)]
    component, side = np.array([k // 2 * 2 if k % 5 == 0 else k for k in range(len(sets))]), np.arange(len(sets)) % 2
    near = [(i, j) for i in range(len(sets)) for j in range(i) if len(np.intersect1d(sets[i], sets[j])) >= 0.8 * len(np.union1d(sets[i], sets[j]))]
    for at in (None, side):
        closed = lambda pairs: sorted(zip(*_forest(*np.array([*pairs, *enumerate(component.tolist())]).T)))
        got = simhash._compared(sets, component, at, 0.8)
        assert {(max(p), min(p)) for p in got} <= set(near) and len(near) > 20
        assert closed(got) == closed([(i, j) for i, j in near if at is None or at[i] != at[j]])


def test_short_lines_of_several_documents_stay(spark):
    """Two adjacent lines, each known from another document, are no passage; a passage among them is."""
    rng = random.Random(12)
    words = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n))
    docs, whole = {}, words(55)
    for k in range(40):
        a, b = words((26, 30, 36, 45)[k % 4]), words((26, 30, 36, 45)[k % 4])
        docs |= {2 * k: f"{words(30)} {a} {words(30)}", 2 * k + 1: f"{words(30)} {b} {words(30)}", 1000 + k: f"{words(20)} {a} {b} {words(20)}"}
    docs |= {500: f"{words(30)} {whole}", 2000: f"{whole} {words(30)}"}
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    assert [(r["doc_id"], r["kept_doc_id"], r["start_word"], r["end_word"]) for r in passages.repeated(df).collect()] == [(2000, 500, 0, 55)]
