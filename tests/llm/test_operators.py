"""Training-data operators against brute force, on odd rows: nulls, empty and long texts, ties, repeats, empty tables."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from tiergraph.llm import bpe, language, licences, media, minhash, mixing, passages, quality, repeats, sharding, suffixes, tokenfiles
from tiergraph.llm.queries import vocabulary

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, media string, ids string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(4)
    prose = lambda n: " ".join(rng.choice("the of and in that an house river stone light walk small every tion".split()) + rng.choice(["", "", ",", ".\n"]) for _ in range(n))
    texts = [prose(rng.randint(1, 300)) for _ in range(40)]
    shared = prose(150)
    texts += [texts[0], texts[0], texts[1] + " end", "", None, " \n\t ", "Ein kurzer Text.", "x" * 3000, prose(8000), shared + " a", "b " + shared, "<|endoftext|> É ß 日本 😀", "no words twice " * 40]
    langs = ["en", "de", None]
    out = [(k, t, langs[k % 3], ["s1", "s2", "s1", None][k % 4], None, "x", "y") for k, t in enumerate(texts)]
    return [*out, out[3], (None, texts[5], None, None, None, None, None)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def bag(df, *cols):
    return Counter(tuple(r[c] for c in cols) for r in df.collect())


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary())


def test_encoding_equals_the_library(docs, rows, none, library):
    want = Counter()
    for i, t, *_ in rows:
        ids = library.encode(t or "", add_special_tokens=False).ids
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        want[i, len(ids), sha(" ".join(map(str, ids))), sha(library.decode(ids, skip_special_tokens=False))] += 1
    assert bag(bpe.digests(docs, vocabulary()), "doc_id", "n_tokens", "ids_sha256", "decoded_sha256") == want
    coded = bpe.decode(bpe.encode(docs, vocabulary()), vocabulary()).where("doc_id = 46").first()
    assert coded["decoded"] == library.decode(list(coded["ids"]), skip_special_tokens=False)
    assert bpe.encode(none, vocabulary()).count() == 0


def test_speculation_is_verified(library):
    codec = bpe.Codec(bpe.Tables(open(vocabulary()).read()))
    rng = random.Random(9)
    words = ["".join(rng.choice(["th", "e", "in", "g", "er", "a", "tion", "é", "'s", "1", "!", "ß"]) for _ in range(rng.randint(1, 9))) for _ in range(3000)] + ["a" * k for k in range(1, 120)] + ["ΑΣ", "İx", "a\x1cb\x85c\xa0d"]
    assert codec.encode(pa.array(words)).to_pylist() == [e.ids for e in library.encode_batch(words, add_special_tokens=False)]
    assert 0 < codec.exact < codec.proposed


def test_code_points_follow_the_library(library):
    codec = bpe.Codec(bpe.Tables(open(vocabulary()).read()))
    points = [*range(0x1, 0x3000), *range(0xA000, 0xABFF), *range(0xF900, 0x10000), *range(0x10A00, 0x10B00), *range(0x1D400, 0x1D800, 3), *range(0x1F000, 0x20000, 7)]
    texts = ["a" + chr(c) + "b " + chr(c) + "1" + chr(c) for c in points]
    want = [e.ids for e in library.encode_batch(texts, add_special_tokens=False)]
    assert codec.encode(pa.array(texts)).to_pylist() == want


def test_token_files(docs, rows, none, library):
    got = tokenfiles.tokenize_to_files(docs, vocabulary()).orderBy("start").collect()
    ids = [(i, library.encode(t or "", add_special_tokens=False).ids + [1]) for i, t, *_ in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))]
    start = 0
    for r, (i, x) in zip(got, ids, strict=True):
        assert (r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) == (i, start, len(x), zlib.crc32(np.array(x, "<u4").tobytes()))
        start += len(x)
    assert tokenfiles.tokenize_to_files(none, vocabulary()).count() == 0


def test_media(docs, rows, none):
    got = {r["doc_id"]: r for r in media.media_digests(docs).collect()}
    for i, t, *_ in rows:
        p = media.pad((t or "").encode())
        assert (got[i]["n_bytes"], got[i]["payload_sha256"], got[i]["tail_crc32"]) == (len((t or "").encode()), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
    assert media.media_digests(none).count() == 0
    for n in [0, 1, 63, 64, 147, 162, 163, 164, 165, 176, 184, 16384, 16385, 140_000]:
        m = media.mux(media.pad(bytes(n)), n)
        d = media.demux(m)
        assert d["payload"] == media.pad(bytes(n)) and d["length"] == n and d["errors"] == 0 and d["rap"][0] == 0
    with pytest.raises(ValueError):
        media.demux(b"\x00" + m[1:])
    lost = m[: 188 * 4] + m[188 * 5 :]
    with pytest.raises(ValueError):
        media.demux(lost)


def jump(key, n):
    at, step = -1, 0
    while step < n:
        at = step
        key = (key * sharding.MULTIPLIER + 1) % 2**64
        step = int((at + 1) * (2.0**31 / ((key >> 33) + 1)))
    return at


def test_sharding(docs, rows, none, spark):
    got = sharding.shard_documents(docs, 16).collect()
    for r in got:
        key = xxhash.xxh64((-1 if r["doc_id"] is None else r["doc_id"]).to_bytes(8, "little", signed=True), seed=42).intdigest()
        assert (r["shard"], r["grown_shard"]) == (jump(key, 16), jump(key, 17)) and r["grown_shard"] in (r["shard"], 16)
    for s in {r["shard"] for r in got}:
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(sum(r["shard"] == s for r in got)))
    assert len(got) == len(rows) and sharding.shard_documents(none).count() == 0
    keys = spark.createDataFrame([("a", "x"), ("b", None), (None, "y")], "doc_id string, text string")
    assert {r["doc_id"]: r["shard"] for r in sharding.shard_documents(keys, 7).collect()} == {k: jump(xxhash.xxh64(v, seed=42).intdigest(), 7) for k, v in (("a", b"a"), ("b", b"b"), (None, (-1).to_bytes(8, "little", signed=True)))}
    many = spark.range(300).select("id", sharding.jump_hash(F.col("id"), 1000).alias("s")).collect()
    assert all(r["s"] == jump(r["id"], 1000) for r in many)


def test_near_duplicates(docs, rows, none, spark):
    for width in (4, 5):
        sets = []
        for _, t, *_ in rows:
            w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
            sets.append({tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set())
        root = list(range(len(rows)))
        find = lambda x: x if root[x] == x else find(root[x])
        for a in range(len(rows)):
            for b in range(a):
                if rows[a][0] is not None and rows[b][0] is not None and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                    root[find(a)] = find(b)
        least = {}
        for k, r in enumerate(rows):
            if r[0] is not None:
                least[find(k)] = min(least.get(find(k), r[0]), r[0])
        want = Counter((r[0], len(sets[k]), None if r[0] is None else least[find(k)]) for k, r in enumerate(rows))
        assert bag(minhash.near_duplicates(docs, width), "doc_id", "n_shingles", "component_id") == want
    assert minhash.near_duplicates(none).count() == 0


def test_family_of_copies_loses_no_link(spark):
    rng = random.Random(8)
    base = [f"w{k}" for k in range(160)]
    texts = []
    for k in range(140):
        w = list(base)
        for _ in range(rng.randint(0, 9)):
            w[rng.randrange(160)] = f"e{rng.randrange(12)}"
        texts.append(" ".join(w))
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sets = [{tuple(t.split()[k : k + 4]) for k in range(157)} for t in texts]
    label = list(range(len(texts)))
    for a in range(len(texts)):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]) and label[a] != label[b]:
                lo, hi = sorted((label[a], label[b]))
                label = [lo if x == hi else x for x in label]
    assert {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(d, 4, pivots=2, rare=3).collect()} == dict(enumerate(label))


def test_every_coordinate_fills():
    sets = np.sort(np.random.default_rng(1).integers(0, 2**63, 60).astype(np.uint64))
    s = minhash.sketches(sets, np.array([0, 1, 60, 60]))
    full = np.uint64(2**64 - 1)
    assert (s[:2] != full).all() and (s[2] == full).all()


def removed(texts, length):
    seen = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    for t in texts:
        gone = bytearray(len(t))
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                gone[i : i + length] = b"\1" * length
        yield bytes(b for b, g in zip(t, gone, strict=True) if not g), len(re.findall(b"\1+", bytes(gone)))


def test_repeats(docs, rows, none, spark, monkeypatch):
    texts = [(r[1] or "").encode() for r in rows]
    want = Counter((r[0], len(t), len(t) - len(k), n, hashlib.sha256(k).hexdigest()) for r, t, (k, n) in zip(rows, texts, removed(texts, 400), strict=True))
    cols = ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert bag(repeats.remove_repeats(docs, 400, digest=True), *cols) == want
    monkeypatch.setattr(repeats, "CROWD", 2)
    assert bag(repeats.remove_repeats(docs, 400, digest=True), *cols) == want
    assert repeats.remove_repeats(none).count() == 0
    lists = [WORD.findall(r[1] or "") for r in rows]
    seen = Counter(tuple(w[k : k + 51]) for w in lists for k in range(len(w) - 50))
    passages_ = Counter()
    for r, w in zip(rows, lists, strict=True):
        gone = bytearray(len(w) + 1)
        for k in range(len(w) - 50):
            if seen[tuple(w[k : k + 51])] > 1:
                gone[k : k + 51] = b"\1" * 51
        passages_[r[0], len(re.findall(b"\1+", bytes(gone))), sum(gone)] += 1
    both = repeats.remove_repeats(docs, 400, digest=True, words=51)
    assert bag(both, *cols) == want and bag(both, "doc_id", "n_passages", "n_passage_words") == passages_


def test_repeats_keep_other_columns(docs, rows, none, spark):
    odd = docs.where("doc_id in (0, 2, 40)").selectExpr("doc_id", "text body", "lang text", "1 th", "2 runs", "3 _c0", "4 kind", "5 _text", "6 `a b`")
    cut = repeats.remove_repeats(odd, 400, text="body")
    assert cut.columns == [*odd.columns, "n_bytes", "n_removed", "n_spans", "spans"]
    same = [c for c in odd.columns if c not in ("body", "a b")]
    assert bag(cut, *same) == bag(odd, *same) and {len(r["body"]) for r in cut.collect() if r["doc_id"] != 2} == {0}
    cut = passages.remove_passages(odd, 51, text="body")
    assert cut.columns == [*odd.columns, "n_removed"] and bag(cut, *same) == bag(odd, *same)


def test_passages_of_51_words(docs, rows, none, spark):
    import corpus_pipeline as p

    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrst") for _ in range(rng.randint(2, 6)))
    passage = " ".join(word() for _ in range(51))
    assert len(passage) < 300
    parts = [[word() for _ in range(80)] for _ in range(6)]
    texts = [" ".join(parts[0]) + " " + passage + " " + " ".join(parts[1]), " ".join(parts[2]) + "\n" + passage.replace(" ", "\n", 1) + "\n" + " ".join(parts[3]), " ".join(parts[4]) + " " + passage.rsplit(" ", 1)[0] + " other", " ".join(parts[5])]
    d = spark.createDataFrame([(k, t, "en", "a", len(t)) for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    got = {r["doc_id"]: r for r in p.repeats(spark, d, "").collect()}
    assert got[0]["text"].split() == parts[0] + parts[1] and got[1]["text"].split() == parts[2] + parts[3]
    assert got[2]["text"] == texts[2] and got[3]["text"] == texts[3] and all(r["n_chars"] == len(r["text"]) for r in got.values())
    for width in (3, 51):
        lists = [WORD.findall(r[1] or "") for r in rows]
        seen = Counter(tuple(w[k : k + width]) for w in lists for k in range(len(w) - width + 1))
        want = Counter()
        for r, w in zip(rows, lists, strict=True):
            gone = {k + j for k in range(len(w) - width + 1) if seen[tuple(w[k : k + width])] > 1 for j in range(width)}
            want[r[0], r[2], tuple(x for k, x in enumerate(w) if k not in gone)] += 1
        assert Counter((r["doc_id"], r["lang"], tuple(WORD.findall(r["text"]))) for r in passages.remove_passages(docs, width).collect()) == want
    assert passages.remove_passages(none).count() == 0


def test_suffix_array():
    rng = random.Random(3)
    for _ in range(400):
        s = [rng.randint(1, rng.choice([1, 2, 4])) for _ in range(rng.randint(0, 50))]
        assert suffixes.suffix_array(np.array(s, np.int64)).tolist() == sorted(range(len(s)), key=lambda i: s[i:])
        w = suffixes.repeated_windows(np.array(s, np.int64), 3)
        seen = Counter(tuple(s[i : i + 3]) for i in range(len(s) - 2))
        assert w.tolist() == [i + 3 <= len(s) and seen[tuple(s[i : i + 3])] > 1 for i in range(len(s))]


def test_language(none, spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = language.predicted(d).join(d.select("doc_id", "lang"), "doc_id")
    held = got.where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0]
    assert held >= 0.95
    odd = spark.createDataFrame([(1, None, None), (2, "", None), (3, "123 ...", None), (4, "the house", "en")], "doc_id long, text string, lang string")
    assert [r["lang_pred"] for r in language.predicted(odd.where("doc_id < 4")).orderBy("doc_id").collect()] == ["und"] * 3
    assert language.predicted(none).count() == 0


def test_every_language_is_learned(spark):
    rng = random.Random(2)
    letters = "abcdefghijklmnopqrstuvwxyz"
    words_ = {f"l{k:03d}": ["".join(rng.choice(letters) for _ in range(6)) for _ in range(3)] for k in range(70)}
    d = spark.createDataFrame([(n * 70 + k, " ".join(rng.choice(w) for _ in range(30)), lang) for k, (lang, w) in enumerate(words_.items()) for n in range(6)], "doc_id long, text string, lang string")
    model = language.train(d)
    assert model.langs == sorted(words_) and model.words == 2
    got = language.identify(d, model).collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 0.99 * len(got)


def test_language_scores_by_brute_force(spark):
    texts = ["The house, the river; stone!", "Das Haus und der Fluß 12", "été à la rivière", "ab", "x y z", "the the the the the the"]
    langs = ["en", "de", "fr", "en", "de", "en"]

    def grams(t):
        t = "".join(c if c.isalpha() and c.isascii() or ord(c) > 127 else " " for c in t.lower())
        b = (" " + " ".join(t.split()) + " ").encode()
        return [b[k : k + 4] for k in range(len(b) - 3)]

    number = lambda g: int.from_bytes(g, "big")
    got, edges = language.grams(pa.array(texts))
    assert [sorted(got[a:b].tolist()) for a, b in zip(edges, edges[1:], strict=False)] == [sorted(map(number, grams(t))) for t in texts]
    stored = {k: np.array(sorted({number(g) for t, x in zip(texts, langs, strict=True) if x == k for g in grams(t)}), np.uint32) for k in ("de", "en", "fr")}
    model = language.Model(["de", "en", "fr"], list(stored.values()))
    names, score = model.predict(pa.array(texts))
    for t, name, s in zip(texts, names, score.tolist(), strict=True):
        share = {k: np.isin([number(g) for g in grams(t)], v).mean() for k, v in stored.items()}
        assert s == pytest.approx(max(share.values()), abs=0.02) and share[name] == pytest.approx(max(share.values()), abs=0.02)


def test_language_odd_rows(spark, docs):
    model = language.train(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))
    odd = spark.createDataFrame([(1, "the house in the river " * 30_000, "q"), (2, "the house in the river", None), (2, "the house in the river", None), (None, "the house in the river", "x")], "doc_id long, text string, lang_pred string")
    got = language.identify(odd, model).collect()
    assert len(got) == 4 and len({r["lang_pred"] for r in got}) == 1 and len({r["score"] for r in got if r["doc_id"] != 1}) == 1
    assert language.identify(docs, model).columns == [*docs.columns, "lang_pred", "score"]


def test_quality(docs, rows, none):
    got = {r["doc_id"]: r for r in quality.quality(docs).collect()}
    for i, t, *_ in rows:
        w = WORD.findall(t or "")
        windows = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        twice = {k + j for k in range(len(w) - 4) if windows[tuple(w[k : k + 5])] > 1 for j in range(5)}
        lines = [x for x in (t or "").split("\n") if WORD.search(x)]
        r = got[i]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(twice))
        assert r["base_failed"] == (len(w) < 10 or 100 * len(twice) > 20 * len(w)) and not (r["base_failed"] and r["kept"])
    assert quality.quality(none).count() == 0


def test_divergence_by_brute_force(spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text", "lang")
    d = d.union(d.where("doc_id % 50 = 0")).union(spark.createDataFrame([(900, None, "en"), (901, "", None), (902, "zwölf " * 60, "xx")], "doc_id long, text string, lang string"))
    rows = [(r["doc_id"], r["text"] or "", r["lang"]) for r in d.collect()]
    lower = lambda t: [w.lower() for w in WORD.findall(t)]
    shape = lambda t: [len(re.findall(p, t)) for p in (r"[A-ZÀ-ÖØ-ÞŒŸ]", r"[0-9]", r"[#*$%&|<>]", r"[.,;:!?'\"()\[\]{}/_@-]", r"[\x20\x09-\x0D]")]
    hist = {i: [*s, len(t) - sum(s)] for i, t, _ in rows for s in [shape(t)]}
    count = Counter(x for *_, x in rows if x is not None)
    known = {k for k, n in count.items() if n >= 0.001 * sum(count.values())}
    cls, common, nw = {}, {}, {}
    for ref in [*known, None]:
        own = [(i, t) for i, t, x in rows if ref is None or x == ref]
        cls[ref] = np.sum([hist[i] for i, _ in own], axis=0)
        c = Counter(w for _, t in own for w in lower(t))
        common[ref], nw[ref] = sorted(c.items(), key=lambda v: (-v[1], v[0].encode()))[:24], sum(c.values())

    def js(p, q):
        p, q = np.array(p, float), np.array(q, float)
        if not p.sum() or not q.sum():
            return 0.0
        p, q = p / p.sum(), q / q.sum()
        part = lambda x: sum(a * np.log2(2 * a / (a + b)) for a, b in x if a > 0)
        return max(0.0, (part(zip(p, q, strict=True)) + part(zip(q, p, strict=True))) / 2) ** 0.5

    want = Counter()
    for i, t, x in rows:
        ref, w = x if x in known else None, lower(t)
        a = js(hist[i], cls[ref]) if len(t) >= 100 else 0.0
        top = [w.count(k) for k, _ in common[ref]]
        b = js([*top, len(w) - sum(top)], [*[n for _, n in common[ref]], nw[ref] - sum(n for _, n in common[ref])]) if len(w) >= 50 else 0.0
        want[i, round(a, 5), round(b, 5), len(w) >= 50 and not sum(top)] += 1
    got = quality.quality(d).collect()
    limit = lambda r: r["base_failed"] or r["js_class"] > 0.22 or r["js_words"] > 0.4
    assert Counter((r["doc_id"], round(r["js_class"], 5), round(r["js_words"], 5)) for r in got) == Counter(k[:3] for k in want.elements())
    none_of_them = {k[0] for k in want if k[3]}
    assert all(r["kept"] == (not limit(r) and r["doc_id"] not in none_of_them) for r in got)


def test_quality_finds_junk(spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    q = quality.quality(d).join(d.select("doc_id", "text"), "doc_id")
    assert q.where("text like '%###%' and n_words > 60 and kept").count() == 0
    labels = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    assert q.join(labels, "doc_id").where("quality = 1 and not kept and not base_failed").count() == 0


def test_common_words_alone_reject(spark):
    rng = random.Random(6)
    common = "the of and in that is to a for it".split()
    rare = ["".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(4)) for _ in range(400)]
    line = lambda share: " ".join(rng.choice(common if rng.random() < share else rare) for _ in range(120))
    texts = [line(0.35) for _ in range(60)] + [line(0), line(1)]
    q = quality.quality(spark.createDataFrame([(k, t, "en") for k, t in enumerate(texts)], "doc_id long, text string, lang string"), common=10)
    got = {r["doc_id"]: r for r in q.collect()}
    assert all(got[k]["kept"] for k in range(60))
    for k in (60, 61):
        assert not got[k]["kept"] and not got[k]["base_failed"] and got[k]["js_class"] <= 0.22 and got[k]["js_words"] < 0.75


def test_mixing(docs, rows, none):
    got = mixing.mix(docs).collect()
    assert len(got) == len(rows)
    total = Counter()
    for _, t, _, s, *_ in rows:
        total[s] += len(WORD.findall(t or ""))
    level, cap = 1.5 * sum(total.values()), set()
    order = sorted(total, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    while True:
        lam = (level - sum(2 * total[s] for s in cap)) / sum(weight[s] for s in order if s not in cap)
        new = {s for s in order if s not in cap and lam * weight[s] > 2 * total[s]}
        if not new:
            break
        cap |= new
    for s in order:
        own = [r for r in got if r["source"] == s]
        target = 2 * total[s] if s in cap else lam * weight[s]
        assert own[0]["target"] == pytest.approx(target) and own[0]["source_size"] == total[s]
        assert abs(sum(r["taken"] for r in own) - target) <= 0.05 * target + 10
        assert all(r["taken"] <= 2 * r["size"] for r in own)
    again = bag(mixing.mix(docs.repartition(5)), "doc_id", "source", "size", "copies")
    assert again == bag(mixing.mix(docs), "doc_id", "source", "size", "copies")
    assert mixing.mix(none).count() == 0


def test_licences(spark, none):
    body = "Plain prose of a document that says nothing of the kind, over and over, as prose does.\n"
    texts = [body, body + "Released under the MIT License.", "Licensed under the Apache License, Version 2.0.\n" + body, body + "This work is licensed under the GNU General Public License, version 3.\n" + body, "Licensed under CC BY-NC 4.0.", None, ""]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [r["licence"] for r in licences.scan(d).orderBy("doc_id").collect()]
    assert got == ["none", "mit", "apache-2.0", "gpl-3.0", "cc-by-nc", "none", "none"]
    model = licences.train(d)
    assert model.held_out_accuracy > 0.9
    assert licences.scan(none, model).count() == 0


def test_licence_scores_by_brute_force(spark):
    model = licences.train(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))
    lines = ["released under the MIT License", "Plain words of a text without any notice, over and over", "This work is licensed under a Creative Commons Attribution 4.0 International License."]
    clean = lambda t: "".join(" " if c in "\"'(),.:;!?[]{}<>*#$%&|_" else c for c in t)
    for line, found in zip(lines, model.scan(pa.array(lines)), strict=True):
        body, edges = licences.raw(pa.array([clean(line)], pa.string()))
        h = licences.word_hashes(body, edges)[0].tolist()
        mix = lambda a, b: licences.mixed(np.array([a * 0x9E3779B97F4A7C15 + b & (1 << 64) - 1], np.uint64))[0]
        two = [int(mix(a, b)) for a, b in zip(h, h[1:], strict=False)]
        three = [int(mix(a, b)) for a, b in zip(two, h[2:], strict=False)]
        x = np.array([g >> 48 for g in [*h, *two, *three]])
        z = (model.weights[x].sum(axis=0) / np.sqrt(len(x)) + model.bias) / model.temperature
        p = np.exp(z - z.max()) / np.exp(z - z.max()).sum()
        words = lambda t: clean(t).lower().split()
        runs = lambda w: {tuple(w[k : k + 3]) for k in range(len(w) - 2)}
        share = {f: max(len(runs(words(line)) & runs(words(t))) / len(runs(words(t))) for t in ts) for f, ts in licences.TEMPLATES.items()}
        if not found:
            assert max(share.values()) < 0.8 and p[1:].max() < model.least
        else:
            (_, family, score, own), = found
            assert share[family] >= 0.8 and own == pytest.approx(share[family]) and score == pytest.approx(p[1:].max(), abs=1e-4)


def test_licences_odd_rows(spark):
    notice = "Released under the MIT License."
    rows = [(1, notice), (1, notice), (None, notice), (2, "word " * 60_000 + "\n" + notice), (3, notice + "\n" + "Licensed under CC BY 4.0."), (4, "Licensed under CC BY 4.0.\n" + notice)]
    d = spark.createDataFrame([(*r, "x", "y") for r in rows], "doc_id long, text string, licence string, found string")
    got = licences.scan(d).collect()
    assert [r["licence"] for r in got[:4]] == ["mit"] * 4 and len(got) == 6
    assert {r["doc_id"]: sorted(x["family"] for x in r["found"]) for r in got[4:]} == {3: ["cc-by", "mit"], 4: ["cc-by", "mit"]}


def test_planted_notices(spark):
    prose = "Plain prose of a document that says nothing of the kind, over and over, as prose does."
    want = {
        "All rights reserved.": "proprietary",
        "Copyright 2021 the authors. All rights reserved.": "proprietary",
        "Released under the MIT License.": "mit",
        "Licensed under the Apache License, Version 2.0.": "apache-2.0",
        "This work is licensed under the GNU General Public License, version 3.": "gpl-3.0",
        "Licensed under CC BY-NC 4.0.": "cc-by-nc",
        "Copyright 2021. All rights reserved. Licensed under the MIT License.": "mit",
        "All rights reserved.\nReleased under the BSD License.": "bsd",
        "He said that all the rights are reserved for them.": "none",
    }
    d = spark.createDataFrame([(k, f"{prose}\n{t}\n{prose}") for k, t in enumerate(want)], "doc_id long, text string")
    assert [r["licence"] for r in licences.scan(d).orderBy("doc_id").collect()] == list(want.values())


WRAPPED = {
    "mit": """Permission is hereby granted, free of charge, to any person obtaining a
copy of this software and associated documentation files (the "Software"),
to deal in the Software without restriction, including without limitation""",
    "apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License"); you may
not use this file except in compliance with the License.""",
    "bsd": """Copyright (c) 2019, the authors. All rights reserved.
Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions
are met:""",
    "gpl-2.0": """This program is free software; you can redistribute it and/or modify it
under the terms of the GNU General Public License as published by the
Free Software Foundation; either version 2 of the License, or (at your
option) any later version.""",
    "gpl-3.0": """it under the terms of the GNU General Public License as published by
the Free Software Foundation, either version 3 of the License, or
(at your option) any later version.""",
    "lgpl": """under the terms of the GNU Lesser General Public License as published
by the Free Software Foundation; either version 2.1 of the License, or
(at your option) any later version.""",
    "mpl-2.0": """This Source Code Form is subject to the terms of the Mozilla
Public License, v. 2.0.""",
    "cc-by-sa": """This work is licensed under a Creative Commons
Attribution-ShareAlike 4.0 International License.""",
    "proprietary": "Copyright 2020. All rights\nreserved.",
}


def test_wrapped_notices(spark):
    prose = "Plain prose of a document that says nothing of the kind, over and over, as prose does."
    texts, want = [], []
    for family, t in WRAPPED.items():
        for mark in ("", "// ", " * ", "# ", "-- "):
            texts.append("\n".join([prose, *(mark + x for x in t.split("\n")), prose]))
            want.append(family)
    apart = WRAPPED["mit"].replace("\n", "\n\n" + prose + "\n\n")
    d = spark.createDataFrame(list(enumerate([*texts, apart])), "doc_id long, text string")
    got = licences.scan(d).orderBy("doc_id").collect()
    assert [r["licence"] for r in got[:-1]] == want and got[-1]["licence"] != "mit"
    assert got[0]["found"][0]["line"] == 1 and got[0]["found"][0]["share"] >= 0.8


WHOLE = {
    "mit": """MIT License

Copyright (c) 2020 The Authors

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.""",
    "bsd": """Copyright (c) 2020, The Authors
All rights reserved.

Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.""",
    "isc": """Permission to use, copy, modify, and/or distribute this software for any
purpose with or without fee is hereby granted, provided that the above
copyright notice and this permission notice appear in all copies.""",
    "gpl-3.0": """                    GNU GENERAL PUBLIC LICENSE
                       Version 3, 29 June 2007

 Everyone is permitted to copy and distribute verbatim copies
 of this license document, but changing it is not allowed.""",
    "apache-2.0": """   Licensed under the Apache License, Version 2.0 (the "License");
   you may not use this file except in compliance with the License.
   You may obtain a copy of the License at

       http://www.apache.org/licenses/LICENSE-2.0

   Unless required by applicable law or agreed to in writing, software
   distributed under the License is distributed on an "AS IS" BASIS,
   WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.""",
}


def test_whole_licence_texts(spark):
    d = spark.createDataFrame(list(enumerate(WHOLE.values())), "doc_id long, text string")
    assert [r["licence"] for r in licences.scan(d).orderBy("doc_id").collect()] == list(WHOLE)


def test_pipeline(spark):
    import corpus_pipeline as p

    out = p.run(spark, "/root/testdata/sf0.001")
    assert out.columns == ["doc_id", "lang", "source", "n_tokens", "ids"] and out.count() > 100
    d = spark.createDataFrame([(1, "one two three four five six", "en", "a", 3), (2, "one two three four five six", "en", "a", 3), (3, "...", "en", "a", 3), (1, "one two three four five six", "en", "a", 3)], "doc_id long, text string, lang string, source string, n_chars long")
    assert [r["doc_id"] for r in p.near_dedup(spark, d, "").orderBy("doc_id").collect()] == [1, 3]
    two = spark.createDataFrame([(1, "one two three four five six", "en", "a", 3), (1, "other words that share nothing at all", "en", "a", 3), (1, "one two three four five six", "de", "b", 3), (2, "ONE two three four five six", "en", "a", 3), (None, "x y", None, None, None), (4, None, None, None, None)], "doc_id long, text string, lang string, source string, n_chars long")
    got = p.near_dedup(spark, two, "")
    assert got.columns == two.columns and Counter((r["doc_id"], r["text"]) for r in got.collect()) == {(1, "one two three four five six"): 1, (1, "other words that share nothing at all"): 1, (None, "x y"): 1, (4, None): 1}
    assert {r["doc_id"] for r in p.language(spark, d, "").collect()} == {1, 2}


def test_pipeline_stages_on_odd_rows(spark, none):
    import corpus_pipeline as p

    clash = spark.createDataFrame([(1, "a b c", "en", None, None, 1, 2), (1, "a b c", "en", None, None, 1, 2), (2, None, None, "s", 3, 1, 2), (None, "", "en", "s", 3, None, 2), (3, "w " * 9000, "en", "s", 3, 1, 2)], "doc_id long, text string, lang string, source string, n_chars long, ids int, _size int")
    for name, stage in p.STAGES:
        assert stage(spark, none, "").count() == 0
        out = stage(spark, clash, "")
        assert out.count() >= 0 and (name == "encoding" or out.columns == clash.columns)
    assert p.repeats(spark, clash, "").count() == 5 and p.mixing(spark, clash, "").where("doc_id = 2").count() == 1
    coded = {r["doc_id"]: r for r in p.encoding(spark, clash, "").collect()}
    assert coded[2]["n_tokens"] == 0 and coded[3]["n_tokens"] == 9000
