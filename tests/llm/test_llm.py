import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from anchorann.llm import (
    ann_additive,
    components,
    embedding_dedup,
    language_id,
    license_scan,
    minhash_dedup,
    mixing,
    packing,
    quality,
    sharding,
    sst,
    tokens,
)
from anchorann.llm.queries import vocabulary

from ..conftest import DATA

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "thing word other " * 9_000
ODD = [
    (1, None, None, None, None),
    (2, "", "en", "a", 0),
    (3, "one", "en", "a", 3),
    (4, "one", None, "a", 3),
    (5, "Zwei Wörter  und \t mehr\nZeilen ", "de", None, 5),
    (6, LONG, "en", "b", len(LONG)),
    (6, LONG, "en", "b", len(LONG)),
    (7, "1234 !!! ***", "en", "b", 12),
    (None, "no id at all", "en", "c", 3),
    (8, "日本語 \U0001f600 éİ <|endoftext|> it's  'tis", "fr", "c", 3),
]


@pytest.fixture(scope="module")
def odd(spark):
    clash = [F.lit(0).alias(c) for c in ("size", "shard", "slot", "block", "component", "id", "key", "words", "run", "score", "copies", "sequence_id")]
    return spark.createDataFrame(ODD, DOCS).select("*", *clash).persist()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet").persist()


def word_list(text):
    return re.findall("[^\x20\x09-\x0d]+", text or "")


# tokens, tables, packing ----------------------------------------------------------------------------
@pytest.mark.parametrize(("name", "spaced"), [("byte_bpe_50k.json", True), ("word_bpe_49k.json", False)])
def test_ids_are_the_library_s(docs, name, spaced):
    encoder = tokens.WordEncoder(vocabulary(name), spaced)
    texts = [r["text"] for r in docs.limit(60).collect()] + [r[1] or "" for r in ODD]
    texts += ["a  b", " a", "a ", "\n\n a\n b", "x y  z", "a\x1cb \x85c", "don't you'll 'S '", "İstanbul Ǻ ǅ", "1² ½ªºµ", "tab\tx  ", " x  y"]
    want = encoder.tokenizer.encode_batch(texts, add_special_tokens=False)
    for text, packed, w in zip(texts, tokens.encode_all(encoder, texts), want, strict=True):
        assert np.frombuffer(packed, f"<u{encoder.width}").tolist() == w.ids, text[:80]


@pytest.mark.parametrize(("name", "spaced"), [("byte_bpe_50k.json", True), ("word_bpe_49k.json", False)])
def test_ids_of_any_characters_are_the_library_s(name, spaced):
    rng = random.Random(5)
    spaces = [" ", "  ", "\n", "\t", "\r", "\x0b", "\x0c", "\x1c", "\x1f", "\x85", "\xa0", "\u1680", "\u2003", "\u200a", "\u2028", "\u202f", "\u3000", "\ufeff"]
    some = lambda letters, most: "".join(rng.choice(letters) for _ in range(rng.randint(1, most)))

    def any_character():
        c = rng.randrange(rng.choice([0x250, 0x3000, 0x110000]))
        return chr(c) if not 0xD800 <= c <= 0xDFFF else "x"

    kinds = [
        lambda: some("abcdefghijklmnopqrstuvwxyzABCXYZ", 9),
        lambda: some("0123456789", 7),
        lambda: rng.choice(["'s", "'t", "'re", "'ve", "'m", "'ll", "'d", "'S", "'RE", "'", "''"]),
        lambda: some("!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~", 4),
        lambda: some("éèüöñçßÀÖØþÿĀıİŒœſẞµªº²½ǅǄ", 5),
        lambda: "".join(any_character() for _ in range(rng.randint(1, 4))),
    ]
    texts = ["".join(rng.choice(kinds)() + (rng.choice(spaces) if rng.random() < 0.3 else " " * rng.randint(0, 1)) for _ in range(rng.randint(0, 9))) for _ in range(4_000)]
    for base in [*range(0, 0x3400, 64), *range(0xF900, 0x20000, 256)]:
        block = [chr(c) for c in range(base, base + 64) if not 0xD800 <= c <= 0xDFFF]
        texts += ["".join(block), " ".join(block), "A" + "b C".join(block) + "z"]
    encoder = tokens.WordEncoder(vocabulary(name), spaced)
    want = encoder.tokenizer.encode_batch(texts, add_special_tokens=False)
    for text, packed, w in zip(texts, tokens.encode_all(encoder, texts), want, strict=True):
        assert np.frombuffer(packed, f"<u{encoder.width}").tolist() == w.ids, text


def test_tables_round_trip(spark, odd, tmp_path):
    path = f"file://{tmp_path}/t"
    manifest = sst.write(odd, path, vocabulary("word_bpe_49k.json"), False, 1)
    encoder = tokens.WordEncoder(vocabulary("word_bpe_49k.json"), False)
    want, start = [], 0
    rows = sorted(ODD, key=lambda r: (r[0] is not None, r[0] or 0))
    for r in rows:
        ids = encoder.tokenizer.encode(r[1] or "", add_special_tokens=False).ids + [1]
        want.append((r[0], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    got = sorted((tuple(r) for r in sst.read(manifest, path).collect()), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    assert got == want
    assert sst.read(sst.write(odd.where("false"), f"{path}e", vocabulary("word_bpe_49k.json"), False, 1), f"{path}e").count() == 0
    files, _ = sst.filesystem(path)
    for m in manifest.collect():
        with files.open_input_file(m["path"]) as f:
            reader = sst.Reader(f)
            scanned = list(reader.scan())
            for key, value in scanned:
                assert value in reader.get(key)
            assert len(reader.get(6)) == sum(k == 6 for k, _ in scanned)
            assert reader.get(99_999) == []


def test_table_blocks_and_search():
    import io

    out = io.BytesIO()
    writer = sst.Writer(out, 2)
    keys = sorted({int(x) for x in np.random.default_rng(1).integers(-(1 << 62), 1 << 62, 3_000)})
    for k in keys:
        writer.add(sst.key_of(k), (str(k) * 3).encode()[: abs(k) % 60 * 2])
    writer.close(len(keys))
    reader = sst.Reader(out)
    assert len(reader.index) > 1 and [k for k, _ in reader.scan()] == keys
    for k in keys[::37]:
        assert reader.get(k) == [(str(k) * 3).encode()[: abs(k) % 60 * 2]]
    assert sum(reader.may_hold(sst.key_of(k + 1)) for k in keys) < 0.05 * len(keys)


def test_packing(odd):
    rows = [tuple(r) for r in packing.pack(odd, vocabulary("byte_bpe_50k.json"), size=64, keep_ids=True).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "ids").collect()]
    encoder = tokens.WordEncoder(vocabulary("byte_bpe_50k.json"), True)
    want = Counter()
    for r in ODD:
        ids = encoder.tokenizer.encode(r[1] or "", add_special_tokens=False).ids + [2]
        for p, (start, n) in enumerate(packing.cut(len(ids), 64)):
            want[r[0], p, start, n, zlib.crc32(np.array(ids[start : start + n], "<u4").tobytes())] += 1
    assert Counter(r[:5] for r in rows) == want
    assert all(zlib.crc32(r[7]) == r[4] for r in rows)
    bins: dict = {}
    for r in rows:
        bins.setdefault(r[5], []).append((r[6], r[3]))
    for places in bins.values():
        at = 0
        for offset, n in sorted(places):
            assert offset == at
            at += n
        assert at <= 64
    assert len(bins) <= -(-sum(r[3] for r in rows) // 64) + 1
    assert packing.pack(odd.where("false"), vocabulary("byte_bpe_50k.json")).count() == 0


def test_swaps_empty_bins():
    lengths = [6, 6, 4, 4, 5, 5]
    loose = [[0, 2], [1, 3], [4], [5]]
    assert len(packing.improve(loose, lengths, 10)) == 3
    # 7+3 | 6+2 | 5+4 and 3 alone: one for one frees the last bin
    assert len(packing.improve([[0, 1], [2, 3], [4, 5], [6]], [7, 2, 6, 2, 5, 3, 4], 10)) == 3
    rng = np.random.default_rng(5)
    many = rng.integers(1, 1024, 2_000).tolist()
    bins = packing.improve(packing.best_fit(many, 1024), many, 1024)
    assert sorted(i for b in bins for i in b) == list(range(2_000))
    assert all(sum(many[i] for i in b) <= 1024 for b in bins)
    assert len(bins) <= 1.03 * (-(-sum(many) // 1024))


def helps(giver: list[int], taker: list[int], size: int) -> bool:
    """Whether a move or an exchange of at most three pieces fills the taker further."""
    pairs = lambda x: [a + b for i, a in enumerate(x) for b in x[i + 1 :]]
    cases = [(giver, [0, *taker, *pairs(taker)]), (pairs(giver), taker)]
    return any(0 < g - b <= size - sum(taker) for gives, backs in cases for g in gives for b in backs)


def test_swaps_end_at_a_local_optimum():
    rng = np.random.default_rng(7)
    for low, high, n, most in ((250, 521, 8_192, 3_300), (20, 60, 300, 300), (1, 90, 120, 120)):
        size = 1024 if n > 1_000 else 100
        lengths = rng.integers(low, high, n).tolist()
        bins = packing.improve(packing.best_fit(lengths, size), lengths, size)
        assert sorted(i for b in bins for i in b) == list(range(n))
        assert len(bins) <= most
        fills = [[lengths[i] for i in b] for b in bins if sum(lengths[i] for i in b) < size]
        if len(bins) > -(-sum(lengths) // size) and n < 1_000:
            assert not any(helps(g, t, size) for g in fills for t in fills if g is not t and sum(g) <= sum(t))


# near duplicates ------------------------------------------------------------------------------------
def brute_components(texts: dict, words: int):
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    sets = {}
    for i, t in texts.items():
        w = word_list((t or "").translate(low))
        sets[i] = frozenset(zip(*(w[k:] for k in range(words)), strict=False)) if len(w) >= words else frozenset([tuple(w)] if w else [])
    parent = {i: i for i in texts}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(texts)
    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            common = len(sets[i] & sets[j])
            if common and 100 * common >= 80 * (len(sets[i]) + len(sets[j]) - common):
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_near_duplicates_are_exact(spark):
    rng = np.random.default_rng(2)
    base = [f"w{x}" for x in rng.integers(0, 500, 120)]
    texts = {0: " ".join(base), 1: None, 2: "", 3: "One two", 4: "one  TWO", 5: "one two three"}
    for i in range(10, 90):  # copies at all distances around the threshold, and chains
        words = list(base if i < 50 else texts[i - 1].split())
        for _ in range(int(rng.integers(1, 12))):
            words[int(rng.integers(len(words)))] = f"x{rng.integers(1_000)}"
        texts[i] = " ".join(words)
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string").withColumn("id", F.lit(1))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash_dedup.near_duplicates(df, words=2).collect()}
    assert got == brute_components(texts, 2)


def test_near_duplicates_of_documents(docs):
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    rows = minhash_dedup.near_duplicates(docs, words=2).collect()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows} == brute_components(texts, 2)
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in rows)
    assert minhash_dedup.near_duplicates(docs.where("false")).count() == 0


def test_odd_rows_of_near_duplicates(odd):
    rows = minhash_dedup.near_duplicates(odd, words=2).collect()
    assert len(rows) == 10
    got = {r["doc_id"]: r for r in rows}
    assert got[4]["component_id"] == 3 and got[1]["n_shingles"] == got[2]["n_shingles"] == 0 and got[1]["kept"]


def test_long_texts_are_hashed_in_parts(monkeypatch):
    rng = np.random.default_rng(1)
    text = " ".join("x" * int(n) + str(n) for n in rng.integers(1, 300, 500)) + "  " + "Ab" * 5_000 + " \n end" + "Z" * 3_000
    whole = minhash_dedup.hashes_by_text(["a b", text, "", text + " "])
    monkeypatch.setattr(minhash_dedup, "PART", 700)
    parts = minhash_dedup.hashes_by_text(["a b", text, "", text + " "])
    assert np.array_equal(whole[0], parts[0]) and np.array_equal(whole[1], parts[1])
    assert [len(x) for x in minhash_dedup.shingle_sets(["a b", text, "", None], 2)] == [1, len(set(zip(word_list(text.lower()), word_list(text.lower())[1:], strict=False))), 0, 0]


def test_signature_retrieval_is_guaranteed():
    assert minhash_dedup.miss_rate(0.8) < 2e-6
    rng = np.random.default_rng(3)
    a = rng.integers(0, 1 << 16, minhash_dedup.CODES).astype(np.uint64)
    for _ in range(200):
        b = a.copy()
        at = rng.permutation(minhash_dedup.CODES)[: minhash_dedup.RADIUS]
        b[at] ^= np.uint64(1)
        assert set(minhash_dedup.entries(a)) & set(minhash_dedup.entries(b))
    assert len(minhash_dedup.entries(a)) == minhash_dedup.entries_per_class()


def test_components_of_chains_and_stars(spark):
    links = [(i, i + 1) for i in range(1, 60)] + [(100, i) for i in range(101, 160)] + [(300, 299), (299, 300), (7, 7)]
    got = {r["node"]: r["component"] for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got[i] == 1 for i in range(1, 61)) and all(got[i] == 100 for i in range(100, 160)) and got[300] == got[299] == 299


def vectors_with_copies(spark):
    rng = np.random.default_rng(4)
    rows, i = [], 0
    for label in (0, 1, None):
        for _ in range(40):
            x = rng.standard_normal(16)
            for step in range(int(rng.integers(1, 5))):
                rows.append((i, [float(v) for v in np.float32(x * (step + 1))], label))
                i += 1
                x = x + 0.05 * rng.standard_normal(16)
    rows += [(i, rows[0][1], 0), (i + 1, rows[0][1], 0), (i + 2, None, 0), (i + 3, [0.0] * 16, 0), (i + 4, [float("nan")] + [1.0] * 15, 0), (i + 5, [None] + [1.0] * 15, 0), (i + 6, [float("inf")] * 16, 0), (None, rows[0][1], 0)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("cell", F.lit(1)), rows


def test_embedding_links_are_exact(spark):
    df, rows = vectors_with_copies(spark)
    good = [(i, np.array(v, np.float64), lab) for i, v, lab in rows if i is not None and v and lab is not None and None not in v and np.isfinite(v).all() and any(v)]
    near = {i: set() for i, _, _ in rows}
    for i, v, a in good:
        for j, w, b in good:
            if i < j and a == b and v @ w / np.linalg.norm(v) / np.linalg.norm(w) >= 0.98:
                near[i].add(j)
                near[j].add(i)
    comp = {i: i for i, _, _ in rows}
    for _ in rows:
        for i in near:
            comp[i] = min([comp[i], *(comp[j] for j in near[i])])
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in embedding_dedup.near_duplicates(df).collect()}
    assert got == {i: (len(near[i]), comp[i], comp[i] == i) for i, _, _ in rows}
    part = embedding_dedup.near_duplicates(df, target_recall=0.9).agg(F.sum("n_links")).first()[0]
    assert 0.8 * sum(map(len, near.values())) <= part <= sum(map(len, near.values()))
    assert embedding_dedup.near_duplicates(df.where("false")).count() == 0


def test_additive_search(spark):
    df, rows = vectors_with_copies(spark)
    good = {i: np.array(v, np.float64) for i, v, _ in rows if i is not None and v and None not in v and np.isfinite(v).all() and any(v)}
    asked = df.where("vec_id % 20 = 0")
    got = {}
    for r in ann_additive.search(df, asked, k=7, shortlist=1.0).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["vec_id"], round(r["score"], 9))
    for q in (i for i in good if i % 20 == 0):
        want = sorted(((round(-(good[q] @ v), 9), j) for j, v in good.items() if j != q))[:7]
        assert [got[q][k + 1] for k in range(7)] == [(j, -s) for s, j in want]
    assert set(got) == {i for i in good if i % 20 == 0}
    assert ann_additive.search(df.where("false"), asked).count() == 0


def test_additive_codes_and_recall(spark):
    rows = spark.read.parquet(f"{DATA}/embeddings.parquet")
    x = np.array([r["embedding"] for r in rows.collect()], np.float32)
    books = ann_additive.fit(x, books=8)
    codes, norms = ann_additive.encode(x, books, beam=4)
    back = sum(books[m][codes[:, m]] for m in range(8))
    assert np.allclose((back**2).sum(1), norms, atol=1e-3)
    greedy = sum(books[m][ann_additive.encode(x, books, beam=1)[0][:, m]] for m in range(8))
    assert ((x - back) ** 2).sum() <= ((x - greedy) ** 2).sum()
    ids = [r["vec_id"] for r in rows.collect()]
    found = {}
    for r in ann_additive.search(rows, rows.where("vec_id % 20 = 0"), k=20).collect():
        found.setdefault(r["query_id"], set()).add(r["vec_id"])
    assert recall(found, ids, x) >= 0.9


def recall(found, ids, x):
    hit, ids, x = 0, np.array(ids), x.astype(float)
    for q, got in found.items():
        near = ids[np.argsort(-np.where(ids == q, -np.inf, x @ x[ids == q][0]))[:20]]
        hit += len(got & set(near.tolist()))
    return hit / (20 * len(found))


def test_additive_search_over_many_blocks(spark, monkeypatch):
    """Recall of the shipped settings where vectors have no clusters and the codes are far from exact."""
    rng = np.random.default_rng(6)
    x = rng.standard_normal((6_000, 48)).astype(np.float32)
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>").persist()
    for block in (ann_additive.BLOCK, 1_000):
        monkeypatch.setattr(ann_additive, "BLOCK", block)
        found = {}
        for r in ann_additive.search(rows, rows.where("vec_id % 20 = 0"), k=20).collect():
            found.setdefault(r["query_id"], set()).add(r["vec_id"])
        assert len(found) == 300 and recall(found, list(range(6_000)), x) >= 0.9


def test_vectors_of_other_lengths_meet_their_own(spark):
    rng = np.random.default_rng(9)
    rows = [(i, rng.standard_normal(8).tolist()) for i in range(60)] + [(i, rng.standard_normal(3).tolist()) for i in range(60, 90)] + [(200, [1.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {}
    for r in ann_additive.search(df, df.where("vec_id % 20 = 0"), k=5, shortlist=1.0).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"]))
    x = dict(rows)
    for q in (0, 20, 40, 60, 80):
        want = sorted((-float(np.dot(x[q], v)), j) for j, v in rows if j != q and len(v) == len(x[q]))[:5]
        assert [v for _, v in sorted(got[q])] == [j for _, j in want]
    assert 200 not in got


# classifiers ----------------------------------------------------------------------------------------
def test_languages(docs, odd):
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    profiles = language_id.learn(docs.where(~held), "doc_id", "text", "lang")
    got = language_id.predict(docs.where(held), profiles, keep=["doc_id", "lang"]).collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) >= 0.95
    rows = {r["doc_id"]: r for r in language_id.predict(odd, profiles).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (1, 2, 7))
    assert all(0 <= r["score"] <= 1 for r in rows.values()) and rows[6]["lang_pred"] in profiles
    assert {r["lang_pred"] for r in language_id.predict(odd, {}).collect()} == {"und"}
    assert language_id.learn(docs.where("false"), "doc_id", "text", "lang") == {}


def brute_grams(text):
    """n-grams and their counts; an n-gram is (length, hash), the hash from whole numbers alone."""
    out = Counter()
    word = ""
    for ch in (text or "").lower() + " ":
        if ch.isalpha():
            word += ch
            continue
        codes = [0, *map(ord, word), 0]
        spread = [(c + 1) * 0xD1B54A32D192ED03 % (1 << 64) for c in codes]
        out.update(spread[1:-1])
        for n in range(2, 5):
            for i in range(len(codes) - n + 1) if word else ():
                h = spread[i]
                for x in spread[i + 1 : i + n]:
                    h = (h * 0x9E3779B97F4A7C15 + x) % (1 << 64)
                out[h ^ n] += 1
        word = ""
    return out


def brute_languages(texts, learned_from):
    """(language, score) of each text by distances of ranks, profiles as lists."""
    top = lambda counts: [g for g, _ in sorted(counts.items(), key=lambda x: (-x[1], x[0]))[: language_id.TOP]]
    sums: dict = {}
    for lang, text in learned_from:
        sums.setdefault(lang, Counter()).update(brute_grams(text))
    profiles = {lang: {g: r for r, g in enumerate(top(c))} for lang, c in sorted(sums.items()) if c}
    out = []
    for text in texts:
        own = top(brute_grams(text))
        if not own or not profiles:
            out.append(("und", 0.0))
            continue
        far = {lang: sum(abs(p[g] - r) if g in p else language_id.TOP for r, g in enumerate(own)) for lang, p in profiles.items()}
        best = min(far, key=lambda x: (far[x], x))
        out.append((best, 1 - far[best] / (language_id.TOP * len(own))))
    return out


def test_languages_against_brute_force(spark, docs, odd):
    for df in (docs, odd.select("doc_id", "text", "lang")):
        rows = df.select("doc_id", "text", "lang").collect()
        profiles = language_id.learn(df, "doc_id", "text", "lang")
        got = Counter((r["text"], r["lang_pred"], round(r["score"], 9)) for r in language_id.predict(df, profiles, keep=["text"]).collect())
        want = brute_languages([r["text"] for r in rows], [(r["lang"], r["text"]) for r in rows if r["lang"] is not None and r["text"] is not None])
        assert got == Counter((r["text"], lang, round(score, 9)) for r, (lang, score) in zip(rows, want, strict=True))


def test_a_kept_text_is_sent_once(docs):
    plan = lambda keep: language_id.predict(docs, {"x": [1]}, keep=keep)._jdf.queryExecution().optimizedPlan().toString()
    assert "__text" not in plan(["doc_id", "text"]) and "__text" in plan(["doc_id"])


def test_other_stages_drop_what_encoding_left_in_a_worker():
    encoder = tokens.encoder_of(vocabulary("byte_bpe_50k.json"), True)
    assert list(encoder.encode(["one word"])) and tokens._ENCODERS
    tokens.relieve()
    assert not tokens._ENCODERS


def test_a_dirty_language_column_is_learned_from(spark, docs, monkeypatch):
    noise = spark.range(300).select((F.col("id") + 10_000).alias("doc_id"), F.concat(F.lit("noise "), F.col("id")).alias("text"), F.concat(F.lit("x"), F.col("id")).alias("lang"))
    dirty = docs.select("doc_id", "text", "lang").unionByName(noise)
    monkeypatch.setattr(language_id, "MOST_LANGUAGES", 50)
    profiles = language_id.learn(dirty, "doc_id", "text", "lang")
    assert len(profiles) == 50 and set(profiles) > {"en", "fr", "de", "es"}
    got = language_id.predict(docs, profiles, keep=["lang"]).collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) >= 0.95


def test_long_texts_are_counted_whole(monkeypatch):
    text = "Some words, andmore wörds; " * 500
    whole = language_id.counted(text)
    monkeypatch.setattr(language_id, "PART", 1_000)
    parts = language_id.counted(text)
    assert np.array_equal(whole[0], parts[0]) and np.array_equal(whole[1], parts[1])


def test_profiles_by_hand():
    keys, counts = language_id.counted("ab ab")
    assert counts.sum() == 4 + 6 + 4 + 2 and len(keys) == 2 + 3 + 2 + 1


def test_quality(spark, docs, odd):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    got = quality.classify(big, labels, train_on=~held).join(labels, "doc_id").where(held).collect()
    assert np.mean([(r["posterior"] >= 0.5) == (r["quality"] == 1) for r in got]) >= 0.9
    assert quality.classify(odd, labels).count() == len(ODD)
    nothing = quality.classify(odd, labels.where("false")).collect()
    assert all(abs(r["posterior"] - 0.5) < 0.1 for r in nothing)
    assert quality.classify(big.where("false"), labels).count() == 0


def brute_posteriors(rows, labels):
    """rows (id, text, site, path), labels id -> 0 or 1; posteriors in the order of the rows."""
    logit = lambda p: np.log(p / (1 - p))
    texts: dict = {}
    for i, t, *_ in rows:
        if i in labels:
            texts[i] = min([x for x in (t, texts.get(i, t)) if x is not None], default=None)
    x = np.array([quality.features(t).astype(np.float32) for t in texts.values()], float)
    y = np.array([labels[i] for i in texts], float)
    weights, base = (quality.fit(x, y), y.mean()) if len(y) and 0 < y.sum() < len(y) else (np.zeros(263), 0.5)
    raw = [float(np.clip(quality.features(t) @ weights, -30, 30)) for _, t, *_ in rows]
    vote = [float(labels.get(i, 1 / (1 + np.exp(-z)))) for (i, *_), z in zip(rows, raw, strict=True)]
    sites, paths = {}, {}
    for (_, _, site, path), v in zip(rows, vote, strict=True):
        for table, key in ((sites, site), (paths, (site, path))):
            s, n = table.get(key, (0.0, 0))
            table[key] = (s + v, n + 1)
    rate = (sum(vote) + 1) / (len(vote) + 2)

    def strength(groups):  # (s, n, centre)
        spread = sum((n - 1) * (s / n - c) ** 2 for s, n, c in groups)
        chance = sum((n - 1) * c * (1 - c) / n for s, n, c in groups)
        total = sum((n - 1) * c * (1 - c) for s, n, c in groups)
        between = (spread - chance) / total if total > 0 else 0
        return min(max((1 - between) / between, 2), 2_000) if between > 0 else 2_000

    k1 = strength([(s, n, rate) for s, n in sites.values()])
    centre = {site: (k1 * rate + s) / (k1 + n) for site, (s, n) in sites.items()}
    k2 = strength([(s, n, centre[site]) for (site, _), (s, n) in paths.items()])
    out = []
    for (_, _, site, path), z, v in zip(rows, raw, vote, strict=True):
        s, n = sites[site]
        of_site = (k1 * rate + s - v) / (k1 + n - 1)
        s, n = paths[site, path]
        of_path = min(max((k2 * of_site + s - v) / (k2 + n - 1), 1e-6), 1 - 1e-6)
        out.append(1 / (1 + np.exp(-(z - logit(base) + logit(of_path)))))
    return out


def test_posteriors_against_brute_force(spark, docs):
    labels = spark.read.parquet(f"{DATA}/labels.parquet")
    known = {r["doc_id"]: r["quality"] for r in labels.collect()}
    clash = docs.withColumn("y", F.lit(1)).withColumn("l_id", F.lit(2)).withColumn("t", F.lit("x")).withColumn("l", F.lit(0))
    rows = docs.select("doc_id", "text", "source", "lang").collect()
    got = {r["doc_id"]: r["posterior"] for r in quality.classify(clash, labels).collect()}
    want = brute_posteriors([tuple(r) for r in rows], known)
    assert max(abs(got[r["doc_id"]] - w) for r, w in zip(rows, want, strict=True)) < 1e-5
    # repeated documents, null sites and labels of one kind
    odd_rows = [(1, "a b", None, "p"), (1, "a b", None, "p"), (2, None, "s", None), (3, "", "s", "p"), (None, "x y", "s", "p")]
    df = spark.createDataFrame(odd_rows, "doc_id long, text string, source string, lang string")
    found = sorted(r["posterior"] for r in quality.classify(df, labels.where("false")).collect())
    assert np.allclose(found, sorted(brute_posteriors(odd_rows, {})), atol=1e-9)


def test_hosts_and_paths_of_pages(spark):
    urls = {
        "https://www.Example.com:8080/en/a/b?x=1#y": ("example.com", "/en/"),
        "http://user:pw@m.example.net": ("m.example.net", "/"),
        "//example.org./only": ("example.org", "/"),
        "example.org/a/": ("example.org", "/a/"),
        "https:///nothing": (None, None),
        "": (None, None),
        None: (None, None),
    }
    site, path = quality.site_and_path(F.col("url"))
    got = spark.createDataFrame([(u,) for u in urls], "url string").select("url", site, path).collect()
    assert {r[0]: (r[1], r[2]) for r in got} == urls
    pages = spark.read.parquet(f"{DATA}/pages.parquet").select("page_id", F.col("html").alias("text"), site.alias("host"), path.alias("path"))
    labels = pages.select("page_id", (F.col("page_id") % 2).alias("quality"))
    out = quality.classify(pages, labels, id_col="page_id", site_col="host", path_col="path")
    assert out.where("posterior > 0 AND posterior < 1").count() == pages.count() and pages.where("host IS NULL").count() == 0


def test_sparse_sites_are_shrunk(spark):
    rows = [(i, f"text number {i}", "big" if i < 300 else f"s{i}", "p", 0) for i in range(320)]
    df = spark.createDataFrame(rows, DOCS.replace("n_chars", "n").replace("lang", "path").replace("source", "site")).select("doc_id", "text", F.col("path").alias("source"), F.col("site").alias("lang"))
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(320)], "doc_id long, quality int")
    got = {r["doc_id"]: r for r in quality.classify(df, labels).collect()}
    assert all(0.4 < got[i]["path_rate"] < 0.85 for i in range(320))


# licenses, shards, mix --------------------------------------------------------------------------------
def test_license_scan(spark, odd):
    gpl = license_scan.LICENSES["gpl-3.0"]
    filler = "lorem ipsum dolor sit amet consetetur sadipscing elitr sed diam nonumy eirmod"
    texts = [filler + " " + gpl + " " + filler, gpl.upper(), gpl.replace("General", "Special"), filler, None, "", "mit license", (filler + " ") * 300 + gpl + " Released under the MIT License."]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").withColumn("words", F.lit(1)).withColumn("run", F.lit(1))
    rows = license_scan.scan(df).collect()
    got = {(r["doc_id"], r["template_id"]): r for r in rows}
    assert set(got) == {(0, "gpl-3.0"), (1, "gpl-3.0"), (7, "gpl-3.0"), (7, "mit")}
    assert got[0, "gpl-3.0"]["start_word"] == 12 and got[0, "gpl-3.0"]["n_words"] == 12 and got[7, "gpl-3.0"]["start_word"] == 3600
    assert license_scan.scan(odd).count() == 0 and license_scan.scan(df.where("false")).count() == 0
    assert license_scan.band_probability(1.0) > 0.9999 and license_scan.band_probability(0.8) > 0.999
    with pytest.raises(ValueError):
        license_scan.scan(df, {"none": " ... "})


def test_license_templates_of_any_number_and_length(spark, monkeypatch):
    rng = np.random.default_rng(8)
    prose = lambda n: " ".join(f"v{x}" for x in rng.integers(0, 3_000, n))
    long, other = prose(6_000), prose(1_500)
    changed = long.split()
    for i in rng.integers(0, 6_000, 120):
        changed[i] = "changed"
    texts = [prose(900) + " " + long + " " + prose(900), " ".join(changed), other + " SPDX-License-Identifier: MIT", " ".join(long.split()[:4_000]), "spdx license identifier apache"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    templates = {"long": long, "other": other, "spdx-mit": "SPDX-License-Identifier: MIT", "word": "changed"}
    want = {(0, "long"): (900, 6_000), (1, "long"): None, (2, "other"): (0, 1_500), (2, "spdx-mit"): (1_500, 4), (1, "word"): None}
    for most in (1_000, 1):
        monkeypatch.setattr(license_scan, "PASS_TEMPLATES", most)
        got = {(r["doc_id"], r["template_id"]): (r["start_word"], r["n_words"]) for r in license_scan.scan(df, templates).collect()}
        assert set(got) == set(want) and all(v is None or got[k] == v for k, v in want.items())
    # one line over and over, and a template within it: bounded work a place
    line = "released under the mit license of the house "
    again = spark.createDataFrame([(0, line * 20_000)], "doc_id long, text string")
    assert [r["containment"] for r in license_scan.scan(again, {"line": line}).collect()] == [1.0]


def test_full_license_texts(spark):
    folder = "/usr/share/common-licenses"
    try:
        templates = {k: v for k, v in license_scan.read_templates(spark, f"file://{folder}/*-[23]*").items() if k in ("GPL-3", "Apache-2", "GPL-2")}
    except Exception:  # noqa: BLE001
        templates = {}
    if not templates:
        pytest.skip("no license texts on this machine")
    df = spark.createDataFrame([(i, "before\n" + t + "\nafter it") for i, t in enumerate(templates.values())], "doc_id long, text string")
    assert {(r["doc_id"], r["template_id"]) for r in license_scan.scan(df, templates).collect()} == set(enumerate(templates))


def test_license_scan_against_all_windows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = {(r["doc_id"], r["template_id"]) for r in license_scan.scan(docs).collect()}
    cut = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    runs = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    want = set()
    for r in docs.collect():
        text = runs(cut(r["text"]))
        for name, t in license_scan.LICENSES.items():
            own = set(runs(cut(t)))
            if own & set(text):
                n = len(runs(cut(t)))
                if any(len(own & set(text[s : s + 2 * n])) >= 0.8 * len(own) for s in range(0, len(text), max(1, n // 2))):
                    want.add((r["doc_id"], name))
    assert got == want


def best_capacity(sizes, shards):
    low, high = max(sizes), sum(sizes)
    while low < high:
        mid, used, n = (low + high) // 2, 0, 1
        for s in sizes:
            if used + s > mid:
                used, n = 0, n + 1
            used += s
        low, high = (low, mid) if n <= shards else (mid + 1, high)
    return low


@pytest.mark.parametrize("runs", [16, 64, 1 << 16])
def test_sharding_is_minimax(spark, runs, docs):
    rng = np.random.default_rng(runs)
    keys = rng.integers(0, 1 << 62, 3_000)
    sizes = rng.integers(1, 10_000, 3_000)
    sizes[5] = 900_000
    df = spark.createDataFrame(list(zip(keys.tolist(), sizes.tolist(), strict=True)), "order_key long, size long").persist()
    cuts, capacity = sharding.minimax_cuts(df, 8, runs)
    ordered = [s for _, s in sorted(zip(keys.tolist(), sizes.tolist(), strict=True))]
    assert capacity == best_capacity(ordered, 8)
    shares = np.bincount(np.searchsorted(cuts, keys, "right"), sizes)
    assert len(cuts) <= 7 and shares.max() == capacity


def test_shards_of_documents(docs, odd):
    for df in (docs, odd):
        rows = sharding.shard(df, 8).select("text", "size", "text_crc32", "shard", "slot").collect()
        assert len(rows) == df.count()
        of, slots = {}, {}
        for r in rows:
            data = (r["text"] or "").encode()
            assert r["size"] == len(data) + 1 and r["text_crc32"] == zlib.crc32(data) and 0 <= r["shard"] < 8
            assert of.setdefault(r["text"], r["shard"]) == r["shard"]
            slots.setdefault(r["shard"], []).append(r["slot"])
        assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.shard(docs.where("false"), 8).count() == 0


def test_mixing(docs, odd):
    for df in (docs, odd):
        rows = mixing.mix(df).collect()
        sizes, sources = Counter(), {}
        for r in df.collect():
            sizes[r["source"]] += len(word_list(r["text"]))
        order = sorted((s for s in sizes if s is not None)) + [None] * (None in sizes)
        weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
        left, target = 1.5 * sum(sizes.values()), {}
        todo = set(order)
        while todo:
            level = left / sum(weight[s] for s in todo)
            full = {s for s in todo if weight[s] * level > 2 * sizes[s]}
            target |= {s: 2.0 * sizes[s] for s in full} if full else {s: weight[s] * level for s in todo}
            left -= sum(2.0 * sizes[s] for s in full)
            todo = todo - full if full else set()
        for r in rows:
            sources.setdefault(r["mix_source"], []).append(r)
        assert set(sources) == set(order)
        for s, rs in sources.items():
            assert abs(rs[0]["target"] - target[s]) < 1e-6 * max(1, target[s]) and rs[0]["source_size"] == sizes[s]
            taken = sum(r["size"] * r["copies"] for r in rs)
            assert abs(taken - target[s]) <= max(r["size"] for r in rs) / 2 and all(r["copies"] <= 2 for r in rs)
        again = sorted((str(r["doc_id"]), r["copies"]) for r in mixing.mix(df).collect())
        assert again == sorted((str(r["doc_id"]), r["copies"]) for r in rows)
    assert mixing.mix(docs.where("false")).count() == 0


def test_heavier_documents_come_first(spark):
    df = spark.range(4_000).select(F.col("id").alias("doc_id"), F.lit("a b c").alias("text"), F.when(F.col("id") < 2_000, "x").otherwise("y").alias("source"), (1.0 + 3 * (F.col("id") % 2)).alias("w"))
    got = mixing.mix(df, cycle=[1.0], share=0.25, weight_col="w").where("copies > 0").groupBy((F.col("doc_id") % 2).alias("odd")).count().collect()
    n = {r["odd"]: r["count"] for r in got}
    assert 2.2 < n[1] / n[0] < 4.5


# pipeline -------------------------------------------------------------------------------------------
def brute_copies(rows, weights):
    """Copies of each row (id, source, size) in the mix of corpus_pipeline."""
    sizes: dict = {}
    for _, source, size in rows:
        sizes[source] = sizes.get(source, 0) + size
    order = sorted(s for s in sizes if s is not None) + [None] * (None in sizes)
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(order)}
    left, target, todo = 1.5 * sum(sizes.values()), {}, set(order)
    while todo:
        level = left / sum(weight[s] for s in todo)
        full = {s for s in todo if weight[s] * level > 2 * sizes[s]}
        target |= {s: 2.0 * sizes[s] for s in full} if full else {s: weight[s] * level for s in todo}
        left -= sum(2.0 * sizes[s] for s in full)
        todo = todo - full if full else set()
    out = {}
    for source in order:
        own = []
        for i, s, size in rows:
            if s == source:
                u = (int(hashlib.md5(f"{i}:mix-1".encode()).hexdigest()[:13], 16) + 0.5) / 2**52
                own.append((-np.log(u) / weights.get(i, 1.0), i, size))
        own.sort()
        epochs = int(target[source] // sizes[source]) if sizes[source] else 0
        rest, upto, gap, later = target[source] - epochs * sizes[source], 0, None, []
        for _, i, size in own:
            upto += size
            inside = upto <= rest and rest > 0
            gap = rest - upto if inside else gap
            out[i] = epochs + inside
            if not inside and size:
                later.append((i, size))
        gap = rest if gap is None else gap
        close = [(abs(size - gap), n, i) for n, (i, size) in enumerate(later) if abs(size - gap) < gap]
        if close:
            out[min(close)[2]] += 1
    return out


def test_pipeline_against_brute_force(spark):
    """Every stage's rows, each on what the stage before it kept."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    extra = spark.createDataFrame([(100_001, None, None, None, None), (100_002, "123 456", "en", "src0", 7), (100_003, "", "en", "src0", 0)], docs.schema)
    before = docs.unionByName(extra)
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{DATA}/labels.parquet").collect()}
    ids = lambda df: sorted(r["doc_id"] for r in df.collect())
    stages = dict(corpus_pipeline.STAGES)

    rows = before.collect()
    told = brute_languages([r["text"] for r in rows], [(r["lang"], r["text"]) for r in rows if r["lang"] is not None and r["text"] is not None])
    after = stages["language ID"](spark, before, DATA).persist()
    assert ids(after) == sorted(r["doc_id"] for r, (lang, score) in zip(rows, told, strict=True) if lang != "und" and score >= corpus_pipeline.KEEP_LANGUAGE)
    assert not {100_001, 100_002, 100_003} & set(ids(after)) and after.columns == docs.columns

    rows = after.collect()
    rated = brute_posteriors([(r["doc_id"], r["text"], r["source"], r["lang"]) for r in rows], labels)
    after = stages["quality classifier"](spark, after, DATA).persist()
    assert ids(after) == sorted(r["doc_id"] for r, p in zip(rows, rated, strict=True) if p >= corpus_pipeline.KEEP_QUALITY)

    texts = {r["doc_id"]: r["text"] for r in after.collect()}
    after = stages["MinHash near-dedup"](spark, after, DATA).persist()
    assert ids(after) == sorted({c for _, c in brute_components(texts, 5).values()})

    rows = [(r["doc_id"], r["source"], len(word_list(r["text"]))) for r in after.collect()]
    copies = brute_copies(rows, {i: 2.0 if q == 1 else 0.5 for i, q in labels.items()})
    after = stages["source mixing"](spark, after, DATA).persist()
    assert ids(after) == sorted(i for i, n in copies.items() for _ in range(n)) and after.columns == docs.columns

    encoder = tokens.WordEncoder(vocabulary("byte_bpe_50k.json"), True)
    want: Counter = Counter()
    for r in after.collect():
        coded = encoder.tokenizer.encode(r["text"], add_special_tokens=False).ids + [2]
        for p, (start, n) in enumerate(packing.cut(len(coded), 1024)):
            want[r["doc_id"], p, start, n, zlib.crc32(np.array(coded[start : start + n], "<u4").tobytes())] += 1
    got = stages["best-fit packing"](spark, after, DATA).collect()
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    bins: dict = {}
    for r in got:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in bins.values():
        places.sort()
        assert [o for o, _ in places] == np.cumsum([0, *(n for _, n in places)])[:-1].tolist() and sum(n for _, n in places) <= 1024
    lengths = [n for b in bins.values() for _, n in b]
    assert -(-sum(lengths) // 1024) <= len(bins) <= len(packing.best_fit(lengths, 1024))
    assert corpus_pipeline.run(spark, DATA).count() > 0
