"""Language ID, quality, token counts and BPE against brute force, the library and held-out rows."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
from seqclean import _tokenizer_assets
import pytest
import xxhash
from tokenizers import Tokenizer

from seqclean.llm import bpe_chunks, language_id, quality, registry, token_counts
from seqclean.llm.common import table

SF = "/root/testdata/sf0.001"
ODD = [
    None, "", " ", "\n\n\t ", "a", "don't 'tis we'll THE'RE it''s", "x" * 5000, "<|endoftext|>", "a<|startoftext|>b <|endoftext|><|endoftext|> c<|endof",
    "Σίσυφος ΟΔΟΣ", "İstanbul ǅ ﬁ e\u0301 Å \u212b", "naïve café №5 ½ ² 12 345", "中文字 かな", "🙂🙂 z\u200dz \ufeff", "a\u00a0b\u2003c\u0085d\x1ce", "tab\there  two\n\nthree ",
    "word " * 4000, "ab" * 3000 + " " + "cd" * 3000, "!!!???...", " leading", "trailing ", "%%%*** $$$###",
]


@pytest.fixture(scope="module")
def texts():
    import duckdb

    rows = duckdb.sql(f"select text from '{SF}/documents.parquet'").fetchall()
    return ODD + [r[0] for r in rows]


def library(name):
    tok = Tokenizer.from_file(_tokenizer_assets.path(name))
    tok.no_truncation()
    tok.no_padding()
    return tok


def test_chunked_bpe_is_the_library(texts, monkeypatch):
    tok = library("word_bpe_49k.json")
    for piece in (1 << 19, 700):
        monkeypatch.setattr(bpe_chunks, "PIECE", piece)
        coder = bpe_chunks.ChunkCoder(open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8").read())
        for t in texts + texts[-50:]:
            ids = tok.encode(t or "", add_special_tokens=False).ids
            decoded = tok.decode(ids, skip_special_tokens=False)
            assert coder.encode(t).tolist() == ids, repr(t)[:80]
            assert coder.decode(t) == decoded
            assert coder.digest(t) == (len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest())
        assert coder.reused > 0 and coder.repaired > 0


def every_code_point():
    """Texts that put each code point (but surrogates) between letters, before a contraction, doubled, and among spaces."""
    for low in range(0, 0x110000, 64):
        if not 0xD800 <= low < 0xE000 and not 0x40000 <= low < 0xE0000 and low < 0xF0100:
            yield " . ".join(f"a{c}b 1{c}'s {c}{c}  {c} {c}'ll" for c in map(chr, range(low, low + 64)))


def random_texts(count, seed):
    r = random.Random(seed)
    bits = [" ", "  ", "\n", "'", "'s", "'re", "'ll", "a", "bc", "Don't", "é", "1", "23", "!", "?!", "...", "中", "ß", "Σ", "İ", "́", "ا", "֋", "₏", "₞", "\xa0", "\x85", "😀", "ﬁ", "<|endoftext|>", "<", "|"]
    for _ in range(count):
        yield "".join(r.choice(bits) for _ in range(r.randint(0, 40)))


def test_bpe_and_counts_are_the_library_at_every_code_point(monkeypatch):
    monkeypatch.setattr(bpe_chunks, "DENSITY_BITS", 4)
    read = lambda name: open(_tokenizer_assets.path(name), encoding="utf-8").read()
    coder, counter = bpe_chunks.ChunkCoder(read("word_bpe_49k.json")), token_counts.TokenCounter(read("byte_bpe_50k.json"), None)
    words, tokens = library("word_bpe_49k.json"), library("byte_bpe_50k.json")
    for t in [*every_code_point(), *random_texts(10_000, 1)]:
        found = words.encode(t, add_special_tokens=False)
        assert coder.encode(t).tolist() == found.ids, repr(t)[:80]
        assert coder.decode(t) == words.decode(found.ids, skip_special_tokens=False)
        assert counter.count(t) == len(tokens.encode(t, add_special_tokens=False).ids), repr(t)[:80]


def test_joins_are_encoded_again_until_a_word_agrees(monkeypatch):
    """Cuts at every place, inside words and contractions, with and without white space near."""
    tok = library("word_bpe_49k.json")
    coder = bpe_chunks.ChunkCoder(open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8").read())
    for t in ["it's we'll they're 'tis can't", "aaaa''''ssss", "x" * 30 + " yy", "..!!''re 12345 'll", "ab 'r e's"]:
        for bits in range(0, 1 << min(len(t) - 1, 11)):
            monkeypatch.setattr(bpe_chunks, "cuts", lambda text, b=bits: [k + 1 for k in range(len(text) - 1) if b >> (k % 11) & 1])
            assert coder.encode(t).tolist() == tok.encode(t, add_special_tokens=False).ids, (t, bits)
    assert coder.repaired > 0 and coder.widened > 0


def test_shared_chunks_are_counted_over_all_texts_and_encoded_once(spark):
    json = open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8").read()
    r = random.Random(8)
    passage = " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(1, 9))) for _ in range(1_500))
    df = spark.createDataFrame([(f"own start {k} " + passage + f" and end {k}",) for k in range(20)] + [(None,), ("",), ("once only " * 3,)], "text string").repartition(5)
    found = bpe_chunks.shared_chunks(df, json)
    cutter = bpe_chunks.ChunkCoder(json)
    want = Counter(c for (t,) in df.collect() for c in cutter.chunks_in(t))
    assert len(found) > 5 and set(found) == {c for c, n in want.items() if n > 1 and len(c) <= bpe_chunks.SHARED_CHARS}
    few = bpe_chunks.shared_chunks(df, json, 3)
    assert set(few) <= set(found) and len(few) == 3
    coder, alone = bpe_chunks.ChunkCoder(json, found), bpe_chunks.ChunkCoder(json)
    for (t,) in df.collect():
        assert coder.digest(t) == alone.digest(t)
    assert coder.encoded < alone.encoded
    for c, packed in found.items():
        again, first = bpe_chunks.Chunk.unpacked(c, *packed), alone.alone(c)
        assert all(getattr(again, k) == getattr(first, k) for k in bpe_chunks.Chunk.__slots__)
    assert bpe_chunks.shared_chunks(df.limit(0), json) == {}


def test_rolling_cuts_follow_content():
    rng = np.random.default_rng(1)
    shared = "".join(chr(97 + x) for x in rng.integers(0, 26, 5000))
    a, b = set(bpe_chunks.cuts("x" * 37 + shared)), set(bpe_chunks.cuts("yz" * 50 + shared))
    assert len(a) > 5 and {x - 37 for x in a if x > 50} == {x - 100 for x in b if x > 113}


def test_token_counts_are_the_library(texts):
    tok = library("byte_bpe_50k.json")
    json = open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8").read()
    for table_ in (None, token_counts.LengthTable({"the": 1, " the": 1})):
        counter = token_counts.TokenCounter(json, table_)
        for t in texts:
            assert counter.count(t) == len(tok.encode(t or "", add_special_tokens=False).ids), repr(t)[:80]


def test_pieces_of_long_texts_cut_no_pre_token(monkeypatch):
    tok = library("byte_bpe_50k.json")
    counter = token_counts.TokenCounter(open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8").read(), None)
    monkeypatch.setattr(token_counts, "PIECE", 5)
    for t in [*random_texts(2_000, 2), "ab  cd   ef \n gh don't 12 ab", "x" * 50]:
        assert counter.count(t) == len(tok.encode(t, add_special_tokens=False).ids), repr(t)


def test_frequent_pre_tokens_come_from_all_documents(spark):
    json = open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8").read()
    df = spark.createDataFrame([(k, f" zqxjkvw rare{k}") for k in range(90)], "doc_id long, text string")
    found = token_counts.length_table(df, json)
    has = lambda p: bool(np.isin(np.uint64(xxhash.xxh3_64_intdigest(p.encode())), found.keys))
    assert has(" zqxjkvw") and has(" the") and not has(" zqxjkvwonce")


def test_token_and_bpe_queries(spark):
    for query, name in (("op6_token_counts", "byte_bpe_50k.json"), ("op8_bpe_chunks", "word_bpe_49k.json")):
        tok = library(name)
        got = {r["doc_id"]: r for r in registry.QUERIES[query](spark, SF).collect()}
        docs = table(spark, SF, "documents").collect()
        assert len(got) == len(docs)
        for d in docs:
            ids = tok.encode(d["text"], add_special_tokens=False).ids
            r = got[d["doc_id"]]
            assert r["n_tokens"] == len(ids)
            if query.startswith("op6"):
                assert r["n_bytes"] == len(d["text"].encode()) and r["over_limit"] == (len(ids) > 1024)
            else:
                assert r["ids_sha256"] == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()


def test_text_operators_on_odd_tables(spark):
    schema = "text string, n_tokens string, doc_id long, score int, lang string, held_out string"
    path = _tokenizer_assets.path
    odd = spark.createDataFrame([(t, "x", i, 1, None, "y") for i, t in enumerate(ODD)] + [("a", None, None, None, None, None)] * 2, schema)
    empty = spark.createDataFrame([], schema)
    labels = spark.createDataFrame([(1, 1), (2, 0), (2, None)], "doc_id long, quality int")
    for df, n in ((odd, len(ODD) + 2), (empty, 0)):
        assert len(token_counts.token_counts(df, path("byte_bpe_50k.json")).collect()) == n
        assert len(bpe_chunks.bpe_digests(df, path("word_bpe_49k.json")).collect()) == n
        assert len(bpe_chunks.bpe_encode_decode(df, path("word_bpe_49k.json")).collect()) == n
        rows = language_id.identify_languages(df).collect()
        assert len(rows) == n and all(r["lang_pred"] == "und" and r["score"] == 0 for r in rows)
        rows = quality.rank_quality(df, labels).collect()
        assert len(rows) == n and all(0 <= r["score"] <= 1 for r in rows)


def test_language_held_out(spark):
    rows = language_id.identify_languages(table(spark, "/root/testdata/sf0.01", "documents")).collect()
    truth = {r["doc_id"]: r["lang"] for r in table(spark, "/root/testdata/sf0.01", "documents").collect()}
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    held = [r for r in rows if r["held_out"]]
    assert len(held) > 150 and np.mean([r["lang_pred"] == truth[r["doc_id"]] for r in held]) > 0.96
    assert all(0 <= r["score"] <= 1 for r in rows)


def test_text_vector_is_the_bundle_of_bound_letters(monkeypatch):
    text = "Ab, c\n\ncab!"
    letters = [0, *map(ord, "ab"), 0, ord("c"), 0, *map(ord, "cab"), 0]
    vector = sum(
        np.prod([np.roll(language_id.letter_vector(c), k).astype(int) for k, c in enumerate(letters[i : i + 3])], axis=0)
        for i in range(len(letters) - 2)
    )
    got, has = language_id.text_vectors([text, "12 .", None])
    assert has.tolist() == [True, False, False]
    assert np.allclose(got[0], vector / np.linalg.norm(vector), atol=1e-5)
    whole = language_id.gram_counts(text * 50)
    monkeypatch.setattr(language_id, "PIECE", 7)
    parts = language_id.gram_counts(text * 50)
    assert all((a == b).all() for a, b in zip(whole, parts))


def test_quality_held_out(spark):
    sf = "/root/testdata/sf0.01"
    rows = quality.rank_quality(table(spark, sf, "documents"), table(spark, sf, "labels")).collect()
    truth = {r["doc_id"]: r["quality"] for r in table(spark, sf, "labels").collect()}
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)
    held = [r for r in rows if r["held_out"] and r["doc_id"] in truth]
    assert np.mean([r["predicted"] == truth[r["doc_id"]] for r in held]) > 0.95
    assert all(r["predicted"] == int(r["score"] >= 0.3) for r in rows)


def test_pairwise_fit_orders_pairs():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, len(quality.FEATURES)))
    y = (x[:, 0] - 2 * x[:, 3] > 0).astype(int)
    s = quality.fit_pairs(x, y).raw(x)
    good, bad = s[y == 1], s[y == 0]
    assert (good[:, None] > bad[None, :]).mean() > 0.99


def test_profiles_and_predictions_equal_a_plain_version(spark):
    """Prototypes are the sums of the training texts' bundles; a text gets the language of the largest cosine."""
    r = random.Random(6)
    letters = {"aa": "abcdefgh", "bb": "efghijklm", "cc": "xyzé"}
    texts = [(lang, " ".join("".join(r.choice(letters[lang]) for _ in range(r.randint(1, 6))) for _ in range(r.randint(1, 30)))) for lang in letters for _ in range(12)]
    texts += [("aa", None), ("bb", ""), (None, "abc"), ("cc", "12 !")]
    ask = [t for _, t in texts] + ["abc xyz", "ef gh", "Ab-Ab"]

    def vector(text):
        folded = [0]
        for c in (text or "").lower():
            if c.isalpha():
                folded.append(ord(c))
            elif folded[-1]:
                folded.append(0)
        folded += [0] if folded[-1] else []
        out = np.zeros(language_id.DIMENSIONS)
        for i in range(len(folded) - 2):
            out += np.prod([np.roll(language_id.letter_vector(c), k).astype(int) for k, c in enumerate(folded[i : i + 3])], axis=0)
        return out / (np.linalg.norm(out) or 1) if any(folded) else out * 0

    protos = {lang: sum(vector(t) for x, t in texts if x == lang and t is not None) for lang in letters}
    protos = {k: v / np.linalg.norm(v) for k, v in protos.items()}
    found = language_id.train_profiles(spark.createDataFrame(texts, "lang string, text string").repartition(3))
    assert set(found) == set(protos) and all(np.allclose(found[k], protos[k], atol=1e-4) for k in protos)
    got = language_id.predict_language(spark.createDataFrame([(k, t) for k, t in enumerate(ask)], "k long, text string"), found).collect()
    for row in got:
        cosines = {k: float(vector(ask[row["k"]]) @ v) for k, v in protos.items()}
        if any(c.isalpha() for c in ask[row["k"]] or ""):
            assert row["lang_pred"] == max(sorted(cosines), key=cosines.get) and abs(row["score"] - np.clip(max(cosines.values()), 0, 1)) < 1e-4
        else:
            assert (row["lang_pred"], row["score"]) == ("und", 0.0)


def test_quality_features_equal_a_plain_version(monkeypatch):
    text = "Some words, some MORE words | and | bars!! 12 3\n\nSome line\nSome line\n" * 3
    got = dict(zip(quality.FEATURES, quality.features(text)))
    words = text.split()
    letters = sum(c.isalpha() for c in text)
    assert got["log_words"] == np.log1p(len(words)) and got["letters"] == letters / len(text) and got["upper"] == sum(c.isupper() for c in text) / letters
    assert got["bars"] == text.count("|") / len(words) and got["marks"] == text.count("!") / len(words) and got["distinct_words"] == len(set(words)) / len(words)
    buckets = Counter(((ord(a) * 0x9E3779B1 + ord(b) * 0x85EBCA6B) % 2**32) >> 25 for a, b in zip(text, text[1:]))
    assert all(abs(got[f"pairs_{k}"] - buckets[k] / (len(text) - 1)) < 1e-12 for k in range(quality.PAIR_BUCKETS))
    monkeypatch.setattr(quality, "PIECE", 7)
    assert (quality.features(text) == np.array([got[k] for k in quality.FEATURES])).all() and len(quality.features(None)) == len(quality.features("")) == len(quality.FEATURES)


def test_quality_scores_equal_a_plain_fit(spark):
    """The score of each text from the ranker's weights, and the weights against gradient descent on the same pairs."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(60, 4))
    y = (x @ [1.0, -1.0, 0.5, 0.0] + rng.normal(size=60) > 0).astype(int)
    model = quality.fit_pairs(x, y, seed=5)
    z = np.clip((x - x.mean(axis=0)) / x.std(axis=0), -8, 8)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    draw = np.random.default_rng(5)
    d = z[good[draw.integers(0, len(good), quality.PAIRS)]] - z[bad[draw.integers(0, len(bad), quality.PAIRS)]]
    w = np.zeros(4)
    for _ in range(4_000):
        w += 0.3 * (d.T @ (1 / (1 + np.exp(d @ w))) / len(d) - quality.RIDGE * w)
    assert np.allclose(model.weights, w, atol=1e-4)
    texts = ["good plain words here", "bad !!! ||| 000", "", None, "x" * 50]
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string")
    train = np.array([quality.features(t) for t in texts])
    ranker = quality.fit_pairs(train, np.array([1, 0, 0, 0, 1]))
    for r in quality.score_quality(docs.select("doc_id", "text"), ranker).collect():
        raw = float(np.clip((train[r["doc_id"]] - ranker.mean) / ranker.scale, -8, 8) @ ranker.weights)
        want = 1 / (1 + np.exp(-(ranker.slope * (raw - ranker.threshold) + np.log(0.3 / 0.7))))
        assert abs(r["score"] - want) < 1e-9 and r["predicted"] == int(want >= 0.3)


def test_quality_learns_from_all_labels(spark, monkeypatch):
    """Every labelled document is in a cell and in a pair, and the threshold is the quantile of all of them."""
    from seqclean.llm import quality

    monkeypatch.setattr(quality, "CELL", 40)
    rows = [(k, "Good words stand here in a row, and more follow." if k % 3 == 0 else f"||| @@ {k} !! || ##", int(k % 3 == 0)) for k in range(9_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, quality int")
    cells, count = quality._cells(df.select("doc_id", "text"), df.select("doc_id", "quality"), {1: 3_000, 0: 6_000})
    got = cells.collect()
    assert count == len(got) > 100 and sum(len(r["y"]) for r in got) == 9_000
    for r in got[:20]:
        y = quality.np.frombuffer(r["y"], dtype=quality.np.uint8)
        good, bad = quality._cell_pairs(y, r["cell"], 1)
        assert set(good) | set(bad) == set(range(len(y)))
    ranker = quality.train_ranker(df.select("doc_id", "text"), df.select("doc_id", "quality"))
    out = quality.score_quality(df, ranker)
    assert out.where("predicted <> quality").count() == 0
