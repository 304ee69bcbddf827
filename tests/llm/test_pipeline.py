"""The pipeline on a small corpus against a plain version of its stages."""

import hashlib
import random

import numpy as np
from seqclean import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from tests.llm.test_native_operators import brute_pairs
from tests.llm.test_ngram_jaccard import brute


def corpus():
    r = random.Random(11)
    letters = {"aa": "abcdefgh", "bb": "nopqrstu"}
    word = lambda lang: "".join(r.choice(letters[lang]) for _ in range(r.randint(3, 7)))
    text = lambda lang, n: " ".join(word(lang) for _ in range(n))
    items = [(i, text("aa", 30)) for i in range(3)]
    rows = [(i, text(lang, r.randint(1, 120)), lang) for i, lang in enumerate(["aa", "bb"] * 20)]
    rows += [(100 + i, rows[i][1], rows[i][2]) for i in range(4)]
    rows += [(110, rows[9][1] + " " + word("bb"), "bb"), (111, text("aa", 40) + ". " + items[0][1].upper() + "! " + text("aa", 5), "aa")]
    rows += [(120, "12345 ...", "aa"), (121, None, "aa"), (122, "", None), (None, text("aa", 9), "aa"), (123, "call +1 (212) 555-0199 " + text("aa", 9), None), (7, rows[7][1], "bb")]
    return rows, items


def test_stages(spark, tmp_path):
    rows, items = corpus()
    spark.createDataFrame([(i, t, lang, "s", len(t or "")) for i, t, lang in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    sf = str(tmp_path)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        if k < 4:
            assert out.columns == docs.columns
        out.write.parquet(f"{sf}/{name}")
        docs = spark.read.parquet(f"{sf}/{name}")
        kept[name] = [tuple(x) for x in docs.collect()]
    first = [(i, t) for i, t, *_ in kept["language_id"]]
    assert sorted(first, key=str) == sorted(((i, t) for i, t, _ in rows if t and any(c.isalpha() for c in t)), key=str)
    named = [(i, t) for i, t in first if i is not None]
    classes = {i: c for i, _, c in brute(list(dict.fromkeys(named)), 5, 80, 100)}
    second = {i for i, *_ in kept["ngram_jaccard"]}
    assert second == {i for i in classes if classes[i] == i} | {None} and 110 not in second and 100 not in second
    bad = {d for d, *_ in brute_pairs([(i, t) for i, t, *_ in kept["ngram_jaccard"]], items)}
    assert bad == {111} and {i for i, *_ in kept["decontaminate"]} == second - bad
    pii = {i: (t, n) for i, t, _, _, n in kept["pii_surrogates"]}
    clean = {i: t for i, t, *_ in kept["decontaminate"]}
    assert all(pii[i][0] == clean[i] for i in clean if i != 123) and "555-0199" not in pii[123][0] and all(n == len(t) for t, n in pii.values())
    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    for i, n, ids_hash, text_hash in kept["bpe_chunks"]:
        ids = tok.encode(pii[i][0], add_special_tokens=False).ids
        assert (n, ids_hash) == (len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest())
        assert text_hash == hashlib.sha256(tok.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    again = sorted(map(str, corpus_pipeline.run(spark, sf).collect()))
    assert again == sorted(str(x) for x in spark.read.parquet(f"{sf}/bpe_chunks").collect())


@pytest.mark.parametrize("k", range(5))
def test_stage_on_no_documents(spark, tmp_path, k):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.STAGES[k][1](spark, docs, str(tmp_path)).count() == 0
