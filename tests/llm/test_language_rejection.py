"""The pipeline's language stage against texts in scripts and languages that no label teaches."""

import random

import corpus_pipeline
from pyspark.sql import functions as F

LETTERS = {
    "cyrillic": range(0x430, 0x450), "greek": range(0x3B1, 0x3CA), "arabic": range(0x627, 0x64B), "cjk": range(0x4E00, 0x5E00),
    "latin": map(ord, "abcdefghijklmnopqrstuvwxyząćęłńśźżčďěňřšťůžőű"),
}


def kept_ids(spark, docs):
    return {r[0] for r in corpus_pipeline.language_stage(spark, docs, "").select("doc_id").collect()}


def test_texts_in_unlearned_scripts_go(spark):
    r = random.Random(3)
    learned = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    word = lambda letters: "".join(chr(r.choice(letters)) for _ in range(r.randint(2, 9)))
    invented = [(-1 - 1000 * k - i, " ".join(word(letters) for _ in range(n)), None) for k, letters in enumerate(map(list, LETTERS.values())) for n in (5, 80) for i in range(n, n + 50)]
    starts = learned.where("length(text) > 500 and doc_id < 400").selectExpr("-10000 - doc_id as doc_id", r"regexp_extract(text, '^(\\S+\\s+){3}', 0) as text", "cast(null as string) as lang").where(F.col("text").rlike(r"\p{L}"))
    short = {r[0] for r in starts.select("doc_id").collect()}
    kept = kept_ids(spark, learned.unionByName(starts).unionByName(spark.createDataFrame(invented, learned.schema)))
    assert len(kept & {i for i, *_ in invented}) <= len(invented) // 50
    assert len(short) > 200 and len(short - kept) <= len(short) // 50
    assert {r[0] for r in learned.where(F.col("text").rlike(r"\p{L}")).select("doc_id").collect()} <= kept


def test_texts_in_an_unlearned_language_go(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang").where("length(text) > 200")
    french = {r[0] for r in docs.where("lang = 'fr'").select("doc_id").collect()}
    others = {r[0] for r in docs.where("lang <> 'fr'").select("doc_id").collect()}
    kept = kept_ids(spark, docs.withColumn("lang", F.expr("nullif(lang, 'fr')")))
    assert others <= kept and len(kept & french) <= len(french) // 20
