"""Connected components against a plain union-find."""

import random

from seqclean.llm import components as comp
from seqclean.llm import common


def plain(edges):
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None and b is not None and a != b:
            p, q = sorted((find(a), find(b)))
            root[q] = p
    return {(x, find(x)) for x in root}


def test_chains_stars_and_random_graphs(spark, monkeypatch):
    r = random.Random(4)
    chain = [(k, k + 1) for k in range(0, 200)]
    r.shuffle(chain)
    star = [(5000, k) for k in range(1000, 1200)]
    loose = [(r.randrange(2000, 2400), r.randrange(2000, 2400)) for _ in range(250)]
    edges = chain + star + loose + [(7, 7), (None, 3), (9000, None), (-5, 9001), (-5, 9001)]
    for most in (200_000, 50):
        monkeypatch.setattr(comp, "_FOREST_EDGES", most)
        df = spark.createDataFrame(edges, "a long, b long").repartition(3)
        assert {tuple(x) for x in comp.components(df).collect()} == plain(edges)
    assert comp.components(spark.createDataFrame([], "a long, b long")).collect() == []


def test_shared_folder_follows_the_session(spark):
    assert common.shared_dir(spark) == spark.conf.get("spark.checkpoint.dir").rstrip("/")
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    common.small_batches(spark)
    assert int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= common.BATCH_ROWS
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "10")
    common.small_batches(spark)
    assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == "10"
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
