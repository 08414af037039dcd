import random

import numpy as np
from pyspark.sql import functions as F

from dupforge.functions import batches, similarity
from dupforge.operators import silver


def test_min_hashes_of_batches_equal_native_ones(spark):
    rng = random.Random(9)
    sets = [[rng.choice([0, 1, -1, rng.getrandbits(64) - (1 << 63)]) for _ in range(k)] for k in [1, 2, 3, 40_000, 1, *(rng.randint(1, 300) for _ in range(200))]]
    df = spark.createDataFrame(list(enumerate(sets)), "i int, g array<bigint>")
    want = {r.i: r.m for r in df.select("i", similarity.min_hashes(F.col("g"), 12).alias("m")).collect()}
    got = batches.min_hashes(np.array([x for s in sets for x in s], np.int64), np.array([len(s) for s in sets]), 12)
    assert [want[i] for i in range(len(sets))] == got.tolist()
    assert batches.min_hashes(np.zeros(0, np.int64), np.zeros(0, np.int64), 12).shape == (0, 12)


def test_clusters_make_min_hashes_in_batches(spark, monkeypatch):
    plans, kept = [], silver.stored

    def watched(df, label):
        plans.append((label, df._jdf.queryExecution().optimizedPlan().toString()))
        return kept(df, label)

    monkeypatch.setattr(silver, "stored", watched)
    docs = spark.createDataFrame([(1, "a b c d e f g", "en", "s", 13), (2, "a b c d e f h", "en", "s", 13), (3, "other words", "en", "s", 11), (4, None, "en", "s", 0), (5, "", "en", "s", 0)], "doc_id long, text string, lang string, source string, n_chars int")
    assert {r.doc_id: r.object_id for r in silver.near_copy_clusters(docs).collect()} == {1: 1, 2: 1, 3: 3, 4: 4, 5: 4}
    assert any(label == "bands" and "MapInArrow" in plan for label, plan in plans)
