"""Families of large open buckets hold like documents only, so that they don't grow with the input."""

import random

from dupforge.llm import neardup

from tests.llm.test_operators import _brute


def test_unlike_documents_of_a_bucket_are_no_family(spark, monkeypatch):
    rng = random.Random(5)
    word = lambda: f"w{rng.randrange(10**9)}"
    common = [word() for _ in range(50)]
    strangers = [" ".join(common + [word() for _ in range(60)]) for _ in range(60)]
    drift, texts = strangers[30].split(), strangers
    for i in range(12):
        drift[60 + 4 * i] = f"d{i}"
        texts = [*texts, " ".join(drift)]
    order = sorted(range(len(texts)), key=lambda i: (i * 31) % len(texts))
    docs = spark.createDataFrame([(i, texts[j]) for i, j in enumerate(order)], "doc_id bigint, text string")
    met, real = [], neardup._block_links
    monkeypatch.setattr(neardup, "_block_links", lambda rows, spec: met.append(rows.select("rep").distinct().count()) or real(rows, spec))
    got = neardup.near_duplicates(docs, neardup.NearDupSpec(shingle=4, rows=2, bands=64, small_bucket=1, block=4)).collect()
    assert sorted(((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got), key=str) == _brute([(r.doc_id, r.text) for r in docs.collect()], 4)
    assert sum(met) < 30  # all 60 strangers share buckets
