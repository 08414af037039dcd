"""What travels: few rows where few are concerned."""

import random

from dupforge.llm import pii


def _watched(monkeypatch, labels):
    kept = pii.stored

    def run(df, label):
        out = kept(df, label)
        labels[label] = out
        return out

    monkeypatch.setattr(pii, "stored", run)


def test_every_text_with_personal_data_may_hold_some(spark):
    rng = random.Random(4)
    parts = ["a", "é", " ", "-", ".", "+", "@", "(", "\n", "7", "12", "255", "4111111111111111", "4111 1111-1111 1111", "ann@x.org", "10.0.0.1", "+44 20 7946 0958", "١٢.٣"]
    texts = ["".join(rng.choices(parts, k=rng.randint(1, 9))) for _ in range(3000)]
    df = spark.createDataFrame(list(enumerate(texts)), "i int, text string")
    may = {r.i for r in df.where(pii.may_hold(df.text)).collect()}
    some = {i for i, t in enumerate(texts) if pii.base_spans(t)}
    assert some <= may and 500 < len(some) and len(may) < len(texts)


def test_texts_without_personal_data_stay_where_they_are(spark):
    docs = spark.createDataFrame([(i, f"Write to ann@x{i % 2}.org about zebra{i % 2}" if i % 10 == 0 else f"plain words {i}", 9) for i in range(200)], "doc_id long, text string, n_chars int")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as with many terms
    try:
        for out in (pii.find_personal_data(docs), pii.sanitise(docs)):
            plan = out._jdf.queryExecution().optimizedPlan()
            assert plan.toString().count("Join LeftOuter") == 1 and any(line.strip(" :+-|").startswith("Union") for line in plan.toString().splitlines())
            assert out.count() == 200
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_frequent_terms_are_not_dealt(spark, monkeypatch):
    seen = {}
    _watched(monkeypatch, seen)
    rows = [(i, f"common word ann@x.org falcon {i}") for i in range(4)] + [(9 + i, f"common word b{i}") for i in range(60)]
    got = {(r.entity, r.term) for r in pii.disclosing_terms(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert ("email:ann@x.org", "falcon") in got and not any(t == "common" for _, t in got)
    assert {r.term for r in seen["term-rows"].select("term").distinct().collect()} == {"falcon"}


def test_scratch_tables_have_files_for_their_bytes_not_for_the_partitions_asked_for(spark, monkeypatch, tmp_path):
    seen = {}
    _watched(monkeypatch, seen)
    rows = [(i, f"Write to ann@x{i % 9}.org about zebra{i % 9} item{i % 200} {' '.join(f'w{i * k % 331}' for k in range(20))}") for i in range(400)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(path := str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(path)
    want = {tuple(r) for r in pii.find_personal_data(docs).collect()}
    asked = {"spark.sql.shuffle.partitions": "60", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in asked}
    seen.clear()
    for k, v in asked.items():
        spark.conf.set(k, v)
    try:
        assert {tuple(r) for r in pii.find_personal_data(docs).collect()} == want and any("term:" in r[-1] for r in want)
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert len(seen) == 7 and max(len(t.inputFiles()) for t in seen.values()) <= 2 * spark.sparkContext.defaultParallelism
