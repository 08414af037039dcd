"""Methods on small tables: detection, customisation, the store, files, plans."""

from itertools import combinations
from random import Random

from pyspark.sql import functions as F

from dupforge.functions.similarity import min_hashes
from dupforge.operators import customize as C
from dupforge.operators import dedup as D
from dupforge.operators import detect as E
from dupforge.operators import scores as P
from dupforge.operators import silver
from dupforge.operators import store as V
from dupforge.plans import base
from dupforge.sources import register as R
from dupforge.sources import snapshots as IO


def _ids(spark, n):
    return spark.createDataFrame([(i, f"k{i:03d}") for i in range(n)], "rid bigint, k string")


def test_sorted_neighbourhood(spark):
    assert E.snm_pass(_ids(spark, 10), E.sort_key("k", ["k"]), 3).count() == 17
    for w in (2, 4, 9):
        got = {tuple(r) for r in E.snm_pass(_ids(spark, 25), E.sort_key("k", ["k"]), w).collect()}
        assert got == {(a, b) for a, b in combinations(range(25), 2) if b - a < w}


def test_global_rank_has_no_gaps(spark):
    df = spark.createDataFrame([(i, str(i * 7 % 5)) for i in range(60)], "rid bigint, k string")
    got = {r.rid: r.g for r in E.global_rank(df, [F.col("k")], partitions=7).collect()}
    assert [got[i] for i in sorted(got, key=lambda i: (str(i * 7 % 5), i))] == list(range(60))


def test_exact_classifier(spark):
    gold = spark.createDataFrame([(i, i + 1000) for i in range(100)], "rid_a bigint, rid_b bigint")
    r = E.pair_quality(gold.where("rid_a < 90"), gold).first()
    assert (r.precision, r.recall, r.f1) == (1.0, 0.9, 0.9474)
    assert round(spark.range(1).select(E.free_f1(F.lit(0.9))).first()[0], 3) == 0.947


def test_threshold_curve(spark):
    scored = spark.createDataFrame([(1, 2, 0.9), (1, 3, 0.6), (2, 3, 0.3), (4, 5, 1.0)], "rid_a bigint, rid_b bigint, sim double")
    gold = spark.createDataFrame([(1, 2), (4, 5), (6, 7)], "rid_a bigint, rid_b bigint")
    curve = {r.threshold: (r.tp, r.fp, r.fn) for r in E.threshold_curve(scored, gold).collect()}
    assert len(curve) == 101 and curve[0.9] == (2, 0, 1) and curve[0.91] == (1, 0, 2) and curve[0.0] == (2, 2, 1)
    best = E.best_threshold(E.threshold_curve(scored, gold), 0.7).first()
    assert (best.best_f1, best.threshold) == (0.8, 0.61) and best.plateau == 30


def test_closure_and_all_pairs(spark):
    pairs = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(50, 51)], "rid_a bigint, rid_b bigint")
    assert {(r.rid, r.cluster) for r in E.closure(pairs).collect()} == {(i, 0) for i in range(21)} | {(50, 50), (51, 50)}
    assert E.all_pairs(_ids(spark, 6)).count() == 15
    try:
        E.all_pairs(_ids(spark, 6), max_rows=5)
    except ValueError:
        return
    raise AssertionError("too many rows must be refused")


def test_band_filter_folds_in_order(spark):
    records = spark.createDataFrame([(1, i) for i in (1, 2, 3)], "object_id int, rec_no int")
    scores = spark.createDataFrame([(1, 2, 1, 0.5), (1, 3, 1, 0.1), (1, 3, 2, 0.9)], "object_id int, i int, j int, het double")
    keep = lambda lo, hi, rule="every": sorted(r.rec_no for r in C.band_filter(records, scores, lo, hi, rule).collect())
    assert keep(0.0, 0.3) == [1, 3] and keep(0.4, 1.0) == [1, 2] and keep(0.4, 0.6, "mean") == [1, 2, 3]


def test_samples_do_not_depend_on_partitioning(spark):
    df = spark.range(500).withColumnRenamed("id", "object_id")
    a = {r[0] for r in C.sample_clusters(df, n=50, seed=2).collect()}
    assert a == {r[0] for r in C.sample_clusters(df.repartition(13), n=50, seed=2).collect()} and len(a) == 50
    assert a != {r[0] for r in C.sample_clusters(df, n=50, seed=3).collect()}
    assert 150 < C.sample_clusters(df, fraction=0.4, seed=1).count() < 250


def test_split_unsound(spark):
    records = spark.createDataFrame([(1, 1), (1, 2), (1, 3), (2, 1)], "object_id int, rec_no int")
    scores = spark.createDataFrame([(1, 2, 1, 0.9), (1, 3, 1, 0.2), (1, 3, 2, 0.3)], "object_id int, i int, j int, plausibility double")
    assert {tuple(r) for r in P.split_unsound(scores, records, 0.8).collect()} == {(1, 1, 1), (1, 1, 2), (1, 3, 3), (2, 1, 1)}
    got = {r.object_id: r.plaus_min for r in P.plausibility_clusters(scores, records).collect()}
    assert got == {1: 0.2, 2: 1.0}


def test_regimes_and_fingerprints(spark):
    df = spark.createDataFrame([(1, "2020-01-01", "AB", "C"), (1, "2021-01-01", "A", "BC"), (1, "2022-01-01", " AB", "C"), (2, "2020-01-01", "AB", "C")], "object_id int, snapshot_dt string, x string, y string")
    sizes = lambda r, **k: D.dedup(df, r, **k).count()
    assert sizes(D.Regime("exact", ("x", "y"))) == 4 and sizes(D.Regime("trimmed", ("x", "y"), True)) == 3 and sizes(D.Regime("none", None)) == 4
    assert sizes(D.Regime("trimmed", ("x", "y"), True), verify=True) == 3
    first = D.dedup(df, D.Regime("trimmed", ("x", "y"), True)).where("object_id = 1 and y = 'C'").first()
    assert first.first_snapshot == "2020-01-01" and first.snapshots == ["2020-01-01", "2022-01-01"]


def test_parallel_import_equals_sequential(spark, small_dir):
    rows = base.reg(spark, small_dir).select("object_id", "snapshot_dt", *base.PERSON, "age").where("object_id <= 30")
    dates = R.SNAPSHOTS[:4]
    whole = V.import_snapshots(None, rows.where(F.col("snapshot_dt").isin(*dates)), base.REGIMES["person"])
    step = None
    for d in dates:
        step = V.import_snapshots(step, rows.where(F.col("snapshot_dt") == d), base.REGIMES["person"])
    key = ["object_id", "rec_hash", "first_snapshot", "rec_no"]
    assert {tuple(r) for r in whole.records.select(*key).collect()} == {tuple(r) for r in step.records.select(*key).collect()}
    assert V.check_monotone(step, 2).isEmpty() and step.version == 4
    docs = V.to_cluster_docs(whole, {"person": list(base.PERSON)})
    assert V.explode_docs(docs, ["person"]).count() == whole.records.count()


def _score(records, version):
    rows = records.where(F.col("first_version") == version) if version else records
    return rows.select("object_id", F.col("rec_no").alias("i"), F.lit(0).alias("j"), F.lit(0.5).alias("score"))


def test_published_versions(spark, small_dir, tmp_path):
    """Imports only add files, published versions open as they were, unpublished work isn't seen, read-only views stay so."""
    rows = base.reg(spark, small_dir).select("object_id", "snapshot_dt", *base.PERSON, "age").where("object_id <= 30")
    regime, root = base.REGIMES["person"], f"file://{tmp_path}/store"
    first = V.update(None, regime, rows.where(F.col("snapshot_dt").isin(*R.SNAPSHOTS[:3])), {"a measure/x": _score}, root=root)
    assert V.publish_version(first, spark) == 1
    before = {p: p.stat().st_mtime_ns for p in tmp_path.rglob("*.parquet")}
    second = V.update(first, regime, rows.where(F.col("snapshot_dt").isin(*R.SNAPSHOTS[3:6])), {"a measure/x": _score})
    assert all(p.stat().st_mtime_ns == t for p, t in before.items())
    assert V.open_store(spark, root).version == 1
    V.publish_version(second, spark)
    for number, store in ((1, first), (2, second)):
        opened = V.open_store(spark, root, number)
        assert opened.versions == store.versions and opened.version == number
        for table in ("records", "sightings", "scores"):
            want, got = getattr(store, table), getattr(opened, table)
            assert sorted(want.columns) == sorted(got.columns) and want.count() == got.count() > 0
            assert want.exceptAll(got.select(want.columns)).isEmpty()
    assert {r.measure for r in second.scores.select("measure").distinct().collect()} == {"a measure/x"}
    old = V.as_of_version(second, 1).records
    assert old.count() == first.records.count() and "PartitionFilters: [isnotnull(first_version" in old._jdf.queryExecution().toString()
    for refused in (lambda: V.publish_version(first, spark), lambda: V.open_store(spark, root, 0), lambda: V.update(V.as_of_version(second, 1), regime, rows)):
        try:
            refused()
        except ValueError:
            continue
        raise AssertionError("must be refused")
    third = V.update(V.open_store(spark, root), regime, measures={"late": _score})
    assert third.scores.where("measure = 'late' and version = 3").count() == second.records.count()


def test_snapshot_files(spark, tmp_path):
    df = spark.createDataFrame([("1", " blank kept ", None), ("2", "é", "x")], "object_id string, v string, w string")
    paths = {f"{tmp_path}/a": "UTF-8", f"{tmp_path}/b": "UTF-16"}
    for p, e in paths.items():
        IO.write_snapshot(df, p, e)
    got = IO.read_snapshots(spark, list(paths), df.columns, paths)
    assert sorted(map(tuple, got.collect()), key=str) == sorted([tuple(r) for r in df.collect()] * 2, key=str)
    same, unknown = IO.conform(df, ["object_id", "new"])
    assert same.columns == ["object_id", "new"] and unknown == ["v", "w"]


def test_min_hashes_agree_as_often_as_sets_do(spark):
    """Every seed orders the elements anew: the share of equal values is near the Jaccard similarity, 1/3 here."""
    sets = spark.createDataFrame([(list(range(0, 40)), list(range(20, 60)))], "a array<int>, b array<int>")
    a, b = sets.select(min_hashes(F.col("a"), 600), min_hashes(F.col("b"), 600)).first()
    assert abs(sum(x == y for x, y in zip(a, b)) / 600 - 1 / 3) < 0.08 and len(set(a)) == 600


def test_document_clusters_lose_no_link(spark):
    """Components equal those of all pairs, also where the smallest member of a bucket is unlike the others."""
    random = Random(5)
    texts = [" ".join(sorted(random.sample("abcdefghijklmnopq", 8))) for _ in range(60)] + ["a b c d e f g h"] * 2 + ["", None]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], "doc_id bigint, text string, lang string, source string, n_chars int")
    got = silver.near_copy_clusters(docs, shingle=1, threshold=0.6, rows=1, bands=60, block=4)
    label = list(range(len(texts)))
    for _ in label:
        for a, b in combinations(range(len(texts)), 2):
            x, y = (set((texts[i] or "").split()) for i in (a, b))
            if (texts[a] or "") == (texts[b] or "") or (x and y and len(x & y) / len(x | y) >= 0.6):
                label[a] = label[b] = min(label[a], label[b])
    assert {r.doc_id: r.object_id for r in got.collect()} == dict(enumerate(label))
    assert 3 < len(set(label)) < 50


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, small_dir):
    """No cross product, no window over everything, and only the columns that are needed."""
    stats = base.QUERIES["q_regime_statistics"](spark, small_dir)
    plan = _plan(stats)
    assert "CartesianProduct" not in plan and "BroadcastNestedLoop" not in plan
    pairs = _plan(base.person_pairs(base.person_records(spark, small_dir)))
    assert "CartesianProduct" not in pairs and "Python" not in pairs
    scan = _plan(R.read(spark, small_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_custkey"))
    assert "EqualTo(o_orderpriority,1-URGENT)" in scan and "o_totalprice" not in scan
