import pytest
from pyspark.sql import functions as F

from dupforge.llm import pii
from dupforge.operators import detect as E
from dupforge.operators import scores as P
from dupforge.plans import registry, scoring

TABLES = {"q_fig3_pairs": "customer", "q_worked_clusters": "customer", "q_free_f1": "orders", "q_math_yob_similarity": "orders"}


@pytest.mark.parametrize("name", TABLES)
def test_queries_read_their_tables(spark, small_dir, name):
    from pathlib import Path

    assert TABLES[name] in {Path(f).stem for f in registry.queries()[name](spark, small_dir).inputFiles()}


def test_worked_example(spark):
    clusters = P.plausibility_clusters(scoring.worked_plausibility(scoring.worked_example(spark)))
    assert {r.object_id: round(r.plaus_min, 2) for r in clusters.collect()} == {"DB175272": 0.81, "DR19657": 0.33}


def test_completeness_counts_found_gold_pairs_without_candidates(spark):
    rows = [(i, i // 4 if i % 5 else None, f"NAME{i % 6} OAK", "ST" if i % 3 else None) for i in range(80)] + [(99, 1, None, None)]
    df = spark.createDataFrame(rows, "rid long, object_id long, a string, b string")
    want = E.pairs_completeness(E.minhash_block(df, ["a", "b"]), E.gold_pairs(df)).first()
    assert E.minhash_completeness(df, ["a", "b"]).first() == want
    plan = E.minhash_completeness(df, ["a", "b"])._jdf.queryExecution().optimizedPlan().toString()
    assert "struct(object_id" in plan  # bands are joined within objects


def test_disclosing_terms_are_judged_without_joining_pairs(spark, monkeypatch):
    seen, kept = [], pii.stored

    def watched(df, label):
        seen.append(df._jdf.queryExecution().optimizedPlan().toString())
        return kept(df, label)

    monkeypatch.setattr(pii, "stored", watched)
    rows = [(i, f"Write to ann@x{i % 2}.org about zebra{i % 2} item {i}") for i in range(8)] + [(8 + i, f"Other text {i}") for i in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.entity, r.term) for r in pii.disclosing_terms(docs).collect()}
    assert {("email:ann@x0.org", "zebra0"), ("email:ann@x1.org", "zebra1")} <= got
    lines = [line.strip(" :+-|") for plan in seen for line in plan.splitlines()]
    joins = [line for line in lines if line.startswith("Join Inner") and "entity" in line]
    assert len(joins) == 1  # of rows with their entity's count; none of pairs
    assert pii.find_personal_data(docs).where(F.col("spans").contains("term:")).count() == 8
