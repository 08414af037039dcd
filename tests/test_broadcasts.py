"""What grows with the data isn't broadcast, however few bytes its files have."""

import re

from dupforge.operators import detect as E
from dupforge.plans import base


def _broadcast_keys(df) -> list[str]:
    return re.findall(r"BroadcastHashJoin \[(.*?)\]", df._jdf.queryExecution().executedPlan().toString())


def test_ranks_of_records_are_merged(spark, monkeypatch):
    plans, real = {}, E.stored
    monkeypatch.setattr(E, "stored", lambda df, label: plans.setdefault(label, _broadcast_keys(df)) and None or real(df, label))
    df = spark.createDataFrame([(i, i // 3, f"NAME{i % 7}", f"{i % 5} OAK") for i in range(90)], "rid long, object_id long, a string, b string")
    scored = E.snm_scores(df, ["a", "b"], {"a": 0.5, "b": 0.5}, "jaccard3", window=4)
    assert {re.sub(r"#.*", "", k) for k in plans["ranked-records"]} == {"_p"}  # the counts of partitions alone
    pairs = E.snm(df, ["a", "b"], 4)
    want = {tuple(r) for r in E.score(pairs, df, {"a": 0.5, "b": 0.5}, "jaccard3").collect()}
    assert {(r.rid_a, r.rid_b, r.sim) for r in scored.collect()} == want


def test_customers_are_merged_with_their_orders(spark, small_dir):
    keys = _broadcast_keys(base.reg(spark, small_dir))
    assert keys and not [k for k in keys if not re.match(r"(cast\()?(c_nationkey|n_regionkey)", k)]
