import random

import numpy as np
from pyspark.sql import functions as F

from dupforge.functions import batches as B
from dupforge.functions import similarity as S
from dupforge.operators import detect as E


def _values(alphabet, longest, n=400):
    rng = random.Random(len(alphabet) + longest)
    xs = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, longest))) for _ in range(n)]
    return xs, [x[1:2] + x[:1] + x[2:] if rng.random() < 0.5 else rng.choice(xs) for x in xs]


def test_batches_equal_the_functions_of_one_pair():
    def grams(v):
        return {v[i : i + 3] for i in range(len(v) - 2)} or {v}

    for alphabet, longest in (("AB ", 7), ("ABCDE é", 14), ("aA1\U0001f600 x", 20), ("abc xyz/.-", 90)):
        xs, ys = _values(alphabet, longest)
        pairs = list(zip(xs, ys, strict=True))
        assert (B.dl_distances(xs, ys) == [S.dl_distance(*p) for p in pairs]).all()
        assert np.array_equal(B.jaro_winklers(xs, ys), [S.jaro_winkler_of(*p) for p in pairs])
        assert np.abs(B.value_similarities4(xs, ys) - [S.value_similarity4_of(*p) for p in pairs]).max() < 1e-12
        assert np.array_equal(B.jaccards3(xs, ys), [1.0 if x == y else len(grams(x) & grams(y)) / len(grams(x) | grams(y)) for x, y in pairs])


def test_scores_within_blocks_equal_scores_of_the_pairs(spark):
    rng = random.Random(5)
    names = ["ANN LEE", "ANNE", "Bob", "BOB", None, "unknown", "CARLA", "CALRA"]
    rows = [(i, i // 3 if i % 7 else None, rng.choice(names), rng.choice(names), f"{rng.randint(1, 30)} OAK ST") for i in range(150)]
    df = spark.createDataFrame(rows, "rid long, object_id long, f string, l string, s string")
    weights, gold = {"f": 0.3, "l": 0.3, "s": 0.4}, {(r.rid_a, r.rid_b) for r in E.gold_pairs(df).collect()}
    pairs = E.snm(df, ["f", "l", "s"], 5)
    for measure in ("me_lev", "jaro_winkler", "jaccard3"):
        want = {(r.rid_a, r.rid_b): round(r.sim, 9) for r in E.score(pairs, df, weights, measure, ["f", "l"]).collect()}
        got = E.snm_scores(df, ["f", "l", "s"], weights, measure, ["f", "l"], 5, block=16).collect()
        assert len(got) == len(want) and {(r.rid_a, r.rid_b): round(r.sim, 9) for r in got} == want
        assert {(r.rid_a, r.rid_b) for r in got if r.hit} == gold & set(want)
    assert E.n_gold(df).first().gold == len(gold)


def test_trigram_measure_equals_the_native_one(spark):
    xs, ys = _values("aA1\U0001f600 x", 20, 200)
    df = spark.createDataFrame(list(zip([*xs, None], [*ys, "a"], strict=True)), "a string, b string")
    a, b = F.col("a"), F.col("b")
    plan = df.select(S.MEASURES["jaccard3"][1](a, b).alias("s"))
    assert [r.s for r in plan.collect()] == [r.s for r in df.select(S.jaccard_ngram(a, b).alias("s")).collect()]
    assert "ArrowEvalPython" in plan._jdf.queryExecution().optimizedPlan().toString()
