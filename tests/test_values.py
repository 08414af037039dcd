"""Kernels: golden values, properties, and native expressions against plain Python."""

import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from dupforge.functions import similarity as S
from dupforge.functions.values import is_missing, sanitize_utf8, tokens
from dupforge.operators import irregularities as I
from dupforge.operators import scores as P

short = st.text("abcA é1", max_size=9)


def _dl_slow(a, b):
    """Lowrance and Wagner by definition, on a full table."""
    last, far = {}, len(a) + len(b)
    d = {(-1, -1): far}
    for i in range(len(a) + 1):
        d[i, -1], d[i, 0] = far, i
    for j in range(len(b) + 1):
        d[-1, j], d[0, j] = far, j
    for i in range(1, len(a) + 1):
        col = 0
        for j in range(1, len(b) + 1):
            k, c = last.get(b[j - 1], 0), col
            cost = a[i - 1] != b[j - 1]
            if not cost:
                col = j
            d[i, j] = min(d[i - 1, j - 1] + cost, d[i, j - 1] + 1, d[i - 1, j] + 1, d[k - 1, c - 1] + (i - k - 1) + 1 + (j - c - 1))
        last[a[i - 1]] = i
    return d[len(a), len(b)]


@pytest.mark.parametrize(("a", "b", "d"), [("CA", "ABC", 2), ("ab", "ba", 1), ("OEHRIE", "OEHRLE", 1), ("", "", 0), ("", "abc", 3)])
def test_dl_golden(a, b, d):
    assert S.dl_distance(a, b) == d


@settings(max_examples=300, deadline=None)
@given(short, short, short)
def test_dl_is_a_metric(a, b, c):
    d = S.dl_distance(a, b)
    assert d == S.dl_distance(b, a) == _dl_slow(a, b)
    assert (d == 0) == (a == b) and d <= max(len(a), len(b)) and S.dl_distance(a, c) <= d + S.dl_distance(b, c)


@pytest.mark.parametrize(("a", "b", "s"), [("MARTHA", "MARHTA", 0.9611), ("DIXON", "DICKSONX", 0.8133), ("abcdef", "abzzzz", 0.5556), ("", "a", 0.0)])
def test_jaro_winkler_golden(a, b, s):
    assert round(S.jaro_winkler_of(a, b), 4) == s


@settings(max_examples=200, deadline=None)
@given(short, short)
def test_similarities_are_bounded_and_symmetric(a, b):
    for f in (S.dl_similarity_of, S.jaro_of, S.jaro_winkler_of, S.value_similarity4_of):
        assert -1e-12 <= f(a, b) <= 1 + 1e-12 and math.isclose(f(a, b), f(b, a), abs_tol=1e-12)


PAIRS = [("ROBERT", "ROBBERT"), ("ab", "ac"), ("abc", "acb"), ("abcd", "badc"), ("abc", "abc"), ("same", "sam"), ("MARTIN", "MARITN"), ("a b", "b a"), ("K", "KATE"), ("K.", "KATE"), ("O'NEIL", "ONEIL"), ("LE0", "LEO"), ("L12", "LO2"), ("VAN DYK", "DYK"), (None, "x"), ("", ""), ("é", "è")]


def test_native_expressions(spark):
    df = spark.createDataFrame(PAIRS, "a string, b string")
    a, b = F.col("a"), F.col("b")
    got = df.select("a", "b", S.is_dl1(a, b).alias("one"), S.jaccard_ngram(a, b).alias("j3"), S.damerau_levenshtein(a, b).alias("d"), S.extended_dl(a, b).alias("e"), S.monge_elkan(a, b).alias("me"), S.value_similarity4(a, b).alias("v")).collect()
    for r in got:
        if r.a is None:
            assert r.e == 1.0
            continue
        assert r.one == (S.dl_distance(r.a, r.b) == 1), r
        assert r.d == S.dl_distance(r.a, r.b)
        assert math.isclose(r.v, S.value_similarity4_of(r.a, r.b) if r.a != r.b else 1.0)
        if r.a.startswith(r.b) or r.b.startswith(r.a):
            assert r.e == 1.0
        else:
            assert math.isclose(r.e, S.dl_similarity_of(r.a, r.b))


@pytest.mark.parametrize(
    ("kind", "yes", "no"),
    [
        ("typo", ("ADELL", "ODELL"), ("ab", "ac")),
        ("ocr", ("WE8B", "WEBB"), ("A12", "A34")),
        ("phonetic", ("ROBERT", "RUPERT"), ("O'NEIL", "ONEIL")),
        ("prefix", ("J.", "JAMES"), ("JIM", "JAMES")),
        ("postfix", ("BOWLES", "VAN BOWLES"), ("BOWLES", "BOWLER")),
        ("formatting", ("AL-KADI", "ALKADI"), ("ALKADI", "ALKADI")),
        ("transposition", ("ANH MAI", "MAI ANH"), ("ANH MAI", "ANH MAI")),
    ],
)
def test_error_types(spark, kind, yes, no):
    df = spark.createDataFrame([yes, no, (None, "x")], "a string, b string")
    assert [r[0] for r in df.select(I.PAIR_TYPES[kind](F.col("a"), F.col("b"))).collect()] == [True, False, False]


def test_ngrams_of_any_characters(spark):
    texts = ["", "a", "ab", "abc", "abcabcab", "né ☃️ 😀😀x", "ß\n\t  . *", "x" * 300_000, None]
    df = spark.createDataFrame([(t,) for t in texts], "t string")
    for pad in (False, True):
        for r in df.select("t", S.ngrams(F.col("t"), 3, pad).alias("g")).collect():
            v = None if r.t is None else f"##{r.t}##" if pad else r.t
            assert r.g == (None if v is None else list(dict.fromkeys(v[i : i + 3] for i in range(len(v) - 2))) or [v])


def test_error_types_of_two_attributes(spark):
    rows = [("ANN", "LEE", "LEE", "ANN"), ("ANN LEE", None, "ANN", "LEE"), ("ANN LEE", "KAY", "ANN", "LEE KAY"), ("ANN", "LEE", "ANN", "LEE")]
    df = spark.createDataFrame(rows, "ax string, ay string, bx string, by string")
    flags = df.select(*(F.coalesce(f(*map(F.col, ("ax", "ay", "bx", "by"))), F.lit(False)).alias(t) for t, f in I.PAIR2_TYPES.items())).collect()
    assert [[t for t in I.PAIR2_TYPES if r[t]] for r in flags] == [["confusion"], ["integrated"], ["scattered"], []]


def test_single_record_types(spark):
    df = spark.createDataFrame([("J.", 120), ("-", 30), ("JIM", None)], "v string, age int")
    got = df.select(I.abbreviation(F.col("v")), I.missing(F.col("v")), I.outlier(F.col("age"), None, 110)).collect()
    assert [tuple(r) for r in got] == [(True, False, True), (False, True, False), (False, False, False)]


def test_year_similarity(spark):
    df = spark.createDataFrame([(d,) for d in (0, 1, 2, 6, 10, 11, 40)], "d int")
    assert [round(r[0], 4) for r in df.select(P.sim_yob(F.col("d"), F.lit(0))).collect()] == [1, 1, 0.9, 0.5, 0.1, 0, 0]
    assert [round(r[0], 4) for r in df.select(P.sim_yob(F.col("d"), F.lit(0), 10)).collect()][4] == 0.0


def _cluster(spark, rows):
    df = spark.createDataFrame(rows, "object_id int, rec_no int, last_name string, first_name string, midl_name string, sex string, birth_year int, birth_place string")
    return P.plausibility_pairs(P.cluster_pairs(df, ["last_name", "first_name", "midl_name", "sex", "birth_year", "birth_place"]))


def test_plausibility_of_unlike_people(spark):
    """Different in every name, sex and year, equal place: a third of the name score at most is left."""
    got = _cluster(spark, [(1, 1, "ABCD", "EFGH", "IJKL", "MALE", 1950, "P"), (1, 2, "MNOP", "QRST", "UVWX", "FEMALE", 1990, "P")]).first()
    assert round(got.plausibility, 4) == 0.15 and got.sim_sex == 0 and got.sim_yob == 0
    swapped = _cluster(spark, [(1, 1, "ABCD", "EFGH", "IJKL", "U", 1950, None), (1, 2, "EFGH", "IJKL", "ABCD", "FEMALE", 1950, "P")]).first()
    assert round(swapped.plausibility, 4) == 1.0
    one = _cluster(spark, [(1, 1, "OEHRIE", "DEBRA", "ANN", "FEMALE", 1950, "P"), (1, 2, "OEHRLE", "DEBRA", "ANN", "FEMALE", 1950, "P")]).first()
    assert round(one.sim_name, 4) == 0.9444 and round(one.plausibility, 4) == 0.9694


def test_generalized_jaccard_with_threshold(spark):
    s = [[F.lit(1.0), F.lit(0.2)], [F.lit(0.1), F.lit(0.3)]]
    r = spark.range(1).select(S.generalized_jaccard(s).alias("a"), S.generalized_jaccard(s, 0.5).alias("b")).first()
    assert round(r.a, 4) == 0.65 and round(r.b, 4) == round(1 / 3, 4)


def test_entropy_weights(spark):
    df = spark.createDataFrame([(i, 1, "x", str(i), None) for i in range(8)], "object_id int, rec_no int, same string, own string, none string")
    w = {r.attr: (r.entropy, r.weight) for r in P.entropy_weights(df, ["same", "own", "none"]).collect()}
    assert w["own"] == (3.0, 1.0) and w["same"][1] == 0 and w["none"][1] == 0
    assert {round(r.weight, 4) for r in P.entropy_weights(df, ["same", "none"]).collect()} == {0.5}


def test_missing_and_utf8(spark):
    df = spark.createDataFrame([(b"1", b"caf\xc3\xa9"), (b"\xff2", b"x"), (b"3", b"bad\xff")], "id binary, v binary")
    rows, rejects = sanitize_utf8(df, "id", ["id", "v"])
    assert [r.v for r in rows.collect()] == ["café", "bad�"] and rejects.count() == 1
    m = spark.createDataFrame([(None,), (" ",), ("-",), ("Unknown",), ("x",)], "v string")
    assert [r[0] for r in m.select(is_missing(F.col("v"))).collect()] == [True] * 4 + [False]
    assert [r[0] for r in m.select(tokens(F.col("v"))).collect()][4] == ["x"]
