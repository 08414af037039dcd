"""Queries of the two scores and of irregularities (workloads W8-W11)."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from dupforge.operators import irregularities as I
from dupforge.operators import scores as P
from dupforge.operators import stats as T
from dupforge.plans.base import HET, PAIRS, PERSON, PLAUS, PREC, add, person_pairs, person_records, query, sql_missing, sql_weights
from dupforge.sources import register as R

NAMES = ("first_name", "midl_name", "last_name")

#: The five records of the two worked clusters (object, record, last, first, middle name, sex, birth year, birth
#: place). The example gives ages of unknown snapshots and no places: years agree within the first cluster, those of
#: the second lie as far apart as the ages; places are missing.
WORKED = (
    ("DB175272", 1, "WILLIAMS", "DEBERA", "OEHRIE", "FEMALE", 1960, None),
    ("DB175272", 2, "WILLIAMS", "DEBERA", "OEHRLE", "FEMALE", 1960, None),
    ("DB175272", 3, "OEHRLE", "DEBERA", "ANN", "FEMALE", 1960, None),
    ("DR19657", 1, "FIELDS", "MARY", "ELIZABETH", "FEMALE", 1950, None),
    ("DR19657", 2, "BETHEA", "JOSHUA", "ELIZABETH", "MALE", 1918, None),
)


def _untied(df, *cols):
    """A billionth more, so that scores which end in a 5 behind the fourth decimal are rounded alike in both engines."""
    return df.select(*((F.col(c) + 1e-9).alias(c) if c in cols else F.col(c) for c in df.columns))


def _rounded(df, *cols):
    return df.select(*(F.round(c, 4).alias(c) if c in cols else F.col(c) for c in df.columns))


_WORKED_COLUMNS = ("object_id", "rec_no", "last_name", "first_name", "midl_name", "sex", "birth_year", "birth_place")
_WORKED_SIDES = ", ".join(f"{t}.{c} AS {t}_{c}" for t in "ab" for c in _WORKED_COLUMNS[2:])
_WORKED_SQL = f"""WITH {R.worked_sql(True, 'customer')},
pp AS (SELECT a.object_id, a.rec_no AS i, b.rec_no AS j, {_WORKED_SIDES} FROM w a JOIN w b ON a.object_id = b.object_id AND b.rec_no < a.rec_no),
{PLAUS[PLAUS.index('nine AS'):]}"""


def worked_example(spark):
    """The five published records."""
    return spark.createDataFrame(WORKED, "object_id string, rec_no int, last_name string, first_name string, midl_name string, sex string, birth_year int, birth_place string")


def worked_plausibility(rows):
    return P.plausibility_pairs(P.cluster_pairs(rows, _WORKED_COLUMNS[2:]))


@query("q_fig3_pairs", f"{_WORKED_SQL} SELECT object_id, i::INT AS i, j::INT AS j, round(plausibility + 1e-9::DOUBLE, 4) AS plausibility FROM plausible")
def worked_pairs(spark, sf_dir):
    """All pairs of every customer's worked clusters: mixed-up names cost little, another person much."""
    pairs = worked_plausibility(R.worked_records(spark, sf_dir)).select("object_id", "i", "j", "plausibility")
    return _rounded(_untied(pairs, "plausibility"), "plausibility")


@query("q_worked_clusters", f"{_WORKED_SQL} SELECT object_id, round(min(plausibility) + 1e-9::DOUBLE, 2) AS plaus_min FROM plausible GROUP BY object_id")
def worked_clusters(spark, sf_dir):
    """Every customer's sound and unsound cluster by its least plausible pair."""
    clusters = P.plausibility_clusters(worked_plausibility(R.worked_records(spark, sf_dir)))
    return clusters.select("object_id", F.round(F.col("plaus_min") + 1e-9, 2).alias("plaus_min"))


def plausibility(spark, sf_dir):
    return P.plausibility_pairs(person_pairs(person_records(spark, sf_dir)))


def heterogeneity(spark, sf_dir, records=None):
    records = records if records is not None else person_records(spark, sf_dir)
    weights = P.collected_weights(P.entropy_weights(records, PERSON))
    return P.heterogeneity_pairs(person_pairs(records), weights)


add("q_plausibility_pairs", lambda s, d: _rounded(_untied(plausibility(s, d), "plausibility"), "sim_name", "sim_sex", "sim_yob", "sim_place", "plausibility"), f"{PLAUS} SELECT object_id, i::INT AS i, j::INT AS j, round(sim_name, 4) AS sim_name, round(sim_sex, 4) AS sim_sex, round(sim_yob, 4) AS sim_yob, round(sim_place, 4) AS sim_place, round(plausibility + 1e-9::DOUBLE, 4) AS plausibility FROM plausible")
_PC = f"{PLAUS}, pc AS (SELECT object_id, min(p) AS plaus_min, avg(p) AS plaus_avg FROM (SELECT object_id, i, min(plausibility) AS p FROM plausible GROUP BY object_id, i) GROUP BY object_id)"
add("q_plausibility_clusters", lambda s, d: _rounded(_untied(P.plausibility_clusters(plausibility(s, d), person_records(s, d)), "plaus_min", "plaus_avg"), "plaus_min", "plaus_avg"), f"{_PC} SELECT object_id, round(coalesce(plaus_min, 1.0::DOUBLE) + 1e-9::DOUBLE, 4) AS plaus_min, round(coalesce(plaus_avg, 1.0::DOUBLE) + 1e-9::DOUBLE, 4) AS plaus_avg FROM (SELECT DISTINCT object_id FROM prec) LEFT JOIN pc USING (object_id)")


def _tail_sql(prefix: str, source: str, score: str) -> str:
    return f"""{prefix} SELECT count({score})::BIGINT AS n, round(avg({score}), 4) AS avg_score, round(min({score}), 4) AS min_score, round(max({score}), 4) AS max_score, round(avg(({score} >= 1 - 1e-9)::INT), 4) AS share_one,
    (count(*) FILTER ({score} < 0.5))::BIGINT AS below_50, (count(*) FILTER ({score} < 0.8))::BIGINT AS below_80, (count(*) FILTER ({score} < 0.9))::BIGINT AS below_90,
    round((count(*) FILTER ({score} < 0.5))::DOUBLE / count(*), 6) AS share_below_50, round((count(*) FILTER ({score} < 0.8))::DOUBLE / count(*), 6) AS share_below_80, round((count(*) FILTER ({score} < 0.9))::DOUBLE / count(*), 6) AS share_below_90 FROM {source}"""


def _hist_sql(prefix: str, source: str, score: str) -> str:
    return f"{prefix} SELECT round(least(floor({score} / 0.05 + 1e-9), 19) * 0.05::DOUBLE, 4) AS bin, count(*)::BIGINT AS n FROM {source} GROUP BY 1"


add("q_plausibility_tail", lambda s, d: T.score_tail(plausibility(s, d), "plausibility"), _tail_sql(PLAUS, "plausible", "plausibility"))
add("q_plausibility_hist", lambda s, d: T.score_distribution(plausibility(s, d), "plausibility"), _hist_sql(PLAUS, "plausible", "plausibility"))
add("q_plausibility_cluster_tail", lambda s, d: T.score_tail(P.plausibility_clusters(plausibility(s, d)), "plaus_min"), _tail_sql(_PC, "pc", "plaus_min"))
add("q_filter_plausible", lambda s, d: _count(P.filter_plausible(person_records(s, d), P.plausibility_clusters(plausibility(s, d)), 0.8)), f"{_PC} SELECT count(*)::BIGINT AS n FROM prec WHERE object_id IN (SELECT object_id FROM pc WHERE plaus_min >= 0.8)")


@query("q_topk_implausible", f"{_PC} SELECT object_id, round(plaus_min + 1e-9::DOUBLE, 4) AS plaus_min FROM pc ORDER BY 2, 1 LIMIT 10")
def topk_implausible(spark, sf_dir):
    """The ten clusters that are least likely to be one person."""
    clusters = P.plausibility_clusters(plausibility(spark, sf_dir))
    return clusters.select("object_id", F.round(F.col("plaus_min") + 1e-9, 4).alias("plaus_min")).orderBy("plaus_min", "object_id").limit(10)


def _count(df):
    return df.agg(F.count("*").alias("n"))


@query(
    "q_split_unsound",
    f"""{PLAUS.replace('WITH ', 'WITH RECURSIVE ', 1)}, good AS (SELECT object_id, i AS x, j AS y FROM plausible WHERE plausibility >= 0.8 UNION ALL SELECT object_id, j, i FROM plausible WHERE plausibility >= 0.8),
    walk(object_id, x, root) AS (SELECT object_id, rec_no, rec_no FROM prec UNION SELECT w.object_id, g.y, w.root FROM walk w JOIN good g ON g.object_id = w.object_id AND g.x = w.x)
    SELECT object_id, min(root)::INT AS sub_id, x::INT AS rec_no FROM walk GROUP BY object_id, x""",
)
def split_unsound(spark, sf_dir):
    """Clusters cut where no plausible pair holds them together."""
    records = person_records(spark, sf_dir)
    return P.split_unsound(P.plausibility_pairs(person_pairs(records)), records, 0.8)


@query(
    "q_lineitem_plausibility",
    f"""WITH {R.LINEITEM_SQL}, r AS (SELECT *, row_number() OVER (PARTITION BY object_id ORDER BY shipdate, l_partkey, l_suppkey, l_quantity) AS n FROM lin)
    SELECT a.object_id, a.n::INT AS i, b.n::INT AS j, round(0.4::DOUBLE * (a.l_partkey = b.l_partkey)::INT + 0.4::DOUBLE * (a.l_suppkey = b.l_suppkey)::INT + 0.2::DOUBLE * (a.l_returnflag = b.l_returnflag)::INT, 4) AS plausibility
    FROM r a JOIN r b ON a.object_id = b.object_id AND b.n < a.n""",
)
def lineitem_plausibility(spark, sf_dir):
    """Unrelated rows under one id are hardly plausible; parts and weights of the user's own domain."""
    from dupforge.operators.dedup import assign_rec_no

    rows = assign_rec_no(R.lineitem_clusters(spark, sf_dir), order=("shipdate", "l_partkey", "l_suppkey", "l_quantity"))
    parts = [("l_partkey", "exact", 0.4), ("l_suppkey", "exact", 0.4), ("l_returnflag", "exact", 0.2)]
    return _rounded(P.weighted_plausibility(P.cluster_pairs(rows, [c for c, _, _ in parts]), parts), "plausibility")


add("q_entropy_weights", lambda s, d: _rounded(P.entropy_weights(person_records(s, d), PERSON), "entropy", "weight"), f"{PREC} SELECT attr, round(entropy, 4) AS entropy, round(weight, 4) AS weight FROM {sql_weights('prec', PERSON, 'rec_no = 1')}")
add("q_entropy_weights_all", lambda s, d: _rounded(P.entropy_weights(person_records(s, d), PERSON, one_per_cluster=False), "entropy", "weight"), f"{PREC} SELECT attr, round(entropy, 4) AS entropy, round(weight, 4) AS weight FROM {sql_weights('prec', PERSON)}")
_PART = ("p_name", "p_brand", "p_type", "p_size")


@query("q_entropy_single_attribute", f"{PREC} SELECT round(entropy(sex), 4) AS entropy FROM prec WHERE rec_no = 1")
def entropy_single(spark, sf_dir):
    """The grouped-aggregate form of the entropy."""
    return person_records(spark, sf_dir).where("rec_no = 1").agg(F.round(P.entropy_agg("sex"), 4).alias("entropy"))


add("q_heterogeneity_pairs", lambda s, d: _rounded(heterogeneity(s, d), "het"), f"{HET} SELECT object_id, i::INT AS i, j::INT AS j, round(het, 4) AS het FROM het")
_HC = f"{HET}, hc AS (SELECT object_id, avg(h) AS het FROM (SELECT object_id, i, avg(het) AS h FROM het GROUP BY object_id, i) GROUP BY object_id)"
add("q_heterogeneity_clusters", lambda s, d: _rounded(P.heterogeneity_clusters(heterogeneity(s, d)), "het"), f"{_HC} SELECT object_id, round(het, 4) AS het FROM hc")
add("q_heterogeneity_pair_mean", lambda s, d: _rounded(P.heterogeneity_clusters(heterogeneity(s, d), "pair_mean"), "het"), f"{HET} SELECT object_id, round(avg(het), 4) AS het FROM het GROUP BY object_id")
add("q_heterogeneity_summary", lambda s, d: heterogeneity(s, d).agg(F.round(F.max("het"), 4).alias("max_het"), F.round(F.avg("het"), 4).alias("avg_het")), f"{HET} SELECT round(max(het), 4) AS max_het, round(avg(het), 4) AS avg_het FROM het")
add("q_heterogeneity_hist_reg", lambda s, d: T.score_distribution(heterogeneity(s, d), "het"), _hist_sql(HET, "het", "het"))


@query(
    "q_plausibility_vs_heterogeneity",
    f"""{_HC}, {_PC[_PC.index('nine AS'):]} SELECT round(least(floor(plaus_min / 0.2 + 1e-9), 4) * 0.2::DOUBLE, 4) AS plaus_bin, round(least(floor(het / 0.2 + 1e-9), 4) * 0.2::DOUBLE, 4) AS het_bin, count(*)::BIGINT AS n
    FROM pc JOIN hc USING (object_id) GROUP BY 1, 2""",
)
def plausibility_vs_heterogeneity(spark, sf_dir):
    """A cluster may be implausible and yet homogeneous."""
    return P.cross_profile(P.plausibility_clusters(plausibility(spark, sf_dir)), P.heterogeneity_clusters(heterogeneity(spark, sf_dir)))


def small_records(spark, sf_dir):
    """The person set of five short attributes: all records."""
    return person_records(spark, sf_dir)


SMALL_ATTRIBUTES = ["first_name", "midl_name", "last_name", "street", "birth_place"]


@query("q_heterogeneity_hist_small")
def heterogeneity_small(spark, sf_dir):
    records = small_records(spark, sf_dir)
    weights = P.collected_weights(P.entropy_weights(records, SMALL_ATTRIBUTES))
    return T.score_distribution(P.heterogeneity_pairs(P.cluster_pairs(records, SMALL_ATTRIBUTES), weights), "het")


def page_records(spark, sf_dir):
    from dupforge.operators.dedup import assign_rec_no

    return assign_rec_no(R.page_register(spark, sf_dir), order=("page_id",))


@query("q_heterogeneity_hist_pag")
def heterogeneity_pages(spark, sf_dir):
    """The set of nearly all singletons."""
    records, attributes = page_records(spark, sf_dir), ["url", "title", "h1", "lang"]
    weights = P.collected_weights(P.entropy_weights(records, attributes))
    return T.score_distribution(P.heterogeneity_pairs(P.cluster_pairs(records, attributes), weights), "het")


def document_records(spark, sf_dir):
    """The set of few large clusters of long texts: documents by near-copy component."""
    from dupforge.operators.dedup import assign_rec_no
    from dupforge.operators.silver import near_copy_clusters

    docs = R.read(spark, sf_dir, "documents")
    return assign_rec_no(near_copy_clusters(docs), order=("doc_id",))


@query("q_heterogeneity_hist_doc")
def heterogeneity_documents(spark, sf_dir):
    records, attributes = document_records(spark, sf_dir), ["title", "lang", "source", "n_chars"]
    weights = P.collected_weights(P.entropy_weights(records, attributes))
    return T.score_distribution(P.heterogeneity_pairs(P.cluster_pairs(records, attributes), weights, measure="jaccard3"), "het")


# --- irregularities -------------------------------------------------------------------------------------------------

ATTRS = ["first_name", "midl_name", "last_name", "birth_place", "street"]
SINGLE = {"ranges": {"age": (None, 110)}, "alphabets": {"first_name": "A-Z .'-", "last_name": "A-Z .'-"}}


def _tok(c: str) -> str:
    return f"list_filter(string_split(coalesce({c}, ''), ' '), lambda t: t <> '')"


def _soundex(c: str) -> str:
    """Digits of a word of letters: H and W drop out (but not in front), runs collapse, vowels go, four places."""
    rest = f"replace(replace(substr({c}, 2), 'H', ''), 'W', '')"
    codes = f"translate(substr({c}, 1, 1) || {rest}, 'BFPVCGJKQSXZDTLMNRAEIOUYHW', '11112222222233455600000000')"
    for d in "1234560":
        codes = f"regexp_replace({codes}, '{d}+', '{d}', 'g')"
    return f"substr(substr({c}, 1, 1) || replace(substr({codes}, 2), '0', '') || '000', 1, 4)"


def _pair_sql(kind: str, a: str, b: str) -> str:
    x, y = f"trim({a})", f"trim({b})"
    short, long = f"(CASE WHEN length({x}) < length({y}) THEN {x} ELSE {y} END)", f"(CASE WHEN length({x}) < length({y}) THEN {y} ELSE {x} END)"
    both = f"NOT {sql_missing(a)} AND NOT {sql_missing(b)}"
    letters = [f"regexp_replace(upper({c}), '[^A-Z]', '', 'g')" for c in (a, b)]
    marks = "[!-/:-@\\[-`{-~]"
    if kind in ("prefix", "postfix"):
        bare = f"regexp_replace({short}, '{marks}$', '')" if kind == "prefix" else f"regexp_replace({short}, '^{marks}', '')"
        f = "starts_with" if kind == "prefix" else "ends_with"
        return f"{both} AND length({bare}) > 0 AND length({bare}) < length({long}) AND length({x}) <> length({y}) AND {f}({long}, {bare})"
    return {
        "typo": f"length({a}) > 2 AND length({b}) > 2 AND damerau_levenshtein(lower({a}), lower({b})) = 1",
        "phonetic": f"{letters[0]} <> {letters[1]} AND length({letters[0]}) > 2 AND length({letters[1]}) > 2 AND {_soundex(letters[0])} = {_soundex(letters[1])}",
        "transposition": f"{both} AND {_tok(a)} <> {_tok(b)} AND len({_tok(a)}) > 1 AND list_sort(list_distinct({_tok(a)})) = list_sort(list_distinct({_tok(b)}))",
        "ocr": f"{both} AND {a} <> {b} AND length({a}) = length({b}) AND len(list_filter(range(1, length({a}) + 1), lambda k: substr({a}, k, 1) <> substr({b}, k, 1) AND regexp_matches(substr({a}, k, 1), '[0-9]') = regexp_matches(substr({b}, k, 1), '[0-9]'))) = 0",
        "formatting": f"{both} AND {a} <> {b} AND regexp_replace({a}, '[^a-zA-Z0-9]', '', 'g') = regexp_replace({b}, '[^a-zA-Z0-9]', '', 'g') AND length(regexp_replace({a}, '[^a-zA-Z0-9]', '', 'g')) > 0",
    }[kind]


def _conf(ax, ay, bx, by):
    return f"(NOT {sql_missing(ax)} AND NOT {sql_missing(ay)} AND {ax} = {by} AND {ay} = {bx} AND {ax} <> {bx})"


def _integ(ax, ay, bx, by):
    def one(p, q, r, s):
        return f"(NOT {sql_missing(r)} AND NOT {sql_missing(s)} AND NOT {sql_missing(p)} AND {sql_missing(q)} AND ({_tok(p)} = list_concat({_tok(r)}, {_tok(s)}) OR {_tok(p)} = list_concat({_tok(s)}, {_tok(r)})))"

    return "(" + " OR ".join(one(*c) for c in ((ax, ay, bx, by), (ay, ax, by, bx), (bx, by, ax, ay), (by, bx, ay, ax))) + ")"


def _scat(ax, ay, bx, by):
    full = " AND ".join(f"NOT {sql_missing(c)}" for c in (ax, ay, bx, by))
    left, right = f"list_concat({_tok(ax)}, {_tok(ay)})", f"list_concat({_tok(bx)}, {_tok(by)})"
    return f"({full} AND list_sort({left}) = list_sort({right}) AND list_sort({_tok(ax)}) <> list_sort({_tok(bx)}) AND NOT coalesce({_conf(ax, ay, bx, by)}, FALSE) AND NOT coalesce({_integ(ax, ay, bx, by)}, FALSE))"


_SQL2 = {"confusion": _conf, "integrated": _integ, "scattered": _scat}


def _profile_sql(kind: str, source: str, counts: list[tuple[str, str, str]]) -> str:
    return " UNION ALL ".join(f"SELECT '{kind}' AS kind, '{t}' AS error_type, '{a}' AS attribute, (count(*) FILTER ({p}))::BIGINT AS frequency, round(100 * (count(*) FILTER ({p}))::DOUBLE / count(*), 4) AS pct FROM {source}" for t, a, p in counts)


_SINGLE = [(t, a, p) for a in ATTRS for t, p in (("missing", sql_missing(a)), ("abbreviation", f"regexp_matches(trim({a}), '^[A-Za-z][!-/:-@\\[-`{{-~]?$')"))]
_SINGLE += [("missing", "age", "age IS NULL"), ("abbreviation", "age", "FALSE"), ("outlier", "age", "age > 110")]
_SINGLE += [("outlier", a, f"regexp_matches({a}, '[^A-Z .''-]')") for a in ("first_name", "last_name")]
_PAIR = [(t, a, f"a_{a} <> b_{a} AND {_pair_sql(t, f'a_{a}', f'b_{a}')}") for a in ATTRS for t in I.PAIR_TYPES]
_PAIR2 = [(t, f"{x}/{y}", f(f"a_{x}", f"a_{y}", f"b_{x}", f"b_{y}")) for x, y in combinations(ATTRS, 2) for t, f in _SQL2.items()]
_S, _P, _P2 = _profile_sql("record", "prec", _SINGLE), _profile_sql("pair", "pp", _PAIR), _profile_sql("pair", "pp", _PAIR2)

add("q_singleton_profile", lambda s, d: I.singleton_profile(person_records(s, d), [*ATTRS, "age"], **SINGLE), f"{PREC} {_S}")
add("q_pair_profile", lambda s, d: I.pair_profile(person_pairs(person_records(s, d)), ATTRS), f"{PAIRS} {_P}")
add("q_pair_profile_multi", lambda s, d: I.pair_profile2(person_pairs(person_records(s, d)), list(combinations(ATTRS, 2))), f"{PAIRS} {_P2}")


@query("q_irregularity_table", f"{PAIRS}, every AS ({_S} UNION ALL {_P} UNION ALL {_P2}) SELECT * FROM every QUALIFY row_number() OVER (PARTITION BY error_type ORDER BY frequency DESC, attribute) = 1")
def irregularity_table(spark, sf_dir):
    records = person_records(spark, sf_dir)
    pairs = person_pairs(records)
    every = I.singleton_profile(records, [*ATTRS, "age"], **SINGLE).unionByName(I.pair_profile(pairs, ATTRS)).unionByName(I.pair_profile2(pairs, list(combinations(ATTRS, 2))))
    return I.most_common(every)


for _t in ("outlier", "abbreviation", "missing"):
    add(f"q_err_{_t}", lambda s, d, t=_t: I.singleton_profile(person_records(s, d), [*ATTRS, "age"], **SINGLE).where(F.col("error_type") == t), f"{PREC} SELECT * FROM ({_S}) WHERE error_type = '{_t}'")
for _t in I.PAIR_TYPES:
    add(f"q_err_{_t}", lambda s, d, t=_t: I.pair_profile(person_pairs(person_records(s, d)), ATTRS, (t,)), f"{PAIRS} SELECT * FROM ({_profile_sql('pair', 'pp', [x for x in _PAIR if x[0] == _t])})")
for _t in I.PAIR2_TYPES:
    add(f"q_err_{_t}", lambda s, d, t=_t: I.pair_profile2(person_pairs(person_records(s, d)), list(combinations(ATTRS, 2))).where(F.col("error_type") == t), f"{PAIRS} SELECT * FROM ({_profile_sql('pair', 'pp', [x for x in _PAIR2 if x[0] == _t])})")
add("q_irregularity_overlap", lambda s, d: I.irregularity_overlap(person_pairs(person_records(s, d)), "midl_name"))
