"""Queries of customisation and detection (workloads W12-W15)."""

from __future__ import annotations

from functools import reduce
from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupforge.operators import customize as C
from dupforge.operators import detect as E
from dupforge.operators import scores as P
from dupforge.plans.base import HET, ORD, PERSON, PREC, SQL_MEASURES, add, person_pairs, person_records, query, sql_attr_sim, sql_missing, sql_weights
from dupforge.plans.scoring import SMALL_ATTRIBUTES, document_records, heterogeneity, page_records, small_records
from dupforge.scratch import stored
from dupforge.sources import register as R

#: Clusters that an evaluation set keeps, as published.
LARGEST = 10_000
NAMES = ["first_name", "midl_name", "last_name"]
KEYS = ["birth_place", "first_name", "last_name", "midl_name", "street"]


def _band_sql(low: float, high: float, seed: int | None = None, n: int = 500) -> str:
    chosen = f"WHERE object_id IN (SELECT object_id FROM (SELECT DISTINCT object_id FROM prec) ORDER BY md5('{seed}|' || object_id), object_id LIMIT {n})" if seed else ""
    return f"""{HET.replace('WITH ', 'WITH RECURSIVE ', 1)},
    hm AS (SELECT object_id, i, map_from_entries(list((j, het))) AS m FROM het GROUP BY object_id, i),
    fold(object_id, n, kept) AS (SELECT object_id, 1::BIGINT, [1::BIGINT] FROM (SELECT DISTINCT object_id FROM prec {chosen})
      UNION ALL SELECT f.object_id, f.n + 1, CASE WHEN len(list_filter(f.kept, lambda k: NOT (hm.m[k] BETWEEN {low} AND {high}))) = 0 THEN list_append(f.kept, f.n + 1) ELSE f.kept END
      FROM fold f JOIN hm ON hm.object_id = f.object_id AND hm.i = f.n + 1),
    done AS (SELECT object_id, arg_max(kept, n) AS kept FROM fold GROUP BY object_id),
    band AS (SELECT object_id, unnest(kept) AS rec_no FROM done)"""


def band(spark, sf_dir, name: str, rule: str = "every", seed: int | None = None, n: int = 500):
    records = person_records(spark, sf_dir)
    if seed:
        records = C.sample_clusters(records, n=n, seed=seed)
    scores = heterogeneity(spark, sf_dir)
    return C.band_filter(records, scores, *C.BANDS[name], rule=rule)


def _ids(df):
    return df.select("object_id", F.col("rec_no").cast("int").alias("rec_no"))


for _b, (_lo, _hi) in C.BANDS.items():
    add(f"q_band_{_b}", lambda s, d, b=_b: _ids(band(s, d, b)), f"{_band_sql(_lo, _hi)} SELECT object_id, rec_no::INT AS rec_no FROM band")
add("q_band_mid_seed2", lambda s, d: _ids(band(s, d, "mid", seed=2)), f"{_band_sql(0.2, 0.4, 2)} SELECT object_id, rec_no::INT AS rec_no FROM band")
add("q_band_mid_mean_rule", lambda s, d: _ids(band(s, d, "mid", rule="mean")))
add("q_sample_hash", lambda s, d: _ids(C.sample_clusters(person_records(s, d), n=100, seed=3)), f"{PREC} SELECT object_id, rec_no::INT AS rec_no FROM prec WHERE object_id IN (SELECT object_id FROM (SELECT DISTINCT object_id FROM prec) ORDER BY md5('3|' || object_id), object_id LIMIT 100)")
add("q_topk_clusters", lambda s, d: _ids(C.largest_clusters(person_records(s, d), 20)), f"{PREC} SELECT object_id, rec_no::INT AS rec_no FROM prec WHERE object_id IN (SELECT object_id FROM prec GROUP BY object_id ORDER BY count(*) DESC, object_id LIMIT 20)")


def dataset(spark, sf_dir, name: str):
    """(records with rid, attributes, names) of one of the six evaluation sets."""
    if name in C.BANDS:
        records, attributes, names = C.largest_clusters(band(spark, sf_dir, name), LARGEST), PERSON, NAMES
    elif name == "small":
        records, attributes, names = small_records(spark, sf_dir), SMALL_ATTRIBUTES, NAMES
    elif name == "doc":
        records, attributes, names = document_records(spark, sf_dir), ["title", "lang", "source", "n_chars"], []
    else:
        records, attributes, names = page_records(spark, sf_dir), ["url", "title", "h1", "lang"], []
    rid = F.col("doc_id") if name == "doc" else F.col("page_id") if name == "pag" else F.col("object_id") * 1000 + F.col("rec_no")
    return stored(records.withColumn("rid", rid.cast("long")), f"set-{name}"), list(attributes), names


def _ds_sql(name: str) -> str:
    if name == "small":
        return f"{PREC}, ds AS (SELECT *, object_id * 1000 + rec_no AS rid FROM prec)"
    return f"{_band_sql(*C.BANDS[name])}, ds AS (SELECT p.*, object_id * 1000 + rec_no AS rid FROM prec p SEMI JOIN band USING (object_id, rec_no) WHERE object_id IN (SELECT object_id FROM band GROUP BY object_id ORDER BY count(*) DESC, object_id LIMIT {LARGEST}))"


def _cands_sql(window: int = 20) -> str:
    def key(a: str) -> str:
        return f"coalesce(upper(trim({a})), '￿')"

    passes = []
    for k in KEYS:
        order = ", ".join([key(k), *(key(a) for a in KEYS if a != k), "rid"])
        passes.append(f"SELECT rid, row_number() OVER (ORDER BY {order}) AS g, '{k}' AS p FROM ds")
    return f"ranked AS ({' UNION ALL '.join(passes)}), cand AS (SELECT DISTINCT least(a.rid, b.rid) AS rid_a, greatest(a.rid, b.rid) AS rid_b FROM ranked a JOIN ranked b ON a.p = b.p AND b.g > a.g AND b.g - a.g < {window})"


def _score_sql(measure: str, attributes, names=NAMES) -> str:
    w = {a: f"(SELECT weight FROM dw WHERE attr = '{a}')" for a in attributes}
    block = "greatest(" + ", ".join("(" + " + ".join(f"{w[names[i]]} * n_{names[i]}_{names[j]}" for i, j in enumerate(p)) + ")" for p in permutations(range(len(names)))) + ")"
    nine = ", ".join(f"{sql_attr_sim(f'a.{x}', f'b.{y}', measure)} AS n_{x}_{y}" for x in names for y in names)
    rest = " + ".join(f"{w[a]} * {sql_attr_sim(f'a.{a}', f'b.{a}', measure)}" for a in attributes if a not in names)
    return f"""dw AS (SELECT * FROM {sql_weights('ds', attributes)}),
    nn AS (SELECT rid_a, rid_b, {nine}, {rest} AS rest FROM cand JOIN ds a ON a.rid = rid_a JOIN ds b ON b.rid = rid_b),
    scored AS (SELECT rid_a, rid_b, {block} + rest AS sim FROM nn),
    gold AS (SELECT a.rid AS rid_a, b.rid AS rid_b FROM ds a JOIN ds b ON a.object_id = b.object_id AND a.rid < b.rid)"""


_CURVE = """bins AS (SELECT floor(sim * 100 + 1e-9)::INT AS b, count(gold.rid_a) AS hits, count(*) AS n FROM scored LEFT JOIN gold USING (rid_a, rid_b) GROUP BY 1),
    cum AS (SELECT g.b, coalesce((SELECT sum(hits) FROM bins WHERE bins.b >= g.b), 0) AS tp, coalesce((SELECT sum(n) FROM bins WHERE bins.b >= g.b), 0) AS found, (SELECT count(*) FROM gold) AS gold FROM (SELECT unnest(range(0, 101)) AS b) g),
    curve AS (SELECT round(b / 100, 4) AS threshold, tp::BIGINT AS tp, (found - tp)::BIGINT AS fp, (gold - tp)::BIGINT AS fn, round(CASE WHEN found > 0 THEN tp::DOUBLE / found ELSE 0 END, 4) AS precision,
      round(CASE WHEN gold > 0 THEN tp::DOUBLE / gold ELSE 0 END, 4) AS recall, round(CASE WHEN found + gold > 0 THEN 2 * tp::DOUBLE / (found + gold) ELSE 0 END, 4) AS f1 FROM cum)"""


def candidates(records, window: int = 20):
    return E.snm(records, KEYS, window)


def detection_curve(spark, sf_dir, name: str, measure: str):
    """Weights and keys from entropies over all records of the set, five passes, one curve."""
    records, attributes, names = dataset(spark, sf_dir, name)
    weights = P.collected_weights(P.entropy_weights(records, attributes, one_per_cluster=False))
    keys = sorted(E.top_attributes(weights, 5))
    return E.marked_curve(E.snm_scores(records, keys, weights, measure, names), E.n_gold(records))


MEASURES = ("me_lev", "jaro_winkler", "jaccard3")
for _b in C.BANDS:
    for _m in MEASURES:
        add(f"q_detect_{_m}_{_b}", lambda s, d, b=_b, m=_m: detection_curve(s, d, b, m), f"{_ds_sql(_b)}, {_cands_sql()}, {_score_sql(_m, PERSON)}, {_CURVE} SELECT * FROM curve")
for _m in MEASURES:
    add(f"q_detect_{_m}_small", lambda s, d, m=_m: detection_curve(s, d, "small", m), f"{_ds_sql('small')}, {_cands_sql()}, {_score_sql(_m, SMALL_ATTRIBUTES)}, {_CURVE} SELECT * FROM curve")
    add(f"q_detect_{_m}_pag", lambda s, d, m=_m: detection_curve(s, d, "pag", m))
add("q_detect_jaccard3_doc", lambda s, d: detection_curve(s, d, "doc", "jaccard3"))
add("q_threshold_curve", lambda s, d: detection_curve(s, d, "mid", "jaccard3"), f"{_ds_sql('mid')}, {_cands_sql()}, {_score_sql('jaccard3', PERSON)}, {_CURVE} SELECT * FROM curve")
add("q_best_threshold", lambda s, d: E.best_threshold(detection_curve(s, d, "mid", "jaccard3")), f"{_ds_sql('mid')}, {_cands_sql()}, {_score_sql('jaccard3', PERSON)}, {_CURVE} SELECT max(f1) AS best_f1, min(threshold) FILTER (f1 = (SELECT max(f1) FROM curve)) AS threshold, (count(*) FILTER (f1 >= 0.9))::BIGINT AS plateau FROM curve")


@query("q_measure_bias")
def measure_bias(spark, sf_dir):
    """Best F1 of the measure that heterogeneity uses minus that of an unlike one: no bias when not positive."""
    a, b = (E.best_threshold(detection_curve(spark, sf_dir, "mid", m)) for m in ("me_lev", "jaccard3"))
    return a.select(F.col("best_f1").alias("me_lev")).join(F.broadcast(b.select(F.col("best_f1").alias("jaccard3")))).withColumn("bias", F.round(F.col("me_lev") - F.col("jaccard3"), 4))


_MID = f"{_ds_sql('small')}, {_cands_sql()}"


@query("q_snm_candidates", f"{_MID} SELECT rid_a, rid_b FROM cand")
def snm_candidates(spark, sf_dir):
    return candidates(dataset(spark, sf_dir, "small")[0])


for _w in (5, 10, 40):
    add(f"q_snm_window_{_w}", lambda s, d, w=_w: candidates(dataset(s, d, "small")[0], w).agg(F.count("*").alias("n")), f"{_ds_sql('small')}, {_cands_sql(_w)} SELECT count(*)::BIGINT AS n FROM cand")
_GOLD = "gold AS (SELECT a.rid AS rid_a, b.rid AS rid_b FROM ds a JOIN ds b ON a.object_id = b.object_id AND a.rid < b.rid)"


@query("q_pairs_completeness", f"{_MID}, {_GOLD} SELECT count(*)::BIGINT AS n_gold, count(cand.rid_a)::BIGINT AS n_found, round(count(cand.rid_a)::DOUBLE / count(*), 4) AS completeness FROM gold LEFT JOIN cand USING (rid_a, rid_b)")
def pairs_completeness(spark, sf_dir):
    records = dataset(spark, sf_dir, "small")[0]
    return E.pairs_completeness(candidates(records), E.gold_pairs(records))


@query("q_lost_pairs", f"{_MID}, {_GOLD} SELECT rid_a, rid_b FROM gold ANTI JOIN cand USING (rid_a, rid_b)")
def lost_pairs(spark, sf_dir):
    records = dataset(spark, sf_dir, "small")[0]
    return E.gold_pairs(records).join(candidates(records), ["rid_a", "rid_b"], "left_anti")


_ONE_PASS = f"{_ds_sql('small')}, {_cands_sql(5)}"


@query("q_snm_band_join", f"{_ONE_PASS} SELECT least(a.rid, b.rid) AS rid_a, greatest(a.rid, b.rid) AS rid_b FROM ranked a JOIN ranked b ON a.p = 'last_name' AND b.p = a.p AND b.g > a.g AND b.g - a.g < 5")
def snm_band_join(spark, sf_dir):
    """One pass: the rank-band join alone."""
    return E.snm_pass(dataset(spark, sf_dir, "small")[0], E.sort_key("last_name", KEYS), 5)


@query("q_union_passes", f"{_ONE_PASS} SELECT count(*)::BIGINT AS n_all, (SELECT count(*) FROM cand)::BIGINT AS n_distinct FROM ranked a JOIN ranked b ON a.p = b.p AND b.g > a.g AND b.g - a.g < 5")
def union_passes(spark, sf_dir):
    """Pairs of five passes, with repetitions and without."""
    records = dataset(spark, sf_dir, "small")[0]
    passes = [E.snm_pass(records, E.sort_key(k, KEYS), 5) for k in KEYS]
    every = stored(reduce(DataFrame.unionByName, passes), "passes")
    return every.agg(F.count("*").alias("n_all")).join(F.broadcast(every.distinct().agg(F.count("*").alias("n_distinct"))))


@query("q_intersect_gold", f"{_MID}, {_GOLD} SELECT rid_a, rid_b FROM cand INTERSECT SELECT rid_a, rid_b FROM gold")
def intersect_gold(spark, sf_dir):
    records = dataset(spark, sf_dir, "small")[0]
    return candidates(records).intersect(E.gold_pairs(records).select("rid_a", "rid_b"))


@query("q_reduction_ratio", f"{_MID} SELECT count(*)::BIGINT AS n_candidates, round(1 - count(*)::DOUBLE / ((SELECT count(*) FROM ds) * ((SELECT count(*) FROM ds) - 1) / 2), 6) AS reduction FROM cand")
def reduction_ratio(spark, sf_dir):
    records = dataset(spark, sf_dir, "small")[0]
    return E.reduction_ratio(candidates(records), records)


_SAME = "object_id, c_mktsegment, o_orderpriority, o_orderstatus, status"


@query("q_exact_classifier_f1", f"""{ORD}, o AS (SELECT sum(n * (n - 1) // 2)::BIGINT AS gold FROM (SELECT count(*) AS n FROM ord GROUP BY object_id)), s AS (SELECT sum(n * (n - 1) // 2)::BIGINT AS tp FROM (SELECT count(*) AS n FROM ord GROUP BY {_SAME}))
    SELECT tp, 0::BIGINT AS fp, gold - tp AS fn, 1.0::DOUBLE AS precision, round(tp::DOUBLE / gold, 4) AS recall, round(2 * tp::DOUBLE / (tp + gold), 4) AS f1 FROM o, s""")
def exact_classifier(spark, sf_dir):
    """Without removal, equality alone already gives a high F1. Pairs are counted by group, never made."""
    return E.exact_quality(R.order_register(spark, sf_dir), _SAME.split(", "))


_SEGMENT = "c_mktsegment, object_id"


@query("q_free_f1", f"""{ORD}, o AS (SELECT c_mktsegment, sum(n * (n - 1) // 2)::BIGINT AS n_pairs FROM (SELECT {_SEGMENT}, count(*) AS n FROM ord GROUP BY {_SEGMENT}) GROUP BY 1),
    s AS (SELECT c_mktsegment, sum(n * (n - 1) // 2)::BIGINT AS n_exact FROM (SELECT c_mktsegment, {_SAME.replace('c_mktsegment, ', '')}, count(*) AS n FROM ord GROUP BY {_SAME}) GROUP BY 1)
    SELECT c_mktsegment, n_pairs, n_exact, round(CASE WHEN n_exact > 0 THEN 2 * n_exact::DOUBLE / n_pairs / (1 + n_exact::DOUBLE / n_pairs) ELSE 0 END, 4) AS f1 FROM o JOIN s USING (c_mktsegment)""")
def free_f1(spark, sf_dir):
    """F1 that exact pairs alone give, by their share of the pairs of a segment's objects. Pairs are counted by group, never made."""
    rows = R.order_register(spark, sf_dir)

    def pairs(keys: list[str], name: str) -> DataFrame:
        return rows.groupBy(*keys).agg(F.count("*").alias("n")).groupBy("c_mktsegment").agg(F.sum(F.expr("n * (n - 1) div 2")).alias(name))

    both = pairs(_SEGMENT.split(", "), "n_pairs").join(pairs(_SAME.split(", "), "n_exact"), "c_mktsegment")
    return both.select("c_mktsegment", "n_pairs", "n_exact", F.round(E.free_f1(F.col("n_exact") / F.col("n_pairs")), 4).alias("f1"))


@query("q_characteristics")
def characteristics(spark, sf_dir):
    """One row per evaluation set."""
    out = None
    for name in (*C.BANDS, "small", "doc", "pag"):
        records, attributes, _ = dataset(spark, sf_dir, name)
        weights = P.collected_weights(P.entropy_weights(records, attributes))
        scores = P.heterogeneity_pairs(P.cluster_pairs(records, attributes), weights, measure="jaccard3" if name == "doc" else "me_lev")
        row = C.characteristics(records, name, len(attributes), scores)
        out = row if out is None else out.unionByName(row)
    return out


@query("q_characteristics_small", f"{_ds_sql('small')}, c AS (SELECT object_id, count(*) AS n FROM ds GROUP BY 1) SELECT 'small' AS dataset, sum(n)::BIGINT AS n_records, sum(n * (n - 1) // 2)::BIGINT AS n_pairs, count(*)::BIGINT AS n_clusters, (count(*) FILTER (n > 1))::BIGINT AS n_non_singletons, max(n)::BIGINT AS max_size, round(avg(n), 4) AS avg_size, 5::BIGINT AS n_attributes FROM c")
def characteristics_small(spark, sf_dir):
    return C.characteristics(small_records(spark, sf_dir), "small", 5)


@query("q_custom_by_quality", "SELECT lang, quality, count(*)::BIGINT AS n FROM documents JOIN labels USING (doc_id) WHERE n_chars BETWEEN 500 AND 5000 GROUP BY lang, quality")
def custom_by_quality(spark, sf_dir):
    docs, labels = R.read(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars"), R.read(spark, sf_dir, "labels").select("doc_id", "quality")
    return docs.where(F.col("n_chars").between(500, 5000)).join(labels, "doc_id").groupBy("lang", "quality").agg(F.count("*").alias("n"))


@query("q_customize", f"{HET}, cs AS (SELECT object_id, count(*) AS size FROM prec GROUP BY 1), hc AS (SELECT object_id, avg(h) AS het FROM (SELECT object_id, i, avg(het) AS h FROM het GROUP BY 1, 2) GROUP BY 1), fit AS (SELECT object_id FROM cs JOIN hc USING (object_id) WHERE size BETWEEN 3 AND 5 AND het BETWEEN 0.1 AND 0.3) SELECT object_id, rec_no::INT AS rec_no FROM prec WHERE object_id IN (SELECT object_id FROM fit ORDER BY md5('1|' || object_id), object_id LIMIT 50)")
def customize(spark, sf_dir):
    records = person_records(spark, sf_dir)
    sizes = records.groupBy("object_id").agg(F.count("*").alias("size"))
    stats = sizes.join(P.heterogeneity_clusters(heterogeneity(spark, sf_dir)), "object_id")
    return _ids(C.customize(records, stats, C.CustomSpec(clusters=50, size=(3, 5), heterogeneity=(0.1, 0.3))))


@query("q_pollute", f"{PREC} SELECT (count(*) FILTER (('0x' || substr(md5('1|last_name|' || object_id || '|' || rec_no), 1, 8))::BIGINT / 4294967296 < 0.3 AND last_name IS NOT NULL))::BIGINT AS n_changed FROM prec")
def pollute(spark, sf_dir):
    """Additional typos in three of ten last names."""
    records = person_records(spark, sf_dir).withColumn("old", F.col("last_name"))
    dirty = C.pollute(records, "last_name", ("typo",), 0.3, ("object_id", "rec_no"))
    return dirty.agg(F.count_if(F.col("old") != F.col("last_name")).alias("n_changed"))


@query("q_project_merge", f"{PREC} SELECT object_id, rec_no::INT AS rec_no, concat_ws(' ', first_name, midl_name, last_name) AS name FROM prec")
def project_merge(spark, sf_dir):
    merged = C.project_attributes(person_records(spark, sf_dir), drop=("street",), merge={"name": tuple(NAMES)})
    return merged.select("object_id", F.col("rec_no").cast("int").alias("rec_no"), "name")


@query("q_closure_rebuilds_gold", f"{_ds_sql('small')} SELECT count(*)::BIGINT AS n_records, count(DISTINCT object_id)::BIGINT AS n_clusters FROM ds WHERE object_id IN (SELECT object_id FROM ds GROUP BY 1 HAVING count(*) > 1)")
def closure_rebuilds_gold(spark, sf_dir):
    """The closure of the gold pairs has the objects as its clusters."""
    clusters = E.closure(E.gold_pairs(dataset(spark, sf_dir, "small")[0]))
    return clusters.agg(F.count("*").alias("n_records"), F.count_distinct("cluster").alias("n_clusters"))


@query("q_minhash_block")
def minhash_block(spark, sf_dir):
    records = dataset(spark, sf_dir, "small")[0]
    return E.minhash_completeness(records, ["first_name", "last_name", "street"])


__all__ = ["SQL_MEASURES", "person_pairs", "sql_missing"]
