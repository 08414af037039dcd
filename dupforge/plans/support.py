"""Queries of the operators around the methods: sources, joins, windows, sets, scalars, nested values, streams."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from dupforge.functions import similarity as S
from dupforge.functions.values import sanitize_utf8
from dupforge.operators import scores as P
from dupforge.operators import stats as T
from dupforge.operators import store as V
from dupforge.plans.base import HET, ORD, PAIRS, PERSON, PREC, REG, add, person_pairs, person_records, query, sql_jaccard3, sql_missing
from dupforge.plans.scoring import heterogeneity
from dupforge.plans.versions import STORE, build
from dupforge.scratch import scratch_path, stored
from dupforge.sources import register as R
from dupforge.sources import snapshots as IO
from dupforge.streaming import snapshots as ST

_TSV = ["object_id", "snapshot_dt", "first_name", "last_name", "street"]


@query("q_scan_tsv_roundtrip", f"{REG} SELECT object_id::VARCHAR AS object_id, snapshot_dt::VARCHAR AS snapshot_dt, first_name, last_name, street FROM reg WHERE snapshot_dt <= DATE '1996-07-01'")
def tsv_roundtrip(spark, sf_dir):
    """One snapshot exported in UTF-8, one in UTF-16, and both read back with their blanks."""
    rows = R.form_register(spark, sf_dir).select(*_TSV)
    paths = {}
    for date, encoding in (("1996-01-01", "UTF-8"), ("1996-07-01", "UTF-16")):
        paths[path := scratch_path(spark, "tsv")] = encoding
        IO.write_snapshot(rows.where(F.col("snapshot_dt") == date), path, encoding)
    return IO.read_snapshots(spark, list(paths), _TSV, paths)


@query("q_scan_json_docs", f"{STORE} SELECT object_id, count(*)::INT AS n FROM numbered GROUP BY object_id")
def json_docs(spark, sf_dir):
    """Nested documents through JSON lines."""
    docs = V.to_cluster_docs(build(spark, sf_dir), {"person": PERSON})
    IO.write_documents(docs, path := scratch_path(spark, "json"))
    return IO.read_documents(spark, path, docs.schema).select("object_id", F.size("records").alias("n"))


@query("q_sanitize_utf8", "SELECT count(*)::BIGINT AS n_rows, 0::BIGINT AS n_rejected FROM customer")
def utf8(spark, sf_dir):
    rows, rejects = sanitize_utf8(R.read(spark, sf_dir, "customer").withColumn("c_custkey", F.col("c_custkey").cast("string")), "c_custkey", ["c_name"])
    return rows.agg(F.count("*").alias("n_rows")).join(F.broadcast(rejects.agg(F.count("*").alias("n_rejected"))))


add("q_filter_band", lambda s, d: heterogeneity(s, d).where(F.col("het").between(0.2, 0.4)).agg(F.count("*").alias("n")), f"{HET} SELECT count(*)::BIGINT AS n FROM het WHERE het BETWEEN 0.2 AND 0.4")
add("q_project_person", lambda s, d: R.form_register(s, d).select("object_id", *PERSON).distinct(), f"{REG} SELECT DISTINCT object_id, {', '.join(PERSON)} FROM reg")


@query("q_join_weights", f"{PREC} SELECT sex, count(*)::BIGINT AS n, any_value(CASE sex WHEN 'U' THEN 'undesignated' ELSE 'designated' END) AS kind FROM prec WHERE sex IS NOT NULL GROUP BY sex")
def join_weights(spark, sf_dir):
    """A join with a table of fixed size is broadcast."""
    kinds = spark.createDataFrame([("U", "undesignated"), ("FEMALE", "designated"), ("MALE", "designated")], "sex string, kind string")
    return person_records(spark, sf_dir).join(F.broadcast(kinds), "sex").groupBy("sex").agg(F.count("*").alias("n"), F.first("kind").alias("kind"))


add("q_semi_clusters", lambda s, d: R.read(s, d, "customer").join(R.read(s, d, "orders").where("o_orderpriority = '1-URGENT'"), F.expr("c_custkey = o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")


@query("q_anti_new_records", f"{STORE} SELECT object_id, rec_hash FROM recs WHERE first_version = 2")
def anti_new(spark, sf_dir):
    store = build(spark, sf_dir)
    return V.as_of_version(store, 2).records.select("object_id", "rec_hash").join(V.as_of_version(store, 1).records.select("object_id", "rec_hash"), ["object_id", "rec_hash"], "left_anti")


@query("q_age_band_join", f"{PREC} SELECT count(*)::BIGINT AS n FROM prec a JOIN prec b ON a.object_id = b.object_id AND a.rec_no < b.rec_no AND abs(a.birth_year - b.birth_year) <= 1")
def age_band(spark, sf_dir):
    r = person_records(spark, sf_dir).select("object_id", "rec_no", "birth_year")
    return r.alias("a").join(r.alias("b"), F.expr("a.object_id = b.object_id and a.rec_no < b.rec_no and abs(a.birth_year - b.birth_year) <= 1")).agg(F.count("*").alias("n"))


_EV_SNAP = ", ".join(f"(DATE '2024-01-{d:02d}')" for d in range(1, 31, 7))


@query("q_asof_snapshot", f"SELECT event_id, max(s) AS snapshot_dt FROM events LEFT JOIN (VALUES {_EV_SNAP}) v(s) ON s <= ts::DATE GROUP BY event_id")
def asof(spark, sf_dir):
    """Latest snapshot at or before an event: union and a running last value, per user so that no task has all rows."""
    ev = R.read(spark, sf_dir, "events").select("event_id", "user_id", F.to_date("ts").alias("d"))
    snaps = spark.createDataFrame([(f"2024-01-{d:02d}",) for d in range(1, 31, 7)], "s string").select(F.to_date("s").alias("d"))
    marks = ev.select("user_id").distinct().join(F.broadcast(snaps))  # five rows
    both = ev.select("user_id", "event_id", "d", F.lit(None).cast("date").alias("s")).unionByName(marks.select("user_id", F.lit(None).cast("long").alias("event_id"), "d", F.col("d").alias("s")))
    w = Window.partitionBy("user_id").orderBy("d", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("snapshot_dt", F.last("s", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "snapshot_dt")


@query("q_interval_snapshot", f"SELECT s AS snapshot_dt, count(*)::BIGINT AS n FROM events JOIN (SELECT s, lead(s) OVER (ORDER BY s) AS e FROM (VALUES {_EV_SNAP}) v(s)) ON ts::DATE >= s AND (e IS NULL OR ts::DATE < e) GROUP BY s")
def interval(spark, sf_dir):
    ev = R.read(spark, sf_dir, "events").select(F.to_date("ts").alias("d"))
    dates = [f"2024-01-{d:02d}" for d in range(1, 31, 7)]
    spans = spark.createDataFrame(list(zip(dates, [*dates[1:], None], strict=True)), "s string, e string").select(F.to_date("s").alias("snapshot_dt"), F.to_date("e").alias("e"))
    return ev.join(F.broadcast(spans), F.expr("d >= snapshot_dt and (e is null or d < e)")).groupBy("snapshot_dt").agg(F.count("*").alias("n"))


add("q_agg_min_max_by", lambda s, d: R.read(s, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("first_order"), F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("last_order"), F.count_distinct("o_orderstatus").alias("n_status")), "SELECT o_custkey, arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS first_order, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS last_order, count(DISTINCT o_orderstatus)::BIGINT AS n_status FROM orders GROUP BY o_custkey")
add("q_agg_collect_set", lambda s, d: R.read(s, d, "events").groupBy("user_id").agg(F.concat_ws(",", F.array_sort(F.collect_set("event_type"))).alias("types")), "SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS types FROM events GROUP BY user_id")
add("q_agg_sketches", lambda s, d: R.read(s, d, "events").agg(F.approx_count_distinct("user_id").alias("approx_users"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("hll_users"), F.percentile_approx("value", 0.5).alias("median")))
add("q_rollup_year", lambda s, d: R.order_register(s, d).rollup(F.year("snapshot_dt").alias("year"), "status").agg(F.count("*").alias("n")), f"{ORD} SELECT year(snapshot_dt)::INT AS year, status, count(*)::BIGINT AS n FROM ord GROUP BY ROLLUP (year(snapshot_dt)::INT, status)")
add("q_cube_error_attr", lambda s, d: R.form_register(s, d).cube("sex", "region").agg(F.count_if(F.col("midl_name").isNull()).alias("n_missing")), f"{REG} SELECT sex, region, (count(*) FILTER (midl_name IS NULL))::BIGINT AS n_missing FROM reg GROUP BY CUBE (sex, region)")
add("q_grouping_sets_status", lambda s, d: R.order_register(s, d).groupingSets([["status"], ["o_orderpriority"]], "status", "o_orderpriority").agg(F.count("*").alias("n")), f"{ORD} SELECT status, o_orderpriority, count(*)::BIGINT AS n FROM ord GROUP BY GROUPING SETS ((status), (o_orderpriority))")



def _w():
    return Window.partitionBy("object_id").orderBy("rec_no")


add("q_win_lag_change", lambda s, d: person_records(s, d).select("object_id", F.col("rec_no").cast("int").alias("rec_no"), F.coalesce(F.col("street") != F.lag("street").over(_w()), F.lit(False)).alias("moved"), F.lead("rec_no").over(_w()).cast("int").alias("next_no")), f"{PREC} SELECT object_id, rec_no::INT AS rec_no, coalesce(street <> lag(street) OVER w, FALSE) AS moved, (lead(rec_no) OVER w)::INT AS next_no FROM prec WINDOW w AS (PARTITION BY object_id ORDER BY rec_no)")
add("q_win_rec_no", lambda s, d: person_records(s, d).select("object_id", "rec_hash", F.col("rec_no").cast("int").alias("rec_no")), f"{PREC} SELECT object_id, rec_hash, rec_no::INT AS rec_no FROM prec")
add("q_win_rank_ntile", lambda s, d: R.read(s, d, "customer").select("c_custkey", F.rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("rank"), F.dense_rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("dense"), F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_custkey")).alias("quarter")), "SELECT c_custkey, (rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment))::INT AS rank, (dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment))::INT AS dense, (ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_custkey))::INT AS quarter FROM customer")
add("q_win_range_days", lambda s, d: R.read(s, d, "orders").select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy(F.datediff(F.to_date("o_orderdate"), F.lit("1970-01-01"))).rangeBetween(-90, 0)).alias("n_90d")), "SELECT o_orderkey, (count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate::DATE RANGE BETWEEN INTERVAL 90 DAY PRECEDING AND CURRENT ROW))::BIGINT AS n_90d FROM orders")
add("q_json_docs", lambda s, d: R.read(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"), F.max("o_orderkey").alias("last")).select("o_custkey", F.to_json(F.struct("o_custkey", F.struct("n", "last").alias("meta"))).alias("doc")), "SELECT o_custkey, to_json({'o_custkey': o_custkey, 'meta': {'n': count(*), 'last': max(o_orderkey)}})::VARCHAR AS doc FROM orders GROUP BY o_custkey")
add("q_except_versions", lambda s, d: R.order_register(s, d).where("snapshot_dt = '2001-07-01'").select("object_id", "o_orderkey").exceptAll(R.order_register(s, d).where("snapshot_dt = '2001-01-01'").select("object_id", "o_orderkey")), f"{ORD} SELECT object_id, o_orderkey FROM ord WHERE snapshot_dt = DATE '2001-07-01' EXCEPT ALL SELECT object_id, o_orderkey FROM ord WHERE snapshot_dt = DATE '2001-01-01'")
add("q_intersect_versions", lambda s, d: R.order_register(s, d).where("snapshot_dt = '2001-07-01'").select("object_id", "status").intersect(R.order_register(s, d).where("snapshot_dt = '1997-01-01'").select("object_id", "status")), f"{ORD} SELECT object_id, status FROM ord WHERE snapshot_dt = DATE '2001-07-01' INTERSECT SELECT object_id, status FROM ord WHERE snapshot_dt = DATE '1997-01-01'")
add("q_str_scalars", lambda s, d: R.read(s, d, "customer").select("c_custkey", F.upper("c_mktsegment").alias("up"), F.translate("c_name", "0123456789", "##########").alias("masked"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("padded"), F.md5(F.col("c_name").cast("binary")).alias("h"), F.levenshtein("c_name", "c_mktsegment").alias("lev"), F.split("c_name", "#")[0].alias("head")), "SELECT c_custkey, upper(c_mktsegment) AS up, translate(c_name, '0123456789', '##########') AS masked, lpad(c_custkey::VARCHAR, 8, '0') AS padded, md5(c_name) AS h, levenshtein(c_name, c_mktsegment)::INT AS lev, string_split(c_name, '#')[1] AS head FROM customer")
add("q_str_jaccard3", lambda s, d: person_pairs(person_records(s, d)).where("a_street is not null and b_street is not null").select("object_id", F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), F.round(S.jaccard_ngram(F.col("a_street"), F.col("b_street")), 4).alias("sim")), f"{PAIRS} SELECT object_id, i::INT AS i, j::INT AS j, round({sql_jaccard3('a_street', 'b_street')}, 4) AS sim FROM pp WHERE a_street IS NOT NULL AND b_street IS NOT NULL")
add("q_udf_damerau", lambda s, d: person_pairs(person_records(s, d)).where("a_street is not null and b_street is not null").select("object_id", F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), S.damerau_levenshtein(F.col("a_street"), F.col("b_street")).cast("int").alias("d")), f"{PAIRS} SELECT object_id, i::INT AS i, j::INT AS j, damerau_levenshtein(a_street, b_street)::INT AS d FROM pp WHERE a_street IS NOT NULL AND b_street IS NOT NULL")
add("q_udf_jaro_winkler", lambda s, d: person_pairs(person_records(s, d)).where("a_street is not null and b_street is not null").select("object_id", F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), F.round(S.jaro_winkler(F.col("a_street"), F.col("b_street")), 4).alias("sim")), f"{PAIRS} SELECT object_id, i::INT AS i, j::INT AS j, round(jaro_winkler_similarity(a_street, b_street), 4) AS sim FROM pp WHERE a_street IS NOT NULL AND b_street IS NOT NULL")
add("q_date_birth_year", lambda s, d: person_records(s, d).select("object_id", F.col("rec_no").cast("int").alias("rec_no"), F.col("birth_year").cast("int").alias("birth_year"), F.date_trunc("year", "first_snapshot").cast("date").alias("y"), F.add_months("first_snapshot", 6).alias("later")), f"{PREC} SELECT object_id, rec_no::INT AS rec_no, birth_year::INT AS birth_year, date_trunc('year', first_snapshot)::DATE AS y, (first_snapshot + INTERVAL 6 MONTH)::DATE AS later FROM prec")
add("q_math_yob_similarity", lambda s, d: person_pairs(person_records(s, d)).groupBy(F.abs(F.col("a_birth_year") - F.col("b_birth_year")).alias("d")).agg(F.count("*").alias("n")).select("d", "n", F.round(P.sim_yob(F.col("d"), F.lit(0)), 4).alias("sim")), f"{PAIRS} SELECT abs(a_birth_year - b_birth_year)::INT AS d, count(*)::BIGINT AS n, round(coalesce(greatest(0.0::DOUBLE, least(1.0::DOUBLE, 1 - (abs(a_birth_year - b_birth_year) - 1)::DOUBLE / 10)), 1.0::DOUBLE), 4) AS sim FROM pp GROUP BY 1, 3")
add("q_arr_pairs_in_cluster", lambda s, d: P.cluster_pairs(person_records(s, d), ["sex"], mode="array").select("object_id", F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j")), f"{PAIRS} SELECT object_id, i::INT AS i, j::INT AS j FROM pp")
add("q_json_props", lambda s, d: R.read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2")), "SELECT event_id, (props->>'$.k')::INT AS k, (props->>'$.k')::INT AS k2 FROM events")
add("q_variant_props", lambda s, d: R.read(s, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")), "SELECT event_id, (props->>'$.k')::INT AS k FROM events")
add("q_pages_canonical", lambda s, d: R.page_register(s, d).select("object_id", "page_id", "lang", F.length("h1").alias("n")), f"WITH {R.PAGE_SQL} SELECT object_id, page_id, lang, length(h1)::INT AS n FROM pag")
add("q_unpivot_attrs", lambda s, d: person_records(s, d).select("object_id", *PERSON).unpivot(["object_id"], PERSON, "attr", "v").where("v is not null").groupBy("attr").agg(F.count("*").alias("n"), F.count_distinct("v").alias("n_distinct")), f"{PREC} " + " UNION ALL ".join(f"SELECT '{a}' AS attr, count({a})::BIGINT AS n, count(DISTINCT {a})::BIGINT AS n_distinct FROM prec" for a in PERSON))
add("q_pivot_status", lambda s, d: R.order_register(s, d).groupBy("snapshot_dt").pivot("status", ["ACTIVE", "REMOVED"]).count().na.fill(0), f"{ORD} SELECT snapshot_dt, (count(*) FILTER (status = 'ACTIVE'))::BIGINT AS \"ACTIVE\", (count(*) FILTER (status = 'REMOVED'))::BIGINT AS \"REMOVED\" FROM ord GROUP BY snapshot_dt")
add("q_map_inserts", lambda s, d: V.insert_map(build(s, d)).select("object_id", F.array_max(F.map_values("inserts")).alias("most"), F.size(F.map_filter("inserts", lambda k, v: v > 1)).alias("n_many")), f"{STORE}, c AS (SELECT object_id, first_snapshot, count(*) AS n FROM numbered GROUP BY 1, 2) SELECT object_id, max(n)::INT AS most, (count(*) FILTER (n > 1))::INT AS n_many FROM c GROUP BY object_id")


_WORDS = r"list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '')"
_RUNS = "unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i:i + k - 1], ' ')))"


@query(
    "q_benchmark_containment",
    f"""WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents), b AS (SELECT item_id, {_WORDS} AS w FROM benchmark), k AS (SELECT item_id, w, least(13, len(w)) AS k FROM b WHERE len(w) > 0),
    g AS (SELECT DISTINCT item_id, k, {_RUNS} AS gram FROM k), s AS (SELECT DISTINCT k FROM g), o AS (SELECT DISTINCT doc_id, k, {_RUNS} AS gram FROM d, s WHERE len(w) >= k),
    m AS (SELECT item_id, count(DISTINCT doc_id) AS n FROM g JOIN o USING (k, gram) GROUP BY item_id) SELECT item_id, coalesce(n, 0)::BIGINT AS n_docs FROM benchmark LEFT JOIN m USING (item_id)""",
)
def benchmark_containment(spark, sf_dir):
    """Integrated values across tables: documents that hold a run of 13 words (or all words) of a passage, by an equality join of runs."""

    def runs(table: str, key: str, size):
        words = F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")
        sized = R.read(spark, sf_dir, table).select(key, words.alias("w")).withColumn("k", size).where((F.col("k") > 0) & (F.size("w") >= F.col("k")))
        grams = F.transform(F.sequence(F.lit(1), F.size("w") - F.col("k") + 1), lambda i: F.xxhash64("k", F.slice("w", i, F.col("k"))))
        return sized.select(key, "k", F.explode(F.array_distinct(grams)).alias("gram"))

    items = stored(runs("benchmark", "item_id", F.least(F.lit(13), F.size("w"))), "passages")
    sizes = [r.k for r in items.select("k").distinct().collect()]  # 13 values at most
    found = runs("documents", "doc_id", F.explode(F.array(*map(F.lit, sizes)) if sizes else F.array().cast("array<int>")))
    hits = found.join(items, ["k", "gram"]).select("item_id", "doc_id").distinct().groupBy("item_id").agg(F.count("*").alias("n_docs"))
    return R.read(spark, sf_dir, "benchmark").select("item_id").join(hits, "item_id", "left").na.fill(0)


@F.udtf(returnType="a int, b int")
class ClusterPairs:
    """Ordinals of a cluster of n records -> its pairs."""

    def eval(self, n: int):
        for i in range(2, n + 1):
            for j in range(1, i):
                yield i, j


@query("q_udtf_cluster_pairs", f"{PAIRS} SELECT object_id, i::INT AS i, j::INT AS j FROM pp")
def udtf_pairs(spark, sf_dir):
    """The pairs of clusters by a table function over their sizes."""
    spark.udtf.register("cluster_pairs", ClusterPairs)
    sizes = T.cluster_sizes(person_records(spark, sf_dir)).select("object_id", F.col("size").cast("int").alias("size"))
    return spark.sql("SELECT object_id, p.a AS i, p.b AS j FROM {sizes}, LATERAL cluster_pairs(size) p", sizes=sizes)


# --- streams --------------------------------------------------------------------------------------------------------


def _stream(spark, sf_dir, late_day=None):
    events = R.read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return ST.event_stream(spark, ST.day_files(spark, events, late_day), events.schema)


@query("q_stream_tumbling", "SELECT ts::DATE AS day, count(*)::BIGINT AS n_rows FROM events GROUP BY 1")
def stream_tumbling(spark, sf_dir):
    """Complete mode: the table of all windows after the last batch."""
    out = {}
    ST.run_available(ST.tumbling(_stream(spark, sf_dir), delay="60 days"), "complete", lambda batch, n: out.update(df=stored(batch.select("day", "n_rows"), "windows")))
    return out["df"]


@query("q_stream_sliding", "SELECT (ts::DATE - INTERVAL (k) DAY)::DATE AS start, count(*)::BIGINT AS n_rows FROM events, range(7) t(k) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    out = {}
    ST.run_available(ST.sliding(_stream(spark, sf_dir), delay="60 days"), "complete", lambda batch, n: out.update(df=stored(batch.select("start", "n_rows"), "windows")))
    return out["df"]


@query("q_stream_session", "WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM s) SELECT user_id, count(DISTINCT g)::BIGINT AS n_sessions FROM g GROUP BY user_id")
def stream_session(spark, sf_dir):
    out = {}
    ST.run_available(ST.sessions(_stream(spark, sf_dir), delay="60 days"), "complete", lambda batch, n: out.update(df=stored(batch.groupBy("user_id").agg(F.count("*").alias("n_sessions")), "sessions")))
    return out["df"]


@query("q_stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup(spark, sf_dir):
    return ST.run_available(ST.first_within(_stream(spark, sf_dir), ["user_id", "event_type"])).select("user_id", "event_type")


@query("q_stream_novelty", "SELECT user_id, count(DISTINCT event_type)::BIGINT AS n_records, 1::BIGINT AS n_objects FROM events GROUP BY user_id")
def stream_novelty(spark, sf_dir):
    rows = ST.run_available(ST.novelty(_stream(spark, sf_dir)))
    return rows.groupBy("user_id").agg(F.count_if("new_record").alias("n_records"), F.count_if("new_object").alias("n_objects"))


@query("q_stream_join", "SELECT c_mktsegment, count(*)::BIGINT AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def stream_join(spark, sf_dir):
    users = R.read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    rows = ST.run_available(ST.enrich(_stream(spark, sf_dir), users).select("event_id", "c_mktsegment"))
    return rows.groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("q_stream_late", "SELECT ts::DATE AS day, count(*)::BIGINT AS n FROM events GROUP BY 1")
def stream_late(spark, sf_dir):
    """A belated day is kept by micro-batches, whatever the watermark of a windowed query would have dropped."""
    rows = ST.run_available(_stream(spark, sf_dir, "2024-01-05").select("event_id", "ts"))
    return rows.groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))


__all__ = ["sql_missing"]
