"""Queries of the versioned store (workloads W5-W7)."""

from __future__ import annotations

from pyspark.sql import functions as F

from dupforge.operators import scores as P
from dupforge.operators import store as V
from dupforge.plans.base import PERSON, PREC, REG, REGIMES, add, query, sql_hash, sql_missing
from dupforge.scratch import stored
from dupforge.sources import register as R

LATE = R.LATE_SNAPSHOT
#: Versions in order of import: snapshots up to a date, the rest, then the belated one.
BATCHES = (("1996-01-01", "1997-07-01"), ("1998-07-01", "2001-07-01"), (LATE, LATE))


def _rows(spark, sf_dir):
    return R.form_register(spark, sf_dir).select("object_id", "snapshot_dt", *PERSON, "age")


def build(spark, sf_dir, sequential: bool = False, until: int = len(BATCHES), store: V.Store | None = None) -> V.Store:
    """Three versions: early snapshots, late ones, and one that is published late. ``store`` is carried on where given."""
    rows, done = stored(_rows(spark, sf_dir), "rows"), store.version if store else 0
    for version, (low, high) in list(enumerate(BATCHES, 1))[done:until]:
        dates = [d for d in R.SNAPSHOTS if low <= d <= high and (d != LATE or low == LATE)]
        if sequential:
            for part in (dates[: len(dates) // 2], dates[len(dates) // 2 :]):
                if part:
                    store = V.import_snapshots(store, rows.where(F.col("snapshot_dt").isin(*part)), REGIMES["person"], version=version)
        else:
            store = V.import_snapshots(store, rows.where(F.col("snapshot_dt").isin(*dates)), REGIMES["person"], version=version)
    return store


def _version_sql() -> str:
    cases = " ".join(f"WHEN snapshot_dt BETWEEN DATE '{lo}' AND DATE '{hi}'{'' if lo == LATE else f" AND snapshot_dt <> DATE '{LATE}'"} THEN {v}" for v, (lo, hi) in enumerate(BATCHES, 1))
    return f"CASE {cases} END"


STORE = f"""{REG},
seen AS (SELECT DISTINCT object_id, {sql_hash(PERSON, True)} AS rec_hash, snapshot_dt, {_version_sql()} AS version FROM reg),
recs AS (SELECT object_id, rec_hash, min(version) AS first_version, arg_min(snapshot_dt, (version, snapshot_dt)) AS first_snapshot FROM seen GROUP BY object_id, rec_hash),
numbered AS (SELECT *, row_number() OVER (PARTITION BY object_id ORDER BY first_version, first_snapshot, rec_hash) AS rec_no FROM recs)"""

_KEYS = "object_id, rec_hash, rec_no::INT AS rec_no, first_version::INT AS first_version, first_snapshot"


def _keys(store: V.Store):
    return store.records.select("object_id", "rec_hash", F.col("rec_no").cast("int").alias("rec_no"), F.col("first_version").cast("int").alias("first_version"), "first_snapshot")


add("q_store_records", lambda s, d: _keys(build(s, d)), f"{STORE} SELECT {_KEYS} FROM numbered")
add("q_as_of_version", lambda s, d: _keys(V.as_of_version(build(s, d), 2)), f"{STORE} SELECT {_KEYS} FROM numbered WHERE first_version <= 2")
add("q_late_snapshot", lambda s, d: _keys(build(s, d)).where("first_version = 3"), f"{STORE} SELECT {_KEYS} FROM numbered WHERE first_version = 3")


@query("q_snapshot_subset", f"{STORE} SELECT {_KEYS} FROM numbered WHERE first_version <= 2 AND (object_id, rec_hash) IN (SELECT (object_id, rec_hash) FROM seen WHERE version <= 2 AND snapshot_dt BETWEEN DATE '1997-01-01' AND DATE '1999-01-01')")
def snapshot_subset(spark, sf_dir):
    """An interval of snapshots of an older version: sightings are filtered by version as well."""
    return _keys(V.restrict_snapshots(V.as_of_version(build(spark, sf_dir), 2), low="1997-01-01", high="1999-01-01"))


add("q_insert_counts", lambda s, d: V.insert_counts(build(s, d)).select("object_id", "first_snapshot", F.col("first_version").cast("int").alias("first_version"), "n"), f"{STORE} SELECT object_id, first_snapshot, first_version::INT AS first_version, count(*)::BIGINT AS n FROM numbered GROUP BY ALL")
add("q_insert_map", lambda s, d: V.insert_map(build(s, d)).select("object_id", F.explode("inserts").alias("first_snapshot", "n")), f"{STORE} SELECT object_id, first_snapshot, count(*)::INT AS n FROM numbered GROUP BY ALL")
add("q_size_as_of", lambda s, d: V.cluster_size_as_of(V.insert_map(build(s, d)), "1999-01-01"), f"{STORE} SELECT object_id, count(*)::BIGINT AS size, count(DISTINCT first_snapshot)::BIGINT AS n_snapshots FROM numbered WHERE first_snapshot <= DATE '1999-01-01' GROUP BY object_id")


@query("q_update_equals_rebuild", f"{STORE} SELECT object_id, rec_hash, first_version::INT AS first_version FROM recs")
def update_equals_rebuild(spark, sf_dir):
    """Smaller batches, one after the other, give the records of the versions."""
    return build(spark, sf_dir, sequential=True).records.select("object_id", "rec_hash", F.col("first_version").cast("int").alias("first_version"))


@query("q_check_monotone", f"{STORE} SELECT object_id FROM numbered WHERE FALSE")
def check_monotone(spark, sf_dir):
    store = build(spark, sf_dir)
    return V.check_monotone(store, 1).select("object_id").union(V.check_monotone(store, 2).select("object_id"))


@query("q_publish_version", f"{STORE} SELECT {_KEYS} FROM numbered WHERE first_version <= 2")
def publish_version(spark, sf_dir):
    """Versions 2 and 3 published one after the other; version 2 is opened from what was published."""
    store = build(spark, sf_dir, until=2)
    V.publish_version(store, spark)
    V.publish_version(build(spark, sf_dir, store=store), spark)
    return _keys(V.open_store(spark, store.root, 2))


@query("q_version_diff", f"{STORE}, a AS (SELECT object_id, count(*) AS n FROM numbered WHERE first_version <= 1 GROUP BY 1), b AS (SELECT object_id, count(*) AS n FROM numbered WHERE first_version <= 3 GROUP BY 1) SELECT object_id, coalesce(a.n, 0)::BIGINT AS old_size, coalesce(b.n, 0)::BIGINT AS new_size FROM a FULL JOIN b USING (object_id)")
def version_diff(spark, sf_dir):
    """Cluster sizes of two versions side by side (full outer join)."""
    store = build(spark, sf_dir)
    a = V.as_of_version(store, 1).records.groupBy("object_id").agg(F.count("*").alias("old_size"))
    b = store.records.groupBy("object_id").agg(F.count("*").alias("new_size"))
    return a.join(b, "object_id", "full").na.fill(0)


def _exact_name_score(records, version):
    """A cheap measure for version maps: share of equal name attributes."""
    names = ("first_name", "midl_name", "last_name")
    pairs = P.new_pairs(records, names, version) if version else P.cluster_pairs(records, names)
    equal = sum(((F.coalesce(F.trim(f"a_{n}"), F.lit("")) == F.coalesce(F.trim(f"b_{n}"), F.lit(""))).cast("double") for n in names), F.lit(0.0))
    return pairs.select("object_id", "i", "j", (equal / 3).alias("score"))


def scored(spark, sf_dir) -> V.Store:
    """Scores of new pairs with every version, and a version 4 of the statistics alone."""
    rows, store = stored(_rows(spark, sf_dir), "rows"), None
    for low, high in BATCHES:
        dates = [d for d in R.SNAPSHOTS if low <= d <= high and (d != LATE or low == LATE)]
        store = V.update(store, REGIMES["person"], rows.where(F.col("snapshot_dt").isin(*dates)), {"names": _exact_name_score})
    return V.update(store, REGIMES["person"], measures={"names": lambda r, v: _exact_name_score(r, v).withColumn("score", F.col("score") / 2)})


_EQ = " + ".join(f"(coalesce(trim(a.v.{n}), '') = coalesce(trim(b.v.{n}), ''))::INT::DOUBLE" for n in ("first_name", "midl_name", "last_name"))
SCORED = f"""{STORE},
vals AS (SELECT n.object_id, n.rec_no, n.first_version, min({{'snapshot_dt': r.snapshot_dt, 'first_name': r.first_name, 'midl_name': r.midl_name, 'last_name': r.last_name}}) AS v
  FROM numbered n JOIN (SELECT *, {sql_hash(PERSON, True)} AS rec_hash FROM reg) r ON r.object_id = n.object_id AND r.rec_hash = n.rec_hash GROUP BY 1, 2, 3),
sc AS (SELECT a.object_id, a.rec_no AS i, b.rec_no AS j, a.first_version AS version, ({_EQ}) / 3 AS score FROM vals a JOIN vals b ON a.object_id = b.object_id AND b.rec_no < a.rec_no)"""
add("q_similarity_as_of", lambda s, d: _ints(V.similarity_as_of(scored(s, d).scores, "names", 3)), f"{SCORED} SELECT object_id, i::INT AS i, j::INT AS j, round(score, 4) AS score FROM sc")
add("q_similarity_new_statistics", lambda s, d: _ints(V.similarity_as_of(scored(s, d).scores, "names", 4)), f"{SCORED} SELECT object_id, i::INT AS i, j::INT AS j, round(score / 2, 4) AS score FROM sc")


def _ints(df):
    return df.select("object_id", F.col("i").cast("int").alias("i"), F.col("j").cast("int").alias("j"), F.round("score", 4).alias("score"))


@query("q_similarity_maps", f"{SCORED} SELECT object_id, i::INT AS i, version::INT AS version, j::INT AS j, round(score, 4) AS score FROM sc UNION ALL SELECT object_id, i::INT, 4, j::INT, round(score / 2, 4) FROM sc")
def similarity_maps(spark, sf_dir):
    """Nested maps version -> earlier record -> score, unfolded for comparison."""
    maps = V.similarity_maps(scored(spark, sf_dir).scores, "names")
    flat = maps.select("object_id", "i", F.explode("maps").alias("version", "m")).select("object_id", "i", "version", F.explode("m").alias("j", "score"))
    return flat.select("object_id", F.col("i").cast("int").alias("i"), F.col("version").cast("int").alias("version"), F.col("j").cast("int").alias("j"), F.round("score", 4).alias("score"))


@query("q_cluster_similarity_map", f"{SCORED} SELECT object_id, t::INT AS \"at\", round(avg(CASE WHEN t = 4 THEN score / 2 ELSE score END), 4) AS score FROM sc JOIN (SELECT 4 AS t UNION SELECT version FROM sc) v ON version <= t GROUP BY object_id, t")
def cluster_similarity_map(spark, sf_dir):
    return V.cluster_similarity_map(scored(spark, sf_dir).scores, "names").select("object_id", F.explode("averages").alias("at", "score")).select("object_id", F.col("at").cast("int").alias("at"), F.round("score", 4).alias("score"))


FAMILIES = {"person": [c for c in (*PERSON, "age")]}


@query("q_cluster_docs_flat", f"{STORE} SELECT {_KEYS}, (SELECT count(DISTINCT snapshot_dt) FROM seen s WHERE s.object_id = n.object_id AND s.rec_hash = n.rec_hash)::INT AS n_snapshots FROM numbered n")
def cluster_docs_flat(spark, sf_dir):
    """Nested documents, flattened back."""
    flat = V.explode_docs(V.to_cluster_docs(build(spark, sf_dir), FAMILIES), ["person"])
    return flat.select("object_id", "rec_hash", F.col("rec_no").cast("int").alias("rec_no"), F.col("first_version").cast("int").alias("first_version"), "first_snapshot", F.size("snapshots").alias("n_snapshots"))


@query("q_docs_pipeline", f"{STORE}, vals AS (SELECT DISTINCT n.object_id, n.rec_no FROM numbered n JOIN (SELECT *, {sql_hash(PERSON, True)} AS rec_hash FROM reg) r ON r.object_id = n.object_id AND r.rec_hash = n.rec_hash WHERE {sql_missing('r.midl_name')}) SELECT object_id, count(*)::INT AS n_without FROM vals GROUP BY object_id HAVING count(*) >= 2")
def docs_pipeline(spark, sf_dir):
    """Filter, reshape and select on documents without unfolding them."""
    docs = V.to_cluster_docs(build(spark, sf_dir), FAMILIES)
    without = F.size(F.filter("records", lambda r: r["person"]["midl_name"].isNull()))
    return docs.select("object_id", without.alias("n_without")).where("n_without >= 2")


@query("q_conversation_docs", "SELECT conv_id, count(*)::INT AS n_turns, arg_min(role, turn) AS first_role, max(length(text))::INT AS longest FROM conversations GROUP BY conv_id")
def conversation_docs(spark, sf_dir):
    """Conversations are documents by nature."""
    docs = R.read(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("r"))
    longest = F.array_max(F.transform("r", lambda x: F.length(x["text"])))
    return docs.select("conv_id", F.size("r").alias("n_turns"), F.col("r")[0]["role"].alias("first_role"), longest.alias("longest"))


add("q_gold_pair_list", lambda s, d: _gold(s, d), f"{PREC} SELECT a.object_id, b.rec_no::INT AS rec_a, a.rec_no::INT AS rec_b FROM prec a JOIN prec b ON a.object_id = b.object_id AND b.rec_no < a.rec_no")


def _gold(spark, sf_dir):
    from dupforge.plans.base import person_records

    return P.cluster_pairs(person_records(spark, sf_dir), []).select("object_id", F.col("j").cast("int").alias("rec_a"), F.col("i").cast("int").alias("rec_b"))
