"""Queries of the generation process: novelty, regimes, sizes, status (workloads W1-W4, W14, W16)."""

from __future__ import annotations

from pyspark.sql import functions as F

from dupforge.functions.values import is_missing
from dupforge.operators import dedup as D
from dupforge.operators import stats as T
from dupforge.plans.base import ALL, EVT, ORD, ORDER_REGIMES, PERSON, REG, REGIMES, add, query, sql_hash, sql_missing
from dupforge.sources import register as R


def _novelty_sql(prefix: str, source: str, attributes, by: str, trim: bool = True) -> str:
    key = "year(first)::INT AS year" if by == "year" else "first AS snapshot_dt"
    return f"""{prefix},
    seen AS (SELECT object_id, h, min(snapshot_dt) AS first FROM (SELECT object_id, snapshot_dt, {sql_hash(attributes, trim)} AS h FROM {source}) GROUP BY object_id, h),
    o AS (SELECT first, count(*) AS new_objects FROM (SELECT object_id, min(first) AS first FROM seen GROUP BY object_id) GROUP BY first),
    n AS (SELECT first, count(*) AS new_records FROM seen GROUP BY first),
    t AS (SELECT snapshot_dt AS first, count(*) AS n_rows FROM {source} GROUP BY snapshot_dt),
    e AS (SELECT first, n_rows, coalesce(new_records, 0) AS new_records, coalesce(new_objects, 0) AS new_objects FROM t LEFT JOIN n USING (first) LEFT JOIN o USING (first))
    SELECT {key}, count(*)::BIGINT AS n_snapshots, sum(n_rows)::BIGINT AS n_rows, sum(new_records)::BIGINT AS new_records, sum(new_objects)::BIGINT AS new_objects,
      round(sum(new_records)::DOUBLE / sum(n_rows), 4) AS new_record_rate, round(CASE WHEN sum(new_records) > 0 THEN sum(new_objects)::DOUBLE / sum(new_records) END, 4) AS new_object_rate
    FROM e GROUP BY 1"""


def _stats_sql(prefix: str, source: str, regimes) -> str:
    parts = [f"SELECT '{r.name}' AS regime, object_id, count(DISTINCT {sql_hash(r.attributes, r.trim)}) AS n, count(*) AS r FROM {source} GROUP BY object_id" for r in regimes.values() if r.attributes is not None]
    if "none" in regimes:
        parts.append(f"SELECT 'none' AS regime, object_id, count(*) AS n, count(*) AS r FROM {source} GROUP BY object_id")
    return f"""{prefix}, c AS ({' UNION ALL '.join(parts)})
    SELECT regime, sum(n)::BIGINT AS n_records, count(*)::BIGINT AS n_objects, sum(n * (n - 1) // 2)::BIGINT AS n_pairs, round(sum(n)::DOUBLE / count(*), 4) AS avg_size, max(n)::BIGINT AS max_size,
      round(100 * (1 - sum(n)::DOUBLE / sum(r)), 4) AS removed_records_pct, round(100 * (1 - sum(n * (n - 1) // 2)::DOUBLE / sum(r * (r - 1) // 2)), 4) AS removed_pairs_pct
    FROM c GROUP BY regime"""


ORD_ATTRS = [a for a in R.ORDER_ATTRIBUTES if a != "o_orderkey"]
add("q_snapshot_novelty_year", lambda s, d: T.snapshot_novelty(R.form_register(s, d), ALL), _novelty_sql(REG, "reg", ALL, "year"))
add("q_snapshot_novelty_each", lambda s, d: T.snapshot_novelty(R.form_register(s, d), ALL, by="snapshot"), _novelty_sql(REG, "reg", ALL, "snapshot"))
add("q_order_novelty_year", lambda s, d: T.snapshot_novelty(R.order_register(s, d), ORD_ATTRS), _novelty_sql(ORD, "ord", ORD_ATTRS, "year"))
add("q_event_novelty_day", lambda s, d: T.snapshot_novelty(R.event_register(s, d), ["event_type", "k"], by="snapshot"), _novelty_sql(EVT, "evt", ["event_type", "k"], "snapshot"))
add("q_register_overview", lambda s, d: T.register_overview(R.form_register(s, d)), f"{REG} SELECT count(*)::BIGINT AS n_rows, count(DISTINCT object_id)::BIGINT AS n_objects, count(DISTINCT snapshot_dt)::BIGINT AS n_snapshots FROM reg")
add("q_regime_statistics", lambda s, d: T.regime_statistics(R.order_register(s, d), ORDER_REGIMES), _stats_sql(ORD, "ord", ORDER_REGIMES))
add("q_regime_statistics_reg", lambda s, d: T.regime_statistics(R.form_register(s, d), REGIMES), _stats_sql(REG, "reg", REGIMES))

_COUNT = "SELECT count(*)::BIGINT AS n_records, count(DISTINCT object_id)::BIGINT AS n_objects, sum(('0x' || substr(rec_hash, 1, 6))::BIGINT)::BIGINT AS digest"


def _regime_query(name: str):
    def run(spark, sf_dir):
        records = D.dedup(R.form_register(spark, sf_dir), REGIMES[name])
        if name == "none":
            return records.agg(F.count("*").alias("n_records"), F.count_distinct("object_id").alias("n_objects"))
        digest = F.sum(F.conv(F.substring("rec_hash", 1, 6), 16, 10).cast("long"))
        return records.agg(F.count("*").alias("n_records"), F.count_distinct("object_id").alias("n_objects"), digest.alias("digest"))

    r = REGIMES[name]
    if r.attributes is None:
        return run, f"{REG} SELECT count(*)::BIGINT AS n_records, count(DISTINCT object_id)::BIGINT AS n_objects FROM reg"
    return run, f"{REG} {_COUNT} FROM (SELECT DISTINCT object_id, {sql_hash(r.attributes, r.trim)} AS rec_hash FROM reg)"


for _name in REGIMES:
    add(f"q_regime_{_name}", *_regime_query(_name))


@query("q_dedup_verified", f"{REG} SELECT count(*)::BIGINT AS n_records FROM (SELECT DISTINCT object_id, {', '.join(f'trim({a}) AS {a}' for a in PERSON)} FROM reg)")
def dedup_verified(spark, sf_dir):
    """Collision-safe removal: values instead of digests."""
    return D.dedup(R.form_register(spark, sf_dir), REGIMES["person"], verify=True).agg(F.count("*").alias("n_records"))


add("q_exact_pair_share", lambda s, d: T.exact_pair_share(T.regime_statistics(R.form_register(s, d), REGIMES)), f"SELECT regime, round(removed_pairs_pct / 100, 4) AS exact_pair_share FROM ({_stats_sql(REG, 'reg', REGIMES)})")


def _hist_sql(prefix: str, rows: str) -> str:
    return f"{prefix} SELECT size, count(*)::BIGINT AS n_clusters FROM (SELECT object_id, count(*)::BIGINT AS size FROM ({rows}) GROUP BY object_id) GROUP BY size"


add("q_cluster_sizes_single", lambda s, d: T.cluster_size_histogram(D.latest_snapshot(R.form_register(s, d))), _hist_sql(REG, "SELECT * FROM reg WHERE snapshot_dt = (SELECT max(snapshot_dt) FROM reg)"))
add("q_cluster_sizes_all", lambda s, d: T.cluster_size_histogram(D.dedup(R.form_register(s, d), REGIMES["trimmed"])), _hist_sql(REG, f"SELECT DISTINCT object_id, {sql_hash(ALL, True)} FROM reg"))
add("q_cluster_sizes_person", lambda s, d: T.cluster_size_histogram(D.dedup(R.form_register(s, d), REGIMES["person"])), _hist_sql(REG, f"SELECT DISTINCT object_id, {sql_hash(PERSON, True)} FROM reg"))
add("q_lineitem_key_clusters", lambda s, d: T.cluster_size_histogram(R.lineitem_clusters(s, d)), _hist_sql("WITH " + R.LINEITEM_SQL, "SELECT * FROM lin"))
add("q_page_clusters", lambda s, d: T.cluster_size_histogram(R.page_register(s, d)), _hist_sql("WITH " + R.PAGE_SQL, "SELECT * FROM pag"))
add("q_status_profile", lambda s, d: T.status_profile(R.order_register(s, d)), f"{ORD} SELECT snapshot_dt, count(*)::BIGINT AS n_rows, (count(*) FILTER (status = 'REMOVED'))::BIGINT AS n_removed, round((count(*) FILTER (status = 'REMOVED'))::DOUBLE / count(*), 4) AS removed_share FROM ord GROUP BY snapshot_dt")
add("q_active_invariant", lambda s, d: T.active_violations(R.order_register(s, d)), f"{ORD} SELECT object_id, snapshot_dt, count(*) FILTER (status <> 'REMOVED') AS n_active FROM ord GROUP BY ALL HAVING n_active > 1")
_NM = " UNION ALL ".join(f"SELECT '{a}' AS attribute, (count(*) FILTER ({sql_missing(f'{a}::VARCHAR')}))::BIGINT AS n_missing, round(1 - (count(*) FILTER ({sql_missing(f'{a}::VARCHAR')}))::DOUBLE / count(*), 4) AS fill_rate FROM reg" for a in ALL)
add("q_fill_rates", lambda s, d: T.fill_rates(R.form_register(s, d), ALL), f"{REG} {_NM}")


@query("q_format_change_spike", _novelty_sql(REG, "reg", ["object_id", "house_district"], "snapshot"))
def format_change_spike(spark, sf_dir):
    """A change of format makes every record of a snapshot look new."""
    return T.snapshot_novelty(R.form_register(spark, sf_dir), ["object_id", "house_district"], by="snapshot")


@query("q_format_change_normalised", _novelty_sql(REG.replace("SELECT", "SELECT", 1), "(SELECT *, regexp_replace(regexp_replace(house_district, '^HOUSE DISTRICT ', ''), ' HOUSE$', '') AS hd FROM reg)", ["object_id", "hd"], "snapshot"))
def format_change_normalised(spark, sf_dir):
    """The same with the format undone before hashing: no spike."""
    bare = F.regexp_replace(F.regexp_replace("house_district", "^HOUSE DISTRICT ", ""), " HOUSE$", "")
    return T.snapshot_novelty(R.form_register(spark, sf_dir).withColumn("hd", bare), ["object_id", "hd"], by="snapshot")


@query("q_usable_snapshots", f"{REG} SELECT snapshot_dt, count(*)::BIGINT AS n FROM reg WHERE snapshot_dt NOT IN (SELECT snapshot_dt FROM reg GROUP BY snapshot_dt HAVING avg((CASE WHEN snapshot_dt < DATE '1997-01-01' THEN 0 ELSE 1 END)) < 0.99) GROUP BY snapshot_dt")
def usable_snapshots(spark, sf_dir):
    """Early snapshots without identifiers are left out."""
    rows = R.form_register(spark, sf_dir).withColumn("object_id", F.when(F.col("snapshot_dt") >= "1997-01-01", F.col("object_id")))
    return D.usable_snapshots(rows).groupBy("snapshot_dt").agg(F.count("*").alias("n"))


@query("q_missing_placeholders", f"{REG} SELECT (count(*) FILTER ({sql_missing('midl_name')}))::BIGINT AS n_missing FROM reg")
def missing_placeholders(spark, sf_dir):
    return R.form_register(spark, sf_dir).agg(F.count_if(is_missing(F.col("midl_name"))).alias("n_missing"))
