"""Statistics of the generation process and distributions of scores."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupforge.functions.values import is_missing
from dupforge.operators.dedup import Regime, fingerprint


def n_pairs(n):
    return (n * (n - 1) / 2).cast("long")


def regime_statistics(rows: DataFrame, regimes: dict[str, Regime], object_id: str = "object_id") -> DataFrame:
    """One row per regime: records, objects, pairs, average and largest cluster, shares removed against no removal.

    One scan: every row carries the digests of all regimes, which are counted per object with map-side combination.
    """
    named = [r for r in regimes.values() if r.attributes is not None]
    digests = rows.select(object_id, *(F.unhex(fingerprint(r.attributes, r.trim)).alias(r.name) for r in named))
    long = digests.select(object_id, F.explode(F.array(*(F.struct(F.lit(r.name).alias("regime"), F.col(r.name).alias("h")) for r in named))).alias("x")).select(object_id, "x.*")
    seen = long.groupBy("regime", object_id, "h").agg(F.count("*").alias("rows"))
    per_object = seen.groupBy("regime", object_id).agg(F.count("*").alias("n"), F.sum("rows").alias("rows"))
    none = per_object.where(F.col("regime") == named[0].name).select(F.lit("none").alias("regime"), object_id, F.col("rows").alias("n"), "rows")
    sizes = per_object.unionByName(none) if "none" in regimes else per_object
    out = sizes.groupBy("regime").agg(
        F.sum("n").alias("n_records"),
        F.count("*").alias("n_objects"),
        F.sum(n_pairs(F.col("n"))).alias("n_pairs"),
        F.max("n").alias("max_size"),
        F.sum("rows").alias("all_records"),
        F.sum(n_pairs(F.col("rows"))).alias("all_pairs"),
    )
    return out.select(
        "regime",
        "n_records",
        "n_objects",
        "n_pairs",
        F.round(F.col("n_records") / F.col("n_objects"), 4).alias("avg_size"),
        "max_size",
        F.round(100 * (1 - F.col("n_records") / F.col("all_records")), 4).alias("removed_records_pct"),
        F.round(100 * (1 - F.col("n_pairs") / F.col("all_pairs")), 4).alias("removed_pairs_pct"),
    )


def cluster_sizes(records: DataFrame, object_id: str = "object_id") -> DataFrame:
    return records.groupBy(object_id).agg(F.count("*").alias("size"))


def cluster_size_histogram(records: DataFrame, object_id: str = "object_id") -> DataFrame:
    """size, n_clusters."""
    return cluster_sizes(records, object_id).groupBy("size").agg(F.count("*").alias("n_clusters"))


def snapshot_novelty(rows: DataFrame, attributes: list[str], by: str = "year", trim: bool = True, object_id: str = "object_id", snapshot: str = "snapshot_dt") -> DataFrame:
    """Per snapshot or year: rows, new records and new objects, with their rates.

    A record or object is new at the first date at which it is seen.
    """
    seen = rows.select(object_id, snapshot, fingerprint(attributes, trim).alias("h")).groupBy(object_id, "h").agg(F.min(snapshot).alias("first"))
    objects = seen.groupBy(object_id).agg(F.min("first").alias("first"))
    total = rows.groupBy(F.col(snapshot).alias("first")).agg(F.count("*").alias("n_rows"))
    news = seen.groupBy("first").agg(F.count("*").alias("new_records"))
    newest = objects.groupBy("first").agg(F.count("*").alias("new_objects"))
    each = total.join(news, "first", "left").join(newest, "first", "left").na.fill(0)
    key = F.year("first").alias("year") if by == "year" else F.col("first").alias("snapshot_dt")
    out = each.groupBy(key).agg(F.count("*").alias("n_snapshots"), F.sum("n_rows").alias("n_rows"), F.sum("new_records").alias("new_records"), F.sum("new_objects").alias("new_objects"))
    return out.withColumn("new_record_rate", F.round(F.col("new_records") / F.col("n_rows"), 4)).withColumn("new_object_rate", F.round(F.when(F.col("new_records") > 0, F.col("new_objects") / F.col("new_records")), 4))


def register_overview(rows: DataFrame, object_id: str = "object_id", snapshot: str = "snapshot_dt") -> DataFrame:
    return rows.agg(F.count("*").alias("n_rows"), F.count_distinct(object_id).alias("n_objects"), F.count_distinct(snapshot).alias("n_snapshots"))


def status_profile(rows: DataFrame, snapshot: str = "snapshot_dt", status: str = "status") -> DataFrame:
    """Per snapshot: rows, removed rows and their share."""
    removed = F.count_if(F.col(status) == "REMOVED")
    return rows.groupBy(snapshot).agg(F.count("*").alias("n_rows"), removed.alias("n_removed")).withColumn("removed_share", F.round(F.col("n_removed") / F.col("n_rows"), 4))


def active_violations(rows: DataFrame, object_id: str = "object_id", snapshot: str = "snapshot_dt", status: str = "status") -> DataFrame:
    """Objects with more than one row that isn't removed in a snapshot; a sound register has none."""
    return rows.groupBy(object_id, snapshot).agg(F.count_if(F.col(status) != "REMOVED").alias("n_active")).where(F.col("n_active") > 1)


def exact_pair_share(statistics: DataFrame) -> DataFrame:
    """Share of the pairs without removal that each regime takes away."""
    return statistics.select("regime", F.round(F.col("removed_pairs_pct") / 100, 4).alias("exact_pair_share"))


def fill_rates(records: DataFrame, attributes: list[str]) -> DataFrame:
    """attribute, n_missing, fill_rate: one pass over all attributes."""
    counts = records.agg(F.count("*").alias("n"), *(F.count_if(is_missing(F.col(a).cast("string"))).alias(a) for a in attributes))
    return counts.unpivot(["n"], list(attributes), "attribute", "n_missing").select("attribute", "n_missing", F.round(1 - F.col("n_missing") / F.col("n"), 4).alias("fill_rate"))


def score_distribution(scores: DataFrame, score: str, width: float = 0.05) -> DataFrame:
    """Histogram: bin (lower bound), n. The last bin holds 1.0 as well."""
    top = round(1 / width) - 1
    bin_ = F.least(F.floor(F.col(score) / width + 1e-9), F.lit(top))
    return scores.where(F.col(score).isNotNull()).groupBy(F.round(bin_ * width, 4).alias("bin")).agg(F.count("*").alias("n"))


def score_tail(scores: DataFrame, score: str, cuts: tuple[float, ...] = (0.5, 0.8, 0.9)) -> DataFrame:
    """n, avg_score, min_score, max_score, share_one and the number and share below each cut."""
    below = [(F.count_if(F.col(score) < c)).alias(f"below_{int(c * 100)}") for c in cuts]
    out = scores.agg(F.count(score).alias("n"), F.round(F.avg(score), 4).alias("avg_score"), F.round(F.min(score), 4).alias("min_score"), F.round(F.max(score), 4).alias("max_score"), F.round(F.avg((F.col(score) >= 1 - 1e-9).cast("double")), 4).alias("share_one"), *below)
    for c in cuts:
        out = out.withColumn(f"share_below_{int(c * 100)}", F.round(F.col(f"below_{int(c * 100)}") / F.col("n"), 6))
    return out
