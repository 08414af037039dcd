"""Cutting customised test data out of the scored records."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The published heterogeneity bands.
BANDS = {"low": (0.06, 0.2), "mid": (0.2, 0.4), "high": (0.4, 1.0)}


def sample_key(object_id: Column, seed: int) -> Column:
    """A hash that orders objects at random but the same for every partitioning and retry."""
    return F.md5(F.concat(F.lit(f"{seed}|"), object_id.cast("string")).cast("binary"))


def sample_clusters(records: DataFrame, n: int | None = None, fraction: float | None = None, seed: int = 1, object_id: str = "object_id") -> DataFrame:
    """Records of ``n`` clusters, or of about a fraction of them, chosen by a seeded hash."""
    key = sample_key(F.col(object_id), seed)
    if fraction is not None:
        return records.where(F.conv(F.substring(key, 1, 8), 16, 10).cast("long") < int(fraction * 2**32))
    chosen = records.select(object_id).distinct().orderBy(key, object_id).limit(n).select(object_id)
    return records.join(chosen, object_id, "left_semi")


def band_filter(records: DataFrame, pair_scores: DataFrame, low: float, high: float, rule: str = "every", object_id: str = "object_id", rec_no: str = "rec_no") -> DataFrame:
    """Keeps a record, in order, if its heterogeneity to the kept earlier ones is within [low, high].

    rule 'every': to each of them; 'mean': on average. One fold per cluster over its sorted scores; objects are independent.
    """
    scores = pair_scores.groupBy(object_id, "i").agg(F.collect_list(F.struct("j", "het")).alias("to"))
    rows = records.select(object_id, F.col(rec_no).alias("i")).join(scores, [object_id, "i"], "left")
    docs = rows.groupBy(object_id).agg(F.array_sort(F.collect_list(F.struct("i", "to"))).alias("r"))

    def step(kept: Column, x: Column) -> Column:
        het = F.transform(F.filter(F.coalesce(x["to"], F.array()), lambda s: F.array_contains(kept, s["j"])), lambda s: s["het"])
        if rule == "every":
            ok = F.forall(het, lambda h: h.between(low, high))
        else:
            ok = (F.size(kept) == 0) | (F.aggregate(het, F.lit(0.0), lambda a, h: a + h) / F.size(kept)).between(low, high)
        return F.when(ok, F.concat(kept, F.array(x["i"]))).otherwise(kept)

    kept = docs.select(object_id, F.explode(F.aggregate("r", F.array().cast("array<int>"), step)).alias(rec_no))
    return records.join(kept, [object_id, rec_no], "left_semi")


def largest_clusters(records: DataFrame, n: int, object_id: str = "object_id") -> DataFrame:
    """Records of the n largest clusters; ties by id."""
    top = records.groupBy(object_id).agg(F.count("*").alias("size")).orderBy(F.desc("size"), object_id).limit(n).select(object_id)
    return records.join(top, object_id, "left_semi")


def project_attributes(records: DataFrame, drop: tuple[str, ...] = (), merge: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """Drops attributes, or merges several into one (values joined by a blank)."""
    out = records
    for name, parts in (merge or {}).items():
        merged = F.concat_ws(" ", *parts)
        out = out.withColumn("_merged", merged).drop(*parts).withColumnRenamed("_merged", name)
    return out.drop(*drop)


@dataclass(frozen=True)
class CustomSpec:
    clusters: int | None = None
    size: tuple[int, int] | None = None
    heterogeneity: tuple[float, float] | None = None
    plausibility: float | None = None
    seed: int = 1


def customize(records: DataFrame, cluster_stats: DataFrame, spec: CustomSpec, object_id: str = "object_id") -> DataFrame:
    """Records of the clusters that satisfy all bounds; cluster_stats: object_id, size, het, plaus_min."""
    ok = F.lit(True)
    if spec.size:
        ok = ok & F.col("size").between(*spec.size)
    if spec.heterogeneity:
        ok = ok & F.col("het").between(*spec.heterogeneity)
    if spec.plausibility is not None:
        ok = ok & (F.col("plaus_min") >= spec.plausibility)
    fit = records.join(cluster_stats.where(ok).select(object_id), object_id, "left_semi")
    return sample_clusters(fit, n=spec.clusters, seed=spec.seed, object_id=object_id) if spec.clusters else fit


def characteristics(records: DataFrame, dataset: str, n_attributes: int, pair_scores: DataFrame | None = None, object_id: str = "object_id") -> DataFrame:
    """One row of data set characteristics; heterogeneity over pairs where scores are given."""
    sizes = records.groupBy(object_id).agg(F.count("*").alias("n"))
    out = sizes.agg(
        F.sum("n").alias("n_records"),
        F.sum((F.col("n") * (F.col("n") - 1) / 2).cast("long")).alias("n_pairs"),
        F.count("*").alias("n_clusters"),
        F.count_if(F.col("n") > 1).alias("n_non_singletons"),
        F.max("n").alias("max_size"),
        F.round(F.avg("n"), 4).alias("avg_size"),
    ).select(F.lit(dataset).alias("dataset"), "*", F.lit(n_attributes).cast("long").alias("n_attributes"))
    if pair_scores is None:
        return out
    het = pair_scores.agg(F.round(F.max("het"), 4).alias("max_het"), F.round(F.avg("het"), 4).alias("avg_het"))
    return out.join(F.broadcast(het))  # one row


def pollute(records: DataFrame, attribute: str, kinds: tuple[str, ...], share: float, key: tuple[str, ...], seed: int = 1) -> DataFrame:
    """Additional errors in a share of the records, chosen by a hash of their key: typo, swap, initial, missing, ocr, blanks."""
    h = F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit(attribute), *(F.col(k).cast("string") for k in key)).cast("binary"))
    draw, pick = F.conv(F.substring(h, 1, 8), 16, 10).cast("long") / 2**32, F.pmod(F.conv(F.substring(h, 9, 8), 16, 10).cast("long"), F.lit(len(kinds)))
    c = F.col(attribute)
    made = {
        "typo": F.concat(F.substring(c, 1, 1), F.lit("x"), F.substring(c, 2, 10_000)),
        "swap": F.concat(F.substring(c, 1, 1), F.substring(c, 3, 1), F.substring(c, 2, 1), F.substring(c, 4, 10_000)),
        "initial": F.substring(c, 1, 1),
        "missing": F.lit(None).cast("string"),
        "ocr": F.translate(c, "OIEoie", "013013"),
        "blanks": F.concat(F.lit(" "), c, F.lit(" ")),
    }
    out = c
    for i, kind in enumerate(kinds):
        out = F.when((draw < share) & (pick == i), made[kind]).otherwise(out)
    return records.withColumn(attribute, out)
