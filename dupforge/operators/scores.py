"""Pairs inside clusters and their two scores: plausibility (is the gold standard sound?) and heterogeneity (how dirty?)."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from dupforge.functions import similarity as S
from dupforge.functions.values import is_missing, null_if_missing


def cluster_pairs(records: DataFrame, attributes: Iterable[str], object_id: str = "object_id", rec_no: str = "rec_no", mode: str = "join") -> DataFrame:
    """(object_id, i, j, a_<attr>, b_<attr>) for all pairs j < i of a cluster; a is the later record i.

    mode 'join' pairs the rows of an object in a join and holds for clusters of any size; 'array' builds a cluster's pairs
    from its collected records, which needs no second copy of the rows where clusters are known to be small.
    """
    attributes = list(attributes)
    # Few bytes but much work a pair: a given number of partitions, which AQE doesn't merge by their size.
    rows = records.select(object_id, rec_no, *attributes).repartition(int(records.sparkSession.conf.get("spark.sql.shuffle.partitions")), object_id)
    if mode == "array":
        one = F.struct(rec_no, *attributes)
        docs = rows.groupBy(object_id).agg(F.array_sort(F.collect_list(one)).alias("r"))
        later = F.explode(F.flatten(F.transform("r", lambda x, i: F.transform(F.slice("r", 1, i), lambda y: F.struct(x.alias("a"), y.alias("b"))))))
        p = docs.select(object_id, later.alias("p"))
        return p.select(object_id, F.col(f"p.a.{rec_no}").alias("i"), F.col(f"p.b.{rec_no}").alias("j"), *(F.col(f"p.{s}.{c}").alias(f"{s}_{c}") for s in "ab" for c in attributes))
    a = rows.select(object_id, F.col(rec_no).alias("i"), *(F.col(c).alias(f"a_{c}") for c in attributes))
    b = rows.select(object_id, F.col(rec_no).alias("j"), *(F.col(c).alias(f"b_{c}") for c in attributes))
    return a.join(b, object_id).where("j < i")


def new_pairs(records: DataFrame, attributes: Iterable[str], version: int, object_id: str = "object_id", first_version: str = "first_version") -> DataFrame:
    """Only the pairs that version ``version`` adds: a new record with every earlier one of its cluster."""
    touched = records.where(F.col(first_version) == version).select(object_id).distinct()
    attributes = [*attributes, first_version]
    return cluster_pairs(records.join(touched, object_id, "left_semi"), attributes, object_id).where(f"a_{first_version} = {int(version)}")


@dataclass(frozen=True)
class PlausibilitySpec:
    """Names matched as a block, further parts, and their weights; yob_zero_at: difference at which the year score is 0."""

    names: tuple[str, ...] = ("first_name", "midl_name", "last_name")
    sex: str = "sex"
    birth_year: str = "birth_year"
    place: str = "birth_place"
    w_name: float = 0.55
    w_rest: float = 0.15
    yob_zero_at: int = 11
    name_threshold: float | None = None


def sim_name(spec: PlausibilitySpec = PlausibilitySpec()) -> Column:
    """Best one-to-one matching of the name attributes, so exchanged names cost nothing."""
    sims = [[S.extended_dl(F.col(f"a_{x}"), F.col(f"b_{y}")) for y in spec.names] for x in spec.names]
    return S.generalized_jaccard(sims, spec.name_threshold)


def sim_sex(a: Column, b: Column) -> Column:
    """0 only for two designated values that differ."""
    known = ~is_missing(a) & ~is_missing(b) & (a != "U") & (b != "U")
    return F.when(known & (a != b), 0.0).otherwise(1.0)


def sim_yob(a: Column, b: Column, zero_at: int = 11) -> Column:
    """1 up to one year of difference, then falling in a line to 0 at ``zero_at``; 1 where a year is missing."""
    d = F.abs(a - b)
    return F.coalesce(F.greatest(F.lit(0.0), F.least(F.lit(1.0), 1 - (d - 1) / F.lit(float(zero_at - 1)))), F.lit(1.0))


def plausibility_pairs(pairs: DataFrame, spec: PlausibilitySpec = PlausibilitySpec(), keys: Iterable[str] = ("object_id", "i", "j")) -> DataFrame:
    """keys, sim_name, sim_sex, sim_yob, sim_place, plausibility."""
    parts = pairs.select(
        *keys,
        sim_name(spec).alias("sim_name"),
        sim_sex(F.col(f"a_{spec.sex}"), F.col(f"b_{spec.sex}")).alias("sim_sex"),
        sim_yob(F.col(f"a_{spec.birth_year}"), F.col(f"b_{spec.birth_year}"), spec.yob_zero_at).alias("sim_yob"),
        S.extended_dl(F.col(f"a_{spec.place}"), F.col(f"b_{spec.place}")).alias("sim_place"),
    )
    return parts.withColumn("plausibility", F.col("sim_name") * spec.w_name + (F.col("sim_sex") + F.col("sim_yob") + F.col("sim_place")) * spec.w_rest)


def weighted_plausibility(pairs: DataFrame, parts: list[tuple[str, str, float]], keys: Iterable[str] = ("object_id", "i", "j")) -> DataFrame:
    """For other domains: (attribute, measure, weight) parts, weights divided by their sum."""
    total = sum(w for _, _, w in parts)
    score = sum((S.MEASURES[m][1](F.col(f"a_{c}").cast("string"), F.col(f"b_{c}").cast("string")) * (w / total) for c, m, w in parts), F.lit(0.0))
    return pairs.select(*keys, score.alias("plausibility"))


def plausibility_clusters(pair_scores: DataFrame, records: DataFrame | None = None, object_id: str = "object_id") -> DataFrame:
    """object_id, plaus_min, plaus_avg: minimum and mean over records of a record's minimum over earlier ones.

    Clusters without pairs (given by ``records``) are fully plausible.
    """
    per_record = pair_scores.groupBy(object_id, "i").agg(F.min("plausibility").alias("p"))
    out = per_record.groupBy(object_id).agg(F.min("p").alias("plaus_min"), F.avg("p").alias("plaus_avg"))
    if records is None:
        return out
    return records.select(object_id).distinct().join(out, object_id, "left").na.fill(1.0, ["plaus_min", "plaus_avg"])


def split_unsound(pair_scores: DataFrame, records: DataFrame, threshold: float, object_id: str = "object_id", rec_no: str = "rec_no") -> DataFrame:
    """object_id, sub_id, rec_no: clusters cut into the parts that pairs of at least ``threshold`` hold together.

    sub_id is the smallest record number of the part. A cluster is one group, so its size bounds a task's memory.
    """
    good = pair_scores.where(F.col("plausibility") >= threshold).groupBy(object_id).agg(F.collect_list(F.struct("i", "j")).alias("links"))
    whole = records.groupBy(object_id).agg(F.array_sort(F.collect_set(F.col(rec_no).cast("int"))).alias("nos")).join(good, object_id, "left")

    def run(batches):
        for batch in batches:
            ids, subs, nos = [], [], []
            for oid, own, links in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                top = {n: n for n in own}

                def find(x, top=top):
                    while top[x] != x:
                        x = top[x]
                    return x

                for link in links or []:
                    a, b = find(link["i"]), find(link["j"])
                    top[max(a, b)] = min(a, b)
                for n in own:
                    ids.append(oid)
                    subs.append(find(n))
                    nos.append(n)
            yield pa.RecordBatch.from_arrays([pa.array(ids, batch.column(0).type), pa.array(subs, pa.int32()), pa.array(nos, pa.int32())], ["object_id", "sub_id", "rec_no"])

    kind = records.schema[object_id].dataType.simpleString()
    return whole.select(object_id, "nos", "links").mapInArrow(run, f"object_id {kind}, sub_id int, rec_no int")


def filter_plausible(records: DataFrame, clusters: DataFrame, least: float, object_id: str = "object_id") -> DataFrame:
    return records.join(clusters.where(F.col("plaus_min") >= least).select(object_id), object_id, "left_semi")


def entropy_weights(records: DataFrame, attributes: Iterable[str], one_per_cluster: bool = True, rec_no: str = "rec_no", missing_as_symbol: bool = False) -> DataFrame:
    """attr, entropy, weight: Shannon entropy of each attribute, weights normalised to sum 1.

    One scan in long form with map-side combined counts. Missing values are no symbol unless asked; if no attribute tells
    anything apart all weights are equal.
    """
    attributes = list(attributes)
    rows = records.where(F.col(rec_no) == 1) if one_per_cluster else records
    long = rows.select(F.explode(F.array(*(F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("v")) for a in attributes))).alias("x")).select("x.*")
    if not missing_as_symbol:
        long = long.where(~is_missing(F.col("v")))
    counts = long.groupBy("attr", "v").agg(F.count("*").cast("double").alias("n"))
    by_attr = counts.groupBy("attr").agg((F.log2(F.sum("n")) - F.sum(F.col("n") * F.log2("n")) / F.sum("n")).alias("h"))
    every = records.sparkSession.createDataFrame([(a,) for a in attributes], "attr string")
    full = every.join(by_attr, "attr", "left").select("attr", F.greatest(F.coalesce("h", F.lit(0.0)), F.lit(0.0)).alias("entropy"))
    total = F.sum("entropy").over(Window.partitionBy())  # as many rows as there are attributes
    return full.withColumn("weight", F.when(total > 1e-12, F.col("entropy") / total).otherwise(1.0 / len(attributes)))


def collected_weights(weights: DataFrame) -> dict[str, float]:
    """The weights as literals: one number per attribute."""
    return {r["attr"]: float(r["weight"]) for r in weights.collect()}


def attribute_similarity(a: Column, b: Column, measure: str, missing: str = "differs") -> Column:
    """Similarity of two values; two missing ones agree, one missing differs, or (neutral) gives 1, or (skip) gives null."""
    x, y = null_if_missing(a.cast("string")), null_if_missing(b.cast("string"))
    x, y = F.trim(x), F.trim(y)
    single = {"differs": F.lit(0.0), "neutral": F.lit(1.0), "skip": F.lit(None).cast("double")}[missing]
    both = F.lit(None).cast("double") if missing == "skip" else F.lit(1.0)
    return F.when(x.isNull() & y.isNull(), both).when(x.isNull() | y.isNull(), single).otherwise(S.MEASURES[measure][1](x, y))


def heterogeneity_pairs(pairs: DataFrame, weights: dict[str, float], measure: str = "me_lev", missing: str = "differs", keys: Iterable[str] = ("object_id", "i", "j")) -> DataFrame:
    """keys, het: weighted mean of 1 - similarity; under 'skip' the weights of missing values drop out."""
    sims = pairs.select(*keys, *(attribute_similarity(F.col(f"a_{a}"), F.col(f"b_{a}"), measure, missing).alias(f"s_{a}") for a in weights))
    top = sum((F.coalesce(F.lit(w) * (1 - F.col(f"s_{a}")), F.lit(0.0)) for a, w in weights.items()), F.lit(0.0))
    below = sum((F.when(F.col(f"s_{a}").isNotNull(), F.lit(w)).otherwise(0.0) for a, w in weights.items()), F.lit(0.0))
    return sims.select(*keys, F.when(below > 0, top / below).otherwise(0.0).alias("het"))


def heterogeneity_clusters(pair_scores: DataFrame, mode: str = "record_mean", object_id: str = "object_id") -> DataFrame:
    """object_id, het: mean over records of the mean to earlier ones, or ('pair_mean') mean over pairs; clusters from two on."""
    if mode == "pair_mean":
        return pair_scores.groupBy(object_id).agg(F.avg("het").alias("het"))
    return pair_scores.groupBy(object_id, "i").agg(F.avg("het").alias("h")).groupBy(object_id).agg(F.avg("h").alias("het"))


def cross_profile(plausibility: DataFrame, heterogeneity: DataFrame, width: float = 0.2, object_id: str = "object_id") -> DataFrame:
    """plaus_bin, het_bin, n: both cluster scores against each other."""

    def bin_(c: str) -> Column:
        return F.round(F.least(F.floor(F.col(c) / width + 1e-9), F.lit(round(1 / width) - 1)) * width, 4)

    both = plausibility.join(heterogeneity, object_id)
    return both.groupBy(bin_("plaus_min").alias("plaus_bin"), bin_("het").alias("het_bin")).agg(F.count("*").alias("n"))


@F.pandas_udf(DoubleType())
def entropy_agg(v: pd.Series) -> float:
    """Entropy of one group's values as a grouped aggregate, for groups that fit into memory."""
    n = v.dropna().value_counts().to_numpy(dtype=float)
    p = n / n.sum() if n.size else n
    return float(-(p * np.log2(p)).sum()) if p.size else 0.0
