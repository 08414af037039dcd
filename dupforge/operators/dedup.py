"""Fingerprints and near-exact removal of duplicates inside each object."""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

NULL_TOKEN, SEPARATOR = "\x01", "\x1f"


@dataclass(frozen=True)
class Regime:
    """Which attributes decide that two records of an object are the same."""

    name: str
    attributes: tuple[str, ...] | None
    trim: bool = False


def regimes(all_attributes: list[str], person_attributes: list[str], everything: list[str]) -> dict[str, Regime]:
    """The published regimes: none, exact, trimmed and person; and identical, which looks at every attribute."""
    return {
        "none": Regime("none", None),
        "exact": Regime("exact", tuple(all_attributes)),
        "trimmed": Regime("trimmed", tuple(all_attributes), True),
        "person": Regime("person", tuple(person_attributes), True),
        "identical": Regime("identical", tuple(everything)),
    }


def fingerprint(attributes: list[str] | tuple[str, ...], trim: bool = False, normalizers: Mapping[str, Callable[[Column], Column]] | None = None) -> Column:
    """MD5 over the attribute values with a separator and a token for null, so that values can't run into each other.

    normalizers: changes of format to undo before hashing, by attribute.
    """

    def value(name: str) -> Column:
        c = F.col(name).cast("string")
        c = F.trim(c) if trim else c
        c = normalizers[name](c) if normalizers and name in normalizers else c
        return F.coalesce(c, F.lit(NULL_TOKEN))

    return F.md5(F.concat_ws(SEPARATOR, *map(value, attributes)).cast("binary"))


def dedup(rows: DataFrame, regime: Regime, object_id: str = "object_id", order: str = "snapshot_dt", verify: bool = False, **how) -> DataFrame:
    """One record per object and fingerprint: the first by ``order``, with the dates at which it was seen.

    One shuffle with map-side combination. verify: group by the values themselves, so no two different records can be
    taken for one. Without removal (regime none) every row is a record.
    """
    if regime.attributes is None:
        return rows.withColumn("rec_hash", fingerprint(rows.columns)).withColumn("first_snapshot", F.col(order)).withColumn("snapshots", F.array(order))
    hashed = rows.withColumn("rec_hash", fingerprint(regime.attributes, regime.trim, **how))
    rest = [c for c in rows.columns if c not in (object_id, order)]
    keys = [object_id, "rec_hash"]
    if verify:
        keys.append(F.struct(*((F.trim(F.col(c).cast("string")) if regime.trim else F.col(c)).alias(c) for c in regime.attributes)).alias("_values"))
    kept = hashed.groupBy(*keys).agg(F.min(F.struct(order, *rest)).alias("_first"), F.array_sort(F.collect_set(order)).alias("snapshots"))
    return kept.select(object_id, "rec_hash", F.col(f"_first.{order}").alias("first_snapshot"), *(F.col(f"_first.{c}").alias(c) for c in rest), "snapshots")


def assign_rec_no(records: DataFrame, object_id: str = "object_id", order: tuple[str, ...] = ("first_snapshot", "rec_hash")) -> DataFrame:
    """Ordinal of each record in its cluster, from 1; later imports only add higher numbers."""
    return records.withColumn("rec_no", F.row_number().over(Window.partitionBy(object_id).orderBy(*order)))


def new_records(batch: DataFrame, known: DataFrame, object_id: str = "object_id") -> DataFrame:
    """Records of a batch that their objects don't hold yet."""
    return batch.join(known.select(object_id, "rec_hash"), [object_id, "rec_hash"], "left_anti")


def latest_snapshot(rows: DataFrame, snapshot: str = "snapshot_dt") -> DataFrame:
    """Rows of the newest snapshot; its date is one number, read first so that partitions are pruned."""
    newest = rows.agg(F.max(snapshot)).first()[0]
    return rows.where(F.col(snapshot) == F.lit(newest))


def usable_snapshots(rows: DataFrame, id_col: str = "object_id", min_fill: float = 0.99, snapshot: str = "snapshot_dt") -> DataFrame:
    """Rows of the snapshots in which the object id is filled in at least ``min_fill`` of the rows."""
    good = rows.groupBy(snapshot).agg(F.avg(F.col(id_col).isNotNull().cast("double")).alias("fill")).where(F.col("fill") >= min_fill).select(snapshot)
    return rows.join(good, snapshot, "left_semi")
