"""The versioned store: records, sightings, scores and versions, and the nested documents over them.

Append only. A record belongs to the version that brought it; a sighting of an old record in a new snapshot is a new row;
scores are kept with the version that made them. Every import or refresh writes one new batch folder below the version's
partition and touches no older one, so an older version is a pruned scan, never a recomputation, and a failed run leaves
only folders that no store names. A version that ``publish_version`` has registered can be opened by other sessions.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import dataclass, field, replace
from urllib.parse import quote

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dupforge.operators.dedup import Regime, fingerprint
from dupforge.scratch import exists, scratch_path


@dataclass
class Store:
    """records: object_id, rec_hash, first_snapshot, attributes, rec_no, first_version. sightings: object_id, rec_hash,
    snapshot_dt, version. scores: object_id, i, j, measure, version, score. root and batches say where they lie."""

    records: DataFrame | None = None
    sightings: DataFrame | None = None
    scores: DataFrame | None = None
    versions: list[dict] = field(default_factory=list)
    root: str = ""
    batches: dict[str, list[str]] = field(default_factory=dict)

    @property
    def version(self) -> int:
        return self.versions[-1]["version"] if self.versions else 0


def _scan(spark: SparkSession, root: str, table: str, folders: list[str], schema: T.StructType | None = None) -> DataFrame:
    """The named batches of a table; its partition columns come from the paths, so filters on them skip whole folders."""
    reader = spark.read.option("basePath", f"{root}/{table}")
    if schema is not None:
        reader = reader.schema(T.StructType([*schema.fields, T.StructField("batch", T.StringType())]))
    return reader.parquet(*(f"{root}/{table}/{f}" for f in folders)).drop("batch")


def _append(store: Store, table: str, rows: DataFrame, **keys: int | str) -> Store:
    """``rows`` as a new batch in the partition that ``keys`` name."""
    if not store.root:
        raise ValueError("a store as of a version or of some snapshots is for reading only")
    folder = "/".join([*(f"{k}={quote(str(v), safe='')}" for k, v in keys.items()), f"batch={uuid.uuid4().hex[:12]}"])
    rows.write.option("compression", "zstd").parquet(f"{store.root}/{table}/{folder}")
    partition = [T.StructField(k, T.IntegerType() if isinstance(v, int) else T.StringType()) for k, v in keys.items()]
    folders = [*store.batches.get(table, []), folder]
    scan = _scan(rows.sparkSession, store.root, table, folders, T.StructType([*rows.schema.fields, *partition]))
    return replace(store, batches=store.batches | {table: folders}, **{table: scan})


def _hashed(rows: DataFrame, regime: Regime) -> DataFrame:
    return rows.withColumn("rec_hash", fingerprint(regime.attributes, regime.trim))


def _first(hashed: DataFrame, object_id: str, snapshot: str) -> DataFrame:
    rest = [c for c in hashed.columns if c not in (object_id, "rec_hash", snapshot)]
    one = hashed.groupBy(object_id, "rec_hash").agg(F.min(F.struct(snapshot, *rest)).alias("f"))
    return one.select(object_id, "rec_hash", F.col(f"f.{snapshot}").alias("first_snapshot"), *(F.col(f"f.{c}").alias(c) for c in rest))


def import_snapshots(store: Store | None, rows: DataFrame, regime: Regime, version: int | None = None, object_id: str = "object_id", snapshot: str = "snapshot_dt", root: str | None = None) -> Store:
    """A batch of one or more snapshots as the next version; several at once give what one after the other gives, but for
    the ordinals within the version. Only new records and sightings are written; of the stored side only keys are read.
    ``root`` is the folder of a new store (scratch space when not given)."""
    spark = rows.sparkSession
    old = store or Store(root=root or scratch_path(spark, "store"))
    version = version or old.version + 1
    out = replace(old, versions=[*old.versions, {"version": version, "trigger": "snapshots"}])
    hashed = _hashed(rows, regime)
    new = _first(hashed, object_id, snapshot)
    seen = hashed.select(object_id, "rec_hash", snapshot).distinct()
    order = Window.partitionBy(object_id).orderBy("first_snapshot", "rec_hash")
    number = F.row_number().over(order)
    if old.records is not None:
        new = new.join(old.records.select(object_id, "rec_hash"), [object_id, "rec_hash"], "left_anti")
        last = old.records.groupBy(object_id).agg(F.max("rec_no").alias("_last"))
        new, number = new.join(last, object_id, "left"), number + F.coalesce("_last", F.lit(0))
        seen = seen.join(old.sightings.select(object_id, "rec_hash", snapshot), [object_id, "rec_hash", snapshot], "left_anti")
    out = _append(out, "records", new.withColumn("rec_no", number).drop("_last"), first_version=version)
    return _append(out, "sightings", seen, version=version)


def refresh_statistics(store: Store, measures: dict[str, Callable[[DataFrame], DataFrame]], new_only: bool = True, object_id: str = "object_id") -> Store:
    """Scores (measure name -> function from (records, version or None) to object_id, i, j, score) for the current version.

    With new_only, pairs of the version's new records; without, all pairs, as for a measure that is added later.
    """
    for name, f in measures.items():
        made = f(store.records, store.version if new_only else None).select(object_id, "i", "j", F.col("score").cast("double").alias("score"))
        store = _append(store, "scores", made, measure=name, version=store.version)
    return store


def update(store: Store | None, regime: Regime, rows: DataFrame | None = None, measures: dict | None = None, **how) -> Store:
    """The two triggers of a version: new snapshots (then scores of their pairs), or new statistics alone."""
    if rows is not None:
        store = import_snapshots(store, rows, regime, **how)
        return refresh_statistics(store, measures) if measures else store
    versions = [*store.versions, {"version": store.version + 1, "trigger": "statistics"}]
    return refresh_statistics(replace(store, versions=versions), measures, new_only=False)


def as_of_version(store: Store, version: int) -> Store:
    """The store as it was when ``version`` was published: filters on partitions only. It is for reading, not for imports."""
    scores = store.scores.where(F.col("version") <= version) if store.scores is not None else None
    known = [v for v in store.versions if v["version"] <= version]
    return Store(store.records.where(F.col("first_version") <= version), store.sightings.where(F.col("version") <= version), scores, known)


def restrict_snapshots(store: Store, dates: list | None = None, low=None, high=None, object_id: str = "object_id", snapshot: str = "snapshot_dt") -> Store:
    """Records seen in the given snapshots or interval."""
    at = F.col(snapshot).isin(*dates) if dates is not None else F.col(snapshot).between(low, high)
    seen = store.sightings.where(at)
    return Store(store.records.join(seen.select(object_id, "rec_hash").distinct(), [object_id, "rec_hash"], "left_semi"), seen, store.scores, store.versions)


def insert_counts(store: Store, object_id: str = "object_id") -> DataFrame:
    """object_id, first_snapshot, n: the normal form of the insert map."""
    return store.records.groupBy(object_id, "first_snapshot", "first_version").agg(F.count("*").alias("n"))


def insert_map(store: Store, object_id: str = "object_id") -> DataFrame:
    """object_id, inserts: snapshot -> number of new records."""
    per = store.records.groupBy(object_id, "first_snapshot").agg(F.count("*").cast("int").alias("n"))
    return per.groupBy(object_id).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("first_snapshot", "n")))).alias("inserts"))


def cluster_size_as_of(inserts: DataFrame, date, object_id: str = "object_id") -> DataFrame:
    """Cluster size and number of snapshots that added something, up to a date, from the insert map alone."""
    until = F.map_filter("inserts", lambda k, v: k <= F.lit(date).cast("date"))
    return inserts.select(object_id, F.aggregate(F.map_values(until), F.lit(0), lambda a, x: a + x).cast("long").alias("size"), F.size(until).cast("long").alias("n_snapshots")).where("size > 0")


def similarity_as_of(scores: DataFrame, measure: str, version: int, object_id: str = "object_id") -> DataFrame:
    """object_id, i, j, score: of each pair the newest score that is not newer than ``version``."""
    w = Window.partitionBy(object_id, "i", "j").orderBy(F.desc("version"))
    old = scores.where((F.col("measure") == measure) & (F.col("version") <= version))
    return old.withColumn("_r", F.row_number().over(w)).where("_r = 1").select(object_id, "i", "j", "score")


def similarity_maps(scores: DataFrame, measure: str, object_id: str = "object_id") -> DataFrame:
    """object_id, i, maps: version -> (earlier record -> score)."""
    inner = scores.where(F.col("measure") == measure).groupBy(object_id, "i", "version").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("j", "score")))).alias("m"))
    return inner.groupBy(object_id, "i").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("version", F.map_entries("m").alias("m"))))).alias("maps")).withColumn("maps", F.transform_values("maps", lambda k, v: F.map_from_entries(v)))


def cluster_similarity_map(scores: DataFrame, measure: str, object_id: str = "object_id") -> DataFrame:
    """object_id, averages: version -> mean score of the pairs that the version knows, newest score of each."""
    every = scores.where(F.col("measure") == measure)
    versions = every.select(F.col("version").alias("at")).distinct()  # as many rows as versions
    known = every.join(F.broadcast(versions), F.expr("version <= at"))
    w = Window.partitionBy(object_id, "i", "j", "at").orderBy(F.desc("version"))
    newest = known.withColumn("_r", F.row_number().over(w)).where("_r = 1")
    avg = newest.groupBy(object_id, "at").agg(F.avg("score").alias("score"))
    return avg.groupBy(object_id).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("at", "score")))).alias("averages"))


def check_monotone(store: Store, version: int, object_id: str = "object_id") -> DataFrame:
    """Records of ``version`` that the next one lacks: none."""
    old, new = as_of_version(store, version).records, as_of_version(store, version + 1).records
    return old.join(new.select(object_id, "rec_no", "rec_hash"), [object_id, "rec_no", "rec_hash"], "left_anti")


def to_cluster_docs(store: Store, families: dict[str, list[str]], object_id: str = "object_id", snapshot: str = "snapshot_dt") -> DataFrame:
    """One nested document per object: records with a struct per family and their snapshots, fingerprints and the insert map."""
    seen = store.sightings.groupBy(object_id, "rec_hash").agg(F.array_sort(F.collect_set(snapshot)).alias("snapshots"))
    rows = store.records.join(seen, [object_id, "rec_hash"])
    one = F.struct("rec_no", "rec_hash", "first_version", "first_snapshot", "snapshots", *(F.struct(*cols).alias(f) for f, cols in families.items()))
    docs = rows.groupBy(object_id).agg(F.array_sort(F.collect_list(one)).alias("records"))
    meta = F.struct(F.transform("records", lambda r: r["rec_hash"]).alias("hashes"), F.size("records").alias("size"))
    return docs.withColumn("meta", meta)


def explode_docs(docs: DataFrame, families: list[str], object_id: str = "object_id") -> DataFrame:
    """Flat records again."""
    rows = docs.select(object_id, F.explode("records").alias("r"))
    return rows.select(object_id, "r.rec_no", "r.rec_hash", "r.first_version", "r.first_snapshot", "r.snapshots", *(f"r.{f}.*" for f in families))


def publish_version(store: Store, spark: SparkSession) -> int:
    """Registers the store's newest version: the batches that make it up, as one file that appears with one rename after
    all of them are complete. Published versions are never changed; there is one writer at a time."""
    known = f"{store.root}/published"
    if exists(spark, known) and not spark.read.parquet(known).where(F.col("number") >= store.version).isEmpty():
        raise ValueError(f"version {store.version} or a later one is already published")
    folders = [(store.version, None, None, t, f) for t, fs in store.batches.items() for f in fs]
    triggers = [(store.version, v, t, None, None) for v, t in sorted({(v["version"], v["trigger"]) for v in store.versions})]
    lines = spark.createDataFrame([*triggers, *folders], "number int, version int, trigger string, table string, folder string")
    lines.coalesce(1).write.mode("append").parquet(known)
    return store.version


def open_store(spark: SparkSession, root: str, version: int | None = None) -> Store:
    """The newest published version, or the newest that isn't later than ``version``. The register has a line per batch."""
    register = spark.read.parquet(f"{root}/published")
    if version is not None:
        register = register.where(F.col("number") <= version)
    newest = register.agg(F.max("number")).first()[0]
    if newest is None:
        raise ValueError("no such version is published")
    lines = register.where(F.col("number") == newest).collect()
    batches: dict[str, list[str]] = {}
    for line in lines:
        if line["table"]:
            batches.setdefault(line["table"], []).append(line["folder"])
    versions = sorted(({"version": r["version"], "trigger": r["trigger"]} for r in lines if r["trigger"]), key=lambda v: v["version"])
    return Store(**{t: _scan(spark, root, t, f) for t, f in batches.items()}, versions=versions, root=root, batches=batches)


def exists_in(c: Column, test: Callable[[Column], Column]) -> Column:
    """Whether some record of a document satisfies a test."""
    return F.exists(c, test)
