"""A silver standard for documents: components of near copies, found without the optional training-data operators."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupforge.functions.batches import min_hashes
from dupforge.operators.detect import block_by, closure
from dupforge.scratch import stored


def _signed(found: Iterator[pa.RecordBatch], n: int) -> Iterator[pa.RecordBatch]:
    """(rid, g) -> rid, m: n MinHash values of each set. The most work of all, so in NumPy."""
    for batch in found:
        sets = batch.column(1)
        mins = min_hashes(sets.flatten().to_numpy(), sets.value_lengths().to_numpy().astype(np.int64), n)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(np.arange(len(batch) + 1, dtype=np.int32) * n, mins.ravel())], ["rid", "m"])


def _joining(rows: pd.DataFrame, threshold: float) -> pd.DataFrame:
    """(rid_a, rid_b): links between members of different clusters in one pair of blocks, as few as join what can be joined."""
    members = [(r.rid, r.cluster, r.block, set(r.g)) for r in rows.sort_values("rid").itertuples()]
    parent = {c: c for _, c, _, _ in members}

    def root(c):
        while parent[c] != c:
            parent[c] = c = parent[parent[c]]
        return c

    two, found = len({m[2] for m in members}) > 1, []
    for (a, ca, block_a, ga), (b, cb, block_b, gb) in combinations(members, 2):
        if (two and block_a == block_b) or min(len(ga), len(gb)) < threshold * max(len(ga), len(gb)) or root(ca) == root(cb):
            continue
        both = len(ga & gb)
        if both / (len(ga) + len(gb) - both) >= threshold:
            parent[root(cb)] = root(ca)
            found.append((a, b))
    return pd.DataFrame(found, columns=["rid_a", "rid_b"])


def _open_links(banded: DataFrame, own: DataFrame, clusters: DataFrame, threshold: float, block: int) -> DataFrame:
    """Links that the smallest member of a bucket doesn't show: members of every bucket that still holds more than one
    cluster are compared in pairs of blocks, a pair a group, so no group holds more than about two blocks of members."""
    placed = banded.join(clusters, "rid", "left").select("k", "rid", F.coalesce("cluster", "rid").alias("cluster"))
    still = placed.groupBy("k").agg(F.count("*").alias("n"), F.min("cluster").alias("lo"), F.max("cluster").alias("hi")).where("lo <> hi")
    parts = still.select("k", F.ceil(F.col("n") / block).cast("int").alias("parts"))
    dealt = placed.join(parts, "k").withColumn("block", F.pmod(F.xxhash64("rid"), F.col("parts")).cast("int"))
    pairs = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    keyed = pairs.select("k", F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), "rid", "cluster", "block")
    return keyed.join(own, "rid").groupBy("k", "x", "y").applyInPandas(lambda rows: _joining(rows, threshold), "rid_a bigint, rid_b bigint")


def near_copy_clusters(docs: DataFrame, shingle: int = 5, threshold: float = 0.3, rows: int = 2, bands: int = 48, block: int = 128) -> DataFrame:
    """object_id, doc_id, title, lang, source, n_chars: documents by component of similar five-word shingle sets.

    Candidates come from banded minima of shingle hashes; equal texts are one node; candidates are confirmed
    on the full sets, first with the smallest member of each bucket, then, in buckets that hold more than one cluster
    after that, with all members of other clusters. Labels are silver: a pair at 0.3 shares no band with probability
    0.011, one at 0.4 with 0.0002.
    """
    words = F.filter(F.split(F.lower("text"), r"[^\p{L}\p{N}]+"), lambda w: w != "")
    grams = F.when(F.size("w") >= shingle, F.array_distinct(F.transform(F.sequence(F.lit(0), F.size("w") - shingle), lambda i: F.xxhash64(F.slice("w", i + 1, shingle))))).when(F.size("w") > 0, F.array(F.xxhash64("w")))
    base = docs.where("doc_id is not null").select("doc_id", "lang", "source", "n_chars", F.substring_index("text", "\n", 1).alias("title"), F.md5(F.coalesce("text", F.lit("")).cast("binary")).alias("h"), words.alias("w"))
    sets = stored(base.select("doc_id", "lang", "source", "n_chars", "title", "h", grams.alias("g")), "shingles")
    reps = stored(sets.groupBy("h").agg(F.min("doc_id").alias("rid")), "texts")
    own = stored(sets.join(reps, F.expr("doc_id = rid")).where("g is not null").select("rid", "g"), "sets")
    signed = own.mapInArrow(lambda found: _signed(found, rows * bands), "rid bigint, m array<bigint>")
    banded = stored(signed.select("rid", F.explode(F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.xxhash64(b, F.slice("m", b * rows + 1, rows)))).alias("k")), "bands")
    hub = banded.groupBy("k").agg(F.min("rid").alias("hub"), F.count("*").alias("n")).where("n > 1")
    near = banded.join(hub, "k").where("rid <> hub").select(F.col("hub").alias("rid_a"), F.col("rid").alias("rid_b")).distinct()
    a, b = own.select(F.col("rid").alias("rid_a"), F.col("g").alias("ga")), own.select(F.col("rid").alias("rid_b"), F.col("g").alias("gb"))
    both = F.size(F.array_intersect("ga", "gb"))
    links = near.join(a, "rid_a").join(b, "rid_b").where(both / (F.size("ga") + F.size("gb") - both) >= threshold).select("rid_a", "rid_b")
    links = stored(links, "links")
    links = links.union(_open_links(banded, own, closure(links), threshold, block))
    clusters = closure(links)
    full = sets.drop("g").join(reps, "h").join(clusters, "rid", "left")
    return full.select(F.coalesce("cluster", "rid").alias("object_id"), "doc_id", "title", "lang", "source", "n_chars")


__all__ = ["block_by", "near_copy_clusters"]
