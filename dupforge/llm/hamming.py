"""Exact top-k search over binary codes by incremental multi-index hashing.

A code of 64 bits is cut into segments of s bits. Two codes at distance d agree in some segment up to d // segments
bits, so buckets are probed at a growing radius per segment: after the first j segments at radius r and the others at
r - 1, every code at a distance below (segments * r + j) has been seen. A query stops once its kth verified distance
lies within what is covered.

Equal codes are stored once with their k + 1 smallest ids, which is all that ties by id can ever need. Each
task indexes its share of the codes and answers a block of queries; the partial answers, k rows for a query and
task at most, are merged by a ranked window.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class SearchSpec:
    k: int = 10
    segments: int = 4
    query_block: int = 200_000
    index_rows: int = 1_000_000


def sign_code(vector: str = "embedding", bits: int = 64):
    """64-bit code of an array column: bit i is set where element i is positive; null for a null vector."""
    low = F.expr(f"aggregate(transform(slice({vector}, 1, {bits}), (v, i) -> if(v > 0, shiftleft(1L, i), 0L)), 0L, (a, b) -> a | b)")
    return F.when(F.col(vector).isNotNull(), low)


class SegmentIndex:
    """Buckets of one share of the codes: for each segment the codes in order of the segment's value."""

    def __init__(self, codes: np.ndarray, segments: int):
        self.codes, self.m, self.width = codes, segments, 64 // segments
        self.mask = np.uint64((1 << self.width) - 1)
        self.order, self.value = [], []
        for j in range(segments):
            v = self._segment(codes, j)
            o = np.argsort(v, kind="stable")
            self.order.append(o)
            self.value.append(v[o])
        self._flips: dict[int, np.ndarray] = {}

    def _segment(self, codes: np.ndarray, j: int) -> np.ndarray:
        return (codes >> np.uint64(j * self.width)) & self.mask

    def flips(self, radius: int) -> np.ndarray:
        """All segment values with ``radius`` set bits."""
        if radius not in self._flips:
            self._flips[radius] = np.array([sum(1 << b for b in c) for c in combinations(range(self.width), radius)], np.uint64)
        return self._flips[radius]

    def bucket(self, code: np.uint64, j: int, radius: int) -> np.ndarray:
        """Places of the codes whose segment j differs from the query's in exactly ``radius`` bits."""
        own, values = self._segment(code, j), self.value[j]
        flips = self.flips(radius)
        if len(flips) * 20 > len(values):  # more probes than stored values: look at the values instead
            return self.order[j][np.bitwise_count(values ^ own) == radius]
        lo, hi = np.searchsorted(values, flips ^ own, "left"), np.searchsorted(values, flips ^ own, "right")
        some = np.flatnonzero(hi > lo)
        return np.concatenate([self.order[j][lo[i] : hi[i]] for i in some]) if len(some) else np.zeros(0, np.int64)

    def nearest(self, code: np.uint64, need) -> np.ndarray:
        """Places of all codes up to the distance at which ``need(places)`` says that there are enough.

        need: number of neighbours that a set of places stands for minus k; not negative means enough.
        """
        seen = np.zeros(len(self.codes), bool)
        places, dist = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for radius in range(self.width + 1):
            for j in range(self.m):
                new = self.bucket(code, j, radius)
                new = new[~seen[new]]
                if len(new):
                    seen[new] = True
                    places = np.r_[places, new]
                    dist = np.r_[dist, np.bitwise_count(self.codes[new] ^ code).astype(np.int64)]
                covered = self.m * radius + j  # every code at this distance or less has been seen
                if need(places[dist <= covered]) >= 0:
                    return places[dist <= covered]
        return places


def top_k(vectors: DataFrame, queries: DataFrame, spec: SearchSpec = SearchSpec()) -> DataFrame:
    """(vec_id, code) and queries of the same form -> query_id, rank (from 1), vec_id, distance.

    The k nearest by Hamming distance, ties by the smaller vec_id, the query's own id left out. Rows with a null id or
    code are neither searched nor found; repeated (id, code) rows count once; a query id that repeats with
    several codes is a query for each and gives the k nearest of all of them. Fewer than k other rows give fewer.
    """
    k, segments = spec.k, spec.segments
    rank = F.row_number().over(Window.partitionBy("code").orderBy("vec_id"))
    clean = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("code").cast("long").alias("code")).dropna()
    stored_codes = clean.distinct().withColumn("_r", rank).where(F.col("_r") <= k + 1).groupBy("code").agg(F.sort_array(F.collect_list("vec_id")).alias("ids"))
    asked = queries.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("code").cast("long").alias("code")).dropna().distinct()
    sc, parts, block = vectors.sparkSession.sparkContext, [], ([], [])

    def ask(qid: np.ndarray, qcode: np.ndarray) -> DataFrame:
        shared = sc.broadcast((qid, qcode))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for codes, ids, starts in _shares(batches, spec.index_rows):
                yield from _answer(codes, ids, starts, *shared.value, k, segments)

        return stored_codes.mapInArrow(run, "query_id bigint, vec_id bigint, distance int")

    for qid, qcode in asked.toLocalIterator():
        block[0].append(qid)
        block[1].append(qcode)
        if len(block[0]) >= spec.query_block:
            parts.append(ask(np.array(block[0], np.int64), np.array(block[1], np.int64)))
            block = ([], [])
    parts.append(ask(np.array(block[0], np.int64), np.array(block[1], np.int64)))
    found = parts[0]
    for p in parts[1:]:
        found = found.union(p)
    found = found.groupBy("query_id", "vec_id").agg(F.min("distance").alias("distance"))
    order = F.row_number().over(Window.partitionBy("query_id").orderBy("distance", "vec_id"))
    return found.withColumn("rank", order).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.col("distance").cast("int").alias("distance"))


def _shares(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(codes, flat ids, starts) of up to about ``rows`` codes at a time."""
    held, n = [], 0
    for batch in batches:
        if len(batch):
            held.append(batch)
            n += len(batch)
        if n >= rows:
            yield _share(held)
            held, n = [], 0
    if held:
        yield _share(held)


def _share(held: list[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    table = pa.Table.from_batches(held).combine_chunks()
    ids = table.column(1).combine_chunks()
    return table.column(0).to_numpy().view(np.uint64), ids.flatten().to_numpy(), np.r_[0, np.cumsum(ids.value_lengths().to_numpy())]


def _answer(codes, ids, starts, qid, qcode, k: int, segments: int) -> Iterator[pa.RecordBatch]:
    index, size = SegmentIndex(codes, segments), np.diff(starts)
    out: list[tuple[int, int, int]] = []
    for q, c in zip(qid.tolist(), qcode.view(np.uint64), strict=True):
        # one more than k, since the query itself may be among them
        places = index.nearest(c, lambda p: int(size[p].sum()) - k - 1)
        rows = sorted((int(np.bitwise_count(codes[p] ^ c)), int(i)) for p in places for i in ids[starts[p] : starts[p + 1]])
        out += [(q, i, d) for d, i in [x for x in rows if x[1] != q][:k]]
        if len(out) >= 50_000:
            yield _rows(out)
            out = []
    yield _rows(out)


def _rows(out: list[tuple[int, int, int]]) -> pa.RecordBatch:
    a = np.array(out, np.int64).reshape(-1, 3)
    return pa.RecordBatch.from_arrays([pa.array(a[:, 0]), pa.array(a[:, 1]), pa.array(a[:, 2], pa.int64()).cast(pa.int32())], ["query_id", "vec_id", "distance"])
