"""Near-duplicate detection: banded MinHash candidates, sequential Bayesian pruning, exact verification.

One pass over the texts makes, for every document, the size and a 128-bit digest of its shingle set, 32 band keys
of 4 MinHash values, and 128 one-bit MinHash values. From there on only these narrow rows move:

1. documents with equal sets form a class, kept by its smallest id (copies are never expanded into pairs);
2. classes meet in band buckets; each bucket proposes the pairs (member, smallest member), so a bucket of any size
   proposes as many pairs as it has members;
3. a proposed pair is tested on batches of 32 signature bits; it is dropped as soon as the posterior probability
   that its similarity reaches the threshold falls below ``miss``;
4. survivors are verified exactly on the full shingle sets of the texts;
5. buckets whose members are still in different components go on until no link that would join two components can be
   missing: small ones propose all pairs across components (a bounded number per member); large ones are tested whole on
   sizes and signature bits, and documents that this can't tell apart form families, which only grow with groups of like
   documents. Families are cut into blocks, and each pair of blocks takes the same test and then the count of common
   shingles inside one task, which returns only links that join components; these are confirmed on the full sets as all
   others. A family of any size thus makes no more rows than its members times its blocks.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass
from fractions import Fraction
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupforge.llm.components import connected_components
from dupforge.llm.scratch import stored

_MULT = np.uint64(0x9E3779B97F4A7C15)
_MIX_A, _MIX_B = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


@dataclass(frozen=True)
class NearDupSpec:
    """shingle: words per shingle. threshold: Jaccard similarity as an exact fraction. rows x bands: MinHash values.

    A pair at exactly the threshold 0.8 misses all 32 bands of 4 with probability 5e-8. miss: posterior
    probability of reaching the threshold under which a pair is pruned. small_bucket: members up to which an open bucket
    proposes pairs in a join. block: documents of a family that meet another block in one task.
    """

    shingle: int = 5
    threshold: Fraction = Fraction(4, 5)
    rows: int = 4
    bands: int = 32
    miss: float = 1e-7
    batch_bits: int = 32
    small_bucket: int = 8
    block: int = 384


class WordHashes(dict):
    """word (bytes) -> 64-bit hash; emptied when full, so memory stays bounded."""

    limit = 300_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.limit:
            self.clear()
        self[word] = value = xxhash.xxh3_64_intdigest(word)
        return value


def words_of(text: str | None) -> list[bytes]:
    """A-Z lower-cased, split at ASCII white space."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def shingle_set(text: str | None, k: int) -> set:
    """The set itself: distinct runs of k words, the whole sequence when shorter, empty without words."""
    w = words_of(text)
    return set(zip(*(w[i:] for i in range(k)), strict=False)) if len(w) >= k else {tuple(w)} if w else set()


def shingle_hashes(words: list[bytes], k: int, known: dict) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingle set."""
    if not words:
        return np.empty(0, np.uint64)
    w = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    span = min(k, len(w))
    h = np.full(len(w) - span + 1, span, np.uint64)
    for j in range(span):
        h = (h ^ (h >> np.uint64(29))) * _MULT + w[j : len(w) - span + 1 + j]
    h = (h ^ (h >> np.uint64(32))) * _MIX_A
    return np.unique(h ^ (h >> np.uint64(29)))


def minhash(h: np.ndarray, mult: np.ndarray, block: int = 2048) -> np.ndarray:
    best = np.full(len(mult), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(h), block):
        np.minimum(best, (h[i : i + block] * mult[:, None]).min(axis=1), out=best)
    return best


def multipliers(n: int) -> np.ndarray:
    return np.random.default_rng(20_231).integers(1 << 62, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


@cache
def least_matches(spec: NearDupSpec) -> list[tuple[int, int]]:
    """(bits seen, fewest equal bits to go on) after each batch.

    Two one-bit values agree with probability c = (1 + J) / 2; J is uniform a priori. The posterior of c given m of n
    equal bits is summed on a grid; m passes while P(J >= threshold | m, n) >= miss.
    """
    c = (1 + (np.arange(20_000) + 0.5) / 20_000) / 2
    above = c >= (1 + float(spec.threshold)) / 2
    out = []
    for n in range(spec.batch_bits, spec.rows * spec.bands + 1, spec.batch_bits):
        for m in range(n + 1):
            log = m * np.log(c) + (n - m) * np.log1p(-c)
            p = np.exp(log - log.max())
            if p[above].sum() / p.sum() >= spec.miss:
                break
        out.append((n, m))
    return out


def signatures(docs: DataFrame, spec: NearDupSpec) -> DataFrame:
    """doc_id, t (digest of the text, which tells apart the texts of a repeated id), n, k0, k1 (digest of the set), s0.. (signature bits), bands."""
    size, n_words = spec.rows * spec.bands, spec.rows * spec.bands // 64
    k, rows, bands = spec.shingle, spec.rows, spec.bands

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mult, known = multipliers(size), WordHashes()
        shift = np.arange(64, dtype=np.uint64)
        salt = multipliers(bands)
        for batch in batches:
            ids = batch.column(0)
            for at in range(0, len(ids), 2000):
                texts = batch.column(2).slice(at, 2000)
                m = len(texts)
                n, key = np.zeros(m, np.int64), np.zeros((m, 2), np.uint64)
                bits, band = np.zeros((m, n_words), np.uint64), np.zeros((m, bands), np.uint64)
                for i, t in enumerate(texts):
                    h = shingle_hashes(words_of(t.as_py()), k, known)
                    if not (size_i := len(h)):
                        continue
                    n[i] = size_i
                    x = (h ^ (h >> np.uint64(31))) * _MIX_B
                    key[i] = (h * _MULT).sum(dtype=np.uint64), (x ^ (x >> np.uint64(27))).sum(dtype=np.uint64)
                    low = minhash(h, mult)
                    bits[i] = (((low >> np.uint64(20)) & np.uint64(1)).reshape(n_words, 64) << shift).sum(axis=1, dtype=np.uint64)
                    b = salt.copy()
                    for r in range(rows):
                        b = (b ^ (b >> np.uint64(30)) ^ low[r::rows]) * _MIX_A
                    band[i] = b ^ (b >> np.uint64(31))
                cols = [ids.slice(at, 2000), batch.column(1).slice(at, 2000), pa.array(n), pa.array(key[:, 0].view(np.int64)), pa.array(key[:, 1].view(np.int64))]
                cols += [pa.array(bits[:, j].copy().view(np.int64)) for j in range(n_words)]
                cols.append(pa.ListArray.from_arrays(pa.array(np.arange(m + 1, dtype=np.int32) * bands), pa.array(band.reshape(-1).view(np.int64))))
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "t", "n", "k0", "k1", *(f"s{j}" for j in range(n_words)), "bands"])

    bits = ", ".join(f"s{j} bigint" for j in range(n_words))
    return _texts(docs).mapInArrow(run, f"doc_id bigint, t bigint, n bigint, k0 bigint, k1 bigint, {bits}, bands array<bigint>")


def _texts(docs: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("t"), text.alias("text"))


def _survives(spec: NearDupSpec, a: str, b: str):
    """Native test of a pair's sizes, then of its signature bits batch by batch (AND stops at the first failure)."""
    t = spec.threshold
    ok = F.expr(f"least({a}.n, {b}.n) * {t.denominator} >= greatest({a}.n, {b}.n) * {t.numerator}")
    for n, least in least_matches(spec):
        parts = []
        for j in range((n + 63) // 64):
            mask = "" if n >= 64 * (j + 1) else f" & {(1 << (n - 64 * j)) - 1}L"
            parts.append(f"bit_count(({a}.s{j} ^ {b}.s{j}){mask})")
        ok = ok & F.expr(f"{' + '.join(parts)} <= {n - least}")
    return ok


def _exact(pairs: DataFrame, texts: DataFrame, spec: NearDupSpec) -> DataFrame:
    """Pairs (a, b) of (doc_id, t) whose full shingle sets reach the threshold -> (a, b) of doc_id."""
    k, num, den = spec.shingle, spec.threshold.numerator, spec.threshold.denominator

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, left = None, set()
        for batch in batches:
            keep = []
            for a, t, ta, tb in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3), batch.column(4), strict=True):
                if (a, t) != last:
                    last, left = (a, t), shingle_set(ta.as_py(), k)
                right = shingle_set(tb.as_py(), k)
                both = len(left & right)
                keep.append(both > 0 and den * both >= num * (len(left) + len(right) - both))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], ["a", "b"])

    with_b = pairs.join(texts.select(F.col("rep").alias("b"), F.col("text").alias("tb")), "b")
    both = with_b.join(texts.select(F.col("rep").alias("a"), F.col("text").alias("ta")), "a")
    return both.select(F.col("a.doc_id").alias("a"), F.col("b.doc_id").alias("b"), F.col("a.t").alias("t"), "ta", "tb").mapInArrow(run, "a bigint, b bigint")


def _possible(n: np.ndarray, words: np.ndarray, roots: np.ndarray, left: np.ndarray, right: np.ndarray, spec: NearDupSpec) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of ``left`` and ``right`` rows across roots that sizes and the sequential test on signature bits leave."""
    num, den = spec.threshold.numerator, spec.threshold.denominator
    go = (roots[left][:, None] != roots[right]) & (np.minimum(n[left][:, None], n[right]) * den >= np.maximum(n[left][:, None], n[right]) * num)
    p, q = (x[y] for x, y in zip((left, right), np.nonzero(go), strict=True))
    differ, seen = np.zeros(len(p), np.int64), 0
    for bound, enough in least_matches(spec):
        part = words[seen // 64, p] ^ words[seen // 64, q]
        differ += np.bitwise_count((part >> np.uint64(seen % 64)) & np.uint64((1 << (bound - seen)) - 1))
        keep, seen = differ <= bound - enough, bound
        p, q, differ = p[keep], q[keep], differ[keep]
    return p, q


def _joining(group: pa.Table, bits: list[str], spec: NearDupSpec) -> pa.Table:
    """Links between documents of different roots, as few as join them; on 64-bit shingle hashes."""
    num, den = spec.threshold.numerator, spec.threshold.denominator
    roots, n, own = (group.column(c).to_numpy() for c in ("root", "n", "own"))
    words = np.stack([group.column(c).to_numpy().view(np.uint64) for c in bits])
    i, j = group.column("i")[0].as_py(), group.column("j")[0].as_py()
    x, y = _possible(n, words, roots, np.nonzero(own == i)[0], np.nonzero(own == j)[0], spec)
    if i == j:
        x, y = x[x < y], y[x < y]
    used, place = np.unique(np.concatenate([x, y]), return_inverse=True)
    x, y, m = place[: len(x)], place[len(x) :], len(used)
    h = group.column("h").combine_chunks().take(pa.array(used))
    size = h.value_lengths().to_numpy()
    doc = np.repeat(np.arange(m), size)
    _, column, count = np.unique(h.flatten().to_numpy(), return_inverse=True, return_counts=True)
    shared = count[column] > 1
    doc, column = doc[shared], np.unique(column[shared], return_inverse=True)[1]
    order = np.argsort(column, kind="stable")
    doc, column, both = doc[order], column[order], np.zeros((m, m), np.float32)
    for start in range(0, int(column.max(initial=-1)) + 1, 4096):
        lo, hi = np.searchsorted(column, [start, start + 4096])
        part = np.zeros((m, 4096), np.float32)
        part[doc[lo:hi], column[lo:hi] - start] = 1
        both += part @ part.T  # whole numbers far below 2 ** 24
    common = np.rint(both[x, y]).astype(np.int64)
    linked = (common > 0) & (den * common >= num * (size[x] + size[y] - common))
    kin: dict[int, int] = {}

    def top(r: int) -> int:
        while kin.setdefault(r, r) != r:
            kin[r] = r = kin[kin[r]]
        return r

    out: list[tuple[int, int]] = []
    for a, b in zip(used[x[linked]].tolist(), used[y[linked]].tolist(), strict=True):
        ra, rb = top(int(roots[a])), top(int(roots[b]))
        if ra != rb:
            kin[max(ra, rb)] = min(ra, rb)
            out.append((a, b))
    a, b = (pa.array([pair[k] for pair in out], pa.int64()) for k in (0, 1))
    cols = [group.column(c).combine_chunks().take(side) for side in (a, b) for c in ("id", "t")]
    return pa.table(cols, ["x", "xt", "y", "yt"])


def _kin(group: pa.Table, bits: list[str], spec: NearDupSpec) -> pa.Table:
    """(a, b): as few links as hold together the documents of a bucket, or of two blocks of it, that the test can't tell apart."""
    group = group.sort_by("bucket")
    ids, roots, n, own, i, j, bucket = (group.column(c).to_numpy() for c in ("id", "root", "n", "own", "i", "j", "bucket"))
    words = np.stack([group.column(c).to_numpy().view(np.uint64) for c in bits])
    out, ends = [], np.r_[np.flatnonzero(np.diff(bucket)) + 1, len(bucket)]
    for lo, hi in zip(np.r_[0, ends[:-1]].tolist(), ends.tolist(), strict=True):
        here = slice(lo, hi)
        left, right = (np.flatnonzero(own[here] == side[lo]) for side in (i, j))
        x, y = _possible(n[here], words[:, here], roots[here], left, right, spec)
        top, now = None, np.arange(hi - lo)
        while len(x) and not np.array_equal(top, now):
            top = now.copy()
            low = np.minimum(now[x], now[y])
            np.minimum.at(now, x, low)
            np.minimum.at(now, y, low)
            now = now[now]
        rest = np.flatnonzero(now != np.arange(hi - lo))
        out.append(np.stack([ids[here][now[rest]], ids[here][rest]]))
    a, b = np.concatenate(out, axis=1)
    return pa.table({"a": a, "b": b})


def _families(large: DataFrame, sketch: DataFrame, spec: NearDupSpec) -> DataFrame:
    """(node, root): documents of large open buckets (bucket, rep, root, size) that pairs within a bucket hold together, if sizes and
    signature bits leave them; others meet nobody.

    Buckets alone would hold unlike documents together, more of them the larger the input. Only narrow rows meet here: whole
    buckets are dealt in groups, larger ones are cut into blocks that meet in pairs.
    """
    bits, wide = [f"s{j}" for j in range(spec.rows * spec.bands // 64)], 4 * spec.block
    rows = large.join(sketch, "rep").select("bucket", F.col("rep.doc_id").alias("id"), "root", "n", *bits, F.ceil(F.col("size") / wide).cast("int").alias("blocks"), F.pmod(F.xxhash64("rep"), F.ceil(F.col("size") / wide)).cast("int").alias("own"))
    met = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    groups = 4 * int(large.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = met.select("bucket", "id", "root", "n", *bits, "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), F.when(F.col("blocks") > 1, F.col("bucket")).otherwise(F.pmod("bucket", F.lit(groups))).alias("deal"))
    return connected_components(dealt.groupBy("deal", "i", "j").applyInArrow(lambda group: _kin(group, bits, spec), "a bigint, b bigint"))


def _block_links(rows: DataFrame, spec: NearDupSpec) -> DataFrame:
    """(family, rep, root, n, signature bits, text) -> pairs (a, b) whose links join roots."""
    k, bits = spec.shingle, [f"s{j}" for j in range(spec.rows * spec.bands // 64)]
    kept = ["family", "id", "t", "root", "n", *bits]

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        for batch in batches:
            h = [shingle_hashes(words_of(t.as_py()), k, known).view(np.int64) for t in batch.column(len(kept))]
            ends = np.r_[0, np.cumsum([len(x) for x in h])].astype(np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(kept)], pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.int64), *h])))], [*kept, "h"])

    flat = rows.select("family", F.col("rep.doc_id").alias("id"), F.col("rep.t").alias("t"), "root", "n", *bits, "text")
    hashed = flat.mapInArrow(sets, ", ".join(f"{c} bigint" for c in kept) + ", h array<bigint>")
    blocks = rows.groupBy("family").agg(F.ceil(F.count("*") / spec.block).cast("int").alias("blocks"))
    placed = hashed.join(blocks, "family").withColumn("own", F.pmod(F.xxhash64("id", "t"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = placed.select(*kept, "h", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    pairs = dealt.groupBy("family", "i", "j").applyInArrow(lambda group: _joining(group, bits, spec), "x bigint, xt bigint, y bigint, yt bigint")
    x, y = F.struct(F.col("x").alias("doc_id"), F.col("xt").alias("t")), F.struct(F.col("y").alias("doc_id"), F.col("yt").alias("t"))
    return pairs.select(F.least(x, y).alias("a"), F.greatest(x, y).alias("b"))


def near_duplicates(docs: DataFrame, spec: NearDupSpec = NearDupSpec()) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): doc_id, n_shingles, class_id, component_id, kept.

    class_id: smallest doc_id with an equal shingle set; component_id: smallest doc_id that links of at least the
    threshold reach; kept: doc_id = component_id. Null, empty or blank texts have no shingles and are linked with
    nothing: each is its own component. Rows with a null doc_id keep a null component and are not kept. Rows that
    repeat an id are one document: each row is compared by its own text and has its own n_shingles and class_id, and what
    any of them is linked with belongs to the id's component. An empty table gives an empty result; other columns are ignored.
    """
    bits = [f"s{j}" for j in range(spec.rows * spec.bands // 64)]
    sig = stored(signatures(docs, spec), "signatures")
    key = F.struct("doc_id", "t")
    named = sig.where("n > 0 and doc_id is not null")
    classes = stored(named.groupBy("n", "k0", "k1").agg(F.min(key).alias("rep")), "classes")
    own = named.select(key.alias("rep"), "n", "k0", "k1", *bits, "bands").join(classes, ["rep", "n", "k0", "k1"])
    reps = stored(own.dropDuplicates(["rep"]).select("rep", "n", *bits, "bands"), "representatives")
    placed = reps.select(F.explode("bands").alias("bucket"), "rep")
    hubs = placed.groupBy("bucket").agg(F.min("rep").alias("hub"), F.count("*").alias("size")).where("size > 1")
    members = stored(placed.join(hubs, "bucket"), "members")
    sketch = reps.select("rep", "n", *bits)
    wanted = members.select("rep").distinct()
    texts = stored(_texts(docs).select(key.alias("rep"), "text").join(wanted, "rep").dropDuplicates(["rep"]), "texts")

    def verified(pairs: DataFrame, tested: bool = False) -> DataFrame:
        """(a, b) proposals -> links."""
        if not tested:
            p = pairs.alias("p").join(sketch.alias("x"), F.expr("x.rep = p.a")).join(sketch.alias("y"), F.expr("y.rep = p.b"))
            pairs = p.where(_survives(spec, "x", "y")).select("p.a", "p.b")
        return stored(_exact(pairs, texts, spec), "links")

    def still_open() -> DataFrame:
        """(bucket, rep, root, size) of buckets whose members are in different components."""
        now = members.join(roots.select(F.col("node").alias("doc_id"), "root"), F.expr("rep.doc_id = doc_id"), "left").select("bucket", "rep", "size", F.coalesce("root", "rep.doc_id").alias("root"))
        torn = now.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("bucket")
        return stored(now.join(torn, "bucket"), "open-buckets")

    def joined(more: DataFrame) -> DataFrame:
        return stored(connected_components(more.union(roots.select(F.col("node").alias("a"), F.col("root").alias("b")))), "roots")

    # One id is one document: rows that repeat it with other texts hold their classes together.
    several = named.groupBy("doc_id").agg(F.min("t").alias("lo"), F.max("t").alias("hi")).where("lo <> hi").select("doc_id")
    same_id = named.join(several, "doc_id").join(classes, ["n", "k0", "k1"]).select(F.col("rep.doc_id").alias("a"), F.col("doc_id").alias("b"))
    links = verified(members.where("rep <> hub").select(F.col("hub").alias("a"), F.col("rep").alias("b")).distinct())
    roots = stored(connected_components(links.union(same_id)), "roots")
    rest = still_open()
    if not rest.isEmpty():
        small, large = rest.where(F.col("size") <= spec.small_bucket), rest.where(F.col("size") > spec.small_bucket)
        across = small.alias("x").join(small.alias("y"), F.expr("x.bucket = y.bucket and x.root < y.root"))
        more = verified(across.select(F.least("x.rep", "y.rep").alias("a"), F.greatest("x.rep", "y.rep").alias("b")).distinct())
        if not large.isEmpty():
            family = _families(large, sketch, spec)
            kin = large.select("rep", "root").distinct().join(family.select(F.col("node").alias("doc_id"), F.col("root").alias("family")), F.expr("rep.doc_id = doc_id")).drop("doc_id")
            found = stored(_block_links(kin.join(sketch, "rep").join(texts, "rep"), spec).distinct(), "found")
            more = more.union(verified(found, tested=True))
        if not more.isEmpty():
            roots = joined(more)
    whole = classes.select("n", "k0", "k1", F.col("rep.doc_id").alias("class_id")).join(roots.withColumnRenamed("node", "class_id"), "class_id", "left").select("n", "k0", "k1", "class_id", F.coalesce("root", "class_id").alias("component_id"))
    out = sig.select("doc_id", "n", "k0", "k1").join(whole, ["n", "k0", "k1"], "left")
    class_id = F.when(F.col("doc_id").isNotNull(), F.coalesce("class_id", "doc_id"))
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), class_id.alias("class_id"), component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(False)).alias("kept"))


def without_near_duplicates(docs: DataFrame, spec: NearDupSpec = NearDupSpec()) -> DataFrame:
    """``docs`` without the documents that another one of their component stands for; all columns stay.

    Rows with a null doc_id can't be named as copies and stay.
    """
    mark = "_near_duplicate_" + uuid.uuid4().hex
    gone = near_duplicates(docs, spec).where("not kept and doc_id is not null").select(F.col("doc_id").alias(mark)).distinct()
    return docs.join(gone, F.col("doc_id").cast("long") == F.col(mark), "left_anti")
