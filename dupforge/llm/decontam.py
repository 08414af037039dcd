"""Benchmark decontamination with suffix arrays over shards of the training text.

A shard is a run of documents inside one task. Its suffix array lists the word positions from which a test text could
be matched for at least ``anchor`` words, ordered by the words that follow. Every suffix of every test item is
binary-searched in it, all suffixes at once: each step narrows all ranges by one more word, so the last
range that is not empty gives the longest verbatim match and all its places. Words are compared by their number in the
test vocabulary; words outside it can't be part of a match. Nothing is shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Letters and digits of ASCII and every other character; A-Z become a-z, the rest of ASCII separates words.
_WORD_BYTES = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_WORD_BYTES).split() if text else []


@dataclass
class TestSet:
    """Test items as one sequence of word numbers (from 1; 0 ends an item) with their windows."""

    vocabulary: dict[bytes, int]
    seq: np.ndarray
    start: np.ndarray
    length: np.ndarray
    names: list[str]
    window: int

    @classmethod
    def build(cls, items: list[tuple[str, str | None]], window: int) -> TestSet:
        vocabulary: dict[bytes, int] = {}
        seq, start, length, names = [], [], [], []
        for name, text in items:
            words = words_of(text)
            if words:
                start.append(len(seq))
                length.append(len(words))
                names.append(name)
                seq += [vocabulary.setdefault(w, len(vocabulary) + 1) for w in words]
                seq.append(0)
        return cls(vocabulary, np.array(seq, np.int64), np.array(start, np.int64), np.array(length, np.int64), names, window)

    def __post_init__(self) -> None:
        self.grams = np.unique(grams(self.seq, self.anchor)) if len(self.seq) else np.zeros(0, np.uint64)
        self.grams = self.grams[self.grams > 0]
        self.item_of = np.searchsorted(self.start, np.arange(len(self.seq)), "right") - 1
        self.need = np.minimum(self.window, self.length)[self.item_of] if len(self.seq) else np.zeros(0, np.int64)

    @property
    def anchor(self) -> int:
        """Words that every match worth finding starts with: a few, or fewer when an item is shorter."""
        return int(min(4, self.window, self.length.min(initial=4)))


def grams(seq: np.ndarray, k: int) -> np.ndarray:
    """64-bit number of the k words from each position; 0 where one of them is unknown or missing."""
    n = len(seq) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h, known = np.zeros(n, np.uint64), np.ones(n, bool)
    for j in range(k):
        part = seq[j : j + n]
        known &= part > 0
        h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15) + part.astype(np.uint64)
    return np.where(known, h | np.uint64(1), np.uint64(0))


def suffix_array(seq: np.ndarray, at: np.ndarray, depth: int) -> np.ndarray:
    """Positions ``at`` ordered by the (at most ``depth``) words that follow; only ties are looked at again."""
    padded = np.concatenate([seq, np.zeros(depth + 1, np.int64)])
    order = at[np.argsort(padded[at], kind="stable")]
    group = np.cumsum(np.r_[True, np.diff(padded[order]) != 0]) if len(order) else order
    for d in range(1, depth):
        tie = np.r_[False, group[1:] == group[:-1]]
        open_ = tie | np.r_[tie[1:], False]
        if not open_.any():
            break
        where = np.flatnonzero(open_)
        word = padded[order[where] + d]
        inner = np.lexsort((word, group[where]))
        order[where] = order[where][inner]
        g, w = group[where][inner], word[inner]
        split = np.zeros(len(order), bool)
        split[where] = np.r_[True, (g[1:] != g[:-1]) | (w[1:] != w[:-1])]
        split[~open_] = True
        group = np.cumsum(split)
    return order


def search(seq: np.ndarray, order: np.ndarray, test: TestSet, need: np.ndarray) -> tuple[np.ndarray, ...]:
    """For each position of test.seq: (lo, hi, matched), the range of the array that agrees for the most words, and
    (from, to), the range that agrees for ``need`` words (empty where there is none)."""
    padded = np.concatenate([seq, np.zeros(int(test.length.max(initial=0)) + 2, np.int64)])
    m = len(test.seq)
    lo, hi, matched = np.zeros(m, np.int64), np.full(m, len(order), np.int64), np.zeros(m, np.int64)
    lo_need, hi_need = np.zeros(m, np.int64), np.zeros(m, np.int64)
    alive, d = np.flatnonzero(test.seq > 0), 0
    while len(alive):
        alive = alive[test.seq[alive + d] > 0]
        want = test.seq[alive + d]
        ends = []
        for bound in (want, want + 1):
            a, b = lo[alive].copy(), hi[alive].copy()
            while (open_ := a < b).any():
                mid = (a + b) // 2
                less = padded[order[np.minimum(mid, len(order) - 1)] + d] < bound
                a, b = np.where(open_ & less, mid + 1, a), np.where(open_ & ~less, mid, b)
            ends.append(a)
        found = ends[0] < ends[1]
        alive = alive[found]
        lo[alive], hi[alive] = ends[0][found], ends[1][found]
        d += 1
        matched[alive] = d
        full = alive[need[alive] == d]
        lo_need[full], hi_need[full] = lo[full], hi[full]
    return lo, hi, matched, lo_need, hi_need


def _every(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(which range, member) of all members of the ranges."""
    size = hi - lo
    which = np.repeat(np.arange(len(lo)), size)
    return which, np.arange(len(which)) - np.repeat(np.cumsum(size) - size, size) + lo[which]


@dataclass
class ShardHits:
    n_words: np.ndarray
    longest: np.ndarray
    spans: dict[int, list[tuple[int, int]]]
    items: dict[int, set[str]]


def scan_shard(texts: list[str | None], test: TestSet) -> ShardHits:
    """What the test set hits in one shard: by document, merged spans of hit words and the items that occur."""
    get, ids, ends = test.vocabulary.get, [], [0]
    for t in texts:
        words = words_of(t)
        ids.append(np.fromiter(map(get, words, repeat(0)), np.int64, len(words)))
        ids.append(np.zeros(1, np.int64))
        ends.append(ends[-1] + len(words) + 1)
    ends, seq = np.array(ends), np.concatenate([np.zeros(0, np.int64), *ids])
    out = ShardHits(np.diff(ends) - 1, np.zeros(len(texts), np.int64), {}, {})
    if not len(test.seq):
        return out
    k = test.anchor
    own = grams(seq, k)
    at = np.flatnonzero(own)
    at = at[np.isin(own[at], test.grams)]
    if not len(at):
        return out
    order = suffix_array(seq, at, int(test.length.max()) + 1)
    lo, hi, matched, lo_need, hi_need = search(seq, order, test, test.need)
    doc_of = np.searchsorted(ends, order, "right") - 1
    reach = np.flatnonzero(matched >= k)
    which, place = _every(lo[reach], hi[reach])
    np.maximum.at(out.longest, doc_of[place], matched[reach[which]])
    opens = np.flatnonzero(hi_need > lo_need)
    which, place = _every(lo_need[opens], hi_need[opens])
    if not len(place):
        return out
    cover = np.zeros(len(seq) + 1, np.int64)
    np.add.at(cover, order[place], 1)
    np.add.at(cover, order[place] + test.need[opens[which]], -1)
    edge = np.diff(np.r_[0, (np.cumsum(cover) > 0).astype(np.int8)])
    starts, stops = np.flatnonzero(edge > 0), np.flatnonzero(edge < 0)
    for d, a, b in zip(np.searchsorted(ends, starts, "right") - 1, starts, stops, strict=True):
        out.spans.setdefault(int(d), []).append((int(a - ends[d]), int(b - ends[d])))
    for d, i in np.unique(np.stack([doc_of[place], test.item_of[opens[which]]]), axis=1).T.tolist():
        out.items.setdefault(d, set()).add(test.names[i])
    return out


def merge_spans(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _shards(batch: pa.RecordBatch, shard_chars: int) -> Iterator[pa.RecordBatch]:
    """Runs of rows of about ``shard_chars`` characters."""
    start, size = 0, 0
    for i, t in enumerate(batch.column(1)):
        size += len(t.as_py() or "")
        if size >= shard_chars:
            yield batch.slice(start, i + 1 - start)
            start, size = i + 1, 0
    if start < len(batch):
        yield batch.slice(start)


_SPANS = pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())]))
_SCHEMA = "doc_id bigint, text string, n_words bigint, longest_match bigint, spans array<struct<lo:bigint,hi:bigint>>, items array<string>"


def _scan(rows: DataFrame, block, shard_chars: int, last: bool) -> DataFrame:
    """One block of the test set against all rows; what earlier blocks found is merged in, a column ``row`` is passed on."""
    carried = [c for c in rows.columns if c == "row"]
    schema = _SCHEMA + "".join(f", row {rows.schema[c].dataType.simpleString()}" for c in carried)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        test = block.value
        for batch in batches:
            for part in _shards(batch, shard_chars):
                hits = scan_shard(part.column(1).to_pylist(), test)
                longest, spans, items = hits.longest, [hits.spans.get(i, []) for i in range(len(part))], [sorted(hits.items.get(i, ())) for i in range(len(part))]
                if "spans" in part.schema.names:
                    longest = np.maximum(longest, part.column("longest_match").to_numpy())
                    spans = [merge_spans([*x, *((y["lo"], y["hi"]) for y in old)]) for x, old in zip(spans, part.column("spans").to_pylist(), strict=True)]
                    items = [sorted({*x, *old}) for x, old in zip(items, part.column("items").to_pylist(), strict=True)]
                found = pa.array([[{"lo": a, "hi": b} for a, b in x] for x in spans], _SPANS)
                text = pa.nulls(len(part), pa.string()) if last else part.column(1)
                cols = [part.column(0), text, pa.array(hits.n_words, pa.int64()), pa.array(longest, pa.int64()), found, pa.array(items, pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays(cols + [part.column(c) for c in carried], ["doc_id", "text", "n_words", "longest_match", "spans", "items", *carried])

    return rows.mapInArrow(run, schema)


def _scan_all(rows: DataFrame, benchmark: DataFrame, window: int, block_words: int, shard_chars: int) -> DataFrame:
    sc = rows.sparkSession.sparkContext
    blocks, block, size = [], [], 0
    for item, text in benchmark.select(F.col("item_id").cast("string"), F.col("text").cast("string")).toLocalIterator():
        n = len(words_of(text))
        if block and size + n > block_words:
            blocks.append(sc.broadcast(TestSet.build(block, window)))
            block, size = [], 0
        block.append((item or "", text))
        size += n
    blocks.append(sc.broadcast(TestSet.build(block, window)))
    for i, b in enumerate(blocks):
        rows = _scan(rows, b, shard_chars, i == len(blocks) - 1)
    n_hit = F.expr("aggregate(spans, 0L, (n, s) -> n + s.hi - s.lo)")
    return rows.withColumn("n_hit", n_hit).withColumn("contaminated", F.expr("n_hit > 0 and 20 * n_hit >= n_words"))


def _keyed(docs: DataFrame) -> list:
    return [F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")]


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = 13, block_words: int = 2_000_000, shard_chars: int = 3_000_000) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): n_words, n_hit, n_items, items_sha256, contaminated, longest_match, spans, items.

    A window is ``window`` successive words of a ``benchmark`` item (item_id, text), or a shorter item as a whole; a
    document word inside an occurrence of a window is hit; a document is contaminated when n_hit > 0 and
    20 * n_hit >= n_words. Null texts and texts without words have no words and no windows. Items that repeat an
    item_id count once in n_items, items without one are named ''. Rows that repeat a doc_id are judged each by
    itself; other columns are ignored; empty tables give no rows or no hits. longest_match counts matches of
    at least min(4, words of the shortest item) words. spans are [lo, hi) in words of the document.

    The benchmark is read in blocks of at most ``block_words`` words (a longer item is a block of its own); each block is
    one more narrow step over the same rows, so memory is bounded by a block and a shard.
    """
    rows = _scan_all(docs.select(*_keyed(docs)), benchmark, window, block_words, shard_chars)
    return rows.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"),
        "contaminated",
        "longest_match",
        "spans",
        "items",
    )


def without_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = 13, block_words: int = 2_000_000, shard_chars: int = 3_000_000) -> DataFrame:
    """The rows of ``docs`` that ``contamination`` doesn't call contaminated, with all their columns; no shuffle."""
    rows = _scan_all(docs.select(*_keyed(docs), F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")), benchmark, window, block_words, shard_chars)
    return rows.where("not contaminated").select("row.*")
