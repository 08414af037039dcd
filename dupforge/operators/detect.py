"""Duplicate detection as an evaluation workload: sorted neighbourhood, three measures, quality against threshold."""

from __future__ import annotations

from collections.abc import Iterable
from itertools import permutations, product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dupforge.functions import batches
from dupforge.functions.similarity import min_hashes, ngrams
from dupforge.functions.values import null_if_missing
from dupforge.operators.scores import attribute_similarity
from dupforge.scratch import stored


def top_attributes(weights: dict[str, float], m: int = 5) -> list[str]:
    """The attributes that tell records apart best; ties by name."""
    return [a for a, _ in sorted(weights.items(), key=lambda x: (-x[1], x[0]))[:m]]


def sort_key(attribute: str, others: Iterable[str]) -> list[Column]:
    """The upper-cased value, missing last, ties by the other key attributes."""

    def value(a: str) -> Column:
        return F.coalesce(F.upper(F.trim(F.col(a).cast("string"))), F.lit("￿"))

    return [value(attribute), *(value(a) for a in others if a != attribute)]


def global_rank(df: DataFrame, order: list[Column], rid: str = "rid", partitions: int | None = None) -> DataFrame:
    """``df`` with column g, the rank from 0 in the total order of (order, rid), without a single-task window.

    Rows are range-partitioned and sorted; a row's rank is its place in its partition plus the rows of all partitions
    before. The partition counts are as many rows as there are partitions.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keyed = df.select("*", *(k.alias(f"_k{i}") for i, k in enumerate(order)))
    keys = [*(f"_k{i}" for i in range(len(order))), rid]
    placed = keyed.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_m", F.monotonically_increasing_id())
    placed = stored(placed.drop(*keys[:-1]), "ranked").withColumn("_p", F.shiftright("_m", 33)).withColumn("_q", F.col("_m").bitwiseAND((1 << 33) - 1))
    counts = placed.groupBy("_p").agg((F.max("_q") + 1).alias("n"))
    before = counts.select("_p", (F.coalesce(F.sum("n").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).alias("_before"))
    return placed.join(F.broadcast(before), "_p").withColumn("g", F.col("_before") + F.col("_q")).drop("_p", "_q", "_m", "_before")


def snm_pass(df: DataFrame, order: list[Column], window: int = 20, rid: str = "rid") -> DataFrame:
    """(rid_a, rid_b), rid_a < rid_b: all pairs less than ``window`` ranks apart.

    A rank-band join: rows are cut into blocks of window - 1 ranks; the left side goes to its own block and the next, the
    right side to its own, so an equality join on the block meets each pair once.
    """
    if window < 2:
        raise ValueError("a window holds two records at least")
    ranked = global_rank(df.select(rid, *df.columns) if rid not in df.columns else df, order, rid).select(rid, "g")
    block = F.floor(F.col("g") / (window - 1))
    left = ranked.select(F.col(rid).alias("l"), F.col("g").alias("gl"), F.explode(F.array(block, block + 1)).alias("block"))
    right = ranked.select(F.col(rid).alias("r"), F.col("g").alias("gr"), block.alias("block"))
    near = left.join(right, "block").where((F.col("gr") > F.col("gl")) & (F.col("gr") - F.col("gl") < window))
    return near.select(F.least("l", "r").alias("rid_a"), F.greatest("l", "r").alias("rid_b"))


def snm(df: DataFrame, keys: list[str], window: int = 20, rid: str = "rid") -> DataFrame:
    """Distinct pairs of one pass per key attribute."""
    passes = [snm_pass(df, sort_key(k, keys), window, rid) for k in keys]
    out = passes[0]
    for p in passes[1:]:
        out = out.unionByName(p)
    return out.dropDuplicates(["rid_a", "rid_b"])


def block_by(df: DataFrame, key: Column, rid: str = "rid") -> DataFrame:
    """Standard blocking: pairs with an equal key that isn't null."""
    k = df.select(rid, key.alias("_k")).where("_k is not null")
    a, b = k.withColumnRenamed(rid, "rid_a"), k.withColumnRenamed(rid, "rid_b")
    return a.join(b, "_k").where("rid_a < rid_b").select("rid_a", "rid_b")


def minhash_keys(df: DataFrame, attributes: list[str], rid: str = "rid", rows: int = 2, bands: int = 8, n: int = 3, keep: tuple[str, ...] = ()) -> DataFrame:
    """(rid, keep, _k): a row for each band of MinHash values over the n-grams of the attributes; records without values have none.

    Equal texts have equal bands, so bands are made once for each distinct text.
    """
    text = F.upper(F.concat_ws(" ", *attributes))
    own = df.select(rid, *keep, text.alias("_t")).where("_t <> ''")
    texts = own.select("_t").repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), "_t").distinct()  # little data, much work
    mins = texts.select("_t", min_hashes(ngrams(F.col("_t"), n), rows * bands).alias("m"))
    keys = mins.select("_t", F.array(*(F.xxhash64(F.lit(b), F.slice("m", b * rows + 1, rows)) for b in range(bands))).alias("k"))
    return own.join(keys, "_t").select(rid, *keep, F.explode("k").alias("_k"))


def minhash_block(df: DataFrame, attributes: list[str], rid: str = "rid", rows: int = 2, bands: int = 8, n: int = 3) -> DataFrame:
    """Pairs that share a band of MinHash values over the n-grams of the attributes; without values, a record has no pairs."""
    return block_by(minhash_keys(df, attributes, rid, rows, bands, n), F.col("_k"), rid).distinct()


def minhash_completeness(df: DataFrame, attributes: list[str], rid: str = "rid", object_id: str = "object_id", **bands: int) -> DataFrame:
    """``pairs_completeness`` of ``minhash_block``: gold pairs found are those that share a band, so bands are joined within objects
    and the many candidates of different objects are not made."""
    keys = minhash_keys(df, attributes, rid, keep=(object_id,), **bands)
    found = block_by(keys.where(F.col(object_id).isNotNull()), F.struct(object_id, "_k"), rid).distinct().agg(F.count("*").alias("n_found"))
    one = n_gold(df, object_id).select(F.col("gold").alias("n_gold")).join(F.broadcast(found))  # single rows
    return one.withColumn("completeness", F.round(F.when(F.col("n_gold") > 0, F.col("n_found") / F.col("n_gold")), 4))


def all_pairs(df: DataFrame, rid: str = "rid", max_rows: int = 20_000) -> DataFrame:
    """Brute force for small sets; larger input is refused, never cut."""
    if (n := df.count()) > max_rows:
        raise ValueError(f"{n} rows are too many for all pairs (at most {max_rows})")
    ids = df.select(rid)
    return ids.withColumnRenamed(rid, "rid_a").join(ids.withColumnRenamed(rid, "rid_b"), F.expr("rid_a < rid_b"))


def attach(pairs: DataFrame, records: DataFrame, attributes: Iterable[str], rid: str = "rid") -> DataFrame:
    attributes = list(attributes)
    a = records.select(F.col(rid).alias("rid_a"), *(F.col(c).alias(f"a_{c}") for c in attributes))
    b = records.select(F.col(rid).alias("rid_b"), *(F.col(c).alias(f"b_{c}") for c in attributes))
    return pairs.join(a, "rid_a").join(b, "rid_b")


def _similarities(both: DataFrame, pairs_of: list[tuple[str, str]], measure: str) -> DataFrame:
    """(rid_a, rid_b, s_<x>_<y>): similarity of attribute x of the one and y of the other record, each computed once.

    The n-grams of a value are made once for all attributes that it is compared with. Two missing values agree, one differs.
    """
    if measure != "jaccard3":
        return both.select("rid_a", "rid_b", *(attribute_similarity(F.col(f"a_{x}"), F.col(f"b_{y}"), measure).alias(f"s_{x}_{y}") for x, y in pairs_of))
    sides = [*dict.fromkeys([("a", x) for x, _ in pairs_of] + [("b", y) for _, y in pairs_of])]
    values = both.select("rid_a", "rid_b", *(F.trim(null_if_missing(F.col(f"{t}_{c}").cast("string"))).alias(f"{t}_{c}") for t, c in sides))
    grams = values.select("*", *(ngrams(F.col(f"{t}_{c}")).alias(f"g{t}_{c}") for t, c in sides))

    def one(x: str, y: str) -> Column:
        a, b, ga, gb = F.col(f"a_{x}"), F.col(f"b_{y}"), F.col(f"ga_{x}"), F.col(f"gb_{y}")
        common = F.size(F.array_intersect(ga, gb))
        return F.when(a.isNull() | b.isNull(), (a.isNull() & b.isNull()).cast("double")).when(a == b, 1.0).otherwise(common / (F.size(ga) + F.size(gb) - common))

    return grams.select("rid_a", "rid_b", *(one(x, y).alias(f"s_{x}_{y}") for x, y in pairs_of))


def name_block(names: list[str], weights: dict[str, float]) -> Column:
    """Best weighted one-to-one assignment of the name attributes; weights stay with the left attribute."""
    totals = []
    for order in permutations(range(len(names))):
        terms = [F.col(f"s_{names[i]}_{names[j]}") * weights[names[i]] for i, j in enumerate(order)]
        totals.append(sum(terms[1:], terms[0]))
    return F.greatest(*totals) if len(totals) > 1 else totals[0]


def score(pairs: DataFrame, records: DataFrame, weights: dict[str, float], measure: str, names: list[str] | None = None, rid: str = "rid") -> DataFrame:
    """(rid_a, rid_b, sim): entropy-weighted mean of attribute similarities, the name attributes as a block.

    A pair is a few bytes but much work, so pairs are dealt over all shuffle partitions, which AQE would merge by their size.
    """
    pairs = pairs.repartition(int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions")), "rid_a", "rid_b")
    names = [n for n in (names or []) if n in weights]
    rest = [a for a in weights if a not in names]
    sims = _similarities(attach(pairs, records, weights, rid), [*product(names, names), *((a, a) for a in rest)], measure)
    total = sum(weights.values())
    terms = ([name_block(names, weights)] if names else []) + [F.col(f"s_{a}_{a}") * weights[a] for a in rest]
    return sims.select("rid_a", "rid_b", (sum(terms[1:], terms[0]) / total).alias("sim"))


def with_ranks(records: DataFrame, passes: list[DataFrame], rid: str = "rid") -> DataFrame:
    """``records`` with columns g0, g1, ..: the rank g of each pass.

    Ranks are as many rows as records, but so few bytes once compressed that Spark would broadcast all passes through the driver; a
    merge join keeps them on the executors, and the records stay where the first pass has sorted them.
    """
    for p, ranks in enumerate(passes):
        records = records.join(ranks.select(rid, F.col("g").alias(f"g{p}")).hint("merge"), rid)
    return records


def snm_scores(df: DataFrame, keys: list[str], weights: dict[str, float], measure: str, names: list[str] | None = None, window: int = 20, rid: str = "rid", object_id: str = "object_id", block: int = 1024) -> DataFrame:
    """(rid_a, rid_b, sim, hit): ``score`` over the pairs of ``snm``, and whether both records are of one object.

    Pairs are made where they are scored: a record knows its ranks in all passes, each pass is cut into blocks of ranks that also
    get the first window - 1 ranks of the next block, and a task scores a block's pairs as a whole. A pair belongs to the first pass
    that meets it, so nothing has to be made distinct. Values travel once a pass and record, not once a pair.
    """
    if window < 2:
        raise ValueError("a window holds two records at least")
    names, attributes = [n for n in (names or []) if n in weights], list(weights)
    values = df.select(rid, object_id, *(F.trim(null_if_missing(F.col(a).cast("string"))).alias(f"v{i}") for i, a in enumerate(attributes)))
    ranked, spread = stored(with_ranks(values, [global_rank(df.select(rid, *keys), sort_key(k, keys), rid) for k in keys], rid), "ranked-records"), []
    for p in range(len(keys)):
        own = F.floor(F.col(f"g{p}") / block)
        spread += [F.struct(F.lit(p).alias("p"), own.alias("b")), F.when((F.col(f"g{p}") % block < window - 1) & (own > 0), F.struct(F.lit(p).alias("p"), (own - 1).alias("b")))]
    dealt = ranked.select("*", F.explode(F.filter(F.array(*spread), lambda x: x.isNotNull())).alias("x")).select("*", "x.p", "x.b").drop("x")
    terms, total = [attributes.index(a) for a in attributes if a not in names], sum(weights.values())
    block_of = [attributes.index(a) for a in names]

    def run(group: pa.Table) -> pa.Table:
        p, b = group.column("p")[0].as_py(), group.column("b")[0].as_py()
        group = group.sort_by(f"g{p}")
        ranks = [group.column(f"g{q}").to_numpy() for q in range(p + 1)]
        n, own = group.num_rows, int(np.searchsorted(ranks[p], (b + 1) * block))
        d = np.arange(1, window)
        x, y = (m.ravel() for m in np.broadcast_arrays(np.arange(own)[:, None], np.arange(own)[:, None] + d))
        x, y = x[y < n], y[y < n]
        new = np.ones(len(x), bool)
        for g in ranks[:p]:
            new &= np.abs(g[x] - g[y]) >= window
        x, y, ids = x[new], y[new], group.column(rid).to_numpy()
        x, y = np.where(ids[x] <= ids[y], x, y), np.where(ids[x] <= ids[y], y, x)
        codes, values = _value_codes([group.column(f"v{i}") for i in range(len(attributes))])

        each = [*product(block_of, block_of), *((i, i) for i in terms)]
        a, c = np.concatenate([codes[i][x] for i, _ in each]), np.concatenate([codes[j][y] for _, j in each])
        flat, some = ((a < 0) & (c < 0)).astype(np.float64), np.flatnonzero((a >= 0) & (c >= 0))
        a, c = a[some], c[some]
        if measure in batches.SYMMETRIC:
            a, c = np.minimum(a, c), np.maximum(a, c)
        u, v, place = batches.distinct_pairs(a, c, len(values))
        s = np.ones(len(u))
        if (unlike := np.flatnonzero(u != v)).size:
            s[unlike] = batches.MANY[measure]([values[k] for k in u[unlike]], [values[k] for k in v[unlike]])
        flat[some] = s[place]
        sims = dict(zip(each, flat.reshape(len(each), len(x)), strict=True))
        parts = [sims[i, i] * weights[attributes[i]] for i in terms]
        if block_of:
            orders = [[sims[i, j] * weights[attributes[i]] for i, j in zip(block_of, order, strict=True)] for order in permutations(block_of)]
            parts.insert(0, np.max([sum(o[1:], o[0]) for o in orders], axis=0))
        owner = group.column(object_id).combine_chunks().dictionary_encode().indices.fill_null(-1).to_numpy()
        hit = (owner[x] == owner[y]) & (owner[x] >= 0)
        return pa.table({"rid_a": ids[x], "rid_b": ids[y], "sim": sum(parts[1:], parts[0]) / total, "hit": hit})

    # A block is few bytes but much work: a given number of partitions, which AQE doesn't merge by their size.
    dealt = dealt.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), "p", "b")
    return dealt.groupBy("p", "b").applyInArrow(run, "rid_a bigint, rid_b bigint, sim double, hit boolean")


def _value_codes(columns: list[pa.ChunkedArray]) -> tuple[list[np.ndarray], list[str]]:
    """Codes of each column's values in one list of distinct values; -1 for null."""
    every = pa.chunked_array([c for col in columns for c in col.chunks], columns[0].type).combine_chunks().dictionary_encode()
    flat = every.indices.fill_null(-1).to_numpy()
    return np.split(flat, np.cumsum([len(c) for c in columns])[:-1]), every.dictionary.to_pylist()


def n_gold(records: DataFrame, object_id: str = "object_id") -> DataFrame:
    """gold: the number of pairs of ``gold_pairs``, from the sizes of objects."""
    sizes = records.where(F.col(object_id).isNotNull()).groupBy(object_id).agg(F.count("*").alias("n"))
    return sizes.agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("gold"))


def exact_matches(records: DataFrame, attributes: list[str], rid: str = "rid") -> DataFrame:
    """The simplest detector: pairs with equal fingerprints."""
    from dupforge.operators.dedup import fingerprint

    return block_by(records, fingerprint(attributes, True), rid)


def gold_pairs(records: DataFrame, object_id: str = "object_id", rid: str = "rid") -> DataFrame:
    return block_by(records, F.col(object_id), rid)


def exact_quality(records: DataFrame, equal: list[str], object_id: str = "object_id") -> DataFrame:
    """tp, fp, fn, precision, recall, f1 of calling records duplicates when all of ``equal`` agree (a null agrees with a null).

    n records that agree make n (n - 1) / 2 pairs, so group sizes are all it takes, whatever the size of a group.
    """

    def pairs(keys: list[str], name: str) -> DataFrame:
        return records.groupBy(*keys).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias(name))

    own = list(dict.fromkeys([*equal, object_id]))
    one = pairs(equal, "found").join(F.broadcast(pairs([object_id], "gold"))).join(F.broadcast(pairs(own, "tp")))  # single rows
    share = lambda a, b: F.round(F.when(b > 0, a / b).otherwise(0.0), 4)
    tp, found, gold = F.col("tp"), F.col("found"), F.col("gold")
    return one.select(tp, (found - tp).alias("fp"), (gold - tp).alias("fn"), share(tp, found).alias("precision"), share(tp, gold).alias("recall"), share(2 * tp, found + gold).alias("f1"))


def pair_quality(predicted: DataFrame, gold: DataFrame) -> DataFrame:
    """tp, fp, fn, precision, recall, f1 over pairs; recall counts all gold pairs, also those that blocking lost."""
    p = predicted.select("rid_a", "rid_b", F.lit(1).alias("p")).distinct()
    g = gold.select("rid_a", "rid_b", F.lit(1).alias("g")).distinct()
    both = p.join(g, ["rid_a", "rid_b"], "full")
    counts = both.agg(F.count_if(F.expr("p = 1 and g = 1")).alias("tp"), F.count_if(F.expr("p = 1 and g is null")).alias("fp"), F.count_if(F.expr("p is null and g = 1")).alias("fn"))
    return _with_f1(counts)


def _with_f1(df: DataFrame) -> DataFrame:
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return (
        df.withColumn("precision", F.round(F.when(tp + fp > 0, tp / (tp + fp)).otherwise(0.0), 4))
        .withColumn("recall", F.round(F.when(tp + fn > 0, tp / (tp + fn)).otherwise(0.0), 4))
        .withColumn("f1", F.round(F.when(2 * tp + fp + fn > 0, 2 * tp / (2 * tp + fp + fn)).otherwise(0.0), 4))
    )


def threshold_curve(scored: DataFrame, gold: DataFrame, step: float = 0.01) -> DataFrame:
    """threshold, tp, fp, fn, precision, recall, f1 for every threshold from 0 to 1 in one pass over the scores.

    Scores are counted by step; counts at or above a threshold are cumulative sums over as many rows as there are steps.
    """
    marked = scored.join(gold.select("rid_a", "rid_b", F.lit(True).alias("hit")), ["rid_a", "rid_b"], "left")
    return marked_curve(marked, gold.agg(F.count("*").alias("gold")), step)


def marked_curve(marked: DataFrame, total: DataFrame, step: float = 0.01) -> DataFrame:
    """``threshold_curve`` of scores that know whether they hit (hit), with the number of gold pairs (gold, one row)."""
    steps = round(1 / step)
    bins = marked.groupBy(F.floor(F.col("sim") * steps + 1e-9).cast("int").alias("b")).agg(F.count_if("hit").alias("hits"), F.count("*").alias("n"))
    grid = marked.sparkSession.range(0, steps + 1, 1, 1).select(F.col("id").cast("int").alias("b"))
    w = Window.orderBy(F.desc("b")).rowsBetween(Window.unboundedPreceding, 0)
    full = grid.join(bins, "b", "left").na.fill(0).select("b", F.sum("hits").over(w).alias("tp"), F.sum("n").over(w).alias("found")).join(F.broadcast(total))
    counts = full.select(F.round(F.col("b") / steps, 4).alias("threshold"), "tp", (F.col("found") - F.col("tp")).alias("fp"), (F.col("gold") - F.col("tp")).alias("fn"))
    return _with_f1(counts)


def best_threshold(curve: DataFrame, plateau_f1: float = 0.9) -> DataFrame:
    """best_f1, its smallest threshold, and the number of thresholds at which F1 reaches ``plateau_f1``."""
    best = F.max_by(F.struct("f1", "threshold"), F.struct("f1", -F.col("threshold")))
    return curve.agg(best.alias("b"), F.count_if(F.col("f1") >= plateau_f1).alias("plateau")).select(F.col("b.f1").alias("best_f1"), F.col("b.threshold").alias("threshold"), "plateau")


def pairs_completeness(candidates: DataFrame, gold: DataFrame) -> DataFrame:
    """n_gold, n_found, completeness of a blocking."""
    marked = gold.join(candidates.select("rid_a", "rid_b", F.lit(1).alias("c")).distinct(), ["rid_a", "rid_b"], "left")
    return marked.agg(F.count("*").alias("n_gold"), F.count("c").alias("n_found")).withColumn("completeness", F.round(F.col("n_found") / F.col("n_gold"), 4))


def reduction_ratio(candidates: DataFrame, records: DataFrame) -> DataFrame:
    n = records.agg(F.count("*").alias("n"))
    return candidates.agg(F.count("*").alias("n_candidates")).join(F.broadcast(n)).withColumn("reduction", F.round(1 - F.col("n_candidates") / (F.col("n") * (F.col("n") - 1) / 2), 6)).drop("n")


def free_f1(share: Column) -> Column:
    """F1 that exact pairs alone give when they are this share of all pairs."""
    return F.when(share > 0, 2 * share / (1 + share)).otherwise(0.0)


def closure(pairs: DataFrame, rounds: int = 30) -> DataFrame:
    """(rid, cluster): transitive closure of predicted pairs, clusters named by their smallest rid.

    Every round takes over the smallest label among neighbours and then that label's own label; lineage is cut by writing.
    """
    edges = stored(pairs.select(F.col("rid_a").alias("x"), F.col("rid_b").alias("y")).union(pairs.select("rid_b", "rid_a")).distinct(), "edges")
    labels = stored(edges.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m")), "labels")
    for _ in range(rounds):
        near = edges.join(labels.select(F.col("x").alias("y"), "m"), "y").groupBy("x").agg(F.min("m").alias("near"))
        jump = labels.select(F.col("x").alias("m"), F.col("m").alias("far"))
        nxt = stored(labels.join(near, "x").join(jump, "m", "left").select("x", F.least("m", "near", "far").alias("m")), "labels")
        changed = nxt.join(labels.select("x", F.col("m").alias("old")), "x").where("m <> old").isEmpty()
        labels = nxt
        if changed:
            return labels.select(F.col("x").alias("rid"), F.col("m").alias("cluster"))
    raise RuntimeError("closure did not settle")
