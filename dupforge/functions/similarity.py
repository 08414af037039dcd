"""Value similarities: native column expressions where Spark can express them, Arrow batches where it can't.

The Arrow functions get nulls for rows that a native guard has settled; the distinct pairs of values of a batch that are
left go through ``batches`` together.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import permutations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from dupforge.functions.values import is_missing, tokens


def dl_distance(a: str, b: str) -> int:
    """Damerau-Levenshtein distance without the restriction that a transposed pair is edited no more."""
    if a == b:
        return 0
    while a and b and a[0] == b[0]:
        a, b = a[1:], b[1:]
    while a and b and a[-1] == b[-1]:
        a, b = a[:-1], b[:-1]
    if not a or not b:
        return len(a) + len(b)
    if len(a) == 1 or len(b) == 1:
        return max(len(a), len(b)) - (a in b or b in a)
    far = len(a) + len(b)
    last_row: dict[str, int] = {}
    above = {-1: [far] * (len(b) + 2), 0: [far, *range(len(b) + 1)]}
    for i, x in enumerate(a, 1):
        row, last_col = [far, i], 0
        for j, y in enumerate(b, 1):
            k, c = last_row.get(y, 0), last_col
            swap = above[k - 1][c] + (i - k - 1) + 1 + (j - c - 1)
            if x == y:
                last_col = j
            row.append(min(above[i - 1][j] + (x != y), row[j] + 1, above[i - 1][j + 1] + 1, swap))
        above[i] = row
        last_row[x] = i
    return above[len(a)][-1]


def dl_similarity_of(a: str, b: str) -> float:
    longest = max(len(a), len(b))
    return 1.0 - dl_distance(a, b) / longest if longest else 1.0


def jaro_of(a: str, b: str) -> float:
    if a == b:
        return 1.0 if a else 0.0
    if not a or not b:
        return 0.0
    reach = max(0, max(len(a), len(b)) // 2 - 1)
    taken, left = [False] * len(b), []
    for i, x in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not taken[j] and b[j] == x:
                taken[j] = True
                left.append(x)
                break
    if not left:
        return 0.0
    right = [y for j, y in enumerate(b) if taken[j]]
    m, moved = len(left), sum(x != y for x, y in zip(left, right, strict=True)) // 2
    return (m / len(a) + m / len(b) + (m - moved) / m) / 3


def jaro_winkler_of(a: str, b: str, prefix: float = 0.1, boost: float = 0.7) -> float:
    jaro = jaro_of(a, b)
    if jaro <= boost:
        return jaro
    same = 0
    while same < min(4, len(a), len(b)) and a[same] == b[same]:
        same += 1
    return jaro + same * prefix * (1 - jaro)


def monge_elkan_of(a: list[str], b: list[str], inner: Callable[[str, str], float] = dl_similarity_of) -> float:
    """Mean over the tokens of a of their best match in b."""
    if not a or not b:
        return 1.0 if not a and not b else 0.0
    return sum(max(inner(x, y) for y in b) for x in a) / len(a)


def monge_elkan_sym_of(a: list[str], b: list[str], inner: Callable[[str, str], float] = dl_similarity_of) -> float:
    return (monge_elkan_of(a, b, inner) + monge_elkan_of(b, a, inner)) / 2


def value_similarity4_of(a: str, b: str) -> float:
    """Mean of the sequential and the hybrid measure, with and without regard to case."""
    same = f"{a}{b}".isascii() and a == a.upper() and b == b.upper()  # then lower case tells nothing else apart
    pairs = ((a, b),) if same else ((a, b), (a.lower(), b.lower()))
    total = 0.0
    for x, y in pairs:
        xs, ys, whole = x.split(), y.split(), dl_similarity_of(x, y)
        total += whole + (whole if xs == [x] and ys == [y] else monge_elkan_sym_of(xs, ys))
    return total / (2 * len(pairs))


def _batched(f: Callable[[str, str], float], returns: str = "double", many: Callable[[list[str], list[str]], np.ndarray] | None = None):
    """f over a batch, once for each distinct pair of values; ``many`` is f for lists of pairs."""

    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        x, xs = pd.factorize(a)
        y, ys = pd.factorize(b)
        some = np.flatnonzero((x >= 0) & (y >= 0))
        out = np.full(len(a), np.nan)
        if some.size:
            keys, place = np.unique(x[some].astype(np.int64) * len(ys) + y[some], return_inverse=True)
            left, right = [xs[i] for i in keys // len(ys)], [ys[i] for i in keys % len(ys)]
            out[some] = np.asarray(many(left, right) if many else [f(*p) for p in zip(left, right, strict=True)], np.float64)[place]
        return pd.Series(out).astype("Int64") if returns == "int" else pd.Series(out)

    return F.pandas_udf(run, returns)


def _many(name: str) -> Callable[[list[str], list[str]], np.ndarray]:
    def run(xs: list[str], ys: list[str]) -> np.ndarray:
        from dupforge.functions import batches

        return getattr(batches, name)(xs, ys)

    return run


def _guarded(f: Callable[[str, str], float], a: Column, b: Column, settled: Column, value: Column, returns: str = "double", many: Callable[[list[str], list[str]], np.ndarray] | None = None) -> Column:
    """``value`` where ``settled``, else f; the Arrow function sees nulls for the settled rows."""
    need = ~settled
    return F.when(settled, value).otherwise(_batched(f, returns, many)(F.when(need, a), F.when(need, b)))


def damerau_levenshtein(a: Column, b: Column) -> Column:
    return _guarded(dl_distance, a, b, (a == b) | (a == "") | (b == ""), F.when(a == b, F.lit(0)).otherwise(F.length(a) + F.length(b)), "int", _many("dl_distances"))


def dl_similarity(a: Column, b: Column) -> Column:
    return _guarded(dl_similarity_of, a, b, a == b, F.lit(1.0), many=_many("dl_similarities"))


def extended_dl(a: Column, b: Column) -> Column:
    """1 when a value is missing or a prefix of the other, else the edit similarity."""
    x, y = F.coalesce(F.trim(a), F.lit("")), F.coalesce(F.trim(b), F.lit(""))
    settled = is_missing(a) | is_missing(b) | x.startswith(y) | y.startswith(x)
    return _guarded(dl_similarity_of, x, y, settled, F.lit(1.0), many=_many("dl_similarities"))


def jaro(a: Column, b: Column) -> Column:
    return _guarded(jaro_of, a, b, a == b, F.when(a == "", 0.0).otherwise(1.0))


def jaro_winkler(a: Column, b: Column) -> Column:
    return _guarded(jaro_winkler_of, a, b, a == b, F.when(a == "", 0.0).otherwise(1.0), many=_many("jaro_winklers"))


def value_similarity4(a: Column, b: Column) -> Column:
    """The hybrid measure of heterogeneity; values of a single token need no token matching natively when equal."""
    return _guarded(value_similarity4_of, a, b, a == b, F.lit(1.0), many=_many("value_similarities4"))


def monge_elkan(a: Column, b: Column, symmetric: bool = True) -> Column:
    def f(x: str, y: str) -> float:
        return (monge_elkan_sym_of if symmetric else monge_elkan_of)(x.split(), y.split())

    return _guarded(f, a, b, a == b, F.lit(1.0))


def generalized_jaccard(sims: list[list[Column]], threshold: float | None = None) -> Column:
    """Best one-to-one matching of m x m similarities, divided by the number of different elements it leaves.

    Every possible match is made; with a threshold, matches below it are not. m! sums natively, so for small m.
    """
    m = len(sims)

    def score(order: tuple[int, ...]) -> Column:
        chosen = [sims[i][j] for i, j in enumerate(order)]
        if threshold is None:
            return sum(chosen[1:], chosen[0]) / m
        total = sum((F.when(s >= threshold, s).otherwise(0.0) for s in chosen), F.lit(0.0))
        matched = sum((F.when(s >= threshold, 1).otherwise(0) for s in chosen), F.lit(0))
        return total / (2 * m - matched)

    scores = [score(p) for p in permutations(range(m))]
    return F.greatest(*scores) if len(scores) > 1 else scores[0]


def min_hashes(grams: Column, n: int) -> Column:
    """Array of n MinHash values of an array, one for each seed; null when the array is null."""
    seeds = F.sequence(F.lit(0), F.lit(n - 1))
    return F.when(grams.isNotNull(), F.transform(seeds, lambda s: F.array_min(F.transform(grams, lambda x: F.xxhash64(x, s)))))


def ngrams(c: Column, n: int = 3, pad: bool = False) -> Column:
    """Distinct n-grams; a shorter value is its own gram; padding marks both ends.

    The value is cut into characters once: a substring counts characters from the start, which is quadratic in long values.
    """
    v = F.concat(F.lit("#" * (n - 1)), c, F.lit("#" * (n - 1))) if pad else c

    def of(chars: Column) -> Column:
        return F.transform(F.sequence(F.lit(1), F.size(chars) - (n - 1)), lambda i: F.concat_ws("", F.slice(chars, i, n)))

    grams = F.transform(F.array(F.split(v, "")), of)[0]
    return F.when(F.length(v) < n, F.array(v)).otherwise(F.array_distinct(grams))


def jaccard_ngram(a: Column, b: Column, n: int = 3, pad: bool = False) -> Column:
    x, y = ngrams(a, n, pad), ngrams(b, n, pad)
    both = F.size(F.array_intersect(x, y))
    return F.when(a == b, F.lit(1.0)).otherwise(both / (F.size(x) + F.size(y) - both))


def _jaccard3_of(a: str, b: str) -> float:
    return float(_many("jaccards3")([a], [b])[0])


def jaccard3(a: Column, b: Column) -> Column:
    """``jaccard_ngram`` of trigrams over batches: the grams of a value are made once a batch, not once a pair."""
    return _guarded(_jaccard3_of, a, b, a == b, F.lit(1.0), many=_many("jaccards3"))


def is_dl1(a: Column, b: Column) -> Column:
    """Whether the edit distance with transpositions is exactly 1, natively.

    Distance one without a transposition is the built-in distance; a transposition is two differing neighbours that
    swap, hence: equal length, built-in distance 2, and the parts around the first difference fit.
    """
    lev = F.levenshtein(a, b, 2)
    first = F.aggregate(F.sequence(F.lit(1), F.length(a)), F.lit(0), lambda at, i: F.when((at == 0) & (F.substring(a, i, 1) != F.substring(b, i, 1)), i).otherwise(at))
    swapped = F.concat(F.substring(b, F.lit(1), first - 1), F.substring(b, first + 1, F.lit(1)), F.substring(b, first, F.lit(1)), F.substring(b, first + 2, F.length(b)))
    return (lev == 1) | ((lev == 2) & (F.length(a) == F.length(b)) & (swapped == a))


#: Measures by name, with their kind; a detector or a heterogeneity spec refers to them by name.
MEASURES: dict[str, tuple[str, Callable[[Column, Column], Column]]] = {
    "me_lev": ("hybrid", value_similarity4),
    "jaro_winkler": ("sequential", jaro_winkler),
    "jaccard3": ("token", jaccard3),
    "dl": ("sequential", dl_similarity),
    "monge_elkan": ("hybrid", monge_elkan),
    "exact": ("exact", lambda a, b: (a == b).cast("double")),
}


__all__ = [n for n in dir() if not n.startswith("_")] + ["tokens"]
