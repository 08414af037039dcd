"""Error types of single records and of pairs of records, as native predicates, and their profiles.

A value may count for several types. Single-record types are measured against records, pair types against pairs.
"""

from __future__ import annotations

from collections.abc import Iterable
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dupforge.functions.similarity import is_dl1
from dupforge.functions.values import is_missing, tokens

_PUNCT = r"[\p{Punct}]"


def outlier(c: Column, low: float | None = None, high: float | None = None, alphabet: str | None = None) -> Column:
    """A number out of range, or a character outside of the attribute's alphabet (a regular expression class body)."""
    out = F.lit(False)
    if low is not None:
        out = out | (c.cast("double") < low)
    if high is not None:
        out = out | (c.cast("double") > high)
    if alphabet is not None:
        out = out | c.cast("string").rlike(f"[^{alphabet}]")
    return F.coalesce(out, F.lit(False))


def abbreviation(c: Column) -> Column:
    """One letter, perhaps with one punctuation mark."""
    return F.coalesce(F.trim(c).rlike(r"^\p{L}\p{Punct}?$"), F.lit(False))


def missing(c: Column) -> Column:
    return is_missing(c)


def _present(a: Column, b: Column) -> Column:
    return ~is_missing(a) & ~is_missing(b)


def typo(a: Column, b: Column) -> Column:
    """Edit distance 1 regardless of case, both longer than two characters."""
    x, y = F.lower(a), F.lower(b)
    return F.coalesce((F.length(a) > 2) & (F.length(b) > 2) & (F.abs(F.length(a) - F.length(b)) <= 1) & (x != y) & is_dl1(x, y), F.lit(False))


def phonetic(a: Column, b: Column) -> Column:
    """Letters differ, both longer than two, equal soundex."""
    x, y = F.regexp_replace(F.upper(a), "[^A-Z]", ""), F.regexp_replace(F.upper(b), "[^A-Z]", "")
    return F.coalesce((x != y) & (F.length(x) > 2) & (F.length(y) > 2) & (F.soundex(x) == F.soundex(y)), F.lit(False))


def token_transposition(a: Column, b: Column) -> Column:
    x, y = tokens(a), tokens(b)
    return _present(a, b) & (x != y) & (F.size(x) > 1) & (F.array_sort(F.array_distinct(x)) == F.array_sort(F.array_distinct(y)))


def _ends(a: Column, b: Column, prefix: bool) -> Column:
    x, y = F.trim(a), F.trim(b)
    short = F.when(F.length(x) < F.length(y), x).otherwise(y)
    long = F.when(F.length(x) < F.length(y), y).otherwise(x)
    bare = F.regexp_replace(short, f"{_PUNCT}$" if prefix else f"^{_PUNCT}", "")
    fits = long.startswith(bare) if prefix else long.endswith(bare)
    return _present(a, b) & (F.length(bare) > 0) & (F.length(bare) < F.length(long)) & (F.length(x) != F.length(y)) & fits


def prefix(a: Column, b: Column) -> Column:
    """The shorter, without a closing mark, begins the longer."""
    return _ends(a, b, True)


def postfix(a: Column, b: Column) -> Column:
    return _ends(a, b, False)


def ocr(a: Column, b: Column) -> Column:
    """Equal length; wherever they differ, exactly one of the two characters is a digit."""
    n = F.length(a)
    at = F.sequence(F.lit(1), F.greatest(n, F.lit(1)))
    fits = F.forall(at, lambda i: (F.substring(a, i, 1) == F.substring(b, i, 1)) | (F.substring(a, i, 1).rlike("[0-9]") != F.substring(b, i, 1).rlike("[0-9]")))
    return _present(a, b) & (a != b) & (n == F.length(b)) & fits


def formatting(a: Column, b: Column) -> Column:
    """Equal without everything that is no letter or digit, and those that remain are not nothing."""
    x, y = F.regexp_replace(a, r"[^\p{L}\p{N}]", ""), F.regexp_replace(b, r"[^\p{L}\p{N}]", "")
    return _present(a, b) & (a != b) & (x == y) & (F.length(x) > 0)


def confusion(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Two attributes with exchanged values."""
    return _present(ax, ay) & (ax == by) & (ay == bx) & (ax != bx)


def _integrated(ax: Column, ay: Column, bx: Column, by: Column, require_missing: bool) -> Column:
    x, y = tokens(bx), tokens(by)
    fits = _present(bx, by) & ~is_missing(ax) & ((tokens(ax) == F.concat(x, y)) | (tokens(ax) == F.concat(y, x)))
    return fits & is_missing(ay) if require_missing else fits & (is_missing(ay) | (ay == by))


def integrated(ax: Column, ay: Column, bx: Column, by: Column, require_missing: bool = True) -> Column:
    """One side holds both values in one of the two attributes."""
    cases = [(ax, ay, bx, by), (ay, ax, by, bx), (bx, by, ax, ay), (by, bx, ay, ax)]
    out = F.lit(False)
    for c in cases:
        out = out | _integrated(*c, require_missing)
    return out


def scattered(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """The same tokens, dealt otherwise to the two attributes, and neither exchanged nor integrated."""
    left, right = F.concat(tokens(ax), tokens(ay)), F.concat(tokens(bx), tokens(by))
    same = (F.array_sort(left) == F.array_sort(right)) & (F.size(left) > 0)
    moved = F.array_sort(tokens(ax)) != F.array_sort(tokens(bx))
    exchanged = F.coalesce(confusion(ax, ay, bx, by), F.lit(False))
    return same & moved & ~exchanged & ~F.coalesce(integrated(ax, ay, bx, by), F.lit(False)) & ~is_missing(ax) & ~is_missing(ay) & ~is_missing(bx) & ~is_missing(by)


PAIR_TYPES = {"typo": typo, "ocr": ocr, "phonetic": phonetic, "prefix": prefix, "postfix": postfix, "formatting": formatting, "transposition": token_transposition}
PAIR2_TYPES = {"confusion": confusion, "integrated": integrated, "scattered": scattered}


def _long(counts: DataFrame, kind: str) -> DataFrame:
    """One wide row of counts named type|attribute -> error_type, attribute, frequency, pct."""
    names = [c for c in counts.columns if c != "n"]
    tall = counts.unpivot(["n"], names, "key", "frequency")
    key = F.split("key", r"\|")
    return tall.select(F.lit(kind).alias("kind"), key[0].alias("error_type"), key[1].alias("attribute"), F.col("frequency").cast("long").alias("frequency"), F.round(100 * F.col("frequency") / F.col("n"), 4).alias("pct"))


def singleton_profile(records: DataFrame, attributes: Iterable[str], ranges: dict[str, tuple[float | None, float | None]] | None = None, alphabets: dict[str, str] | None = None) -> DataFrame:
    """Outliers, abbreviations and missing values by attribute in one pass; percentages of records."""
    ranges, alphabets = ranges or {}, alphabets or {}
    counts = []
    for a in attributes:
        c = F.col(a).cast("string")
        counts += [F.count_if(missing(c)).alias(f"missing|{a}"), F.count_if(abbreviation(c)).alias(f"abbreviation|{a}")]
        if a in ranges or a in alphabets:
            counts.append(F.count_if(outlier(F.col(a), *ranges.get(a, (None, None)), alphabets.get(a))).alias(f"outlier|{a}"))
    return _long(records.agg(F.count("*").alias("n"), *counts), "record")


def pair_profile(pairs: DataFrame, attributes: Iterable[str], types: Iterable[str] = tuple(PAIR_TYPES)) -> DataFrame:
    """Pair types of single attributes in one pass; percentages of pairs. Equal values cost one comparison."""
    counts = []
    for a in attributes:
        x, y = F.col(f"a_{a}").cast("string"), F.col(f"b_{a}").cast("string")
        counts += [F.count_if(F.when(x != y, PAIR_TYPES[t](x, y)).otherwise(False)).alias(f"{t}|{a}") for t in types]
    return _long(pairs.agg(F.count("*").alias("n"), *counts), "pair")


def pair_profile2(pairs: DataFrame, attribute_pairs: Iterable[tuple[str, str]]) -> DataFrame:
    """Pair types that involve two attributes."""
    counts = []
    for x, y in attribute_pairs:
        args = [F.col(f"{s}_{c}").cast("string") for s in "ab" for c in (x, y)]
        counts += [F.count_if(F.coalesce(f(*args), F.lit(False))).alias(f"{t}|{x}/{y}") for t, f in PAIR2_TYPES.items()]
    return _long(pairs.agg(F.count("*").alias("n"), *counts), "pair")


def most_common(profiles: DataFrame) -> DataFrame:
    """Per type the attribute in which it is most frequent; ties by name."""
    w = Window.partitionBy("error_type").orderBy(F.col("frequency").desc(), "attribute")
    return profiles.withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


def irregularity_table(records: DataFrame, pairs: DataFrame, attributes: list[str], **singleton) -> DataFrame:
    """kind, error_type, attribute, frequency, pct: the most common attribute of all thirteen types."""
    every = singleton_profile(records, attributes, **singleton).unionByName(pair_profile(pairs, attributes)).unionByName(pair_profile2(pairs, combinations(attributes, 2)))
    return most_common(every)


def irregularity_overlap(pairs: DataFrame, attribute: str) -> DataFrame:
    """type_a, type_b, n: how often two types hold for the same pair of values."""
    x, y = F.col(f"a_{attribute}"), F.col(f"b_{attribute}")
    flags = pairs.where(x != y).select(F.filter(F.array(*(F.when(f(x, y), F.lit(t)) for t, f in PAIR_TYPES.items())), lambda t: t.isNotNull()).alias("t"))
    two = flags.select(F.explode("t").alias("type_a"), "t").select("type_a", F.explode("t").alias("type_b"))
    return two.where("type_a <= type_b").groupBy("type_a", "type_b").agg(F.count("*").alias("n"))
