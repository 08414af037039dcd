"""URL filters: fixed host and path rules, and rules mined from labelled URLs.

A URL is a set of tokens (host labels, path and query words). FP-growth finds the token combinations that are frequent
in URLs labelled bad; a combination becomes a blocking rule when its support and its confidence are high enough and no
smaller rule within it does as well. Tokens that stand in exactly the same URLs say the same, so one of them stands for all: a
template that many URLs share is then a single item instead of all its subsets. Rules are matched by an inverted index: each is filed under its rarest token only,
so a token that every URL has leads to no work, and a URL meets each rule at most once.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupforge.llm.scratch import stored

#: Host, path and verdict of the rules that go before the mined ones.
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))

BAD = "label=bad"


@dataclass(frozen=True)
class UrlFilterSpec:
    """min_support, min_count: share and number of the labelled URLs that are bad and have the combination; min_confidence: share of bad
    URLs among those with it; min_lift: confidence over the share of bad URLs."""

    min_support: float = 0.002
    min_count: int = 3
    min_confidence: float = 0.5
    min_lift: float = 1.5


def host_of(url: Column) -> Column:
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def tokens_of(url: Column) -> Column:
    """Distinct tokens: labels of the host (h:), words of the path (p:) and of the query (q:); digits as one token each."""
    query = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^[^?]*\?([^#]*)", 1)

    def words(text: Column, cut: str, mark: str) -> Column:
        parts = F.filter(F.split(F.lower(text), cut), lambda x: x != "")
        return F.transform(parts, lambda x: F.concat(F.lit(mark), F.when(x.rlike("^[0-9]+$"), F.lit("#")).otherwise(x)))

    return F.array_distinct(F.concat(words(host_of(url), r"[.:@-]", "h:"), words(path_of(url), r"[^\p{L}\p{N}]+", "p:"), words(query, r"[^\p{L}\p{N}]+", "q:")))


def listed(pages: DataFrame) -> DataFrame:
    """(url, bad) of every row with a url: bad if the fixed rules block it. What no rule lists is not bad."""
    _, verdict = fixed_rule(host_of(F.col("url")), path_of(F.col("url")))
    return pages.select(F.col("url").cast("string").alias("url")).where("url is not null").select("url", (F.coalesce(verdict, F.lit("allow")) == "block").alias("bad"))


def mine_rules(labelled: DataFrame, spec: UrlFilterSpec = UrlFilterSpec()) -> DataFrame:
    """(url, bad) -> rules: tokens (array), support, confidence. Null labels are left out; no bad URL, no rules.

    A url counts once for each of its labels, however often it is repeated. Confidence needs the frequency of a
    combination with and without the label, so the label is one more item of each basket and frequent sets are joined with their labelled form. Of tokens that stand in the same URLs the first in
    order is mined. A rule is pruned when a smaller one within it is at least as confident.
    """
    tokens = tokens_of(F.col("url"))
    rows = stored(labelled.where(F.col("bad").isNotNull()).select("url", "bad").distinct().select("url", "bad", tokens.alias("tokens"), F.xxhash64("url", "bad").alias("h")), "urls")
    total, bad = rows.agg(F.count("*"), F.count_if("bad")).first()
    if not bad:
        return rows.select("tokens", F.lit(0.0).alias("support"), F.lit(0.0).alias("confidence")).limit(0)
    least = max(spec.min_count, spec.min_support * total)
    extent = rows.select(F.explode("tokens").alias("token"), "h", "bad").groupBy("token").agg(F.count("*").alias("n"), F.count_if("bad").alias("hits"), F.bit_xor("h").alias("x"), F.bit_xor(F.xxhash64("h", F.lit(1))).alias("y"))
    mined = extent.where(F.col("hits") >= least).groupBy("n", "hits", "x", "y").agg(F.min("token").alias("token")).select("token")
    kept = rows.select("h", "bad", F.explode("tokens").alias("token")).join(mined, "token").groupBy("h", "bad").agg(F.collect_set("token").alias("tokens"))
    label = F.when(F.col("bad"), F.array(F.lit(BAD))).otherwise(F.array().cast("array<string>"))
    baskets = stored(kept.select(F.array_sort(F.concat("tokens", label)).alias("items")), "baskets")
    n_baskets = baskets.count()
    if not n_baskets:
        return rows.select("tokens", F.lit(0.0).alias("support"), F.lit(0.0).alias("confidence")).limit(0)
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, (least - 0.5) / n_baskets), minConfidence=spec.min_confidence).fit(baskets)
    sets = stored(model.freqItemsets.select(F.array_sort("items").alias("items"), "freq"), "frequent-sets")
    with_label = sets.where(F.array_contains("items", BAD) & (F.size("items") > 1) & (F.col("freq") >= least)).select(F.array_remove("items", BAD).alias("items"), F.col("freq").alias("hits"))
    found = with_label.join(sets, "items").select(F.col("items").alias("tokens"), (F.col("hits") / total).alias("support"), (F.col("hits") / F.col("freq")).alias("confidence"))
    found = stored(found.where((F.col("confidence") >= spec.min_confidence) & (F.col("confidence") * total / bad >= spec.min_lift)), "rules")
    smaller = found.select(F.col("tokens").alias("less"), F.col("confidence").alias("sure"), F.col("tokens")[0].alias("t"))
    inside = found.select("tokens", "confidence", F.explode("tokens").alias("t")).join(smaller, "t").where((F.size("less") < F.size("tokens")) & (F.size(F.array_except("less", "tokens")) == 0) & (F.col("sure") >= F.col("confidence")))
    return found.join(inside.select("tokens").distinct(), "tokens", "left_anti")


def rule_index(rules: DataFrame, urls: DataFrame) -> DataFrame:
    """Each rule filed under the token of its own that fewest ``urls`` (rows with ``tokens``) have."""
    needed = rules.select("tokens", F.explode("tokens").alias("token"))
    counts = urls.select(F.explode("tokens").alias("token")).groupBy("token").count()
    rare = needed.join(counts, "token", "left").groupBy("tokens").agg(F.min(F.struct(F.coalesce("count", F.lit(0)).alias("n"), "token")).alias("r"))
    return rare.select(F.col("r.token").alias("token"), F.col("tokens").alias("rule_tokens"))


def fixed_rule(host: Column, path: Column) -> tuple[Column, Column]:
    """(rule, verdict) of the longest fixed rule that fits; nulls when none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(RULES, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        rule, verdict = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def judge(pages: DataFrame, labelled: DataFrame | None = None, spec: UrlFilterSpec = UrlFilterSpec()) -> DataFrame:
    """Per row of ``pages`` (page_id, url): page_id, host, path, rule, verdict.

    labelled: (url, bad boolean) to mine, by default the pages' own urls as the fixed rules list them. The verdict is the
    longest fixed rule's, else block when a mined rule matches, else allow. Null urls and urls without :// have an empty host and
    path, hence no fixed rule; null urls have no tokens. Rows that repeat an id are judged each by its url; labels that
    repeat a url count once; other columns are ignored; an empty table gives an empty result.
    """
    base = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"))
    known = listed(pages) if labelled is None else labelled.select(F.col("url").cast("string").alias("url"), F.col("bad").cast("boolean").alias("bad"))
    rules = stored(mine_rules(known, spec), "kept-rules")
    tokens = base.select("url").distinct().select("url", tokens_of(F.col("url")).alias("tokens"))
    index = rule_index(rules, tokens)
    hit = tokens.select("url", "tokens", F.explode("tokens").alias("token")).join(index, "token").where(F.size(F.array_except("rule_tokens", "tokens")) == 0).select("url").distinct()
    rule, fixed = fixed_rule(F.col("host"), F.col("path"))
    judged = base.join(hit.withColumn("_hit", F.lit(True)), "url", "left").select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"), "_hit")
    mined = F.when(F.col("_hit"), F.lit("block")).otherwise(F.lit("allow"))
    return judged.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(fixed, mined).alias("verdict"))
