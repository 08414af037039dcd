"""Personal data in texts: fixed patterns, then terms that give protected entities away.

The patterns find e-mail addresses, IP addresses, payment cards and phone numbers. Their values are the protected
entities, and so are the groups that values belong to: mail domain, network, card issuer, dialling code. A term discloses an
entity in so far as reading it makes the entity expected: the pointwise mutual information of both over the corpus,
as a share of the entity's own information content. In each document with the entity, the terms that reach the disclosure
threshold for it are generalised or removed wherever they stand; other documents stay as they are.

Counts are over whole texts of all documents, as the corpus stands; but a link between a term and an entity has to be
seen in ``min_docs`` different texts, so copies alone prove nothing.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupforge.llm.scratch import stored, tasks

#: Order of kinds at equal starts.
KINDS = ("email", "ip", "card", "phone", "term")

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_WORD = re.compile(r"[^\W_]+")
_NOT_DIGIT = re.compile(r"[^0-9]+")
#: What every text with personal data holds at least: only such texts go to Python, and only they are dealt out.
_MAY = r"@|\+[0-9]|[0-9]\.[0-9]|[0-9]([ -]?[0-9]){13}"


@dataclass(frozen=True)
class PiiSpec:
    """min_docs: different texts in which a term and an entity meet before they are judged. disclosure: share of the entity's
    information content that a term may give."""

    min_docs: int = 2
    disclosure: float = 0.8


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches around each @: the run of name characters before it and a dotted domain after it."""
    at, end = text.find("@"), 0
    while at >= 0:
        domain = _DOMAIN.match(text, at + 1)
        if domain:
            start = at
            while start > end and text[start - 1] in _LOCAL:
                start -= 1
            if start < at:
                end = domain.end()
                yield start, end
        at = text.find("@", max(at + 1, end))


def base_spans(text: str | None) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the pattern finds in code points, by start and then by the order of KINDS."""
    if not text:
        return []
    found = [(a, b, 0) for a, b in _emails(text)]
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m.group().split(".")):
            found.append((m.start(), m.end(), 1))
    for m in _CARD.finditer(text):
        digits = m.group().replace(" ", "").replace("-", "")
        if 14 <= len(digits) <= 19 and luhn(digits):
            found.append((m.start(), m.end(), 2))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 10 <= len(_NOT_DIGIT.sub("", m.group())) <= 15:
                found.append((m.start(), m.end(), 3))
    return [(a, b, KINDS[k]) for a, b, k in sorted(found, key=lambda x: (x[0], x[2]))]


def entities_of(text: str, base: list[tuple[int, int, str]]) -> list[str]:
    """Distinct names of the values, one for all spellings of a value, and of the groups that they belong to."""
    out = {}
    for a, b, kind in base:
        value = text[a:b].lower() if kind in ("email", "ip") else _NOT_DIGIT.sub("", text[a:b])
        group = value.rpartition("@")[2] if kind == "email" else ".".join(value.split(".")[:2]) if kind == "ip" else value[: 6 if kind == "card" else 4]
        out[f"{kind}:{value}"] = out[f"{kind} group:{group}"] = None
    return list(out)


def outside(text: str, base: list[tuple[int, int, str]]) -> str:
    """The text with a blank for each run of personal data."""
    out, end = [], 0
    for a, b, _ in base:
        if a >= end:
            out.append(text[end:a])
        end = max(end, b)
    return " ".join([*out, text[end:]])


def may_hold(text: Column) -> Column:
    """False only for texts without personal data, so without disclosing terms as well; null counts as empty."""
    return F.coalesce(text.rlike(_MAY), F.lit(False))


def _texts(docs: DataFrame) -> DataFrame:
    """doc_id, text, h: digest of the text."""
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.unhex(F.md5(text.cast("binary"))).alias("h"))


def _terms(text: Column) -> Column:
    """Distinct lower-case words."""
    return F.filter(F.array_distinct(F.split(F.lower(text), r"[^\p{L}\p{N}]+")), lambda w: w != "")


@dataclass
class Disclosure:
    """terms: (entity, term, n_docs, n_both, n_entity, n_term, disclosure). by_text: (h, terms), the disclosing terms of each text that
    has some; such a text holds personal data."""

    terms: DataFrame
    by_text: DataFrame


def _most_terms(total: int, n_entity: Column, spec: PiiSpec) -> Column:
    """Documents that a term may stand in and still reach the threshold for an entity, were it in all documents of the entity; a little
    more, for rounding."""
    return F.lit(float(total)) * F.pow(n_entity / F.lit(float(total)), F.lit(spec.disclosure)) * F.lit(1 + 1e-9)


def _disclosure(texts: DataFrame, spec: PiiSpec) -> Disclosure:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep, entities, rest = [], [], []
            for i, t in enumerate(batch.column(1)):
                if base := base_spans(text := t.as_py()):
                    keep.append(i)
                    entities.append(entities_of(text, base))
                    rest.append(outside(text, base))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(keep, pa.int64())), pa.array(entities, pa.list_(pa.string())), pa.array(rest, pa.string())], ["h", "entities", "rest"])

    most_tasks = tasks(texts)

    def kept(df: DataFrame, label: str) -> DataFrame:
        return stored(df.coalesce(most_tasks), label)

    found = texts.where(may_hold(F.col("text"))).select("h", "text").mapInArrow(run, "h binary, entities array<string>, rest string")
    own = kept(found.groupBy("h").agg(F.count("*").alias("copies"), F.first("entities").alias("entities"), F.first("rest").alias("rest")), "entity-texts")
    total, both = texts.count(), F.count("*").alias("n_docs")
    # Counts travel with the rows of their entities and terms, so a pair is judged where it is counted and joined with nothing.
    by_entity = own.select("h", "copies", F.explode("entities").alias("entity"))
    n_entity = by_entity.groupBy("entity").agg(both, F.sum("copies").alias("n_entity")).where((F.col("n_docs") >= spec.min_docs) & (F.col("n_entity") < total)).drop("n_docs")
    by_entity = kept(by_entity.join(n_entity.withColumn("most", _most_terms(total, F.col("n_entity"), spec)), "entity"), "entity-rows")
    most = by_entity.agg(F.max("most")).first()[0]
    by_term = own.select("h", F.explode(_terms(F.col("rest"))).alias("term"))
    if most is None:
        by_term = by_term.withColumn("n_term", F.lit(None).cast("long")).where("false")
    else:
        everywhere = texts.select(F.explode(_terms(F.col("text"))).alias("term")).groupBy("term").agg(F.count("*").alias("n_term"))
        counts = kept(everywhere.where(F.col("n_term") >= spec.min_docs), "term-counts")  # fewer never exceed n_both
        # Frequent terms disclose no entity, however often both meet: their rows, most of all, go before anything is dealt.
        few = F.col("n_term") <= most
        frequent = kept(counts.where(~few).select("term").repartition("term"), "frequent-terms")  # a table of its own, so Spark sees how small it is
        by_term = by_term.join(frequent, "term", "left_anti")
        shared = by_term.groupBy("term").agg(both).where(F.col("n_docs") >= spec.min_docs).select("term")
        by_term = by_term.join(shared.join(counts.where(few), "term", "left"), "term")
    by_term = kept(by_term, "term-rows")
    met = by_entity.join(by_term, "h").where(F.col("n_term").isNull() | (F.col("n_term") <= F.col("most")))
    pairs = met.groupBy("entity", "term").agg(both, F.sum("copies").alias("n_both"), F.max("n_entity").alias("n_entity"), F.max("n_term").alias("n_term"))
    judged = pairs.where(F.col("n_docs") >= spec.min_docs).withColumn("n_term", F.greatest("n_term", "n_both"))
    pmi = F.log(F.lit(float(total)) * F.col("n_both") / F.col("n_term") / F.col("n_entity")) / F.log(F.lit(float(total)) / F.col("n_entity"))
    terms = judged.select("entity", "term", "n_docs", "n_both", "n_entity", "n_term", pmi.alias("disclosure")).where(F.col("disclosure") >= spec.disclosure)
    terms = kept(terms, "disclosing")
    # Only terms that stand in a text meet its entities again, never all terms of an entity all its texts.
    some = by_entity.join(terms.select("entity").distinct(), "entity", "left_semi").join(by_term.join(terms.select("term").distinct(), "term", "left_semi"), "h")
    hit = some.join(terms, ["entity", "term"], "left_semi").select("h", "term").distinct()
    by_text = hit.groupBy("h").agg(F.collect_set("term").alias("terms")).repartition("h")  # few rows from many tasks: as many files as their size needs
    return Disclosure(terms, kept(by_text, "terms-by-text"))


def disclosing_terms(docs: DataFrame, spec: PiiSpec = PiiSpec()) -> DataFrame:
    """(entity, term, n_docs, n_both, n_entity, n_term, disclosure): the terms that reach the threshold, from counts over all documents.

    With N documents, n_entity, n_term and n_both of them with the entity, with the term, and with both, the disclosure is
    log(N n_both / (n_term n_entity)) / log(N / n_entity); an entity in every document has nothing left to disclose. The term has to
    stand outside of personal data in n_docs >= min_docs different texts with the entity; n_term counts it anywhere. Null texts
    count as documents without anything. Without entities the result is empty.
    """
    return _disclosure(_texts(docs), spec).terms


def all_spans(text: str | None, bad: Iterable[str] | None) -> list[tuple[int, int, str]]:
    """Base spans and, outside of them, the places of the terms ``bad``, ordered."""
    base = base_spans(text)
    if not (text and bad):
        return base
    bad, extra, ahead = frozenset(bad), [], 0
    for m in _WORD.finditer(text):
        while ahead < len(base) and base[ahead][1] <= m.start():
            ahead += 1
        if m.group().lower() in bad and all(m.end() <= x or y <= m.start() for x, y, _ in base[max(0, ahead - 4) : ahead + 4]):
            extra.append((m.start(), m.end(), "term"))
    return sorted([*base, *extra], key=lambda x: (x[0], KINDS.index(x[2])))


def sanitised(text: str, spans: list[tuple[int, int, str]], mode: str = "generalise") -> str:
    """The text with each span replaced by its kind in brackets, or removed; overlapping spans go as one."""
    out, end = [], 0
    for a, b, kind in spans:
        if a >= end:
            out.append(text[end:a])
            if mode == "generalise":
                out.append(f"[{kind.upper()}]")
        end = max(end, b)
    return "".join([*out, text[end:]])


def _joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def _with_terms(docs: DataFrame, digest: Column, found: Disclosure) -> tuple[DataFrame, DataFrame]:
    """(rows that may hold personal data with their disclosing terms in _pii_terms, all other rows).

    Only the first ones are dealt by digest where Spark doesn't broadcast the terms; a text without personal data has no terms and stays
    where it is.
    """
    may = may_hold(F.col("text").cast("string"))
    terms = found.by_text.select(F.col("h").alias("_pii_h"), F.col("terms").alias("_pii_terms"))
    return docs.where(may).join(terms, digest == F.col("_pii_h"), "left").drop("_pii_h"), docs.where(~may)


def find_personal_data(docs: DataFrame, spec: PiiSpec = PiiSpec()) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans.

    Null and empty texts have no spans; rows that repeat an id are judged each by itself; other columns are ignored; an
    empty table gives an empty result.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts, digest, spans = [], [], []
            for t, bad in zip(batch.column(1), batch.column(2), strict=True):
                found = all_spans(t.as_py(), bad.as_py())
                base = [x for x in found if x[2] != "term"]
                counts.append([sum(k == kind for _, _, k in base) for kind in KINDS[:4]])
                digest.append(hashlib.sha256(_joined(base).encode()).hexdigest())
                spans.append(_joined(found))
            cols = [pa.array([c[i] for c in counts], pa.int64()) for i in range(4)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *cols, pa.array(digest, pa.string()), pa.array(spans, pa.string())], ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"])

    texts = _texts(docs)
    some, plain = _with_terms(texts, F.col("h"), _disclosure(texts, spec))
    none = [*(F.lit(0).cast("long").alias(f"n_{kind}") for kind in KINDS[:4]), F.lit(hashlib.sha256().hexdigest()).alias("base_sha256"), F.lit("").alias("spans")]
    found = some.select("doc_id", "text", "_pii_terms").mapInArrow(run, "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string")
    return found.union(plain.select("doc_id", *none))


def sanitise(docs: DataFrame, spec: PiiSpec = PiiSpec(), mode: str = "generalise") -> DataFrame:
    """``docs`` with personal data and disclosing terms generalised (or removed) in ``text``; n_chars, where there is such
    a column, follows; all rows, other columns and null texts stay as they are; an empty table stays empty."""
    if mode not in ("generalise", "remove"):
        raise ValueError("mode is 'generalise' or 'remove'")
    digest, place = F.unhex(F.md5(F.col("text").cast("string").cast("binary"))), docs.columns.index("text")
    some, plain = _with_terms(docs, digest, _disclosure(docs.select(F.col("text").cast("string").alias("text"), digest.alias("h")), spec))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, terms = batch.column(place), batch.column(batch.num_columns - 1)
            clean = [t.as_py() if t.as_py() is None else sanitised(t.as_py(), all_spans(t.as_py(), b.as_py()), mode) for t, b in zip(texts, terms, strict=True)]
            own = batch.select(range(batch.num_columns - 1))
            yield own.set_column(place, own.schema.field(place).name, pa.array(clean, pa.string()))

    out = some.mapInArrow(run, docs.schema).union(plain)
    return out.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out
