"""Quality scores learned from preference pairs (Bradley-Terry).

A good document is preferred to a bad one; the probability of a preference is the logistic function of the difference of
two scores, and a score is linear in features of the text. So the weights come from a logistic regression without
intercept on feature differences. Documents below a quantile of the training scores are rejected: the quantile is the
share of bad documents among the training rows.

Features are made in one narrow pass and stored; labels join these few numbers, never the texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupforge.llm.scratch import stored

FEATURES = ("length", "letters", "upper", "digits", "space", "symbols", "bars", "bangs", "stops", "high", "word_chars", "distinct_words", "repeats", "distinct_lines", "line_words", "symbol_ends", "short_words")


@dataclass(frozen=True)
class QualitySpec:
    """max_labels: labelled rows used, about, a share of all of them chosen by a hash of their id. pairs: preference pairs drawn from them.
    cut: score that the rejection quantile is mapped to."""

    max_labels: int = 40_000
    pairs: int = 200_000
    ridge: float = 1e-3
    steps: int = 30
    cut: float = 0.3


def features(text: str | None) -> list[float]:
    """Shares and means that need one pass over the bytes; all zero for null, empty and blank texts."""
    data = text.encode("utf-8", "surrogatepass") if text else b""
    words = data.split()
    if not words:
        return [0.0] * len(FEATURES)
    c = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    n, m = len(data), len(words)
    upper, lower, high = int(c[65:91].sum()), int(c[97:123].sum()), int(c[128:].sum())
    digits, space = int(c[48:58].sum()), int(c[9:14].sum() + c[32])
    stops = int(c[44] + c[46] + c[58] + c[59])
    marks = n - upper - lower - high - digits - space - stops
    lines = [x for x in data.split(b"\n") if x.strip()]
    ends = sum(map(_SYMBOL_ENDS.__contains__, (w[-1] for w in words)))
    return [
        np.log1p(n),
        (upper + lower + high) / n,
        upper / max(1, upper + lower),
        digits / n,
        space / n,
        (marks - int(c[33] + c[124])) / n,
        int(c[124]) / m,
        int(c[33]) / m,
        stops / m,
        high / n,
        (n - space) / m / 10,
        len(set(words)) / m,
        sum(map(eq, words, words[1:])) / m,
        len(set(lines)) / len(lines),
        np.log1p(m / len(lines)),
        ends / m,
        sum(len(w) < 3 for w in words) / m,
    ]


_SYMBOL_ENDS = frozenset(b"!#$%&*+-/<=>@\\^_`|~")


def featurise(docs: DataFrame) -> DataFrame:
    """doc_id and an array of features per row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [features(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "x"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id bigint, x array<double>")


@dataclass(frozen=True)
class PreferenceModel:
    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray
    threshold: float
    cut: float

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(((x - self.mean) / self.scale) @ self.weight - self.threshold + np.log(self.cut / (1 - self.cut)), -60, 60)))


def fit(x: np.ndarray, good: np.ndarray, spec: QualitySpec) -> PreferenceModel:
    """Weights from preference pairs by Newton steps; without both kinds of rows every score is ``cut``."""
    k = len(FEATURES)
    x = x.reshape(-1, k)
    up, down = np.flatnonzero(good == 1), np.flatnonzero(good == 0)
    if not len(up) or not len(down):
        return PreferenceModel(np.zeros(k), np.ones(k), np.zeros(k), -1e-9, spec.cut)  # the cut itself is kept
    mean, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-9)
    z, rng = np.clip((x - mean) / scale, -8, 8), np.random.default_rng(11)
    d = z[rng.choice(up, spec.pairs)] - z[rng.choice(down, spec.pairs)]
    w = np.zeros(k)
    for _ in range(spec.steps):
        p = 1 / (1 + np.exp(np.clip(d @ w, -60, 60)))  # probability of the wrong order
        gradient = d.T @ p / len(d) - spec.ridge * w
        hessian = (d * (p * (1 - p))[:, None]).T @ d / len(d) + spec.ridge * np.eye(k)
        step = np.linalg.solve(hessian, gradient)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    s = np.sort(((x - mean) / scale) @ w)
    at = len(down)  # so many rows lie below the rejection quantile
    return PreferenceModel(mean, scale, w, float((s[at - 1] + s[min(at, len(s) - 1)]) / 2), spec.cut)


def train(features_: DataFrame, labels: DataFrame, spec: QualitySpec = QualitySpec()) -> PreferenceModel:
    """Learns from (doc_id, quality) rows; ids labelled both ways or with null are left out."""
    clean = labels.where("doc_id is not null and quality in (0, 1)").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("quality"), F.max("quality").alias("most")).where("quality = most").drop("most")
    share = min(1.0, spec.max_labels / max(1, clean.count()))
    chosen = clean.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(share * (1 << 30)))
    rows = features_.join(chosen, "doc_id").limit(2 * spec.max_labels).toPandas()
    rows = rows.assign(x=[tuple(x) for x in rows["x"]]).sort_values(["doc_id", "x"], kind="stable")  # same pairs however the rows arrive
    return fit(np.array(rows["x"].tolist(), float), rows["quality"].to_numpy(), spec)


def held_out(doc_id="doc_id"):
    """Rows that learning never sees: crc32 of the id's digits divisible by 5; false for a null id."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def score_documents(docs: DataFrame, labels: DataFrame, spec: QualitySpec = QualitySpec()) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): doc_id, held_out, score, predicted (1 from ``spec.cut`` on).

    Only labels of rows that aren't held out are learned from; doc_id, lang and source are no inputs. Null, empty and
    blank texts have zero features and a score like any other. Rows that repeat an id are scored each by itself. Without
    usable labels every score is ``spec.cut``. An empty table gives an empty result.
    """
    x = stored(featurise(docs), "features")
    model = train(x, labels.where(~held_out()), spec)
    score = _native_score(model)
    return x.select("doc_id", held_out().alias("held_out"), score.alias("score")).withColumn("predicted", (F.col("score") >= spec.cut).cast("int"))


def _native_score(model: PreferenceModel):
    weight, shift = model.weight / model.scale, float((model.mean / model.scale) @ model.weight) + model.threshold - float(np.log(model.cut / (1 - model.cut)))
    raw = sum((F.col("x")[i] * F.lit(float(w)) for i, w in enumerate(weight)), F.lit(0.0)) - F.lit(shift)
    return 1 / (1 + F.exp(-F.greatest(F.lit(-60.0), F.least(F.lit(60.0), raw))))


def keep_good(docs: DataFrame, labels: DataFrame, spec: QualitySpec = QualitySpec()) -> DataFrame:
    """The rows of ``docs`` whose score reaches ``spec.cut``, with all their columns; texts are scored where they are."""
    model = train(stored(featurise(docs), "features"), labels.where(~held_out()), spec)
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                x = np.array([features(t.as_py()) for t in batch.column(place)], float)
                yield batch.filter(pa.array(model.score(x) >= model.cut))

    return docs.mapInArrow(run, docs.schema)
