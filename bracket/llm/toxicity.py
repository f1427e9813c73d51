"""Toxicity grades by cumulative-link ordinal regression on sparse text features.

Grades. Labels say toxic or not; the ordered grades are drawn from them: 0 for a clean row, and 1 to GRADES for a toxic
row by how many of its words are typical of toxic rows (equal thirds in the training sample). That is a limit: the grades
above 0 order toxic rows by a count of the features themselves, since no graded labels are given. Features are the
TERMS words and word beginnings (inflected forms share them) whose document frequencies in the sample differ most between the
labels, as log(1 + count). One weight vector is
shared by all thresholds; the model is P(grade > k) = sigmoid(w x - t_k) with rising t_k, and severity is the expected grade, the sum
of these probabilities.

The model is fitted on the driver on at most SAMPLE_ROWS labelled rows and TERMS terms; scoring reads every whole text.

Edge cases: a null or empty text has no features; without toxic and clean labels every severity is 0; repeated rows stay;
an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bracket.llm.learning import held_out, labelled_sample
from bracket.session import discard, ship

SAMPLE_ROWS = 8000
TERMS = 1024
GRADES = 3
STEPS, RATE, DECAY = 600, 0.05, 2e-5
BEGINNINGS = (4, 5, 6, 7, 8)
WORD_CACHE = 150_000
WORD = re.compile(r"[^\W\d_]+")
NATIVE_WORD = r"[^\p{L}]+"


class TermsOf(dict):
    """The features of a word: of itself and of its beginnings."""

    def __init__(self, terms: dict[str, int]):
        super().__init__()
        self.terms = terms

    def __missing__(self, word: str) -> tuple[int, ...]:
        names = [word, *(f"{word[:n]}-" for n in BEGINNINGS if len(word) > n)]
        found = tuple(self.terms[x] for x in names if x in self.terms)
        if len(self) < WORD_CACHE:
            self[word] = found
        return found


@dataclass
class Ordinal:
    terms: dict[str, int]
    weights: np.ndarray
    thresholds: np.ndarray  # rising, one below each grade from 1 on

    def __post_init__(self) -> None:
        self.of = TermsOf(self.terms)

    def features(self, text: str | None) -> dict[int, float]:
        found = Counter(chain.from_iterable(map(self.of.__getitem__, WORD.findall((text or "").lower()))))
        return {k: np.log1p(n) for k, n in found.items()}

    def exceed(self, text: str | None) -> np.ndarray:
        """P(grade > k) for k = 0, 1, ..."""
        x = self.features(text)
        at = sum(self.weights[k] * v for k, v in x.items())
        return 1 / (1 + np.exp(np.clip(self.thresholds - at, -500, 500)))


def folded(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows without features, which most clean ones are, as one weighted row for each grade: rows, grades, how many each stands for."""
    some = x.any(axis=1)
    grade, n = np.unique(y[~some], return_counts=True)
    return np.concatenate([x[some], np.zeros((len(grade), x.shape[1]), x.dtype)]), np.concatenate([y[some], grade]), np.concatenate([np.ones(some.sum()), n])


def fit_ordinal(x: np.ndarray, y: np.ndarray, grades: int = GRADES) -> tuple[np.ndarray, np.ndarray]:
    """Maximum likelihood by Adam; thresholds are a first one and positive steps. Every row weighs the same, so that
    probabilities follow the sample's share of toxic rows and a cut at one half flags few clean ones."""
    x, y, many = folded(x.astype(np.float32), y)
    rows, cols = x.shape
    w = np.zeros(cols)
    base, steps = np.array([2.0]), np.zeros(grades - 1)
    params = [w, base, steps]
    first, second = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    weight = many / many.sum()
    for step in range(1, STEPS + 1):
        t = np.concatenate([base, base + np.cumsum(np.exp(steps))])
        at = (x @ w.astype(np.float32)).astype(np.float64)
        above = 1 / (1 + np.exp(np.clip(t[None, :] - at[:, None], -60, 60)))
        upper = np.concatenate([np.ones((rows, 1)), above], axis=1)
        lower = np.concatenate([above, np.zeros((rows, 1))], axis=1)
        own = np.maximum((upper - lower)[np.arange(rows), y], 1e-12)
        slope = lambda p: p * (1 - p)
        up, low = slope(upper)[np.arange(rows), y], slope(lower)[np.arange(rows), y]
        d_at = -weight * (up - low) / own
        d_t = np.zeros(grades)
        np.add.at(d_t, np.maximum(y - 1, 0), np.where(y > 0, weight * up / own, 0))
        np.add.at(d_t, np.minimum(y, grades - 1), np.where(y < grades, -weight * low / own, 0))
        d_steps = np.array([d_t[k + 1 :].sum() * np.exp(steps[k]) for k in range(grades - 1)])
        grads = [x.T @ d_at.astype(np.float32) + DECAY * w, np.array([d_t.sum()]), d_steps]
        for p, g, m, v in zip(params, grads, first, second, strict=True):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            p -= RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return w, np.concatenate([base, base + np.cumsum(np.exp(steps))])


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, terms: int = TERMS) -> Ordinal | None:
    """Fit on at most sample_rows labelled rows; None without both labels. Document frequencies are counted in Spark, TERMS rows reach the driver."""
    ship(docs.sparkSession)
    sample = labelled_sample(docs, labels, "toxic", sample_rows)
    size = {r["label"]: r["n"] for r in sample.groupBy("label").agg(F.count("*").alias("n")).collect()}
    n0, n1 = size.get(0, 0), sum(n for k, n in size.items() if k)
    if not n0 or not n1:
        discard(sample)
        return None
    split = F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), NATIVE_WORD))

    def begun(n: int) -> Column:
        return F.transform(F.filter("w", lambda w: F.length(w) > n), lambda w: F.concat(F.substring(w, 1, n), F.lit("-")))

    parted = sample.select((F.col("label") > 0).cast("int").alias("toxic"), split.alias("w"))
    words = parted.select("toxic", F.explode(F.array_distinct(F.concat("w", *map(begun, BEGINNINGS)))).alias("w"))
    seen = words.where("w != ''").groupBy("w").agg(F.sum("toxic").alias("a"), F.sum(1 - F.col("toxic")).alias("b"))
    odds = F.log(((F.col("a") + 0.5) * (n0 + 1)) / ((F.col("b") + 0.5) * (n1 + 1)))
    gap = F.abs(F.col("a") / n1 - F.col("b") / n0) / F.sqrt((F.col("a") + F.col("b") + 1) / (n0 + n1))
    top = seen.where("a + b >= 3").select("w", odds.alias("odds"), gap.alias("gap")).orderBy(F.desc("gap"), "w").limit(terms).collect()
    known = {r["w"]: k for k, r in enumerate(top)}
    typical = {known[r["w"]] for r in top if r["odds"] > 2}
    count = Ordinal(known, np.zeros(len(known)), np.zeros(GRADES))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [count.features(text) for text in batch.column(0).to_pylist()]
            hits = [sum(not typical.isdisjoint(count.of[w]) for w in WORD.findall((text or "").lower())) for text in batch.column(0).to_pylist()]
            at, values = pa.array([list(f) for f in found], pa.list_(pa.int32())), pa.array([list(f.values()) for f in found], pa.list_(pa.float32()))
            yield pa.RecordBatch.from_arrays([at, values, pa.array(hits, pa.int64()), batch.column(1)], names=["at", "values", "hits", "label"])

    got = sample.orderBy("doc_id").select("text", "label").mapInArrow(rows, "at array<int>, values array<float>, hits long, label int").toArrow().combine_chunks()
    discard(sample)
    x = np.zeros((len(got), len(known)), dtype=np.float32)
    many = np.concatenate([c.value_lengths().to_numpy(zero_copy_only=False) for c in got["at"].chunks]) if len(got) else np.zeros(0, dtype=int)
    x[np.repeat(np.arange(len(got)), many), got["at"].combine_chunks().flatten().to_numpy()] = got["values"].combine_chunks().flatten().to_numpy()
    toxic, hits = got["label"].to_numpy() > 0, got["hits"].to_numpy()
    cuts = np.quantile(hits[toxic], [k / GRADES for k in range(1, GRADES)])
    grade = np.where(toxic, 1 + np.searchsorted(cuts, hits, side="right"), 0)
    weights, thresholds = fit_ordinal(x, grade)
    return Ordinal(known, weights, thresholds)


def severities(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """Per document: doc_id, held_out, severity (expected grade, 0 to GRADES), grade (the most probable) and toxic (1 if a grade above 0 is likelier than not)."""
    model = train(docs, labels, sample_rows)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            above = np.array([m.exceed(t) if m else np.zeros(GRADES) for t in batch.column(1).to_pylist()]).reshape(-1, GRADES)
            each = np.concatenate([np.ones((len(above), 1)), above], axis=1) - np.concatenate([above, np.zeros((len(above), 1))], axis=1)
            cols = [above.sum(axis=1), each.argmax(axis=1).astype(np.int32), (above[:, 0] > 0.5).astype(np.int32)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, cols)], names=["doc_id", "severity", "grade", "toxic"])

    scored = docs.select("doc_id", "text").mapInArrow(rows, "doc_id long, severity double, grade int, toxic int")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "severity", "grade", "toxic")
