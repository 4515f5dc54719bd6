"""Toxicity grades by cumulative-link ordinal regression on sparse text features."""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import astuple, dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, quoted, table
from .quality import held_out

TRAIN = 12288  #: labelled documents that the regression is fitted on, at most; toxic ones fill up to half of them
SPACE = 1 << 20  #: hashed features
FEATURES = 4096  #: features that get a weight, at most
GRADES = 3  #: grades above 0
RATE = 0.03  #: step length of the fit
LEAST_GAIN = 5.3  #: what chance gives the best of a million features
LEAST_ODDS = 2.0  #: weaker evidence adds up in long clean texts
EDGE = ".,;:!?\"'()[]{}<>*#-_"


def features(text: str | None) -> tuple[np.ndarray, np.ndarray, int]:
    """Hashed features of a whole text (words without case and edge marks, and their openings of four and five letters),
    their counts, and the number of words."""
    words = Counter((text or "").lower().split())
    bag: dict[int, int] = {}
    for word, n in words.items():
        raw = word.strip(EDGE).encode()
        for piece in {raw, raw[:4] + b"*", raw[:5] + b"*"}:
            code = zlib.crc32(piece) % SPACE
            bag[code] = bag.get(code, 0) + n
    codes = np.fromiter(bag, np.int64, len(bag))
    order = np.argsort(codes)
    return codes[order], np.fromiter(bag.values(), np.float64, len(bag))[order], sum(words.values())


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass(frozen=True)
class Severity:
    codes: np.ndarray  #: ascending codes of the features with a weight
    weights: np.ndarray  #: shared by all thresholds
    thresholds: np.ndarray  #: ascending, one for each grade above 0

    def level(self, text: str | None) -> float:
        codes, counts, _ = features(text)
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        own = self.codes[at] == codes
        return float(self.weights[at[own]] @ np.log1p(counts[own]))

    def at_least(self, text: str | None) -> np.ndarray:
        """P(grade >= 1), ..., P(grade >= GRADES)."""
        return _sigmoid(self.level(text) - self.thresholds)


def _select(rows: list[tuple], toxic: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The features that tell toxic documents from others best, with their smoothed log odds."""
    hot, cold = np.zeros(SPACE), np.zeros(SPACE)
    for (codes, _), bad in zip(rows, toxic):  # a row has each code once
        (hot if bad else cold)[codes] += 1
    some = np.flatnonzero(hot + cold)
    hot, cold = hot[some], cold[some]
    odds = np.log((hot + 0.1) / (toxic.sum() + 0.2)) - np.log((cold + 0.1) / ((~toxic).sum() + 0.2))
    # signed root of the likelihood ratio against one rate for both
    rate = (hot + cold) / len(rows)
    fit = lambda k, n, q: k * np.log(np.maximum(k / max(n, 1), 1e-12) / np.maximum(q, 1e-12))
    gain = np.sqrt(np.maximum(2 * (fit(hot, toxic.sum(), rate) + fit(cold, (~toxic).sum(), rate)), 0))
    keep = np.flatnonzero((hot >= 3) & (gain > LEAST_GAIN) & (odds > LEAST_ODDS))
    keep = np.sort(keep[np.argsort(-gain[keep], kind="stable")[:FEATURES]])
    return some[keep], odds[keep]


def fit(texts: list[str | None], toxic: list[bool], rounds: int = 500, ridge: float = 1e-5) -> Severity:
    return fit_features([features(t)[:2] for t in texts], toxic, rounds, ridge)


def fit_features(rows: list[tuple], toxic: list[bool], rounds: int = 500, ridge: float = 1e-5) -> Severity:
    """Proportional odds: P(grade >= g) = sigmoid(w.x - t_g), the same w for each g and t_1 < t_2 < ...

    The labels only tell toxic from not. Grade 0 is not toxic; toxic documents are graded 1..GRADES by thirds of the
    evidence in them, the log odds of their features, so the grades come from the text and its label alone. All features are
    evidence for toxicity, so weights are kept from going below 0.
    """
    y = np.array(toxic, bool)
    if not y.any() or y.all():
        return Severity(np.zeros(1, np.int64), np.zeros(1), np.full(GRADES, 4.0 if not y.any() else -4.0) + 0.5 * np.arange(GRADES))
    codes, odds = _select(rows, y)
    if not len(codes):
        codes, odds = np.zeros(1, np.int64), np.zeros(1)
    row, col, val, evidence = [], [], [], np.zeros(len(rows))
    for i, (c, n) in enumerate(rows):
        at = np.minimum(np.searchsorted(codes, c), len(codes) - 1)
        own = codes[at] == c
        row.append(np.full(own.sum(), i))
        col.append(at[own])
        val.append(np.log1p(n[own].astype(np.float64)))
        evidence[i] = val[-1] @ odds[at[own]]
    row, col, val = np.concatenate(row), np.concatenate(col), np.concatenate(val)
    grade = np.zeros(len(rows), int)
    grade[y] = 1 + np.searchsorted(np.quantile(evidence[y], np.arange(1, GRADES) / GRADES), evidence[y], side="left")
    reached = grade[:, None] >= np.arange(1, GRADES + 1)
    # weights; first threshold; logs of the steps to the others, which keeps them in order
    w, theta = 0.5 * odds, np.r_[1.0, np.zeros(GRADES - 1)]
    moments = [[np.zeros_like(w), np.zeros_like(w)], [np.zeros_like(theta), np.zeros_like(theta)]]
    for step in range(1, rounds + 1):
        level = np.bincount(row, val * w[col], len(rows))
        steps = np.exp(theta[1:])
        cuts = theta[0] + np.r_[0.0, np.cumsum(steps)]
        p = np.c_[np.ones(len(rows)), _sigmoid(level[:, None] - cuts), np.zeros(len(rows))]
        mass = np.maximum(p[np.arange(len(rows)), grade] - p[np.arange(len(rows)), grade + 1], 1e-9)
        slope = p * (1 - p)
        slope[:, [0, -1]] = 0
        up, down = slope[np.arange(len(rows)), grade] / mass, slope[np.arange(len(rows)), grade + 1] / mass
        by_level = (up - down) / len(rows)
        by_cut = np.array([(down[grade == g].sum() - up[grade == g + 1].sum()) / len(rows) for g in range(GRADES)])
        grads = [np.bincount(col, val * by_level[row], len(w)) - ridge * w, np.r_[by_cut.sum(), [by_cut[g:].sum() * steps[g - 1] for g in range(1, GRADES)]]]
        for x, g, m in zip((w, theta), grads, moments):
            m[0] = 0.9 * m[0] + 0.1 * g
            m[1] = 0.99 * m[1] + 0.01 * g * g
            x += RATE * (m[0] / (1 - 0.9**step)) / (np.sqrt(m[1] / (1 - 0.99**step)) + 1e-8)
        np.maximum(w, 0, out=w)
    return Severity(codes, w, theta[0] + np.r_[0.0, np.cumsum(np.exp(theta[1:]))])


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", most: int = TRAIN) -> Severity:
    """Fit on labelled documents that are not held out; beyond `most`, on those whose ids' hashes come first, at most half of
    them toxic ones, at most half others. Null labels and ids are left out; a document labelled twice takes the higher."""
    known = labels.filter(quoted(label_col).isNotNull() & quoted(id_col).isNotNull() & ~held_out(quoted(id_col)))
    known = known.groupBy(quoted(id_col).alias("id")).agg((F.max(quoted(label_col)) > 0).alias("toxic"))
    known = known.join(docs.select(quoted(id_col).alias("id")).distinct(), "id", "left_semi")
    order = [F.xxhash64("id"), F.col("id")]
    known = known.filter("toxic").orderBy(*order).limit(most // 2).unionByName(known.filter("not toxic").orderBy(*order).limit(most // 2))
    chosen = docs.select(quoted(id_col).cast("long").alias("id"), quoted(text_col).alias("text")).join(F.broadcast(known.withColumn("id", F.col("id").cast("long"))), "id")
    chosen = chosen.groupBy("id").agg(F.min("text").alias("text"), F.first("toxic").alias("toxic"))
    bags = checkpointed(chosen.mapInArrow(_bags, "id long, toxic boolean, codes binary, counts binary"))
    # the driver's JVM holds a partition at a time, its Python eight bytes a feature
    found = sorted(((r["id"], r["toxic"], r["codes"], r["counts"]) for r in bags.toLocalIterator()), key=lambda r: r[0])
    return fit_features([(np.frombuffer(codes, np.int32), np.frombuffer(counts, np.float32)) for _, _, codes, counts in found], [toxic for _, toxic, _, _ in found])


def _bags(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The features of chosen documents, eight bytes each: their number, not the texts' length, bounds what reaches the driver."""
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            found = [features(t.as_py())[:2] for t in part.column("text")]
            yield pa.RecordBatch.from_arrays([part.column("id"), part.column("toxic"), pa.array([c.astype(np.int32).tobytes() for c, _ in found], pa.binary()), pa.array([n.astype(np.float32).tobytes() for _, n in found], pa.binary())], ["id", "toxic", "codes", "counts"])


def _grader(shared):
    def grade(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Severity(*shared.value)
        for batch in batches:
            p = np.array([model.at_least(t.as_py()) for t in batch.column(1)]).reshape(-1, GRADES)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p[:, 0]), pa.array(p.sum(1)), pa.array((p >= 0.5).sum(1).astype(np.int32)), pa.array((p[:, 0] >= 0.5).astype(np.int32))], ["id", "toxic_probability", "expected_severity", "grade", "predicted"])

    return grade


def grades(docs: DataFrame, model: Severity, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, toxic_probability, expected_severity 0..GRADES, grade: the highest that is at least even odds, predicted 0/1) for every row, from whole
    texts. Null and empty texts have no feature and get the base rates. Other columns of docs are not read."""
    shared = docs.sparkSession.sparkContext.broadcast(astuple(model))
    ddl = "id bigint, toxic_probability double, expected_severity double, grade int, predicted int"
    return docs.select(quoted(id_col).cast("long").alias("id"), quoted(text_col).alias("text")).mapInArrow(_grader(shared), ddl)


def op5_toxicity(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    found = grades(docs, train(docs, table(spark, sf_dir, "labels")))
    return found.select(F.col("id").alias("doc_id"), held_out(F.col("id")).alias("held_out"), "toxic_probability", "expected_severity", "grade", "predicted")
