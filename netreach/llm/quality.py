"""Document quality by nearest-neighbour voting among labelled latent-semantic vectors."""

from __future__ import annotations

import math
import operator
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import astuple, dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import quoted, table, with_unique_prefix, without

TRAIN = 4096  #: labelled documents that the classifier is fitted on, at most
TOPICS = 48  #: latent dimensions
NEIGHBOURS = 15
SHARPNESS = 8  #: a neighbour's vote is its cosine to this power
WORDS, BINS = 256, 10  #: hashed word terms; style terms for each measure
STYLE_WEIGHT = 3.0

_KIND = np.full(256, 5, np.uint8)  # kinds of bytes: 0 lower, 1 upper, 2 digit, 3 space, 4 line end, 5 beyond ASCII, 6 other
_KIND[:128] = [1 if chr(c).isupper() else 0 if chr(c).islower() else 2 if chr(c).isdigit() else 4 if c == 10 else 3 if chr(c).isspace() else 6 for c in range(128)]


def measures(text: str) -> tuple[list[float], Counter]:
    """Style measures between 0 and 1, and the words with their counts."""
    words = text.split()
    counts = Counter(words)
    raw = text.encode()
    kinds = np.bincount(_KIND[np.frombuffer(raw, np.uint8)], minlength=7)
    lines = text.split("\n")
    n, size = max(1, len(words)), max(1, len(raw))
    letters = max(1, kinds[0] + kinds[1] + kinds[5])
    return [
        min(1.0, math.log1p(len(words)) / 10),
        len(counts) / n,
        (len(counts) / n) ** (1 / max(1.0, math.log10(n + 1))),
        sum(map(operator.eq, words, islice(words, 1, None))) / n,
        min(1.0, 4 * kinds[6] / size),
        kinds[1] / letters,
        min(1.0, 4 * kinds[2] / size),
        min(1.0, text.count("|") / n),
        1 - len(set(lines)) / len(lines),
        min(1.0, 10 * len(lines) / n),
        min(1.0, len(text) / n / 20),
        min(1.0, len(zlib.compress(raw, 1)) / size),
        (counts.most_common(1)[0][1] / n) if counts else 0.0,
    ], counts


STYLES = 13


def terms(texts: list[str | None]) -> np.ndarray:
    """One row of WORDS hashed word terms and STYLES x BINS style terms for each whole text."""
    out = np.zeros((len(texts), WORDS + STYLES * BINS))
    for row, text in zip(out, texts):
        style, counts = measures(text or "")
        if counts:
            at = np.fromiter((zlib.crc32(w.encode()) for w in counts), np.int64, len(counts)) % WORDS
            bag = np.log1p(np.bincount(at, np.fromiter(counts.values(), np.float64, len(counts)), WORDS))
            row[:WORDS] = bag / np.linalg.norm(bag)
        place = np.array(style) * (BINS - 1)
        low = np.minimum(place.astype(int), BINS - 2)
        base = WORDS + np.arange(STYLES) * BINS + low
        row[base], row[base + 1] = STYLE_WEIGHT * (1 - place + low), STYLE_WEIGHT * (place - low)
    return out


@dataclass(frozen=True)
class Voters:
    weights: np.ndarray  #: inverse document frequency of each term
    axes: np.ndarray  #: terms x topics
    vectors: np.ndarray  #: unit latent vectors of the labelled documents
    labels: np.ndarray

    def place(self, x: np.ndarray) -> np.ndarray:
        z = (x * self.weights) @ self.axes
        return z / np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-12)

    def scores(self, texts: list[str | None]) -> np.ndarray:
        near = self.place(terms(texts)) @ self.vectors.T
        k = min(NEIGHBOURS, near.shape[1])
        best = np.argpartition(-near, k - 1, axis=1)[:, :k]
        votes = np.maximum(np.take_along_axis(near, best, 1), 1e-6) ** SHARPNESS
        return (votes * self.labels[best]).sum(1) / votes.sum(1)


def fit(texts: list[str | None], labels: list[float]) -> Voters:
    return fit_terms(terms(texts), labels)


def fit_terms(x: np.ndarray, labels: list[float]) -> Voters:
    weights = np.log((1 + len(x)) / (1 + (x > 0).sum(0))) + 1
    axes = np.linalg.svd(x * weights, full_matrices=False)[2][:TOPICS].T
    draft = Voters(weights, axes, np.empty((0, axes.shape[1])), np.array(labels, np.float64))
    return Voters(weights, axes, draft.place(x), draft.labels)


def held_out(doc_id: Column) -> Column:
    """Rows that labels are never learned from: crc32 of the id's digits is 1 modulo 3."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", most: int = TRAIN) -> Voters | None:
    """Fit on the labelled, not held-out documents, on `most` of them in the order of their ids' hashes if there are more. A
    document labelled more than once takes the mean; null labels and ids are left out. None where nothing is labelled."""
    known = labels.filter(quoted(label_col).isNotNull() & quoted(id_col).isNotNull() & ~held_out(quoted(id_col)))
    known = known.groupBy(quoted(id_col).alias("id")).agg(F.avg(quoted(label_col).cast("double")).alias("label"))
    known = known.join(docs.select(quoted(id_col).alias("id")).distinct(), "id", "left_semi").orderBy(F.xxhash64("id"), "id").limit(most)
    chosen = docs.select(quoted(id_col).alias("id"), quoted(text_col).alias("text")).join(F.broadcast(known), "id")
    chosen = chosen.groupBy("id").agg(F.min("text").alias("text"), F.first("label").alias("label")).select(F.col("id").cast("long").alias("id"), "label", "text")
    rows = chosen.mapInArrow(_rows_of_terms, "id long, label double, terms binary").collect()
    rows.sort(key=lambda r: r["id"])
    return fit_terms(np.stack([np.frombuffer(r["terms"], np.float64) for r in rows]), [r["label"] for r in rows]) if rows else None


def _rows_of_terms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The terms of chosen documents, 3 kB each whatever the text: that, not texts, reaches the driver."""
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part = batch.slice(at, 256)
            yield pa.RecordBatch.from_arrays([part.column("id"), part.column("label"), pa.array([x.tobytes() for x in terms(part.column("text").to_pylist())], pa.binary())], ["id", "label", "terms"])


def _scorer(shared):
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        voters = Voters(*shared.value) if shared.value else None
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = part.column(part.num_columns - 1).to_pylist()
                scores = voters.scores(texts) if voters else np.full(len(texts), 0.5)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array(np.clip(scores, 0, 1))], [*part.schema.names[:-1], "score"])

    return score


def vote(docs: DataFrame, voters: Voters | None, keep: list[str], text_col: str = "text") -> DataFrame:
    """docs' columns `keep`, and score double: the share of the neighbours' votes that say 1. Every whole text is compared
    with all labelled vectors, in blocks. Null texts count as empty; both get a score. Without voters all get 0.5."""
    p = with_unique_prefix(docs)
    source = docs.select(*[quoted(c).alias(f"k{i}") for i, c in enumerate(keep)], quoted(text_col).alias(f"{p}_text"))
    ddl = ", ".join([*(f"k{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(keep)), "score double"])
    scored = source.mapInArrow(_scorer(docs.sparkSession.sparkContext.broadcast(astuple(voters) if voters else None)), ddl)
    return scored.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(keep)], "score")


def keep_good(docs: DataFrame, labels: DataFrame, least: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows of docs that score `least` or more. All columns stay, but one named score, which is dropped on the way."""
    body = without(docs, "score")
    return vote(body, train(docs, labels), body.columns, text_col).filter(F.col("score") >= least).drop("score")


def op1_quality(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    scored = vote(docs, train(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
