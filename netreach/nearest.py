"""Exact nearest neighbours of integer vectors, by pairs of blocks."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BLOCK = 8192  #: vectors of a block, about; a task holds two
TILE = 1024  #: vectors of a block that are compared at once
FOUND = "node bigint, other bigint, sq bigint"


def _matrix(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray | None]:
    """The vectors as rows filled up with zeros, and which components are there (None: all)."""
    lists = column.combine_chunks()
    sizes = np.array([0 if n is None else n for n in pc.list_value_length(lists).to_pylist()], np.int64)
    flat = lists.flatten()
    there = np.arange(sizes.max(initial=0)) < sizes[:, None]
    x = np.zeros(there.shape, np.int64)
    x[there] = flat.fill_null(0).to_numpy()
    there[there] = flat.is_valid().to_numpy(zero_copy_only=False)
    return x, None if there.all() else there


def _gaps(x, mx, y, my):
    """Squared distances of the rows of x to those of y over the components that both have, infinite where there are none. All
    numbers are whole and below what the type holds exactly."""
    if mx is None and my is None:
        return (x * x).sum(1)[:, None] - 2 * (x @ y.T) + (y * y).sum(1)
    mx, my = ((np.ones_like(a) if m is None else m.astype(a.dtype)) for a, m in ((x, mx), (y, my)))
    gaps = ((x * x) @ my.T - 2 * (x @ y.T) + mx @ (y * y).T).astype(np.float64 if x.dtype != np.int64 else object)
    gaps[mx @ my.T == 0] = np.inf
    return gaps


def _least(x, mx, ids, y, my, others, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(id, other, squared distance) of the k least (distance, other) of each row of x among the rows of y, which come by id."""
    out = []
    for at in range(0, len(ids), TILE):
        own, here = ids[at : at + TILE], slice(at, at + TILE)
        gaps = _gaps(x[here], None if mx is None else mx[here], y, my)
        if gaps.dtype == np.int64:
            gaps = gaps.astype(object)
        rows = np.arange(len(own))
        first, last = np.searchsorted(others, own), np.searchsorted(others, own, side="right")
        while (same := first < last).any():  # a vector is no neighbour of its own
            gaps[rows[same], first[same]] = np.inf
            first = first + 1
        for _ in range(min(k, len(others))):
            best = gaps.argmin(1)  # the first of the least, i.e. of the least id
            sq = gaps[rows, best]
            real = sq != np.inf
            out.append((own[real], others[best[real]], sq[real].astype(np.int64)))
            gaps[rows, best] = np.inf
    return tuple(np.concatenate(c) if c else np.zeros(0, np.int64) for c in (zip(*out) if out else ((), (), ())))


def _compare(k: int):
    def compare(pair: pa.Table) -> pa.Table:
        pair = pair.sort_by("node")
        ids, block = (pair[c].to_numpy() for c in ("node", "block"))
        x, there = _matrix(pair["q"])
        most = 4 * x.shape[1] * int(np.abs(x).max(initial=0)) ** 2
        if most >= 1 << 63:
            raise OverflowError("a squared distance does not fit 64 bits")
        norm = 0 if most >= 1 << 53 else 4 * int((x * x).sum(1).max(initial=0))
        x = x.astype(np.int64 if most >= 1 << 53 else np.float32 if norm < 1 << 24 else np.float64)
        sides = [np.flatnonzero(block == b) for b in np.unique(block)]
        ways = [(s, t) for s in sides for t in sides if len(sides) == 1 or s is not t]
        part = lambda rows: (x[rows], None if there is None else there[rows], ids[rows])
        found = [_least(*part(s), *part(t), k) for s, t in ways]
        return pa.table({c: np.concatenate(v) for c, v in zip(("node", "other", "sq"), zip(*found))})

    return compare


def nearest(vectors: DataFrame, k: int, block: int = BLOCK) -> DataFrame:
    """(node, other, sq, k) of vectors(node bigint, q array<bigint>): the k nearest others of each node by squared distance, then
    id. Components that one of two vectors lacks do not count; without a common one they are no neighbours. All pairs are
    compared, two blocks at a time, each a product of matrices in whole numbers; a task holds two blocks, and vectors travel
    once for every block."""
    n = vectors.count()
    blocks = max(1, -(-n // block), min(8, -(-n // 1024)))  # few vectors are split too, for the sake of the cores
    dealt = vectors.filter("node is not null").withColumn("block", F.pmod(F.xxhash64("node"), F.lit(blocks)).cast("int"))
    pairs = dealt.withColumn("with", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("low", F.least("block", "with")).withColumn("high", F.greatest("block", "with"))
    pairs = pairs.drop("with").repartition(blocks * (blocks + 1) // 2, "low", "high")
    found = pairs.groupBy("low", "high").applyInArrow(_compare(k), FOUND)
    return found.withColumn("k", F.row_number().over(Window.partitionBy("node").orderBy("sq", "other"))).filter(F.col("k") <= k)
