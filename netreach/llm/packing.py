"""Packing into fixed-length sequences by vector best fit."""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, quoted, table
from .tokens import Encoder, vocabulary_paths

GROUP = 16384  #: pieces that one task packs together, about
SEPARATOR = 0


@dataclass(frozen=True)
class Capacity:
    """What a sequence holds: tokens, pieces, and attention cost as the sum of squared lengths."""

    tokens: int = 2048
    pieces: int = 2048
    attention: int = 2048**2

    def limits(self) -> np.ndarray:
        return np.array([self.tokens, self.pieces, self.attention], np.float64)


def demands(lengths: np.ndarray) -> np.ndarray:
    lengths = lengths.astype(np.float64)
    return np.stack([lengths, np.ones(len(lengths)), lengths**2], axis=1)


def best_fit(lengths: np.ndarray, capacity: Capacity, rule: str = "norm", weights: tuple[float, float, float] = (1.0, 0.05, 0.05)) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each piece. Longest pieces first; each goes to the open bin that holds it under every constraint and
    has the least weighted norm of what is left over ("norm") or the largest weighted dot product of what is left with the
    piece ("dot"); a bin is opened only if none holds it. Bins that cannot hold the shortest piece left are closed."""
    need = demands(lengths) / capacity.limits()
    if (need > 1).any():
        raise ValueError("a piece exceeds the capacity of an empty sequence")
    w = np.array(weights)
    order = np.argsort(-lengths, kind="stable")
    least = np.minimum.accumulate(need[order][::-1], axis=0)[::-1]
    bin_of, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    left = np.empty((1024, 3))
    name, count, made = np.empty(1024, np.int64), 0, 0
    filled: list[int] = []
    for k, i in enumerate(order):
        if k % 256 == 0 and count:
            alive = (left[:count] >= least[k] - 1e-12).all(1)
            live = int(alive.sum())
            left[:live], name[:live] = left[:count][alive], name[:count][alive]
            count = live
        room = left[:count] - need[i]
        fits = np.flatnonzero((room >= -1e-12).all(1))
        if len(fits):
            score = (room[fits] ** 2) @ w if rule == "norm" else -(left[fits] @ (w * need[i]))
            at = fits[np.argmin(score)]
            left[at] = room[at]
        else:
            if count == len(left):
                left, name = np.concatenate([left, np.empty_like(left)]), np.concatenate([name, np.empty_like(name)])
            at, count = count, count + 1
            left[at], name[at] = 1 - need[i], made
            filled.append(0)
            made += 1
        bin_of[i], offset[i] = name[at], filled[name[at]]
        filled[name[at]] += int(lengths[i])
    return bin_of, offset


PIECES = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint, ids binary"


def _cutter(paths: tuple[str, str], most: int, with_ids: bool):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = Encoder(*paths).ids
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                rows = []
                part = batch.slice(at, 256)
                for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                    ids = np.append(ids_of(text), SEPARATOR).astype("<u4")
                    first = len(ids) % most or most  # the odd piece goes first
                    bounds = [0, *range(first, len(ids) + 1, most)]
                    for k, (a, b) in enumerate(zip(bounds, bounds[1:])):
                        raw = ids[a:b].tobytes()
                        rows.append((doc_id, k, a, b - a, zlib.crc32(raw), raw if with_ids else None))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()))], ["doc_id", "piece", "start", "length", "ids_crc32", "ids"])

    return cut


def pieces(docs: DataFrame, most: int = 2048, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True, paths: tuple[str, str] | None = None) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, ids (little-endian 32-bit; null unless with_ids).

    A document is its ids and a separator; only one longer than `most` is cut, into pieces of `most` of which the first may be
    shorter. Null and empty texts are a separator. Rows that repeat an id are documents of their own with the same doc_id.
    Other columns of docs are not read.
    """
    source = docs.select(quoted(id_col).cast("long").alias("doc_id"), quoted(text_col).alias("text"))
    return source.mapInArrow(_cutter(paths or vocabulary_paths(), most, with_ids), PIECES)


def _packer(capacity: Capacity, rule: str):
    def pack(group: pa.Table) -> pa.Table:
        bins, offsets = best_fit(group["length"].to_numpy(), capacity, rule)
        number = group["part"].to_numpy() * (1 << 32) + bins
        keep = group.select(["doc_id", "piece", "start", "length", "ids_crc32", "ids"])
        return keep.append_column("sequence_id", pa.array(number)).append_column("offset", pa.array(offsets))

    return pack


def pack(cut: DataFrame, capacity: Capacity | None = None, rule: str = "norm", group: int = GROUP) -> DataFrame:
    """The pieces with sequence_id and offset, under every limit of capacity. Pieces are dealt to groups of about `group`
    rows by place, whatever their values, and each group is packed by itself, which leaves one poorly filled sequence a
    group at most. An empty table gives an empty result."""
    cut = checkpointed(cut)
    groups = max(1, round(cut.count() / group))
    dealt = cut.withColumn("part", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(groups)))
    return dealt.groupBy("part").applyInArrow(_packer(capacity or Capacity(), rule), f"{PIECES}, sequence_id bigint, offset bigint")


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, ids, doc_ids, starts): each sequence's ids put together from pieces with ids, in the order of offsets."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "doc_id", "ids")))
    rows = packed.groupBy("sequence_id").agg(parts.alias("parts"))
    joined = F.aggregate("parts", F.lit("").cast("binary"), lambda s, x: F.concat(s, x["ids"]))
    return rows.select("sequence_id", joined.alias("ids"), F.col("parts.doc_id").alias("doc_ids"), F.col("parts.offset").alias("starts"))


def op4_packing(spark, sf_dir):
    packed = pack(pieces(table(spark, sf_dir, "documents"), with_ids=False))
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
