"""Byte-level BPE ids of whole texts, and exact histograms of encoded lengths."""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import checkpointed, quoted, table

VOCABULARY = "byte_bpe_50k"  #: files of this name, .json and .tiktoken, hold the same vocabulary
LONG_RUN = 1000  #: from such runs of characters on, the ranks' encoder takes too long
BUCKET = 1 << 10  #: lengths that share a partial sum


def vocabulary_paths(name: str = VOCABULARY) -> tuple[str, str]:
    from netreach import _tokenizer_assets

    return _tokenizer_assets.path(f"{name}.json"), _tokenizer_assets.path(f"{name}.tiktoken")


class Encoder:
    """ids(text) as the tokenizers library gives them for the vocabulary, without added special tokens.

    Most texts go through tiktoken over the same vocabulary's ranks, which gives the same ids at several times the speed
    (tests compare them). Texts that hold the string of a special token, or long runs without a space or of white space
    only, go through tokenizers itself.
    """

    def __init__(self, json_path: str, ranks_path: str):
        from netreach import _tokenizer_assets
        import tiktoken
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(json_path)
        self.special = [t.content for t in self.slow.get_added_tokens_decoder().values()]
        with open(ranks_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def ids(self, text: str | None) -> np.ndarray:
        if not text:
            return np.empty(0, np.uint32)
        if any(s in text for s in self.special) or max(map(len, text.split())  if not text.isspace() else [len(text)], default=0) >= LONG_RUN or " " * LONG_RUN in text or "\n" * LONG_RUN in text or "\t" * LONG_RUN in text:
            return np.array(self.slow.encode(text, add_special_tokens=False).ids, np.uint32)
        return np.asarray(self.fast.encode_to_numpy(text, disallowed_special=()), np.uint32)


@lru_cache(2)
def encoder(json_path: str, ranks_path: str) -> Encoder:
    return Encoder(json_path, ranks_path)


def _lengths(paths: tuple[str, str]):
    def lengths(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = Encoder(*paths).ids
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([len(ids(t.as_py())) for t in batch.column(0)], pa.int64())], ["tokens"])

    return lengths


def length_histogram(docs: DataFrame, text_col: str = "text", paths: tuple[str, str] | None = None) -> DataFrame:
    """(tokens bigint, docs bigint): how many rows encode to each length. Null and empty texts have length 0."""
    found = docs.select(quoted(text_col)).mapInArrow(_lengths(paths or vocabulary_paths()), "tokens bigint")
    return found.groupBy("tokens").agg(F.count("*").alias("docs"))


def context_sums(histogram: DataFrame) -> DataFrame:
    """For each length that occurs, taken as a context limit: the histogram's columns and the sums that answer for it.

    longer_docs, longer_tokens: documents (tokens in them) of this length or more, by suffix sums; share_below: documents
    shorter than this; truncated_total: tokens left when every document is cut to this limit. A limit c between two lengths
    has the row of the next greater length L: truncated_total(L) - (L - c) * longer_docs(L). Sums run within buckets of
    lengths and over buckets, so no task sorts all lengths. An empty histogram gives an empty result.
    """
    h = checkpointed(histogram.select("tokens", "docs", (F.col("tokens") * F.col("docs")).alias("mass"), F.expr(f"tokens div {BUCKET}").alias("bucket")))
    after = Window.orderBy(F.desc("bucket")).rowsBetween(Window.unboundedPreceding, -1)
    above = h.groupBy("bucket").agg(F.sum("docs").alias("d"), F.sum("mass").alias("m"))
    above = above.select("bucket", F.coalesce(F.sum("d").over(after), F.lit(0)).alias("docs_above"), F.coalesce(F.sum("m").over(after), F.lit(0)).alias("mass_above"))
    total = h.agg(F.sum("docs").alias("all_docs"), F.sum("mass").alias("all_tokens"))
    down = Window.partitionBy("bucket").orderBy(F.desc("tokens")).rowsBetween(Window.unboundedPreceding, 0)
    sums = h.join(above, "bucket").withColumn("longer_docs", F.sum("docs").over(down) + F.col("docs_above")).withColumn("longer_tokens", F.sum("mass").over(down) + F.col("mass_above"))
    below = F.col("all_docs") - F.col("longer_docs")
    cut = F.col("all_tokens") - F.col("longer_tokens") + F.col("tokens") * F.col("longer_docs")
    return sums.join(F.broadcast(total)).select("tokens", "docs", "longer_docs", "longer_tokens", (below / F.col("all_docs")).alias("share_below"), cut.alias("truncated_total"))


def truncated_total(sums: DataFrame, limit: int) -> int:
    """Tokens left when every document is cut to `limit`."""
    row = sums.filter(F.col("tokens") >= limit).orderBy("tokens").select("tokens", "longer_docs", "truncated_total").first()
    if row:
        return row["truncated_total"] - (row["tokens"] - limit) * row["longer_docs"]
    return sums.agg(F.max("truncated_total")).first()[0] or 0


def quantile(sums: DataFrame, share: float) -> int | None:
    """The smallest length that at least this share of the documents do not exceed."""
    total = sums.agg(F.max("longer_docs")).first()[0]
    reached = total - F.col("longer_docs") + F.col("docs") >= F.lit(share) * F.lit(total or 0)
    return sums.filter(reached).agg(F.min("tokens")).first()[0]


def op9_token_counts(spark, sf_dir):
    return context_sums(length_histogram(table(spark, sf_dir, "documents")))
