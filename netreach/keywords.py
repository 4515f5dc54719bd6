"""Keyword to node postings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def invert(tags: DataFrame, pmap: DataFrame) -> DataFrame:
    """(keyword, part, node), each once."""
    return tags.select("keyword", F.col("node").cast("bigint").alias("node")).distinct().join(pmap, "node").select("keyword", "part", "node")


def save(inverted: DataFrame, path: str) -> None:
    """Postings as Parquet, by range of keyword with a bloom filter, so that a few keywords touch few row groups."""
    inverted.repartitionByRange("keyword", "part").sortWithinPartitions("keyword", "part", "node").write.mode("overwrite").option("parquet.bloom.filter.enabled#keyword", "true").parquet(path)


def postings(inverted: DataFrame, keywords: list[str]) -> DataFrame:
    """The rows of the given keywords; the filter reaches the scan."""
    return inverted.filter(F.col("keyword").isin(sorted(set(keywords))))


def frequency(tags: DataFrame) -> DataFrame:
    return tags.distinct().groupBy("keyword").agg(F.count("*").alias("holders"))
