"""Scalar and aggregate functions around the queries."""

from __future__ import annotations

import math

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


def ascii_tokens(text: Column) -> Column:
    """The lower-case ASCII words of a text, in order."""
    return F.array_remove(F.split(F.lower(text), "[^a-z]+"), "")


def bearing(dx: Column, dy: Column) -> Column:
    """Degrees counter-clockwise from east; null for no distance."""
    return F.when((dx != 0) | (dy != 0), F.degrees(F.atan2(dy, dx)))


def suggest(keyword: Column, typed: str, most: int = 2) -> Column:
    """Whether a keyword is at most so many edits from what was typed."""
    return F.levenshtein(F.lower(keyword), F.lit(typed.lower())) <= most


def url_host(url: Column) -> Column:
    return F.nullif(F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1), F.lit(""))


def tag_strip(html: Column) -> Column:
    return F.trim(F.regexp_replace(html, "<[^>]*>", " "))


@F.pandas_udf(DoubleType())
def cost_spread(v: pd.Series) -> float:
    """The population variance as a grouped-aggregate UDF, a twin of var_pop for tests."""
    return float(v.var(ddof=0))


@F.arrow_udf(DoubleType())
def bearing_arrow(dx: pa.Array, dy: pa.Array) -> pa.Array:
    """A twin of bearing on Arrow arrays, for tests and for callers without coordinates on the JVM side."""
    angle = pc.multiply(pc.atan2(dy, dx), 180 / math.pi)
    still = pc.and_(pc.equal(dx, 0), pc.equal(dy, 0))
    return pc.if_else(still, pa.scalar(None, pa.float64()), angle)
