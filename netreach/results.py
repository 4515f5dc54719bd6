"""Presentation of results: ranking, filtering, holders, bearings, paging, comparison."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import bearing as direction
from .session import cut

STRATEGIES = ("max", "sum", "variance")


def costs(res: DataFrame) -> DataFrame:
    """(node, keywords, max_cost, sum_cost, spread_key): spread_key is k * sum of squares - square of the sum, i.e. the
    population variance times k squared, an exact integer with the variance's order."""
    return res.groupBy("node").agg(F.count("*").alias("keywords"), F.max("dist").alias("max_cost"), F.sum("dist").alias("sum_cost"), (F.count("*") * F.sum(F.col("dist") * F.col("dist")) - F.sum("dist") * F.sum("dist")).alias("spread_key"))


def _key(by: str) -> str:
    if by not in STRATEGIES:
        raise ValueError(f"rank by one of {STRATEGIES}")
    return {"max": "max_cost", "sum": "sum_cost", "variance": "spread_key"}[by]


def rank(res: DataFrame, by: str = "max") -> DataFrame:
    """costs and rank from 1, smaller costs first, ties by node. The rows are sorted in ranges, a task each, and written to the
    shared folder; a row's rank is its place in its range plus the rows of the ranges before, of which only the counts reach
    the driver. top and page take a few ranks without."""
    ranges = cut(costs(res).repartitionByRange(_key(by), "node").sortWithinPartitions(_key(by), "node"))
    ranges = ranges.withColumn("_at", F.monotonically_increasing_id())  # the range above bit 33, the place below
    sizes = ranges.groupBy(F.shiftright("_at", 33).alias("range")).count().collect()
    before, total = {}, 0
    for r in sorted(sizes):
        before[r["range"]], total = total, total + r["count"]
    offsets = F.lit(0).cast("bigint")
    if before:
        offsets = F.element_at(F.create_map(*[F.lit(x).cast("bigint") for kv in before.items() for x in kv]), F.shiftright("_at", 33))
    return ranges.withColumn("rank", (offsets + F.col("_at").bitwiseAND((1 << 33) - 1) + 1).cast("bigint")).drop("_at")


def top(res: DataFrame, k: int, by: str = "max") -> DataFrame:
    """The k best by partial top-k in each task."""
    return costs(res).orderBy(_key(by), "node").limit(k)


def restrict(res: DataFrame, nodes: DataFrame) -> DataFrame:
    return res.join(nodes.select("node").distinct(), "node", "left_semi")


def holders(res: DataFrame) -> DataFrame:
    """(node, keyword, holder, dist): the nearest holder of each keyword."""
    return res.select("node", "keyword", "holder", "dist")


def bearing(res: DataFrame, nodes: DataFrame) -> DataFrame:
    """holders with dx, dy and the direction in degrees, counter-clockwise from east; null without coordinates or distance."""
    here = nodes.select("node", F.col("x").alias("x0"), F.col("y").alias("y0"))
    there = nodes.select(F.col("node").alias("holder"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    moved = holders(res).join(here, "node").join(there, "holder").withColumns({"dx": F.col("x1") - F.col("x0"), "dy": F.col("y1") - F.col("y0")})
    return moved.select("node", "keyword", "holder", "dist", "dx", "dy", direction(F.col("dx"), F.col("dy")).alias("bearing"))


def page(res: DataFrame, start: int, size: int, by: str = "max") -> DataFrame:
    """Ranks start..start+size-1 of costs, by partial top-k of as many rows in each task and an offset."""
    rows = costs(res).orderBy(_key(by), "node").offset(start - 1).limit(size)
    return rows.withColumn("rank", F.row_number().over(Window.orderBy(_key(by), "node")) + start - 1)  # over one page only


def neighbours(ranked: DataFrame) -> DataFrame:
    """Each rank with the nodes before and after it, by joins on the rank."""
    before, after = (ranked.select((F.col("rank") + k).alias("rank"), F.col("node").alias(name)) for k, name in ((1, "previous"), (-1, "next")))
    return ranked.select("rank", "node").join(before, "rank", "left").join(after, "rank", "left").select("rank", "node", "previous", "next")


def compare(res: DataFrame, ranked: DataFrame, i: int, j: int) -> DataFrame:
    """Two results side by side: (keyword, left_node, left_dist, left_holder, right_node, right_dist, right_holder, gap)."""
    def side(k: int, name: str) -> DataFrame:
        one = ranked.filter(F.col("rank") == k).select("node")
        return res.join(F.broadcast(one), "node", "left_semi").select("keyword", *[F.col(c).alias(f"{name}_{c}") for c in ("node", "dist", "holder")])

    return side(i, "left").join(side(j, "right"), "keyword").withColumn("gap", F.col("left_dist") - F.col("right_dist"))


def wide(res: DataFrame) -> DataFrame:
    """(node, costs map<keyword, struct<dist, holder>>)."""
    return res.groupBy("node").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("keyword", F.struct("dist", "holder"))))).alias("costs"))


def as_json(res: DataFrame) -> DataFrame:
    """(node, json): the costs of wide as text, for clients that draw them."""
    return wide(res).select("node", F.to_json("costs").alias("json"))
