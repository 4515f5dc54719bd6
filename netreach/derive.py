"""Networks and keyword tags derived from the given tables."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import ascii_tokens
from .nearest import nearest
from .network import RoadNetwork, normalize
from .session import stored
from .sources import table


def lattice_width(n: int) -> int:
    return math.isqrt(n)


def street(spark: SparkSession, sf_dir: str, first: int | None = None) -> RoadNetwork:
    """Customers on a lattice of width floor(sqrt(n)): an edge to the east, two in five to the south; the weight is 100 plus the
    whole difference of the account balances. `first` keeps the customers below that key, on a lattice of their own."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), F.col("c_acctbal").alias("bal"))
    n = first or c.count()
    width = lattice_width(n)
    c = c.filter(F.col("k") < n).withColumn("x", F.col("k") % width).withColumn("y", F.expr(f"k div {width}"))
    east = F.when((F.col("x") != width - 1) & (F.col("k") + 1 < n), F.col("k") + 1)
    south = F.when(((7 * F.col("x") + 3 * F.col("y")) % 5 < 2) & (F.col("k") + width < n), F.col("k") + width)
    ends = c.select("k", "bal", F.explode(F.array_compact(F.array(east, south))).alias("b"))
    other = c.select(F.col("k").alias("b"), F.col("bal").alias("other"))
    edges = ends.join(other, "b").select(F.col("k").alias("a"), "b", (100 + F.floor(F.abs(F.col("bal") - F.col("other")))).cast("bigint").alias("w"))
    return RoadNetwork(c.select(F.col("k").alias("node"), F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")), edges)


def supply(spark: SparkSession, sf_dir: str) -> RoadNetwork:
    """Parts and suppliers, joined where a line item names both; the weight is the least quantity. Dense: nearly every node is
    a portal under any partition."""
    null = F.lit(None).cast("double")
    parts = table(spark, sf_dir, "part").select((2 * F.col("p_partkey")).alias("node"))
    suppliers = table(spark, sf_dir, "supplier").select((2 * F.col("s_suppkey") + 1).alias("node"))
    items = table(spark, sf_dir, "lineitem").select((2 * F.col("l_partkey")).alias("a"), (2 * F.col("l_suppkey") + 1).alias("b"), F.col("l_quantity").cast("bigint").alias("w"))
    return normalize(items, parts.union(suppliers).select("node", null.alias("x"), null.alias("y")))


def proximity(spark: SparkSession, sf_dir: str, neighbours: int = 3) -> RoadNetwork:
    """Embeddings joined to their nearest by integer squared distance of the components times 1000, made undirected."""
    e = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("node"), F.transform("embedding", lambda v: F.floor(v.cast("double") * 1000)).alias("q"))
    near = stored(nearest(e, neighbours))  # the edges are read twice, once to check them
    edges = near.select(F.col("node").alias("a"), F.col("other").alias("b"), (1 + F.floor(F.sqrt("sq"))).cast("bigint").alias("w"))
    nodes = e.select("node", F.get("q", F.lit(0)).cast("double").alias("x"), F.get("q", F.lit(1)).cast("double").alias("y"))
    return normalize(edges, nodes)


def toy(spark: SparkSession) -> RoadNetwork:
    """Twelve nodes in two parts: {1..6} and {10..14}."""
    text = "1 6 4 · 3 6 5 · 2 3 6 · 3 4 3 · 2 5 20 · 4 13 1 · 5 13 1 · 1 10 4 · 10 11 1 · 2 11 3 · 10 12 2 · 3 12 3 · 10 13 12 · 1 14 2 · 3 14 11"
    return normalize(spark.createDataFrame([tuple(map(int, e.split())) for e in text.split("·")], "a bigint, b bigint, w bigint"))


def grid(spark: SparkSession, side: int = 20) -> RoadNetwork:
    """A square grid of unit weights, full of ties."""
    n = spark.range(side * side).select(F.col("id").alias("node"), (F.col("id") % side).cast("double").alias("x"), F.expr(f"cast(id div {side} as double)").alias("y"))
    one = F.lit(1).cast("bigint").alias("w")
    east = n.filter(F.col("x") < side - 1).select(F.col("node").alias("a"), (F.col("node") + 1).alias("b"), one)
    south = n.filter(F.col("y") < side - 1).select(F.col("node").alias("a"), (F.col("node") + side).alias("b"), one)
    return RoadNetwork(n, east.union(south))


def street_tags(spark: SparkSession, sf_dir: str, kinds: str = "segment nation region") -> DataFrame:
    """(keyword, node) of street: market segment, nation, region, order priority and order status of the customer."""
    c = table(spark, sf_dir, "customer")
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    orders = table(spark, sf_dir, "orders")
    with_nation = c.join(nation, c.c_nationkey == nation.n_nationkey)
    made = {
        "segment": lambda: c.select(F.col("c_mktsegment").alias("keyword"), F.col("c_custkey").alias("node")),
        "nation": lambda: with_nation.select(F.col("n_name").alias("keyword"), F.col("c_custkey").alias("node")),
        "region": lambda: with_nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("r_name").alias("keyword"), F.col("c_custkey").alias("node")),
        "priority": lambda: orders.select(F.col("o_orderpriority").alias("keyword"), F.col("o_custkey").alias("node")).distinct(),
        "status": lambda: orders.select(F.concat(F.lit("status_"), "o_orderstatus").alias("keyword"), F.col("o_custkey").alias("node")).distinct(),
    }
    tags = [made[k]() for k in kinds.split()]
    out = tags[0]
    for t in tags[1:]:
        out = out.unionAll(t)
    return out


def vocab(net: RoadNetwork, keywords: int = 40, holders: int = 100) -> DataFrame:
    """(keyword, node): v0, v1, ... each on the `holders` nodes of least md5('J:node'). A top-k for each keyword, kept by partial
    aggregation in every task, so no keyword x node product is shuffled."""
    k = net.nodes.sparkSession.range(keywords).select(F.col("id").cast("int").alias("j"))
    ranked = net.nodes.select("node").crossJoin(F.broadcast(k)).select("j", "node", F.md5(F.concat_ws(":", "j", "node").cast("binary")).alias("h"))
    top = ranked.withColumn("k", F.row_number().over(Window.partitionBy("j").orderBy("h", "node"))).filter(F.col("k") <= holders)
    return top.select(F.concat(F.lit("v"), "j").alias("keyword"), "node")


def vocab_draws(spark: SparkSession, n: int, keywords: int, holders: int = 100, seed: int = 1) -> DataFrame:
    """The same shape at scale: `holders` seeded draws of node ids 0..n-1 for each keyword, repeats dropped."""
    pick = F.pmod(F.xxhash64(F.lit(seed), "id", "d"), F.lit(n))
    return spark.range(keywords).select("id", F.explode(F.sequence(F.lit(0), F.lit(holders - 1))).alias("d")).select(F.concat(F.lit("v"), "id").alias("keyword"), pick.alias("node")).distinct()


def doc_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(keyword, node): the ASCII words of document d tag node d, where there is such a customer."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("node"), "text")
    docs = docs.join(table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("node")), "node", "left_semi")
    return docs.select(F.explode(F.array_distinct(ascii_tokens(F.col("text")))).alias("keyword"), "node").distinct()


def supply_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(keyword, node) of supply: a part's type, brand and the words of its name; a supplier's nation."""
    part = table(spark, sf_dir, "part").withColumn("node", 2 * F.col("p_partkey"))
    words = part.select(F.explode(F.split("p_name", " ")).alias("keyword"), "node").filter("keyword <> ''")
    s = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    made = [part.select(F.col("p_type").alias("keyword"), "node"), part.select(F.col("p_brand").alias("keyword"), "node"), words, s.select(F.col("n_name").alias("keyword"), (2 * F.col("s_suppkey") + 1).alias("node"))]
    return made[0].unionAll(made[1]).unionAll(made[2]).unionAll(made[3]).distinct()


def proximity_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.concat(F.lit("label_"), "label").alias("keyword"), F.col("vec_id").alias("node"))
