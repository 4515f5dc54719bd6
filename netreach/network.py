"""Weighted undirected networks."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class InvalidNetwork(ValueError):
    """A weight that is not positive, or a null end."""


@dataclass(frozen=True)
class Csr:
    """Arcs both ways by local index: ids ascending, offs, nbr, wt."""

    ids: np.ndarray
    offs: np.ndarray
    nbr: np.ndarray
    wt: np.ndarray

    @classmethod
    def of(cls, ids: np.ndarray, a: np.ndarray, b: np.ndarray, w: np.ndarray) -> Csr:
        ids = np.unique(ids)
        u, v = np.searchsorted(ids, np.r_[a, b]), np.searchsorted(ids, np.r_[b, a])
        order = np.argsort(u, kind="stable")
        return cls(ids, np.searchsorted(u[order], np.arange(len(ids) + 1)), v[order], np.r_[w, w][order])

    def local(self, ids: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ids, ids)


class Adjacency(dict):
    """node -> [(weight, neighbour)], lightest first, made from a Csr's arrays when a search first meets the node, so that a search
    costs what it reaches and not what the network holds."""

    def __init__(self, offs, nbr, wt):
        self.offs, self.nbr, self.wt = offs, nbr, wt

    def __missing__(self, u: int) -> list[tuple[int, int]]:
        a, b = self.offs[u], self.offs[u + 1]
        made = self[u] = sorted(zip(self.wt[a:b].tolist(), self.nbr[a:b].tolist()))
        return made


def arrays(df: DataFrame) -> list[np.ndarray]:
    """The columns, all of numbers, on the driver. Always by Arrow: where a session leaves it out of toPandas, every row would be
    a Python object, about ten times the bytes."""
    table = df.toArrow()
    return [table.column(c).to_numpy() for c in df.columns]


CSR_BYTES = 1 << 30  #: larger graphs are not brought to the driver and one worker; Spark's own limit on results is as much


@dataclass(frozen=True)
class RoadNetwork:
    """nodes(node bigint, x double?, y double?), edges(a bigint, b bigint, w bigint) with a < b and w > 0."""

    nodes: DataFrame
    edges: DataFrame

    def arcs(self) -> DataFrame:
        """(u, v, w), both ways."""
        e = self.edges
        return e.select(F.col("a").alias("u"), F.col("b").alias("v"), "w").unionAll(e.select(F.col("b").alias("u"), F.col("a").alias("v"), "w"))

    def csr(self, limit: int = CSR_BYTES) -> Csr:
        """The whole network on the driver, refused above a size limit."""
        n, m = self.nodes.count(), self.edges.count()
        if 24 * n + 32 * m > limit:  # with the node's part
            raise MemoryError(f"{n} nodes and {m} edges exceed the limit for one worker; use the halo or frontier methods")
        return Csr.of(*arrays(self.nodes.select("node")), *arrays(self.edges.select("a", "b", "w")))


def check(edges: DataFrame) -> None:
    bad = edges.filter("a is null or b is null or w is null or w <= 0").limit(1).collect()
    if bad:
        raise InvalidNetwork(f"an edge needs two ends and a positive weight, not {bad[0].asDict()}")


def normalize(edges: DataFrame, nodes: DataFrame | None = None, scale: float | None = None) -> RoadNetwork:
    """One undirected row a < b for each pair: the least of parallel weights, no loops. Nodes default to the edges' ends.
    scale turns double weights into integers, which keep ties exact."""
    w = F.round(F.col("w") * scale) if scale else F.col("w")
    edges = edges.select(F.col("a").cast("bigint").alias("a"), F.col("b").cast("bigint").alias("b"), w.cast("bigint").alias("w"))
    check(edges)
    tidy = edges.filter("a <> b").groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.min("w").alias("w"))
    if nodes is None:
        ends = edges.select(F.col("a").alias("node")).union(edges.select("b")).distinct()
        nodes = ends.select("node", F.lit(None).cast("double").alias("x"), F.lit(None).cast("double").alias("y"))
    return RoadNetwork(nodes.select("node", *[F.col(c).cast("double") if c in nodes.columns else F.lit(None).cast("double").alias(c) for c in "xy"]), tidy)


def tile(net: RoadNetwork, copies: int) -> RoadNetwork:
    """The network `copies` times over, side by side. With coordinates each copy lies east of the one before and is joined to it
    along the column between them, from each node of the greatest x to that of the least x at the same y; without, the copy's
    greatest node is joined to the next one's least. Edges between copies weigh 1000."""
    low, high, west, east = net.nodes.agg(F.min("node"), F.max("node"), F.min("x"), F.max("x")).first()
    step, wide = high - low + 1, 0 if west is None else east - west + 1
    k = net.nodes.sparkSession.range(copies).select(F.col("id").alias("k"))
    nodes = net.nodes.crossJoin(F.broadcast(k)).select((F.col("node") + F.col("k") * step).alias("node"), (F.col("x") + F.col("k") * wide).alias("x"), "y")
    edges = net.edges.crossJoin(F.broadcast(k)).select((F.col("a") + F.col("k") * step).alias("a"), (F.col("b") + F.col("k") * step).alias("b"), "w")
    if west is None:
        ends = net.nodes.sparkSession.createDataFrame([(high, low)], "a bigint, b bigint")
    else:
        ends = net.nodes.filter(F.col("x") == east).select(F.col("node").alias("a"), "y").join(net.nodes.filter(F.col("x") == west).select(F.col("node").alias("b"), "y"), "y").select("a", "b")
    seams = ends.crossJoin(F.broadcast(k.filter(F.col("k") < copies - 1))).select((F.col("a") + F.col("k") * step).alias("a"), (F.col("b") + (F.col("k") + 1) * step).alias("b"), F.lit(1000).cast("bigint").alias("w"))
    return RoadNetwork(nodes, edges.unionAll(seams))
