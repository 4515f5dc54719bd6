"""Methods without an index: a whole-network search for each keyword, and the frontier loop."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .network import Adjacency, Csr, RoadNetwork
from .paths import frontier, reach
from .query import InvalidRequest


def _common(found: DataFrame, k: int) -> DataFrame:
    """Rows of the nodes that all k keywords reach. A node's rows, one a keyword, meet in one shuffle, so `found` is computed once."""
    met = found.groupBy("node").agg(F.collect_list(F.struct("keyword", "dist", "holder")).alias("rows"))
    return met.filter(F.size("rows") == k).select("node", F.inline("rows"))


def _words(keywords: list[str], r: int) -> list[str]:
    if not keywords or r < 0:
        raise InvalidRequest("keywords and a radius of 0 or more")
    return sorted(set(keywords))


def share(net: RoadNetwork):
    """The network's arrays, broadcast to every worker (refused above a size limit); share once for many queries."""
    csr = net.csr()
    return net.nodes.sparkSession.sparkContext.broadcast((csr.ids, csr.offs, csr.nbr, csr.wt))


def unindexed(net: RoadNetwork, inverted: DataFrame, keywords: list[str], r: int, splits: int = 1, shared=None) -> DataFrame:
    """(node, keyword, dist, holder): the whole network at every worker, one worker a keyword searches its range, and a reduce
    phase intersects. splits > 1 cuts each keyword's postings into that many searches, whose least distances are merged."""
    words = _words(keywords, r)
    shared = shared or share(net)

    def search(key, rows: pd.DataFrame) -> pd.DataFrame:
        csr = Csr(*shared.value)
        holders = np.sort(rows["node"].to_numpy(np.int64))
        seeds = [(0, h, u) for h, u in zip(holders.tolist(), csr.local(holders).tolist())]
        found = reach(Adjacency(csr.offs, csr.nbr, csr.wt), seeds, r)
        return pd.DataFrame([(key[0], int(csr.ids[u]), d, h) for u, (d, h) in found.items()], columns=["keyword", "node", "dist", "holder"])

    rows = inverted.filter(F.col("keyword").isin(words)).select("keyword", "node").withColumn("salt", F.pmod(F.xxhash64("node"), F.lit(splits)))
    found = rows.groupBy("keyword", "salt").applyInPandas(search, "keyword string, node bigint, dist bigint, holder bigint")
    if splits > 1:
        found = found.groupBy("keyword", "node").agg(F.min(F.struct("dist", "holder")).alias("m")).select("keyword", "node", "m.dist", "m.holder")
    return _common(found, len(words))


def by_frontier(net: RoadNetwork, inverted: DataFrame, keywords: list[str], r: int) -> DataFrame:
    """The same rows for networks larger than a worker."""
    words = _words(keywords, r)
    seeds = inverted.filter(F.col("keyword").isin(words)).select("keyword", "node", F.lit(0).cast("bigint").alias("dist"), F.col("node").alias("holder"))
    return _common(frontier(net.arcs(), seeds, ["keyword"], r, payload=True), len(words))


def brute(nodes: list[int], edges: list[tuple[int, int, int]], tags: list[tuple[str, int]], keywords: list[str], r: int) -> set[tuple]:
    """(node, keyword, dist, holder) by relaxation until nothing changes, for tests."""
    arcs = [(a, b, w) for a, b, w in edges] + [(b, a, w) for a, b, w in edges]
    best: dict[tuple[str, int], tuple[int, int]] = {}
    words = set(keywords)
    for k, n in tags:
        if k in words and (0, n) < best.get((k, n), (1 << 62, 0)):
            best[k, n] = (0, n)
    moved = True
    while moved:
        moved = False
        for k in words:
            for a, b, w in arcs:
                if (k, a) in best:
                    d, h = best[k, a]
                    if d + w <= r and (d + w, h) < best.get((k, b), (1 << 62, 0)):
                        best[k, b] = (d + w, h)
                        moved = True
    return {(n, k, *best[k, n]) for n in nodes for k in words if all((x, n) in best for x in words)}
