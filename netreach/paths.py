"""Shortest-path kernels on local index arrays, and the frontier loop on DataFrames."""

from __future__ import annotations

from heapq import heappop, heappush

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .network import Adjacency
from .session import Scratch

TIE_RULES = ("all", "some", "none")


def portal_search(adjacent: Adjacency, inside: bytes, source: int, limit: int | None, tie_rule: str = "all") -> list[tuple[int, int, bool]]:
    """(node, dist, clean) for every node within limit of a portal of the part that `inside` marks.

    clean: the portal is first-touch for the node, i.e. of the shortest paths between them all ("all") or at least one
    ("some") meet no other node of the part before the node itself; "none" calls every node clean. Weights are positive, so
    all tight predecessors of a node settle before it and hand it their verdict.
    """
    dist, spoilt, done, out = {source: 0}, {source: False}, set(), []
    heap = [(0, source)]
    while heap:
        d, u = heappop(heap)
        if u in done:
            continue
        done.add(u)
        out.append((u, d, tie_rule == "none" or not spoilt[u]))
        hands_on = spoilt[u] or (inside[u] and u != source)
        for w, v in adjacent[u]:
            nd = d + w
            if limit is not None and nd > limit:
                break
            old = dist.get(v)
            if old is None or nd < old:
                dist[v], spoilt[v] = nd, hands_on
                heappush(heap, (nd, v))
            elif nd == old and v not in done:
                spoilt[v] = (spoilt[v] or hands_on) if tie_rule == "all" else (spoilt[v] and hands_on)
    return out


def reach(adjacent: Adjacency, seeds: list[tuple[int, int, int]], r: int) -> dict[int, tuple[int, int]]:
    """node -> (dist, holder) within r of seeds (dist, holder, node); of holders at the same distance the least."""
    heap = [s for s in seeds if s[0] <= r]
    heap.sort()
    found: dict[int, tuple[int, int]] = {}
    while heap:
        d, h, u = heappop(heap)
        if u in found:
            continue
        found[u] = (d, h)
        for w, v in adjacent[u]:
            nd = d + w
            if nd > r:
                break
            if v not in found:
                heappush(heap, (nd, h, v))
    return found


ARCS = 1 << 18  #: arcs that spread looks at together, about


def spread(offs: np.ndarray, nbr: np.ndarray, wt: np.ndarray, seeds: tuple[np.ndarray, np.ndarray, np.ndarray], r: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(nodes, dist, holder) that reach finds, from seeds (dist, holder, node) as arrays; holders are small numbers, in the order
    of their ids. Rounds of array operations over the nearest of the nodes that still have to hand on what they got: for searches
    that cover much of a network, without an object for each arc. A round takes the nodes within an eighth of the heaviest weight
    of the nearest one, so that few are taken more than once."""
    n = len(offs) - 1
    m = max(n, int(seeds[1].max(initial=0)) + 1)
    if (r + 1) * m >= 1 << 62:
        raise OverflowError("the radius times the number of nodes does not fit 62 bits")
    near = seeds[0] <= r
    best = np.full(n, 1 << 62, np.int64)  # dist * m + holder, which orders by distance, then holder
    np.minimum.at(best, seeds[2][near], seeds[0][near] * m + seeds[1][near])
    wait = np.unique(seeds[2][near])
    light, step = (int(wt.min()), max(1, min(r, int(wt.max())) // 8)) if len(wt) else (r + 1, 1)
    while len(wait):
        dist = best[wait] // m
        now = dist < dist.min() + step
        front, wait = wait[now & (dist + light <= r)], [wait[~now]]
        ends = np.cumsum(offs[front + 1] - offs[front])
        cuts = np.unique(np.r_[0, np.searchsorted(ends, np.arange(ARCS, ends[-1] if len(ends) else 0, ARCS), side="right"), len(front)])
        for a, b in zip(cuts[:-1], cuts[1:]):
            some = front[a:b]
            degree = (offs[some + 1] - offs[some]).astype(np.int64)
            arc = np.arange(degree.sum()) + np.repeat(offs[some] - np.cumsum(degree) + degree, degree)
            arc_fits = wt[arc] <= r  # before the product, which heavier arcs might overflow
            arc, key = arc[arc_fits], np.repeat(best[some], degree)[arc_fits]
            far, key = nbr[arc], key + wt[arc].astype(np.int64) * m
            better = (key < (r + 1) * m) & (key < best[far])
            far = far[better]
            np.minimum.at(best, far, key[better])
            wait.append(far)
        wait = np.unique(np.concatenate(wait))
    nodes = np.flatnonzero(best < 1 << 62)
    return nodes, best[nodes] // m, best[nodes] % m


def frontier(arcs: DataFrame, seeds: DataFrame, keys: list[str], limit: int | None, payload: bool = False) -> DataFrame:
    """(keys..., node, dist[, holder]): least distance from the seeds of each key, within limit.

    Label-correcting rounds: only the rows that the last round improved are joined to the arcs. The number of rounds is that of
    the edges on the longest of the shortest paths within the limit. payload: seeds carry a holder, of which the least at the
    least distance stays.
    """
    cols = [*keys, "node", "dist", *(["holder"] if payload else [])]
    least = F.min(F.struct("dist", "holder") if payload else F.struct("dist")).alias("m")
    tidy = lambda df: df.groupBy(*keys, "node").agg(least).select(*keys, "node", *[F.col(f"m.{c}").alias(c) for c in cols[len(keys) + 1 :]])
    scratch = Scratch(arcs.sparkSession)
    arcs = scratch.keep(arcs)
    front = scratch.keep(tidy(seeds.select(*cols)))
    deltas = [front]  # each round's rows beat those before, so the least of all is what stands
    value = F.struct(*cols[len(keys) + 1 :])
    while not front.isEmpty():
        step = front.join(arcs, F.col("node") == F.col("u")).select(*keys, F.col("v").alias("node"), (F.col("dist") + F.col("w")).alias("dist"), *(["holder"] if payload else []))
        if limit is not None:
            step = step.filter(F.col("dist") <= limit)
        old = scratch.read(deltas).groupBy(*keys, "node").agg(F.min(value).alias("old"))
        front = scratch.keep(tidy(step).join(old, [*keys, "node"], "left").filter(F.col("old").isNull() | (value < F.col("old"))).select(*cols))
        deltas.append(front)
    return scratch.finish(tidy(scratch.read(deltas)))
