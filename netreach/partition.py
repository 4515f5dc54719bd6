"""Node partitions, portals, and partition quality."""

from __future__ import annotations

import math
import random
from collections import deque

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .network import RoadNetwork
from .session import stored as cut


def blocks(net: RoadNetwork, px: int, py: int) -> DataFrame:
    """px x py rectangles of a lattice whose nodes carry integer x and y."""
    n, wide = net.nodes.agg(F.count("*"), F.max("x")).first()
    width = int(wide) + 1
    height = math.ceil(n / width)
    column = F.floor(F.col("x") * px / width)
    return net.nodes.select("node", (column * py + F.least(F.lit(py - 1), F.floor(F.col("y") * py / height))).cast("int").alias("part"))


def hashed(net: RoadNetwork, n_parts: int) -> DataFrame:
    """Parts by the first 32 bits of the id's md5, which any SQL engine can repeat."""
    head = F.conv(F.substring(F.md5(F.col("node").cast("string")), 1, 8), 16, 10).cast("bigint")
    return net.nodes.select("node", F.pmod(head, F.lit(n_parts)).cast("int").alias("part"))


def ranged(net: RoadNetwork, n_parts: int) -> DataFrame:
    """Equal ranges of ids, by their extent: a narrow projection, no global sort."""
    low, high = net.nodes.agg(F.min("node"), F.max("node")).first()
    return net.nodes.select("node", F.floor((F.col("node") - low) * n_parts / (high - low + 1)).cast("int").alias("part"))


def bisect(net: RoadNetwork, n_parts: int) -> DataFrame:
    """Recursive coordinate bisection into n_parts (a power of two): every cell is cut at the exact median of x, then of y, and
    so on; nodes at the median go low."""
    levels = int(math.log2(n_parts))
    if 1 << levels != n_parts:
        raise ValueError("bisection makes a power of two of parts")
    cells = net.nodes.select("node", "x", "y", F.lit(0).alias("part"))
    for level in range(levels):
        axis = "xy"[level % 2]
        medians = cells.groupBy("part").agg(F.percentile(axis, F.lit(0.5)).alias("median"))
        cells = cells.join(F.broadcast(medians), "part").select("node", "x", "y", (2 * F.col("part") + (F.col(axis) > F.col("median")).cast("int")).alias("part"))
    return cells.select("node", "part")


def cross_edges(net: RoadNetwork, pmap: DataFrame) -> DataFrame:
    """(a, b, w, pa, pb) of edges whose ends lie in different parts."""
    pa = pmap.select(F.col("node").alias("a"), F.col("part").alias("pa"))
    pb = pmap.select(F.col("node").alias("b"), F.col("part").alias("pb"))
    return net.edges.join(pa, "a").join(pb, "b").filter("pa <> pb").select("a", "b", "w", "pa", "pb")


def portals(net: RoadNetwork, pmap: DataFrame) -> DataFrame:
    """(part, node) of the ends of cross edges."""
    c = cross_edges(net, pmap)
    return c.select(F.col("pa").alias("part"), F.col("a").alias("node")).union(c.select("pb", "b")).distinct()


def _grow(adjacent: dict[int, dict[int, int]], weight: dict[int, int], n_parts: int, most: float, rng: random.Random) -> dict[int, int]:
    """Regions grown breadth-first from spread-out seeds on a small graph; the lightest region with a frontier grows next."""
    nodes = list(adjacent)
    seeds, hops = [rng.choice(nodes)], {}
    for _ in range(n_parts - 1):
        hops, queue = dict.fromkeys(seeds, 0), deque(seeds)
        while queue:
            u = queue.popleft()
            for v in adjacent[u]:
                if v not in hops:
                    hops[v] = hops[u] + 1
                    queue.append(v)
        apart = [u for u in nodes if u not in hops]
        seeds.append(rng.choice(apart) if apart else max((u for u in nodes if u not in seeds), key=lambda u: (hops[u], u), default=seeds[0]))
    part, load = {}, [0] * n_parts
    fronts = [deque([s]) for s in seeds]
    while len(part) < len(nodes):
        open_parts = [p for p in range(n_parts) if fronts[p]]
        if not open_parts:
            fronts[min(range(n_parts), key=load.__getitem__)].append(next(u for u in nodes if u not in part))
            continue
        p = min(open_parts, key=load.__getitem__)
        u = fronts[p].popleft()
        if u in part:
            continue
        if load[p] + weight[u] > most and min(load) != load[p]:
            fronts[p].clear()
            fronts[min(range(n_parts), key=load.__getitem__)].append(u)
            continue
        part[u] = p
        load[p] += weight[u]
        fronts[p].extend(sorted((v for v in adjacent[u] if v not in part), key=lambda v: -adjacent[u][v]))
    return part


def _settle(adjacent: dict, weight: dict, part: dict, n_parts: int, most: float, passes: int = 8) -> int:
    """Greedy moves of boundary nodes on the small graph, first to mend the balance, then to cut less; the cut that is left."""
    load = [0] * n_parts
    for u, p in part.items():
        load[p] += weight[u]
    for _ in range(passes):
        moved = 0
        for u in sorted(part, key=lambda u: weight[u]):
            p = part[u]
            pull: dict[int, int] = {}
            for v, w in adjacent[u].items():
                pull[part[v]] = pull.get(part[v], 0) + w
            choice = [(g - pull.get(p, 0), -load[q], q) for q, g in pull.items() if q != p and load[q] + weight[u] <= most]
            if load[p] > most and not choice:
                q = min(range(n_parts), key=load.__getitem__)
                choice = [(pull.get(q, 0) - pull.get(p, 0), -load[q], q)] if q != p else []
            if choice and (max(choice)[0] > 0 or load[p] > most):
                q = max(choice)[2]
                load[p], load[q], part[u] = load[p] - weight[u], load[q] + weight[u], q
                moved += 1
        if not moved:
            break
    return sum(w for u in adjacent for v, w in adjacent[u].items() if u < v and part[u] != part[v])


DRIVER_MOST = 250_000  #: nodes of a coarse graph that the driver splits; edges may be eight times as many


def multilevel(net: RoadNetwork, n_parts: int, seed: int = 1, imbalance: float = 1.03, restarts: int = 8, small: int = 50, rounds: int = 2, driver_nodes: int = 4096) -> DataFrame:
    """pmap by coarsening, an initial split and refinement.

    Coarsen: mutually heaviest neighbours merge (edge weight here is the number of edges merged), until small * n_parts nodes
    (or driver_nodes, if more) are left or a level shrinks by less than a tenth; merged nodes stay light enough for balance. Split: the coarsest graph
    goes to the driver, where regions grow from spread seeds, several times over. Refine: level by level boundary nodes move
    to the part that they have more edges to, up and down in turns, while the target keeps below its cap.
    """
    if n_parts == 1:
        return net.nodes.select("node", F.lit(0).alias("part"))
    n = net.nodes.count()
    most = imbalance * n / n_parts
    heavy = max(1.0, 1.5 * n / (20 * n_parts))
    level = cut(net.nodes.select(F.col("node").alias("id"), F.lit(1).cast("bigint").alias("size")))
    links = cut(net.edges.select("a", "b", F.lit(1).cast("bigint").alias("c")))
    levels, size = [], n
    both = lambda e: e.select(F.col("a").alias("u"), F.col("b").alias("v"), "c").unionAll(e.select(F.col("b").alias("u"), F.col("a").alias("v"), "c"))
    while size > max(small * n_parts, driver_nodes):
        mate = level.select(F.col("id").alias("merged"), F.col("id").alias("into")).limit(0)
        free = level
        for k in range(2):
            near = both(links).join(free.select(F.col("id").alias("u"), F.col("size").alias("su")), "u").join(free.select(F.col("id").alias("v"), F.col("size").alias("sv")), "v").filter(F.col("su") + F.col("sv") <= heavy)
            order = F.struct("c", -(F.col("su") + F.col("sv")), F.xxhash64(F.lit(seed + k), F.least("u", "v"), F.greatest("u", "v")), F.greatest("u", "v"))
            best = cut(near.groupBy("u").agg(F.max_by("v", order).alias("v")))
            pairs = best.join(best.select(F.col("u").alias("v"), F.col("v").alias("u")), ["u", "v"]).filter("u < v")
            pairs = cut(pairs.select(F.col("v").alias("merged"), F.col("u").alias("into")))
            mate = mate.unionAll(pairs)
            free = cut(free.join(pairs.select(F.explode(F.array("merged", "into")).alias("id")), "id", "left_anti"))
        up = cut(level.join(mate.withColumnRenamed("merged", "id"), "id", "left").select("id", "size", F.coalesce("into", "id").alias("up")))
        above = up.groupBy("up").agg(F.sum("size").alias("size")).select(F.col("up").alias("id"), "size")
        move = lambda end: up.select(F.col("id").alias(end), F.col("up").alias(f"{end}_up"))  # noqa: E731, B023
        merged = links.join(move("a"), "a").join(move("b"), "b").filter("a_up <> b_up").groupBy(F.least("a_up", "b_up").alias("a"), F.greatest("a_up", "b_up").alias("b")).agg(F.sum("c").alias("c"))
        levels.append((level, links, up.select("id", "up")))
        level, links = cut(above), cut(merged)
        before, size = size, level.count()
        if size > 0.9 * before:
            break
    if size > DRIVER_MOST or links.count() > 8 * DRIVER_MOST:
        raise MemoryError(f"the network does not coarsen below {size} nodes, which are too many for the driver; use bisect, ranged or hashed parts")
    weight = {r["id"]: r["size"] for r in level.collect()}
    adjacent: dict[int, dict[int, int]] = {u: {} for u in sorted(weight)}
    for r in links.collect():
        adjacent[r["a"]][r["b"]] = adjacent[r["b"]][r["a"]] = r["c"]
    rng, best = random.Random(seed), None
    for _ in range(restarts):
        part = _grow(adjacent, weight, n_parts, most, rng)
        lost = _settle(adjacent, weight, part, n_parts, most)
        loads: dict[int, int] = {}
        for u, p in part.items():
            loads[p] = loads.get(p, 0) + weight[u]
        key = (max(loads.values()) > most, lost)
        if best is None or key < best[0]:
            best = (key, part)
    spark = net.nodes.sparkSession
    pmap = spark.createDataFrame(list(best[1].items()), "id bigint, part int")
    for fine, fine_links, up in reversed(levels):
        pmap = cut(up.join(pmap.withColumnRenamed("id", "up"), "up").join(fine, "id").select("id", "size", "part"))
        for k in range(2 * rounds):
            pmap = _refine(pmap, both(fine_links), most, up=k % 2 == 0)
        pmap = pmap.select("id", "part")
    return pmap.select(F.col("id").alias("node"), "part")


def _refine(pmap: DataFrame, arcs: DataFrame, most: float, up: bool) -> DataFrame:
    """One round of moves between parts, all in one direction of part numbers, best gain first while the target has room."""
    there = pmap.select(F.col("id").alias("v"), F.col("part").alias("to"))
    pulls = arcs.join(there, "v").groupBy("u", "to").agg(F.sum("c").alias("pull")).withColumnRenamed("u", "id").join(pmap, "id")
    own = F.sum(F.when(F.col("to") == F.col("part"), F.col("pull")).otherwise(0)).over(Window.partitionBy("id"))
    gains = pulls.withColumn("gain", F.col("pull") - own).filter((F.col("to") > F.col("part")) if up else (F.col("to") < F.col("part"))).filter("gain > 0")
    wish = gains.groupBy("id", "part", "size").agg(F.max_by("to", F.struct("gain", -F.col("to"))).alias("to"), F.max("gain").alias("gain"))
    load = pmap.groupBy("part").agg(F.sum("size").alias("load")).select(F.col("part").alias("to"), "load")
    queue = Window.partitionBy("to").orderBy(F.desc("gain"), "id").rowsBetween(Window.unboundedPreceding, 0)
    moves = wish.join(F.broadcast(load), "to").withColumn("after", F.col("load") + F.sum("size").over(queue)).filter(F.col("after") <= most).select("id", "to")
    return cut(pmap.join(moves, "id", "left").select("id", "size", F.coalesce("to", "part").alias("part")))
