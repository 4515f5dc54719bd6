"""Group keyword range queries, and distances by way of the index."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import PortalIndex, pack, packed_seeds, seed_table
from .network import Adjacency, RoadNetwork
from .paths import reach, spread


class InvalidRequest(ValueError):
    """No keyword, or a negative radius."""


class RadiusExceedsIndex(InvalidRequest):
    """The radius is greater than the cap that the index was built with."""


@dataclass(frozen=True)
class Request:
    query_id: int
    keywords: tuple[str, ...]
    r: int

    def __post_init__(self):
        if not self.keywords or any(not k for k in self.keywords):
            raise InvalidRequest("a request needs a keyword")
        if self.r is None or self.r < 0:
            raise InvalidRequest("the radius is 0 or more")
        object.__setattr__(self, "keywords", tuple(dict.fromkeys(self.keywords)))


RESULT = "query_id bigint, part int, node bigint, keyword string, dist bigint, holder bigint"
COUNTERS = "query_id bigint, part int, seeds bigint, settled bigint, arcs bigint, results bigint"


MANY = 4096  #: seeds from which on a part's search may go by arrays


class _Part:
    """A part's graph and the seeds of some keywords, as their rows come in."""

    def __init__(self, part: int):
        self.part, self.ids, self.seeds = part, None, {}

    def take(self, row) -> None:
        if row.keyword:
            self.seeds[row.keyword] = (row.seed_dist, row.seed_holder, row.seed_node)
        else:
            self.ids, self.offs, self.adjacent = row.ids, row.offs, Adjacency(row.offs, row.nbr, row.wt)
            self.graph = row.offs, row.nbr, row.wt

    def expand(self, keyword: str, r: int) -> dict[int, tuple[int, int]]:
        dist, holder, node = self.seeds[keyword]
        n = int(np.searchsorted(dist, r, side="right"))
        return reach(self.adjacent, list(zip(dist[:n].tolist(), holder[:n].tolist(), np.searchsorted(self.ids, node[:n]).tolist())), r)

    def expanded(self, keyword: str, r: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """expand as arrays (node, dist, holder), by node; by arrays also where the seeds are many of the part's nodes."""
        dist, holder, node = self.seeds[keyword]
        n = int(np.searchsorted(dist, r, side="right"))
        if n < MANY or 8 * n < len(self.ids) or (r + 1) * max(n, len(self.ids)) >= 1 << 62:
            found = self.expand(keyword, r)
            rows = np.array([(u, *found[u]) for u in sorted(found)], np.int64).reshape(-1, 3)
            return rows[:, 0], rows[:, 1], rows[:, 2]
        holders, small = np.unique(holder[:n], return_inverse=True)
        nodes, dist, small = spread(*self.graph, (dist[:n], small, np.searchsorted(self.ids, node[:n])), r)
        return nodes, dist, holders[small]


def _whole(p: _Part) -> _Part:
    if p.ids is None:
        raise ValueError(f"the rows of part {p.part} are not in one task; the fragments need to be saved again")
    return p


def _count_part(p: _Part, requests: list[Request], farthest: dict[str, int]) -> list[tuple]:
    """The work of all requests on one part. Each keyword is expanded once, to the greatest radius asked with it, and a request
    stops at the first of its keywords that the part has no seed for."""
    known: dict[str, dict[int, tuple[int, int]]] = {}
    work: dict[str, int] = {}
    out = []
    for q in requests:
        seeds_of = [(int(np.searchsorted(p.seeds[k][0], q.r, side="right")) if k in p.seeds else 0, k) for k in q.keywords]
        common, settled, arcs = None, 0, 0
        for n, k in sorted(seeds_of):
            if not n:
                common = set()
                break
            if k not in known:
                known[k] = p.expand(k, farthest[k])
                work[k] = int(sum(p.offs[u + 1] - p.offs[u] for u in known[k]))
            settled, arcs = settled + len(known[k]), arcs + work[k]
            mine = {u for u, (d, _) in known[k].items() if d <= q.r}
            common = mine if common is None else common & mine
            if not common:
                break
        out.append((q.query_id, p.part, sum(n for n, _ in seeds_of), settled, arcs, len(common)))
    return out


ROWS = 1 << 18  #: result rows that are made at once, about


def _grouped(requests: list[Request]) -> dict[tuple[str, ...], tuple[np.ndarray, np.ndarray]]:
    """Numbers and radii of the requests for each set of keywords."""
    made: dict[tuple[str, ...], list[tuple[int, int]]] = {}
    for q in requests:
        made.setdefault(tuple(sorted(q.keywords)), []).append((q.query_id, q.r))
    return {words: tuple(np.array(x, np.int64) for x in zip(*asked)) for words, asked in made.items()}


def _answer_part(p: _Part, groups: dict, farthest: dict[str, int]) -> Iterator[pd.DataFrame]:
    """The answers on one part. Each keyword is expanded once, to the greatest radius asked with it. The nodes that a set of keywords
    has in common are sorted by the greatest of their distances once, and a request with these keywords takes those up to its radius."""
    known: dict[str, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}

    def expanded(k: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        if k not in known:
            known[k] = p.expanded(k, farthest[k])
        return known[k]

    for words, (ids, radii) in groups.items():
        most = radii.max()
        if any(k not in p.seeds or p.seeds[k][0][0] > most for k in words):
            continue
        common = None
        for k in sorted(words, key=lambda k: len(p.seeds[k][0])):
            mine = expanded(k)[0]
            common = mine if common is None else np.intersect1d(common, mine, assume_unique=True)
            if not len(common):
                break
        if not len(common):
            continue
        at = [np.searchsorted(known[k][0], common) for k in words]
        dist, holder = (np.stack([known[k][c][i] for k, i in zip(words, at)], 1) for c in (1, 2))
        farther = dist.max(1)
        order = np.argsort(farther, kind="stable")
        node, dist, holder = np.asarray(p.ids)[common[order]], dist[order], holder[order]
        n = np.searchsorted(farther[order], radii, side="right")
        some = np.flatnonzero(n)
        ids, n, k = ids[some], n[some], len(words)
        cuts = [0, *(np.flatnonzero(np.diff(np.cumsum(n) * k // ROWS)) + 1).tolist(), len(n)]
        for a, b in zip(cuts, cuts[1:]):
            m = n[a:b]
            rank = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
            yield pd.DataFrame({"query_id": np.repeat(ids[a:b], m * k), "part": np.int32(p.part), "node": np.repeat(node[rank], k), "keyword": np.tile(np.array(words, object), len(rank)), "dist": dist[rank].ravel(), "holder": holder[rank].ravel()})


def parts_of(batches: Iterator[pd.DataFrame]) -> Iterator[_Part]:
    """The parts of a task's rows, one after the other; no more than one is held."""
    at = None
    for batch in batches:
        for row in batch.itertuples(index=False):
            if at is None or row.part != at.part:
                if at is not None:
                    yield at
                at = _Part(int(row.part))
            at.take(row)
    if at is not None:
        yield at


def _farthest(requests: list[Request]) -> dict[str, int]:
    far: dict[str, int] = {}
    for q in requests:
        for k in q.keywords:
            far[k] = max(far.get(k, 0), q.r)
    return far


def _kernel(requests: list[Request], counters: bool):
    farthest = _farthest(requests)
    columns = [c.split()[0] for c in COUNTERS.split(", ")]
    groups = _grouped(requests)

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts_of(batches):
            yield pd.DataFrame(_count_part(_whole(part), requests, farthest), columns=columns)

    def answer(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts_of(batches):
            yield from _answer_part(_whole(part), groups, farthest)

    return count if counters else answer


def _clock(requests: list[Request]):
    farthest, groups = _farthest(requests), _grouped(requests)

    def seconds(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts_of(batches):
            began = time.perf_counter()
            for _ in _answer_part(_whole(part), groups, farthest):
                pass
            yield pd.DataFrame({"part": [part.part], "seconds": [time.perf_counter() - began]})

    return seconds


def _asked(index: PortalIndex, requests: list[Request]) -> DataFrame:
    """The rows of the fragments that the requests need: the graphs, and the seeds of their keywords where one is near enough."""
    words = sorted({k for q in requests for k in q.keywords})
    near = F.col("keyword").isin(words) & (F.col("least") <= max((q.r for q in requests), default=0))
    columns = ["part", "keyword", "ids", "offs", "nbr", "wt", "seed_dist", "seed_holder", "seed_node"]
    return index.fragments.filter((F.col("keyword") == "") | near).select(*columns)


def _checked(index: PortalIndex, requests: list[Request]) -> None:
    cap = index.config.max_radius
    worst = max((q.r for q in requests), default=0)
    if cap is not None and worst > cap:
        raise RadiusExceedsIndex(f"the index answers up to radius {cap}, not {worst}")


def live_parts(index: PortalIndex, keywords: list[str], r: int) -> list[int]:
    """Parts that have a seed within r for every keyword; at most one number per part reaches the driver."""
    words = sorted(set(keywords))
    near = index.seed.filter(F.col("keyword").isin(words) & (F.col("dist") <= r)).groupBy("part").agg(F.count_distinct("keyword").alias("k"))
    return sorted(x["part"] for x in near.filter(F.col("k") == len(words)).select("part").collect())


def run_many(index: PortalIndex, requests: list[Request], prune: bool = False, slots: int | None = None, counters: bool = False) -> DataFrame:
    """(query_id, part, node, keyword, dist, holder) for each request, node and keyword; or each request's work counters.

    A narrow plan: scan of the fragments, where every part is one file, and one Python stage, no exchange. Parts are dealt out
    to the cluster's cores by the scan; of a part, the graph and the seeds of the keywords asked are read. prune: look up the
    parts that can answer first; the others are not opened. slots: fewer tasks than the scan makes, by coalescing.
    """
    _checked(index, requests)
    fragments = _asked(index, requests)
    if prune:
        parts = sorted({p for q in requests for p in live_parts(index, list(q.keywords), q.r)})
        fragments = fragments.filter(F.col("part").isin(parts))
    if slots:
        fragments = fragments.coalesce(slots)
    return fragments.mapInPandas(_kernel(requests, counters), COUNTERS if counters else RESULT)


def part_seconds(index: PortalIndex, requests: list[Request]) -> DataFrame:
    """(part, seconds): how long the kernel takes over each part, measured in its task without start-up, scan and transfer."""
    _checked(index, requests)
    return _asked(index, requests).mapInPandas(_clock(requests), "part int, seconds double")


def run(index: PortalIndex, keywords: list[str], r: int, on_exceed: str = "error", fallback=None, **options) -> DataFrame:
    """(part, node, keyword, dist, holder) of one query. on_exceed="scan": beyond the index's cap, call fallback(keywords, r)."""
    request = Request(0, tuple(keywords), r)
    try:
        return run_many(index, [request], **options).drop("query_id")
    except RadiusExceedsIndex:
        if on_exceed == "scan" and fallback:
            return fallback(list(request.keywords), r)
        raise


def portal_only(index: PortalIndex, net: RoadNetwork, inverted: DataFrame, keywords: list[str], r: int) -> DataFrame:
    """The query with seeds at portals alone, which misses what holders inside a part reach. Kept to show that these are needed."""
    seed = seed_table(index.entry, inverted.join(index.portals.select("part", "node"), ["part", "node"], "left_anti")).filter("node <> holder")
    return run(replace(index, fragments=pack(net, index.pmap, index.shortcut, seed)), keywords, r)


def seedless(index: PortalIndex, inverted: DataFrame, keywords: list[str], r: int) -> DataFrame:
    """The query without a seed table: entries and postings are joined anew for each query, as a plain reading of the method
    does. An ablation; the same rows."""
    few = inverted.filter(F.col("keyword").isin(sorted(set(keywords))))
    graphs = index.fragments.filter("keyword = ''")
    seeds = packed_seeds(seed_table(index.entry.filter(F.col("dist") <= r), few))
    made = graphs.unionByName(seeds).repartition("part").sortWithinPartitions("part", "keyword")
    return run(replace(index, fragments=made), keywords, r)


COSTS = "set_id bigint, node bigint, dist bigint, holder bigint"


def _search_parts(index: PortalIndex, sets: DataFrame, wanted: DataFrame) -> DataFrame:
    """COSTS of sets(set_id, node) to the nodes of wanted(part, node[, set_id]). Seeds by way of entries and members within the
    part. The packed graphs of the parts with a wanted node meet the seeds, a row for each set, in one shuffle; a task holds
    one graph and one set at a time."""
    if index.config.method == "searched":
        raise ValueError("distances need the entries of portals, which an index with searched seeds does not have")
    own = "set_id" in wanted.columns
    entries = index.entry.filter("node <> portal").join(sets, "node").select("part", "set_id", F.col("portal").alias("seed"), "dist", F.col("node").alias("holder"))
    inside = sets.join(index.pmap, "node").select("part", "set_id", F.col("node").alias("seed"), F.lit(0).cast("bigint").alias("dist"), F.col("node").alias("holder"))
    least = entries.unionByName(inside).groupBy("part", "set_id", "seed").agg(F.min(F.struct("dist", "holder")).alias("m"))
    least = least.groupBy("part", "set_id").agg(F.collect_list(F.struct("m.dist", "m.holder", "seed")).alias("s"))
    empty, none32, none = F.lit(None).cast("array<bigint>"), F.lit(None).cast("array<int>"), F.lit(0).cast("bigint")
    targets = wanted.groupBy("part", *["set_id"] * own).agg(F.collect_set("node").alias("want"))
    if own:  # rows of seeds carry what is asked of their set
        least, first = least.join(targets, ["part", "set_id"]), None
    else:
        least, first = least.withColumn("want", empty), targets
    columns = lambda kind, k, ids, offs, nbr, wt, want: ["part", F.lit(kind).alias("kind"), k.alias("set_id"), ids.alias("ids"), offs.alias("offs"), nbr.alias("nbr"), wt.alias("wt"), want.alias("want")]
    rows = least.select(*columns(2, F.col("set_id"), F.col("s.seed"), none32, none32, F.col("s.dist"), F.col("want")), F.col("s.holder").alias("holder"))
    live = targets.select("part").distinct()
    graphs = index.fragments.filter("keyword = ''").join(live, "part", "left_semi")
    rows = rows.unionByName(graphs.select(*columns(0, none, F.col("ids"), F.col("offs"), F.col("nbr"), F.col("wt"), empty), empty.alias("holder")))
    if first is not None:
        rows = rows.join(live, "part", "left_semi").unionByName(first.select(*columns(1, none, empty, none32, none32, empty, F.col("want")), empty.alias("holder")))
    cap = index.config.max_radius if index.config.max_radius is not None else 1 << 62

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        part, ids, adjacent, all_want = None, None, None, None
        for batch in batches:
            for row in batch.itertuples(index=False):
                if row.kind == 0:
                    part, ids, adjacent, all_want = row.part, row.ids, Adjacency(row.offs, row.nbr, row.wt), None
                elif row.kind == 1:
                    all_want = row.want
                elif row.part == part:
                    found = reach(adjacent, list(zip(row.wt.tolist(), row.holder.tolist(), np.searchsorted(ids, row.ids).tolist())), cap)
                    want = np.searchsorted(ids, np.sort(all_want if row.want is None else row.want)).tolist()
                    yield pd.DataFrame([(int(row.set_id), int(ids[u]), *found[u]) for u in want if u in found], columns=["set_id", "node", "dist", "holder"])

    return rows.repartition("part").sortWithinPartitions("part", "kind", "set_id").mapInPandas(search, COSTS)


def spatial_cost(index: PortalIndex, sets: DataFrame, targets: DataFrame) -> DataFrame:
    """(set_id, node, dist, holder): the least distance from each target node to the set of sets(set_id, node), up to the cap;
    the holder is the nearest member, the least of ties. Unreached pairs have no row. One search for each set and part."""
    return _search_parts(index, sets.select("set_id", "node").distinct(), targets.select("node").distinct().join(index.pmap, "node").select("part", "node"))


def distance(index: PortalIndex, pairs: DataFrame) -> DataFrame:
    """(u, p, dist) of pairs(u, p) no farther apart than the cap: u's entries as seeds in p's part, or u itself if inside. Only
    the distances asked for leave a search."""
    pairs = pairs.select("u", "p").distinct()
    ones = pairs.select(F.col("u").alias("set_id"), F.col("u").alias("node")).distinct()
    wanted = pairs.select(F.col("u").alias("set_id"), F.col("p").alias("node")).join(index.pmap, "node").select("part", "set_id", "node")
    return _search_parts(index, ones, wanted).select(F.col("set_id").alias("u"), F.col("node").alias("p"), "dist")


def reach_single(index: PortalIndex, keyword: str, r: int) -> DataFrame:
    """(part, node, dist, holder): what one keyword reaches within r in every part."""
    return run(index, [keyword], r).select("part", "node", "dist", "holder")
