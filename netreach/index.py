"""The portal index: entry distances, shortcuts, seed table and packed fragments of every part."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import asdict, dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import partition
from .network import Adjacency, Csr, RoadNetwork, arrays
from .paths import TIE_RULES, frontier, portal_search, spread
from .session import cut, stored


@dataclass(frozen=True)
class IndexConfig:
    n_parts: int
    max_radius: int | None
    tie_rule: str = "all"
    drop_redundant: bool = False
    method: str = "halo"
    seed: int = 1
    edges: int = 0  #: edges of the network, for the size measures

    def __post_init__(self):
        if self.tie_rule not in TIE_RULES:
            raise ValueError(f"tie_rule is one of {TIE_RULES}")


@dataclass(frozen=True)
class PortalIndex:
    """pmap(node, part), portals(part, node), entry(part, node, portal, dist; each portal has itself at 0), shortcut(part, u, v,
    dist; u < v), seed(part, keyword, node, dist, holder; needs keyword tags), fragments (see pack)."""

    config: IndexConfig
    pmap: DataFrame
    portals: DataFrame
    entry: DataFrame
    shortcut: DataFrame
    seed: DataFrame | None = None
    fragments: DataFrame | None = None
    path: str | None = None  #: where the tables were saved

    TABLES = ("pmap", "portals", "entry", "shortcut", "seed", "fragments")

    def save(self, path: str) -> str:
        """Parquet under path: clustered by part, sorted by node within, and the configuration beside.

        Fragments: a folder and one file for each part, so a scan deals the parts out to as many tasks as the session has
        cores, and parts that a query leaves out are never opened. A file is one row group, which no scan splits, with pages
        of few rows in the order of keywords, so that of a file only the pages of the keywords asked for are read. Searched seeds
        are long rows, which get a page each and, with what is packed already, no table of their own.
        """
        searched = self.config.method == "searched"
        for name in self.TABLES:
            df = getattr(self, name)
            if df is None or name == "seed" and searched:
                continue
            if name == "fragments":
                writer = df.write.mode("overwrite").partitionBy("part").option("parquet.block.size", 1 << 40)
                if searched:  # version 2 stores numbers by their differences; else pages are first looked at after 100 rows
                    writer = writer.option("parquet.writer.version", "PARQUET_2_0").option("parquet.page.size.row.check.min", 1)
                writer.option("parquet.page.row.count.limit", 1 if searched else PAGE_ROWS).parquet(f"{path}/{name}")
            else:
                order = ["part", *[c for c in df.columns if c != "part"]]
                df.repartitionByRange("part", *[c for c in ("node", "u", "keyword") if c in df.columns][:1]).sortWithinPartitions(*order).write.mode("overwrite").parquet(f"{path}/{name}")
        spark = self.pmap.sparkSession
        kept = [n for n in self.TABLES if getattr(self, n) is not None and not (n == "seed" and searched)]
        spark.createDataFrame([(json.dumps(asdict(self.config)), kept)], "config string, tables array<string>").coalesce(1).write.mode("overwrite").json(f"{path}/manifest")
        return path

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> PortalIndex:
        row = spark.read.schema("config string, tables array<string>").json(f"{path}/manifest").first()
        made = cls(IndexConfig(**json.loads(row["config"])), **{n: spark.read.parquet(f"{path}/{n}") for n in row["tables"]}, path=path)
        return replace(made, seed=unpacked(made.fragments)) if made.config.method == "searched" else made


FOUND = "part int, node bigint, portal bigint, dist bigint, shortcut boolean"


def _rows(csr: Csr, part: int, inside: np.ndarray, is_portal: np.ndarray, sources: np.ndarray, limit: int | None, tie_rule: str) -> pd.DataFrame:
    """Entries of the outside nodes and shortcuts, from one bounded search per source portal."""
    adjacent = Adjacency(csr.offs, csr.nbr, csr.wt)
    own, portal = inside.tobytes(), is_portal.tobytes()
    node, source, dist, short = [], [], [], []
    for s in sources.tolist():
        for u, d, clean in portal_search(adjacent, own, s, limit, tie_rule):
            if u == s or clean and (not own[u] or portal[u] and s < u):
                node.append(u)
                source.append(s)
                dist.append(d)
                short.append(u != s and own[u] != 0)
    return pd.DataFrame({"part": np.int32(part), "node": csr.ids[np.array(node, np.int64)], "portal": csr.ids[np.array(source, np.int64)], "dist": np.array(dist, np.int64), "shortcut": np.array(short, bool)})


def _split(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    found = cut(found)
    entry = found.filter("not shortcut").select("part", "node", "portal", "dist")
    short = found.filter("shortcut").select("part", F.least("node", "portal").alias("u"), F.greatest("node", "portal").alias("v"), "dist")
    return entry, short


def build_local(net: RoadNetwork, pmap: DataFrame, max_radius: int | None, tie_rule: str = "all") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(portals, entry, shortcut); every task sees the whole network, whose size is checked, and the portals are split up."""
    spark = net.nodes.sparkSession
    ports = cut(partition.portals(net, pmap))
    csr = net.csr()
    part_of = pmap.toPandas().set_index("node")["part"].reindex(csr.ids).to_numpy(np.int64)
    at_edge = np.zeros(len(csr.ids), bool)
    u = np.repeat(np.arange(len(csr.ids)), np.diff(csr.offs))
    at_edge[u[part_of[u] != part_of[csr.nbr]]] = True
    shared = spark.sparkContext.broadcast((csr.ids, csr.offs, csr.nbr, csr.wt, part_of, at_edge))

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        *arrays, part_of, at_edge = shared.value
        csr = Csr(*arrays)
        for batch in batches:
            for part, own in batch.groupby("part"):
                inside = part_of == part
                sources = csr.local(np.sort(own["node"].to_numpy()))
                for at in range(0, len(sources), SLICE):
                    yield _rows(csr, int(part), inside, at_edge & inside, sources[at : at + SLICE], max_radius, tie_rule)

    slices = spark.sparkContext.defaultParallelism
    return ports, *_split(ports.repartition(slices, "part", "node").mapInPandas(search, FOUND))


def halo(net: RoadNetwork, ports: DataFrame, max_radius: int | None) -> DataFrame:
    """(part, node, dist): nodes within max_radius of a portal of the part."""
    return frontier(net.arcs(), ports.select("part", "node", F.lit(0).cast("bigint").alias("dist")), ["part"], max_radius)


SLICE = 256  #: source portals that one task searches from, about


def build_halo(net: RoadNetwork, pmap: DataFrame, max_radius: int | None, tie_rule: str = "all") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(portals, entry, shortcut); each task gets one part's surroundings only, i.e. the edges whose both ends lie within
    max_radius of the part's portals. Where there are fewer parts than the cluster has slots, parts with many portals go to
    several tasks, each with a copy of the surroundings and a slice of the sources; copies are as many as fill the slots."""
    ports = cut(partition.portals(net, pmap))
    near = halo(net, ports, max_radius).select("part", "node")
    edges = near.withColumnRenamed("node", "a").join(net.edges, "a").join(near.withColumnRenamed("node", "b"), ["part", "b"]).select("part", "a", "b", "w")
    sizes = cut(ports.groupBy("part").agg(F.count("*").alias("n")))
    spread = max(1, -(-2 * net.nodes.sparkSession.sparkContext.defaultParallelism // max(1, sizes.count())))
    slices = F.broadcast(sizes.select("part", F.least(F.lit(spread), F.ceil(F.col("n") / SLICE)).cast("int").alias("slices")))
    own = ports.join(pmap.select("node", F.col("part").alias("home")), "node").filter("part = home")
    ends = near.join(pmap.withColumnRenamed("part", "home"), "node").filter("part = home").select("part", F.col("node").alias("a"), F.lit(None).cast("bigint").alias("b"), F.lit(0).cast("bigint").alias("w"))
    marks = own.select("part", F.col("node").alias("a"), F.lit(None).cast("bigint").alias("b"), F.lit(1).cast("bigint").alias("w"))
    rows = edges.unionByName(ends).unionByName(marks).join(slices, "part").withColumn("slice", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)))

    def search(key, rows: pd.DataFrame) -> pd.DataFrame:
        real = rows[rows["b"].notna()]
        flags = rows[rows["b"].isna()]
        home, sources = flags.loc[flags["w"] == 0, "a"].to_numpy(np.int64), np.sort(flags.loc[flags["w"] == 1, "a"].to_numpy(np.int64))
        csr = Csr.of(np.r_[home, real["a"].to_numpy(np.int64), real["b"].to_numpy(np.int64)], *(real[c].to_numpy(np.int64) for c in "abw"))
        inside, is_portal = np.zeros(len(csr.ids), bool), np.zeros(len(csr.ids), bool)
        inside[csr.local(home)], is_portal[csr.local(sources)] = True, True
        mine = sources[key[1] :: int(rows["slices"].iloc[0])]
        return _rows(csr, int(key[0]), inside, is_portal, csr.local(mine), max_radius, tie_rule)

    return ports, *_split(rows.groupBy("part", "slice").applyInPandas(search, FOUND))


def portal_distances(net: RoadNetwork, ports: DataFrame, max_radius: int | None) -> DataFrame:
    """(portal, node, dist) within max_radius, by the frontier loop."""
    seeds = ports.select(F.col("node").alias("portal")).distinct().select("portal", F.col("portal").alias("node"), F.lit(0).cast("bigint").alias("dist"))
    return frontier(net.arcs(), seeds, ["portal"], max_radius)


def entry_rule(distances: DataFrame, ports: DataFrame, pmap: DataFrame) -> DataFrame:
    """(part, node, portal, dist): an outside node keeps a portal unless another portal of the part lies on a shortest path
    between them, i.e. the two distances over it add up to the direct one."""
    d = distances.join(ports.select("part", F.col("node").alias("portal")), "portal")
    d = d.join(pmap.select("node", F.col("part").alias("home")), "node")
    outside = d.filter("part <> home").select("part", "node", "portal", "dist")
    via = outside.select("part", "node", F.col("portal").alias("q"), F.col("dist").alias("dq"))
    between = d.filter("part = home and node <> portal").select("part", F.col("node").alias("q"), "portal", F.col("dist").alias("dqs"))
    spoilt = outside.join(via, ["part", "node"]).filter("q <> portal and dq < dist").join(between, ["part", "q", "portal"]).filter("dq + dqs = dist").select("part", "node", "portal").distinct()
    selves = ports.select("part", "node", F.col("node").alias("portal"), F.lit(0).cast("bigint").alias("dist"))
    return outside.join(spoilt, ["part", "node", "portal"], "left_anti").unionByName(selves)


def shortcut_rule(distances: DataFrame, ports: DataFrame, pmap: DataFrame) -> DataFrame:
    """(part, u, v, dist): two portals of a part get a shortcut unless another node of the part lies on a shortest path between
    them."""
    d = distances.join(ports.select("part", F.col("node").alias("portal")), "portal").join(pmap.select("node", F.col("part").alias("home")), "node").filter("part = home and node <> portal")
    pairs = d.join(ports.select("part", "node"), ["part", "node"], "left_semi").filter("portal < node").select("part", F.col("portal").alias("u"), F.col("node").alias("v"), "dist")
    ux = d.select("part", F.col("portal").alias("u"), F.col("node").alias("x"), F.col("dist").alias("du"))
    xv = d.select("part", F.col("portal").alias("v"), F.col("node").alias("x"), F.col("dist").alias("dv"))
    spoilt = pairs.join(ux, ["part", "u"]).filter("du < dist").join(xv, ["part", "v", "x"]).filter("du + dv = dist").select("part", "u", "v").distinct()
    return pairs.join(spoilt, ["part", "u", "v"], "left_anti")


def build_relational(net: RoadNetwork, pmap: DataFrame, max_radius: int | None, tie_rule: str = "all") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(portals, entry, shortcut) by joins and anti-joins only; tie_rule "all"."""
    if tie_rule != "all":
        raise ValueError("the relational build knows the universal tie rule only")
    ports = cut(partition.portals(net, pmap))
    distances = portal_distances(net, ports, max_radius)
    return ports, cut(entry_rule(distances, ports, pmap)), cut(shortcut_rule(distances, ports, pmap))


def lean(net: RoadNetwork, shortcut: DataFrame) -> DataFrame:
    """The shortcuts that do not repeat an edge between their ends."""
    return shortcut.join(net.edges.select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("w").alias("dist")), ["u", "v", "dist"], "left_anti").select("part", "u", "v", "dist")


def collect_entries(entry: DataFrame) -> DataFrame:
    """(part, node, portals array<struct<dist, portal>>), nearest first."""
    return entry.groupBy("part", "node").agg(F.sort_array(F.collect_list(F.struct("dist", "portal"))).alias("portals"))


def seed_table(entry: DataFrame, inverted: DataFrame, salts: int = 16) -> DataFrame:
    """(part, keyword, node, dist, holder): the least distance (then holder) from a keyword's nodes to each portal, and the
    keyword's nodes inside the part at 0. Holders of one keyword are minimised in salts first, so a frequent keyword is not
    gathered at once."""
    tags = inverted.select("keyword", F.col("node").alias("holder"), F.col("part").alias("home"))
    outside = entry.filter("node <> portal").join(tags, F.col("node") == F.col("holder")).select("part", "keyword", F.col("portal").alias("node"), "dist", "holder")
    inside = tags.select(F.col("home").alias("part"), "keyword", F.col("holder").alias("node"), F.lit(0).cast("bigint").alias("dist"), "holder")
    rows = outside.unionByName(inside).withColumn("salt", F.pmod(F.xxhash64("holder"), F.lit(salts)))
    first = rows.groupBy("part", "keyword", "node", "salt").agg(F.min(F.struct("dist", "holder")).alias("m"))
    return first.groupBy("part", "keyword", "node").agg(F.min("m").alias("m")).select("part", "keyword", "node", "m.dist", "m.holder")


SEARCH_BYTES = 1 << 27  #: of a graph that build_searched brings to the driver, which broadcasts it
WORKER_BYTES = 1 << 28  #: of a graph that a worker holds; larger ones are searched by the frontier loop
BLOCK_BYTES = 1 << 22  #: of a row in which a part of a graph travels, about


def _within(net: RoadNetwork, max_radius: int | None) -> RoadNetwork:
    return net if max_radius is None else RoadNetwork(net.nodes, net.edges.filter(F.col("w") <= max_radius))


class _Searched:
    """A graph as Csr has it, but with its nodes in any order, each with its part (-1: none) and whether it is a portal."""

    def __init__(self, ids: np.ndarray, part: np.ndarray, portal: np.ndarray):
        self.ids, self.part, self.portal = ids, part, portal
        self.order = np.argsort(ids, kind="stable").astype(np.int32)
        self.sorted = ids[self.order]
        self.rank = np.empty_like(self.order)
        self.rank[self.order] = np.arange(len(ids), dtype=np.int32)

    def local(self, ids: np.ndarray) -> np.ndarray:
        return self.order[np.searchsorted(self.sorted, ids)]

    def seeds(self, keyword: str, holders: np.ndarray, farthest: int) -> Iterator[pd.DataFrame]:
        """The rows of PACKED of one keyword."""
        own = self.local(np.unique(holders))
        nodes, dist, holder = spread(self.offs, self.nbr, self.wt, (np.zeros(len(own), np.int64), self.rank[own], own), farthest)
        wanted = (self.portal[nodes] | (dist == 0)) & (self.part[nodes] >= 0)
        nodes, dist, holder = nodes[wanted], dist[wanted], holder[wanted]
        for part in np.unique(self.part[nodes]).tolist():
            mine = np.flatnonzero(self.part[nodes] == part)
            mine = mine[np.lexsort((self.rank[nodes[mine]], holder[mine], dist[mine]))]
            yield pd.DataFrame([{"part": part, "keyword": keyword, "seed_dist": dist[mine], "seed_holder": self.sorted[holder[mine]], "seed_node": self.ids[nodes[mine]]}])


PACKED = "part int, keyword string, seed_dist array<bigint>, seed_holder array<bigint>, seed_node array<bigint>"
SHIPPED = "kind int, block int, keyword string, ids binary, part binary, portal binary, degree binary, nbr binary, wt binary"


def _blocks(net: RoadNetwork, places: DataFrame, blocks: int, kind) -> DataFrame:
    """SHIPPED rows of the graph with its places(node, part, portal): for each block of nodes one of kind 0, and one of kind 1 with
    their arcs, whose weights fit the numpy type `kind`."""
    place = places.select(F.col("node").alias("u"), F.lit(0).cast("bigint").alias("v"), (F.col("part") * 2 + F.col("portal").cast("int")).cast("bigint").alias("w"))
    rows = net.arcs().withColumn("arc", F.lit(True)).unionByName(place.withColumn("arc", F.lit(False)))

    def fold(key, rows: pd.DataFrame) -> pd.DataFrame:
        u, v, w, arc = (rows[c].to_numpy() for c in ("u", "v", "w", "arc"))
        order = np.lexsort((v, u))
        u, v, w, arc = u[order], v[order], w[order], arc[order]
        ids, place = u[~arc], w[~arc]
        degree = np.diff(np.searchsorted(u[arc], ids), append=arc.sum())
        made = {"kind": 0, "block": key[0], "ids": ids, "part": (place >> 1).astype(np.int32), "portal": place & 1 == 1, "degree": degree}, {"kind": 1, "block": key[0], "nbr": v[arc], "wt": w[arc].astype(kind)}
        return pd.DataFrame([{c: x.get(c).tobytes() if isinstance(x.get(c), np.ndarray) else x.get(c) for c in (f.split()[0] for f in SHIPPED.split(", "))} for x in made])

    return rows.groupBy(F.pmod(F.xxhash64("u"), F.lit(blocks)).cast("int").alias("block")).applyInPandas(fold, SHIPPED)


def _search_slots(rows: DataFrame, slots: int, farthest: int, kind) -> DataFrame:
    """PACKED rows from those of _blocks, of which every slot gets a copy, and from rows of kind 2 with the keywords' nodes, which are
    dealt out to the slots. A slot is a task; the graph passes no driver."""

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        slot, graph, word, own = None, None, None, []
        for batch in batches:
            for row in batch.itertuples(index=False):
                if word is not None and (row.slot, row.keyword) != (slot, word):
                    yield from graph.seeds(word, np.concatenate(own), farthest)
                    word, own = None, []
                if row.slot != slot:
                    slot, graph, placed, arcs = row.slot, None, [], []
                if row.kind == 0:
                    placed.append([np.frombuffer(getattr(row, c), t) for c, t in (("ids", np.int64), ("part", np.int32), ("portal", bool), ("degree", np.int64))])
                    continue
                if graph is None:
                    ids, part, portal, degree = (np.concatenate(x) for x in zip(*placed))
                    graph, placed = _Searched(ids, part, portal), []
                    graph.offs, at = np.r_[0, np.cumsum(degree)], 0
                    graph.nbr, graph.wt = np.empty(graph.offs[-1], np.int32), np.empty(graph.offs[-1], kind)
                if row.kind == 1:
                    v = np.frombuffer(row.nbr, np.int64)
                    graph.nbr[at : at + len(v)], graph.wt[at : at + len(v)] = graph.local(v), np.frombuffer(row.wt, kind)
                    at += len(v)
                else:
                    word = row.keyword
                    own.append(row.nodes)
        if word is not None:
            yield from graph.seeds(word, np.concatenate(own), farthest)

    return rows.repartitionById(slots, "slot").sortWithinPartitions("slot", "kind", "keyword", "block").mapInPandas(search, PACKED)


def searched_seeds(net: RoadNetwork, ports: DataFrame, pmap: DataFrame, inverted: DataFrame, max_radius: int | None, limit: int = SEARCH_BYTES) -> DataFrame:
    """The rows of seed_table, packed, by one search of the network a keyword, without entries. A portal has the least distance from
    all of a keyword's nodes, also those inside. Edges beyond max_radius are on no path within it and stay out. The graph of the others
    goes to every worker: by the driver if it is within `limit`, by a shuffle if it is within WORKER_BYTES there, else the frontier
    loop searches. What a search finds is packed in its task, as it may be the keywords times the nodes."""
    light, spark = _within(net, max_radius), net.nodes.sparkSession
    n, m = light.nodes.count(), light.edges.count()
    heaviest = light.edges.agg(F.max("w")).first()[0] or 0 if max_radius is None else max_radius
    farthest = heaviest * n if max_radius is None else max_radius  # no shortest path is longer
    kind = np.min_scalar_type(heaviest)
    if 24 * n + 32 * m <= limit:
        csr = light.csr()
        part, portal = np.full(len(csr.ids), -1, np.int32), np.zeros(len(csr.ids), bool)
        node, at = arrays(pmap.select("node", "part"))
        part[csr.local(node)], portal[csr.local(*arrays(ports.select("node").distinct()))] = at, True
        shared = spark.sparkContext.broadcast((csr.ids, part, portal, csr.offs, csr.nbr.astype(np.int32), csr.wt.astype(kind)))

        def search(key, rows: pd.DataFrame) -> pd.DataFrame:
            graph = _Searched(*shared.value[:3])
            graph.offs, graph.nbr, graph.wt = shared.value[3:]
            return pd.concat(graph.seeds(key[0], rows["node"].to_numpy(np.int64), farthest))

        packed = inverted.select("keyword", "node").groupBy("keyword").applyInPandas(search, PACKED)
    elif 40 * n + 2 * m * (4 + kind.itemsize) <= WORKER_BYTES and n < 1 << 31:
        places = light.nodes.select("node").join(pmap.select("node", "part"), "node", "left").join(ports.select("node", F.lit(True).alias("portal")).distinct(), "node", "left").fillna({"part": -1, "portal": False})
        slots, columns = spark.sparkContext.defaultParallelism, [f.split()[0] for f in SHIPPED.split(", ")]
        blocks = _blocks(light, places, 1 + 2 * m * (8 + kind.itemsize) // BLOCK_BYTES, kind).withColumn("nodes", F.lit(None).cast("array<bigint>")).withColumn("slot", F.explode(F.sequence(F.lit(0), F.lit(slots - 1))))
        words = inverted.groupBy("keyword", F.col("part").alias("block")).agg(F.collect_list("node").alias("nodes"))
        words = words.select(F.lit(2).alias("kind"), "block", "keyword", *[F.lit(None).cast("binary").alias(c) for c in columns[3:]], "nodes", F.pmod(F.xxhash64("keyword"), F.lit(slots)).cast("int").alias("slot"))
        packed = _search_slots(blocks.unionByName(words), slots, farthest, kind)
    else:
        seeds = inverted.select("keyword", "node", F.lit(0).cast("bigint").alias("dist"), F.col("node").alias("holder")).distinct()
        found = frontier(light.arcs(), seeds, ["keyword"], max_radius, payload=True)
        places = pmap.select("node", "part").join(ports.select("node", F.lit(True).alias("portal")).distinct(), "node", "left")
        return packed_seeds(found.join(places, "node").filter("portal or dist = 0"))
    return _seed_rows(packed)


def build_searched(net: RoadNetwork, pmap: DataFrame, config: IndexConfig, inverted: DataFrame) -> PortalIndex:
    """An index for networks of which a portal reaches much within the cap, as dense networks or those without a cap, so that
    entries and shortcuts would be pairs of nodes. Seeds are searched from the keywords (searched_seeds), and as every portal has
    its exact distance no shortcut is needed. It answers group keyword range queries; distances between nodes need entries. The
    seeds lie in the fragments alone; unless it is saved and loaded, each use searches anew."""
    pmap, spark = stored(pmap), net.nodes.sparkSession
    ports = stored(partition.portals(net, pmap))
    entry = spark.createDataFrame([], "part int, node bigint, portal bigint, dist bigint")
    shortcut = spark.createDataFrame([], "part int, u bigint, v bigint, dist bigint")
    fragments = pack(_within(net, config.max_radius), pmap, shortcut, packed=searched_seeds(net, ports, pmap, inverted, config.max_radius))
    return PortalIndex(replace(config, method="searched", edges=net.edges.count()), pmap, ports, entry, shortcut, unpacked(fragments), fragments)


GRAPH = "part int, ids array<bigint>, offs array<int>, nbr array<int>, wt array<bigint>"
PAGE_ROWS = 32  #: rows of a page of the fragments' files


def _seed_rows(packed: DataFrame) -> DataFrame:
    empty, none32 = F.lit(None).cast("array<bigint>"), F.lit(None).cast("array<int>")
    return packed.select("part", "keyword", F.col("seed_dist")[0].alias("least"), empty.alias("ids"), none32.alias("offs"), none32.alias("nbr"), empty.alias("wt"), "seed_dist", "seed_holder", "seed_node")


def packed_seeds(seed: DataFrame) -> DataFrame:
    """The rows of pack that hold seeds."""
    s = seed.filter("keyword <> ''").groupBy("part", "keyword").agg(F.sort_array(F.collect_list(F.struct("dist", "holder", "node"))).alias("s"))
    return _seed_rows(s.select("part", "keyword", *[F.col(f"s.{c}").alias(f"seed_{c}") for c in ("dist", "holder", "node")]))


def unpacked(fragments: DataFrame) -> DataFrame:
    """The seed table that packed fragments hold."""
    rows = fragments.filter("keyword <> ''").select("part", "keyword", F.explode(F.arrays_zip("seed_node", "seed_dist", "seed_holder")).alias("s"))
    return rows.select("part", "keyword", *[F.col(f"s.seed_{c}").alias(c) for c in ("node", "dist", "holder")])


def pack(net: RoadNetwork, pmap: DataFrame, shortcut: DataFrame, seed: DataFrame | None = None, packed: DataFrame | None = None) -> DataFrame:
    """The fragments: (part, keyword, least, ids, offs, nbr, wt, seed_dist, seed_holder, seed_node). Of each part first a row
    with an empty keyword and the adjacency arrays of its nodes, its edges and the shortcuts, then a row for each keyword with
    its seeds by distance, of which least is the first. A part's rows lie in one task, in this order. Seeds come as a table or
    as rows of packed_seeds."""
    pa = pmap.select(F.col("node").alias("a"), F.col("part").alias("pa"))
    pb = pmap.select(F.col("node").alias("b"), F.col("part").alias("pb"))
    none = F.lit(None).cast("bigint")
    inner = net.edges.join(pa, "a").join(pb, "b").filter("pa = pb").select(F.col("pa").alias("part"), "a", "b", "w")
    extra = shortcut.select("part", F.col("u").alias("a"), F.col("v").alias("b"), F.col("dist").alias("w"))
    nodes = pmap.select("part", F.col("node").alias("a"), none.alias("b"), none.alias("w"))

    def fold(key, rows: pd.DataFrame) -> pd.DataFrame:
        e = rows[rows["b"].notna()]
        csr = Csr.of(rows.loc[rows["b"].isna(), "a"].to_numpy(np.int64), *(e[c].to_numpy(np.int64) for c in "abw"))
        return pd.DataFrame([{"part": key[0], "ids": csr.ids, "offs": csr.offs.astype(np.int32), "nbr": csr.nbr.astype(np.int32), "wt": csr.wt}])

    graph = inner.unionByName(extra).unionByName(nodes).groupBy("part").applyInPandas(fold, GRAPH)
    empty = F.lit(None).cast("array<bigint>")
    rows = graph.select("part", F.lit("").alias("keyword"), none.alias("least"), "ids", "offs", "nbr", "wt", empty.alias("seed_dist"), empty.alias("seed_holder"), empty.alias("seed_node"))
    if seed is not None:
        packed = packed_seeds(seed)
    if packed is not None:
        rows = rows.unionByName(packed.filter("keyword <> ''"))
    return rows.repartition("part").sortWithinPartitions("part", "keyword")


BUILDS = {"local": build_local, "halo": build_halo, "relational": build_relational}


def build(net: RoadNetwork, pmap: DataFrame, config: IndexConfig, inverted: DataFrame | None = None) -> PortalIndex:
    """The index by config.method, with the packed fragments (which take lean shortcuts); with postings also the seeds."""
    pmap = cut(pmap)
    ports, entry, shortcut = BUILDS[config.method](net, pmap, config.max_radius, config.tie_rule)
    slim = cut(lean(net, shortcut))
    made = PortalIndex(replace(config, edges=net.edges.count()), pmap, ports, entry, slim if config.drop_redundant else shortcut)
    return with_tags(made, net, inverted)


def with_tags(made: PortalIndex, net: RoadNetwork, inverted: DataFrame | None) -> PortalIndex:
    """The index with other keyword tags: seeds and fragments anew, entries and shortcuts as they are."""
    seed = None if inverted is None else cut(seed_table(made.entry, inverted))
    return replace(made, seed=seed, fragments=pack(net, made.pmap, lean(net, made.shortcut), seed), path=None)
