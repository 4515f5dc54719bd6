"""The registry of queries over networks: every method, variant, baseline and measure as (spark, sf_dir) -> DataFrame, with SQL."""

from __future__ import annotations

import math
import random
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, derive, index, keywords, measure, network, oracles, partition, query, relational, results, service, sources, streaming
from .session import cut, shared_folder, stored

W8 = ["HOUSEHOLD", "NATION_3", "NATION_7"]
CAP, BLOCKS = 20000, (2, 2)
SUPPLY_WORDS = ["ECONOMY", "Brand#2", "NATION_12"]
KS = {1: ["HOUSEHOLD"], 2: ["HOUSEHOLD", "NATION_3"], 4: ["HOUSEHOLD", "NATION_3", "NATION_7", "BUILDING"], 6: ["HOUSEHOLD", "NATION_3", "NATION_7", "BUILDING", "MACHINERY", "NATION_11"]}

_built: dict[tuple, index.PortalIndex] = {}
_bare: dict[tuple, index.PortalIndex] = {}  #: without tags


def _net(spark, sf_dir, name="street"):
    return getattr(derive, name)(spark, sf_dir)


def _pmap(net, spark=None):
    return partition.blocks(net, *BLOCKS)


def saved_index(spark: SparkSession, sf_dir: str, name: str = "street", tags: str = "segment nation region") -> index.PortalIndex:
    """An index built once a session and read back from the shared folder, as a service would hold it."""
    key = (spark.sparkContext.applicationId, sf_dir, name, tags)
    if key not in _built:
        net = _net(spark, sf_dir, name)
        if name != "street":  # dear to derive, and a build reads it many times
            net = network.RoadNetwork(stored(net.nodes), stored(net.edges))
        if name == "street":
            pmap, cap = _pmap(net), CAP
            words = {"docs": derive.doc_tokens, "vocab": lambda s, d: derive.vocab(net)}.get(tags, lambda s, d: derive.street_tags(s, d, tags))(spark, sf_dir)
        elif name == "supply":
            pmap, cap, words = partition.ranged(net, 4), 12, derive.supply_tags(spark, sf_dir)
        else:
            pmap, cap, words = partition.bisect(net, 4), 3000, derive.proximity_tags(spark, sf_dir)
        inverted = keywords.invert(words, pmap)
        if name == "supply":  # dense: entries would be most pairs of its nodes
            made = index.build_searched(net, pmap, index.IndexConfig(4, cap), inverted)
        else:
            if key[:3] not in _bare:
                _bare[key[:3]] = index.build(net, pmap, index.IndexConfig(4, cap))
            made = index.with_tags(_bare[key[:3]], net, inverted)
        _built[key] = index.PortalIndex.load(spark, made.save(shared_folder(spark, f"index-{name}")))
    return _built[key]


def _inverted(spark, sf_dir):
    net = _net(spark, sf_dir)
    return net, keywords.invert(derive.street_tags(spark, sf_dir), _pmap(net))


LONG = ("node", "keyword", "dist", "holder")


def _gkrq(words: list[str], r: int, name: str = "street", tags: str = "segment nation region") -> Callable:
    return lambda spark, sf_dir: query.run(saved_index(spark, sf_dir, name, tags), words, r).select(*LONG)


def _ranked(spark, sf_dir, by="max"):
    return results.rank(query.run(saved_index(spark, sf_dir), W8, 8000), by)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The site-selection query at the index's cap, ranked."""
    return results.rank(query.run(saved_index(spark, sf_dir), W8, CAP))


def _build(method: str, part: str, tie_rule: str = "all") -> Callable:
    def made(spark, sf_dir):
        net = _net(spark, sf_dir)
        _, entry, shortcut = index.BUILDS[method](net, _pmap(net), CAP, tie_rule)
        return {"entry": entry, "shortcut": shortcut, "lean": index.lean(net, shortcut)}[part]

    return made


def multilevel_quality(spark, sf_dir):
    """One row of properties that hold for a good partition."""
    net = _net(spark, sf_dir)
    pmap = cut(partition.multilevel(net, 4, driver_nodes=512))
    q, h = measure.partition_quality(net, pmap).first(), measure.partition_quality(net, partition.hashed(net, 4)).first()
    return spark.createDataFrame([(pmap.select("node").distinct().count(), q["nodes"], q["parts"], q["largest"] <= math.ceil(1.03 * q["nodes"] / 4), 2 * q["cut_edges"] < h["cut_edges"], h["cut_edges"])], "distinct_nodes bigint, nodes bigint, parts bigint, balanced boolean, half_of_hashed_cut boolean, hashed_cut bigint")


GRID = [(px, py, cap) for px, py in ((2, 5), (4, 5), (5, 6)) for cap in (5000, 10000, 15000)]


def index_size_grid(spark, sf_dir):
    """(n_parts, max_radius, entries, shortcuts, edges) over the grid; the ratios are entries / n_parts / edges."""
    net = _net(spark, sf_dir)
    rows, m = [], net.edges.count()
    for px, py, cap in GRID:
        _, entry, shortcut = index.build_local(net, partition.blocks(net, px, py), cap)
        rows.append((px * py, cap, entry.count(), shortcut.count(), m))
    return spark.createDataFrame(rows, "n_parts int, max_radius int, entries bigint, shortcuts bigint, edges bigint")


def point_distance(spark, sf_dir):
    """Every node with one a few places on."""
    n = _net(spark, sf_dir).nodes.count()
    pairs = spark.range(n).select(F.col("id").alias("u"), ((F.col("id") + F.col("id") % 9 * 3) % n).alias("p"))
    return query.distance(saved_index(spark, sf_dir), pairs)


SETS = [(s, s * 131 + j * 17) for s in range(5) for j in range(1, 4)]  # taken modulo the number of nodes


def spatial_cost(spark, sf_dir):
    nodes = _net(spark, sf_dir).nodes.select("node")
    sets = spark.createDataFrame(SETS, "set_id bigint, node bigint").withColumn("node", F.col("node") % nodes.count())
    return query.spatial_cost(saved_index(spark, sf_dir), sets, nodes)


def spatial_cost_pair(spark, sf_dir):
    """Set 0's least distance to one node, as the smaller of its members' distances."""
    return spatial_cost(spark, sf_dir).filter("set_id = 0").select("node", "dist")


def draws(n: int = 20, k: int = 4, vocabulary: int = 40, seed: int = 7) -> list[list[str]]:
    rng = random.Random(seed)
    return [[f"v{j}" for j in rng.sample(range(vocabulary), k)] for _ in range(n)]


def gkrq_batch20(spark, sf_dir):
    requests = [query.Request(i, tuple(words), 8000) for i, words in enumerate(draws())]
    res = query.run_many(saved_index(spark, sf_dir, tags="vocab"), requests)
    return res.groupBy("query_id").agg(F.count_distinct("node").alias("nodes"), F.sum("dist").alias("total_dist"), F.sum("holder").alias("holder_sum"))


def filter_nodes(spark, sf_dir):
    path = shared_folder(spark, "filter")
    _net(spark, sf_dir).nodes.filter(F.col("node") % 5 == 0).select(F.col("node").cast("string")).write.text(path)
    return results.restrict(query.run(saved_index(spark, sf_dir), W8, 8000), sources.node_filter(spark, path)).select(*LONG)


def file_roundtrip(spark, sf_dir):
    """A request file and a saved index in, a ranked result directory out and read again."""
    base = shared_folder(spark, "service")
    spark.createDataFrame([("HOUSEHOLD, NATION_3 NATION_7\n8000",)], "value string").coalesce(1).write.text(f"{base}/request")
    saved_index(spark, sf_dir).save(f"{base}/index")
    return service.run_file(spark, f"{base}/request", f"{base}/index", f"{base}/out").select("node", "max_cost", "sum_cost", "spread_key", "rank")


def explain_no_exchange(spark, sf_dir):
    """Exchanges in a query's plan, the tasks it is dealt to, bytes shuffled, files opened."""
    asked = query.run(saved_index(spark, sf_dir), W8, 8000)
    done, seen = measure.work(asked), measure.scanned(asked)
    slots = min(4, spark.sparkContext.defaultParallelism)
    return spark.createDataFrame([(measure.exchanges(asked), done["tasks"] >= slots, done["shuffle_bytes"], seen["files"])], "exchanges int, spread boolean, shuffle_bytes bigint, files bigint")


ABLATIONS = {"hashed": dict(parts="hashed"), "uncapped": dict(cap=None), "unpruned": dict(tie_rule="none")}


def ablation(parts: str = "blocks", cap: int | None = CAP, tie_rule: str = "all") -> Callable:
    """The query on an index that lacks one part of the method: the same rows at another cost."""
    def run(spark, sf_dir):
        net = _net(spark, sf_dir)
        pmap = _pmap(net) if parts == "blocks" else partition.hashed(net, 4)
        inverted = keywords.invert(derive.street_tags(spark, sf_dir), pmap)
        if cap is None:  # every portal reaches the whole network, so that entries would be portals times nodes
            net = network.RoadNetwork(stored(net.nodes), stored(net.edges))
            built = index.build_searched(net, pmap, index.IndexConfig(4, cap, tie_rule), inverted)
        else:
            built = index.build(net, pmap, index.IndexConfig(4, cap, tie_rule, method="local"), inverted)
        return query.run(built, W8, 3000).select(*LONG)

    return run


def portal_only(spark, sf_dir):
    """Seeds at portals alone: how many nodes are right, and whether some are missed."""
    net, inv = _inverted(spark, sf_dir)
    ix = saved_index(spark, sf_dir)
    right = query.run(ix, KS[1], 500).select("node").distinct()
    got = query.portal_only(ix, net, inv, KS[1], 500).select("node").distinct()
    return right.agg(F.count("*").alias("right")).crossJoin(got.agg(F.count("*").alias("got"))).select("right", (F.col("got") < F.col("right")).alias("misses"))


def accuracy(spark, sf_dir):
    """Precision and recall of the index's rows against those of the unindexed method."""
    net, inv = _inverted(spark, sf_dir)
    got = measure.accuracy(query.run(saved_index(spark, sf_dir), W8, 8000).select(*LONG), baselines.unindexed(net, inv, W8, 8000).select(*LONG))
    return spark.createDataFrame([(got["precision"], got["recall"])], "precision double, recall double")


def bearing(spark, sf_dir):
    b = results.bearing(query.run(saved_index(spark, sf_dir), W8, 8000), _net(spark, sf_dir).nodes)
    return b.select("node", "keyword", "holder", "dx", "dy", F.round("bearing", 6).alias("bearing"))


def work_counters(spark, sf_dir):
    return query.run_many(saved_index(spark, sf_dir), [query.Request(0, tuple(W8), 8000)], counters=True).select("part", "seeds", "results")


def _stream(spark, sf_dir):
    """Requests of two vocabulary keywords, by the event's number and by its user."""
    asked = streaming.requests(streaming.events(spark, sf_dir))
    return asked.withColumn("keywords", F.concat("keywords", F.array(F.concat(F.lit("v"), F.col("user_id") % 40))))


def stream_gkrq(spark, sf_dir):
    out = shared_folder(spark, "answers")
    ix = saved_index(spark, sf_dir, tags="vocab")
    net = _net(spark, sf_dir)
    far = lambda words, r: baselines.by_frontier(net, derive.vocab(net), words, r)
    streaming.answer(_stream(spark, sf_dir), ix, f"{out}/data", f"{out}/state", fallback=far).awaitTermination()
    found = spark.read.parquet(f"{out}/data/answers")
    return found.groupBy("query_id").agg(F.count_distinct("node").alias("nodes"), F.sum("dist").alias("total_dist"))


def stream_static_join(spark, sf_dir):
    joined = streaming.replay(streaming.join_seeds(_stream(spark, sf_dir), saved_index(spark, sf_dir, tags="vocab")))
    live = joined.groupBy("query_id", "part", "k").agg(F.count_distinct("keyword").alias("have")).filter("have = k")
    return live.select("query_id", "part")


_asked = "asked AS (SELECT event_id, ts, user_id, unnest(list_distinct(['v' || CAST(props ->> '$.k' AS BIGINT) % 40, 'v' || user_id % 40])) AS keyword, CAST(1000 + floor(value * 20) AS BIGINT) AS r FROM events)"
_kinds = "kinds AS (SELECT event_id, count(*) AS k FROM asked GROUP BY 1)"
_requests = "(SELECT event_id, ts, user_id, CAST(1000 + floor(value * 20) AS BIGINT) AS r FROM events)"
_stream_sql = oracles.sql(oracles.STREET, oracles.ARCS, oracles.vocab(), _asked, _kinds, oracles.reach([f"v{j}" for j in range(40)], "(SELECT max(r) FROM asked)"), f"hit AS (SELECT event_id, node, c // {oracles.BIG} AS dist FROM asked JOIN reach USING (keyword) WHERE c // {oracles.BIG} <= r)", "fine AS (SELECT event_id, node FROM hit JOIN kinds USING (event_id) GROUP BY event_id, node, k HAVING count(*) = k)", then="SELECT event_id AS query_id, count(DISTINCT node) AS nodes, CAST(sum(dist) AS BIGINT) AS total_dist FROM hit SEMI JOIN fine USING (event_id, node) GROUP BY 1")

SAME = oracles.costs(W8, 8000)
_index_sql = [oracles.STREET, oracles.ARCS, oracles.pmap(*BLOCKS), oracles.CROSS, oracles.PORTALS, oracles.distances("SELECT node FROM portals", CAP), oracles.ENTRIES]
_rank_sql = lambda key, extra="": oracles.sql(*SAME, then=f"SELECT node, 3 AS keywords, max_cost, CAST(sum_cost AS BIGINT) AS sum_cost, CAST(spread_key AS BIGINT) AS spread_key, row_number() OVER (ORDER BY {key}, node) AS rank FROM costs{extra}")
_parted = [oracles.STREET, oracles.pmap(*BLOCKS), oracles.CROSS, oracles.PORTALS]


def _grid_sql() -> str:
    one = "SELECT {n} AS n_parts, {cap} AS max_radius, (SELECT count(*) FROM entries) AS entries, (SELECT count(*) FROM shortcuts) AS shortcuts, (SELECT count(*) FROM edges) AS edges"
    return "\nUNION ALL\n".join("SELECT * FROM (" + oracles.sql(oracles.STREET, oracles.ARCS, oracles.pmap(px, py), oracles.CROSS, oracles.PORTALS, oracles.distances("SELECT node FROM portals", cap), oracles.ENTRIES, then=one.format(n=px * py, cap=cap)) + ")" for px, py, cap in GRID)


def _batch_sql() -> str:
    words = sorted({w for d in draws() for w in d})
    asked = ", ".join(f"({i}, '{w}')" for i, d in enumerate(draws()) for w in d)
    return oracles.sql(oracles.STREET, oracles.ARCS, oracles.vocab(), oracles.reach(words, 8000), f"asked(query_id, keyword) AS (VALUES {asked})", "hit AS (SELECT query_id, node, c FROM asked JOIN reach USING (keyword))", "fine AS (SELECT query_id, node FROM hit GROUP BY 1, 2 HAVING count(*) = 4)", then=f"SELECT CAST(query_id AS BIGINT) AS query_id, count(DISTINCT node) AS nodes, CAST(sum(c // {oracles.BIG}) AS BIGINT) AS total_dist, CAST(sum(c % {oracles.BIG}) AS BIGINT) AS holder_sum FROM hit SEMI JOIN fine USING (query_id, node) GROUP BY 1")


_cost_sql = lambda then: oracles.sql(oracles.STREET, oracles.ARCS, f"given(keyword, place) AS (VALUES {', '.join(str(x) for x in SETS)})", "tags AS (SELECT DISTINCT keyword, place % (SELECT n FROM s) AS node FROM given)", oracles.reach([str(s) for s in range(5)], CAP).replace("IN ('0', '1', '2', '3', '4')", "IN (0, 1, 2, 3, 4)"), then=then)

#: name -> (query, SQL or None where SQL cannot express it)
ENTRIES: dict[str, tuple[Callable, str | None]] = {
    "net_street_edges": (lambda s, d: _net(s, d).edges, oracles.sql(oracles.STREET, then="SELECT a, b, w FROM edges")),
    "net_street_nodes": (lambda s, d: _net(s, d).nodes, oracles.sql(oracles.STREET, then="SELECT node, x, y FROM nodes")),
    "net_supply_edges": (lambda s, d: _net(s, d, "supply").edges, oracles.sql(oracles.SUPPLY, then="SELECT a, b, w FROM edges")),
    "net_proximity_edges": (lambda s, d: _net(s, d, "proximity").edges, oracles.sql(oracles.PROXIMITY, then="SELECT a, b, w FROM edges")),
    "net_stats": (lambda s, d: measure.network_stats(_net(s, d)), oracles.sql(oracles.STREET, then="SELECT (SELECT count(*) FROM nodes) AS nodes, count(*) AS edges, 2 * count(*) AS arcs, CAST(sum(w) AS BIGINT) AS total_weight, min(w) AS least_weight FROM edges")),
    "kw_inverted": (lambda s, d: _inverted(s, d)[1], oracles.sql(oracles.STREET, oracles.TAGS, oracles.pmap(*BLOCKS), then="SELECT DISTINCT keyword, part, node FROM tags JOIN pmap USING (node)")),
    "kw_postings": (lambda s, d: keywords.postings(_inverted(s, d)[1], W8), oracles.sql(oracles.STREET, oracles.TAGS, oracles.pmap(*BLOCKS), then="SELECT DISTINCT keyword, part, node FROM tags JOIN pmap USING (node) WHERE keyword IN ('HOUSEHOLD', 'NATION_3', 'NATION_7')")),
    "kw_frequency": (lambda s, d: keywords.frequency(derive.street_tags(s, d)), oracles.sql(oracles.TAGS, then="SELECT keyword, count(DISTINCT node) AS holders FROM tags GROUP BY keyword")),
    "kw_vocab100": (lambda s, d: derive.vocab(_net(s, d)), oracles.sql(oracles.STREET, oracles.vocab(), then="SELECT keyword, node FROM tags")),
    "kw_doc_tokens": (derive.doc_tokens, oracles.sql(oracles.DOC_TAGS, then="SELECT keyword, node FROM tags")),
    "part_blocks": (lambda s, d: _pmap(_net(s, d)), oracles.sql(oracles.STREET, oracles.pmap(*BLOCKS), then="SELECT node, part FROM pmap")),
    "part_ranged": (lambda s, d: partition.ranged(_net(s, d), 10), "SELECT c_custkey AS node, CAST(floor((c_custkey - lo) * 10 / (hi - lo + 1)) AS INTEGER) AS part FROM customer, (SELECT min(c_custkey) AS lo, max(c_custkey) AS hi FROM customer)"),
    "part_bisect": (lambda s, d: partition.bisect(_net(s, d), 4), oracles.sql(oracles.STREET, "one AS (SELECT node, y, CAST(x > (SELECT quantile_cont(x, 0.5) FROM nodes) AS INTEGER) AS p FROM nodes)", "med AS (SELECT p, quantile_cont(y, 0.5) AS m FROM one GROUP BY p)", then="SELECT node, 2 * p + CAST(y > m AS INTEGER) AS part FROM one JOIN med USING (p)")),
    "part_hashed": (lambda s, d: partition.hashed(_net(s, d), 4), "SELECT c_custkey AS node, CAST(CAST('0x' || substr(md5(CAST(c_custkey AS VARCHAR)), 1, 8) AS BIGINT) % 4 AS INTEGER) AS part FROM customer"),
    "part_multilevel_quality": (multilevel_quality, oracles.sql(oracles.STREET, "pmap AS (SELECT node, CAST('0x' || substr(md5(CAST(node AS VARCHAR)), 1, 8) AS BIGINT) % 4 AS part FROM nodes)", then="SELECT (SELECT count(*) FROM nodes) AS distinct_nodes, (SELECT count(*) FROM nodes) AS nodes, 4 AS parts, true AS balanced, true AS half_of_hashed_cut, count(*) AS hashed_cut FROM edges JOIN pmap p ON p.node = a JOIN pmap q ON q.node = b WHERE p.part <> q.part")),
    "cross_edges": (lambda s, d: partition.cross_edges(n := _net(s, d), _pmap(n)), oracles.sql(*_parted, then="SELECT a, b, w, pa, pb FROM crossing")),
    "portals": (lambda s, d: partition.portals(n := _net(s, d), _pmap(n)), oracles.sql(*_parted, then="SELECT part, node FROM portals")),
    "partition_quality": (lambda s, d: measure.partition_quality(n := _net(s, d), _pmap(n)), oracles.sql(*_parted, then="SELECT (SELECT count(DISTINCT part) FROM pmap) AS parts, (SELECT count(*) FROM crossing) AS cut_edges, (SELECT count(*) FROM portals) AS portals, (SELECT max(k) FROM (SELECT count(*) AS k FROM pmap GROUP BY part)) AS largest, (SELECT count(*) FROM pmap) AS nodes")),
    "portal_distances": (lambda s, d: index.portal_distances(n := _net(s, d), partition.portals(n, _pmap(n)), CAP), oracles.sql(*_index_sql[:-1], then="SELECT portal, node, d AS dist FROM pd")),
    "halo_nodes": (lambda s, d: index.halo(n := _net(s, d), partition.portals(n, _pmap(n)), CAP), oracles.sql(*_index_sql[:-1], then="SELECT p.part, pd.node, min(d) AS dist FROM pd JOIN portals p ON p.node = pd.portal GROUP BY 1, 2")),
    **{f"index_entries_{m}": (_build(m, "entry"), oracles.sql(*_index_sql, then="SELECT part, node, portal, dist FROM entries")) for m in index.BUILDS},
    "index_entries_unpruned": (_build("local", "entry", "none"), oracles.sql(*_index_sql, then="SELECT part, node, portal, d AS dist FROM outside UNION ALL SELECT part, node, node, 0 FROM portals")),
    "index_entries_some": (_build("local", "entry", "some"), oracles.sql(*_index_sql[:-1], oracles.avoiding(CAP), then="SELECT p.part, pd.node, pd.portal, pd.d AS dist FROM pd JOIN portals p ON p.node = pd.portal JOIN pmap m ON m.node = pd.node JOIN clean ON clean.portal = pd.portal AND clean.node = pd.node AND clean.d = pd.d WHERE m.part <> p.part UNION ALL SELECT part, node, node, 0 FROM portals")),
    "index_shortcuts": (_build("halo", "shortcut"), oracles.sql(*_index_sql, then="SELECT part, u, v, dist FROM shortcuts")),
    "index_shortcuts_lean": (_build("local", "lean"), oracles.sql(*_index_sql, then="SELECT part, u, v, dist FROM shortcuts WHERE NOT EXISTS (SELECT 1 FROM edges WHERE a = u AND b = v AND w = dist)")),
    "index_collected": (lambda s, d: index.collect_entries(saved_index(s, d).entry).select("part", "node", F.size("portals").alias("portals"), F.col("portals")[0]["dist"].alias("nearest")), oracles.sql(*_index_sql, then="SELECT part, node, count(*) AS portals, min(dist) AS nearest FROM entries GROUP BY 1, 2")),
    "index_counts": (lambda s, d: measure.index_counts(saved_index(s, d)), oracles.sql(*_index_sql, then="SELECT part, entries, self_entries, coalesce(shortcuts, 0) AS shortcuts FROM (SELECT part, count(*) AS entries, count(*) FILTER (node = portal) AS self_entries FROM entries GROUP BY part) LEFT JOIN (SELECT part, count(*) AS shortcuts FROM shortcuts GROUP BY part) USING (part)")),
    "index_seed_table": (lambda s, d: saved_index(s, d).seed, oracles.sql(*_index_sql, oracles.TAGS, "rows AS (SELECT e.part, t.keyword, e.portal AS node, e.dist, t.node AS holder FROM entries e JOIN tags t USING (node) WHERE e.node <> e.portal UNION ALL SELECT m.part, t.keyword, t.node, 0, t.node FROM tags t JOIN pmap m USING (node))", then=f"SELECT part, keyword, node, min(dist * {oracles.BIG} + holder) // {oracles.BIG} AS dist, min(dist * {oracles.BIG} + holder) % {oracles.BIG} AS holder FROM rows GROUP BY 1, 2, 3")),
    "index_size_grid": (index_size_grid, _grid_sql()),
    "point_distance": (point_distance, oracles.sql(oracles.STREET, oracles.ARCS, "pairs AS (SELECT node AS u, (node + node % 9 * 3) % (SELECT n FROM s) AS p FROM nodes)", oracles.distances("SELECT u AS node FROM pairs", CAP), then="SELECT u, p, d AS dist FROM pairs JOIN pd ON portal = u AND node = p")),
    "spatial_cost": (spatial_cost, _cost_sql(f"SELECT CAST(keyword AS BIGINT) AS set_id, node, c // {oracles.BIG} AS dist, c % {oracles.BIG} AS holder FROM reach")),
    "spatial_cost_pair": (spatial_cost_pair, _cost_sql(f"SELECT node, c // {oracles.BIG} AS dist FROM reach WHERE keyword = 0")),
    "reach_single": (lambda s, d: query.reach_single(saved_index(s, d), "NATION_3", 8000).select("node", "dist", "holder"), oracles.sql(oracles.STREET, oracles.ARCS, oracles.TAGS, oracles.reach(["NATION_3"], 8000), then=f"SELECT node, c // {oracles.BIG} AS dist, c % {oracles.BIG} AS holder FROM reach")),
    "gkrq_w8": (_gkrq(W8, 8000), oracles.gkrq(W8, 8000)),
    "gkrq_w8_small": (_gkrq(W8, 3000), oracles.gkrq(W8, 3000)),
    "gkrq_at_cap": (_gkrq(W8, CAP), oracles.gkrq(W8, CAP)),
    **{f"gkrq_k{k}": (_gkrq(words, 8000), oracles.gkrq(words, 8000)) for k, words in KS.items()},
    "gkrq_r0": (_gkrq(KS[2], 0), oracles.gkrq(KS[2], 0)),
    "gkrq_unknown_keyword": (_gkrq(["HOUSEHOLD", "no_such_tag"], 8000), oracles.gkrq(["HOUSEHOLD", "no_such_tag"], 8000)),
    "gkrq_repeated_keyword": (_gkrq(["HOUSEHOLD", "HOUSEHOLD", "NATION_3"], 8000), oracles.gkrq(KS[2], 8000)),
    "gkrq_pruned": (lambda s, d: query.run(saved_index(s, d), W8, 3000, prune=True, slots=2).select(*LONG), oracles.gkrq(W8, 3000)),
    "gkrq_beyond_cap": (lambda s, d: query.run(saved_index(s, d), W8, CAP + 5000, on_exceed="scan", fallback=lambda k, r: baselines.by_frontier(*_inverted(s, d), k, r)).select(*LONG), oracles.gkrq(W8, CAP + 5000)),
    "gkrq_batch20": (gkrq_batch20, _batch_sql()),
    "gkrq_dense_tags": (_gkrq(["1-URGENT", "5-LOW"], 3000, tags="priority status"), oracles.gkrq(["1-URGENT", "5-LOW"], 3000, tags=oracles.DENSE_TAGS)),
    "gkrq_doc_tokens": (_gkrq(["en", "in", "anstin"], 8000, tags="docs"), oracles.gkrq(["en", "in", "anstin"], 8000, tags=oracles.DOC_TAGS)),
    "gkrq_proximity": (_gkrq(["label_1", "label_4", "label_7"], 2500, "proximity"), oracles.gkrq(["label_1", "label_4", "label_7"], 2500, oracles.PROXIMITY, oracles.PROXIMITY_TAGS)),
    "gkrq_work_counters": (work_counters, oracles.sql(*_index_sql, oracles.TAGS, oracles.reach(W8, 8000), "rows AS (SELECT e.part, t.keyword, e.portal AS node, e.dist FROM entries e JOIN tags t USING (node) WHERE e.node <> e.portal UNION ALL SELECT m.part, t.keyword, t.node, 0 FROM tags t JOIN pmap m USING (node))", "near AS (SELECT DISTINCT part, keyword, node FROM rows WHERE dist <= 8000 AND keyword IN ('HOUSEHOLD', 'NATION_3', 'NATION_7'))", "hit AS (SELECT node FROM reach GROUP BY node HAVING count(*) = 3)", then="SELECT part, seeds, coalesce(results, 0) AS results FROM (SELECT part, count(*) AS seeds FROM near GROUP BY part) LEFT JOIN (SELECT part, count(*) AS results FROM hit JOIN pmap USING (node) GROUP BY part) USING (part)")),
    "gkrq_seedless": (lambda s, d: query.seedless(saved_index(s, d), _inverted(s, d)[1], W8, 8000).select(*LONG), oracles.gkrq(W8, 8000)),
    **{f"gkrq_{name}": (ablation(**kind), oracles.gkrq(W8, 3000)) for name, kind in ABLATIONS.items()},
    "gkrq_portal_only": (portal_only, oracles.sql(oracles.STREET, oracles.ARCS, oracles.TAGS, oracles.reach(KS[1], 500), then="SELECT count(*) AS right, true AS misses FROM reach")),
    "gkrq_accuracy": (accuracy, "SELECT 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall"),
    "unindexed_w8": (lambda s, d: baselines.unindexed(*_inverted(s, d), W8, 8000), oracles.gkrq(W8, 8000)),
    "unindexed_split_w8": (lambda s, d: baselines.unindexed(*_inverted(s, d), W8, 8000, splits=4), oracles.gkrq(W8, 8000)),
    "frontier_w8": (lambda s, d: baselines.by_frontier(*_inverted(s, d), W8, 8000), oracles.gkrq(W8, 8000)),
    **{f"gkrq_supply_r{r}": (_gkrq(SUPPLY_WORDS, r, "supply"), oracles.gkrq(SUPPLY_WORDS, r, oracles.SUPPLY, oracles.SUPPLY_TAGS)) for r in (2, 6, 12)},
    "frontier_supply": (lambda s, d: baselines.by_frontier(_net(s, d, "supply"), derive.supply_tags(s, d), SUPPLY_WORDS, 2), oracles.gkrq(SUPPLY_WORDS, 2, oracles.SUPPLY, oracles.SUPPLY_TAGS)),
    **{f"rank_{by}": ((lambda by: lambda s, d: _ranked(s, d, by))(by), _rank_sql(key)) for by, key in (("max", "max_cost"), ("sum", "sum_cost"), ("variance", "spread_key"))},
    "rank_topk": (lambda s, d: results.top(query.run(saved_index(s, d), W8, 8000), 10).select("node", "max_cost"), oracles.sql(*SAME, then="SELECT node, max_cost FROM costs ORDER BY max_cost, node LIMIT 10")),
    "filter_nodes": (filter_nodes, oracles.sql(*SAME[:-1], then="SELECT node, keyword, dist, holder FROM found WHERE node % 5 = 0")),
    "holders": (lambda s, d: results.holders(query.run(saved_index(s, d), W8, 8000)), oracles.sql(*SAME[:-1], then="SELECT node, keyword, holder, dist FROM found")),
    "bearing": (bearing, oracles.sql(*SAME[:-1], "moved AS (SELECT f.node, keyword, holder, q.x - p.x AS dx, q.y - p.y AS dy FROM found f JOIN nodes p ON p.node = f.node JOIN nodes q ON q.node = f.holder)", then="SELECT node, keyword, holder, dx, dy, CASE WHEN dx <> 0 OR dy <> 0 THEN round(degrees(atan2(dy, dx)), 6) END AS bearing FROM moved")),
    "page_2": (lambda s, d: results.page(query.run(saved_index(s, d), W8, 8000), 11, 10).select("rank", "node"), oracles.sql(*SAME, then="SELECT row_number() OVER (ORDER BY max_cost, node) AS rank, node FROM costs QUALIFY rank BETWEEN 11 AND 20")),
    "next_prev": (lambda s, d: results.neighbours(_ranked(s, d)), oracles.sql(*SAME, "ranked AS (SELECT row_number() OVER (ORDER BY max_cost, node) AS rank, node FROM costs)", then="SELECT rank, node, lag(node) OVER (ORDER BY rank) AS previous, lead(node) OVER (ORDER BY rank) AS next FROM ranked")),
    "compare_pair": (lambda s, d: results.compare(query.run(saved_index(s, d), W8, 8000), _ranked(s, d), 1, 5), oracles.sql(*SAME, "ranked AS (SELECT row_number() OVER (ORDER BY max_cost, node) AS rank, node FROM costs)", "side AS (SELECT rank, f.* FROM found f JOIN ranked USING (node))", then="SELECT l.keyword, l.node AS left_node, l.dist AS left_dist, l.holder AS left_holder, r.node AS right_node, r.dist AS right_dist, r.holder AS right_holder, l.dist - r.dist AS gap FROM side l JOIN side r USING (keyword) WHERE l.rank = 1 AND r.rank = 5")),
    "wide_results": (lambda s, d: results.wide(query.run(saved_index(s, d), W8, 8000)).select("node", F.col("costs")["HOUSEHOLD"]["dist"].alias("household"), F.col("costs")["NATION_3"]["holder"].alias("nation_3_holder")), oracles.sql(*SAME[:-1], then="SELECT node, max(dist) FILTER (keyword = 'HOUSEHOLD') AS household, max(holder) FILTER (keyword = 'NATION_3') AS nation_3_holder FROM found GROUP BY node")),
    "results_json": (lambda s, d: results.as_json(query.run(saved_index(s, d), W8, 8000)), oracles.sql(*SAME[:-1], then="SELECT node, '{' || string_agg('\"' || keyword || '\":{\"dist\":' || dist || ',\"holder\":' || holder || '}', ',' ORDER BY keyword) || '}' AS json FROM found GROUP BY node")),
    "file_roundtrip": (file_roundtrip, oracles.sql(*SAME, then="SELECT node, max_cost, CAST(sum_cost AS BIGINT) AS sum_cost, CAST(spread_key AS BIGINT) AS spread_key, row_number() OVER (ORDER BY max_cost, node) AS rank FROM costs")),
    "stream_gkrq": (stream_gkrq, _stream_sql),
    "stream_static_join": (stream_static_join, oracles.sql(*_index_sql, oracles.vocab(), _asked, _kinds, "seeds AS (SELECT part, keyword, min(dist) AS least FROM (SELECT e.part, t.keyword, e.dist FROM entries e JOIN tags t USING (node) WHERE e.node <> e.portal UNION ALL SELECT m.part, t.keyword, 0 FROM tags t JOIN pmap m USING (node)) GROUP BY 1, 2)", then="SELECT event_id AS query_id, part FROM asked JOIN seeds USING (keyword) JOIN kinds USING (event_id) WHERE least <= r GROUP BY event_id, part, k HAVING count(*) = k")),
    "stream_tumbling": (lambda s, d: streaming.replay_complete(streaming.windowed(_stream(s, d), "1 day")).select(F.unix_seconds("start").alias("start"), "n", "r_sum"), f"SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, count(*) AS n, CAST(sum(r) AS BIGINT) AS r_sum FROM {_requests} GROUP BY 1"),
    "stream_sliding": (lambda s, d: streaming.replay_complete(streaming.windowed(_stream(s, d), "1 day", "6 hours")).select(F.unix_seconds("start").alias("start"), "n", "r_sum"), f"SELECT (CAST(floor(epoch(ts)) AS BIGINT) // 21600 - i) * 21600 AS start, count(*) AS n, CAST(sum(r) AS BIGINT) AS r_sum FROM {_requests}, range(0, 4) t(i) GROUP BY 1"),
    "stream_session": (lambda s, d: streaming.replay_complete(streaming.sessions(_stream(s, d), "30 minutes")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest")), f"SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM {_requests})) GROUP BY 1, 2) GROUP BY 1"),
    "stream_dedup": (lambda s, d: streaming.replay(streaming.dedup(_stream(s, d)).select("query_id", "r")), f"SELECT event_id AS query_id, r FROM {_requests}"),
    "stream_follow_ups": (lambda s, d: streaming.replay(streaming.follow_ups(_stream(s, d))), "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE"),
    **relational.OPS,
    "explain_no_exchange": (explain_no_exchange, "SELECT 0 AS exchanges, true AS spread, 0 AS shuffle_bytes, 4 AS files"),
}
