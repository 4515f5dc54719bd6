"""Indexes whose seeds are searched from the keywords."""

import random

import pytest
from pyspark.sql import functions as F

from netreach import baselines, index, keywords, network, partition, paths, query
from netreach.session import shared_folder


@pytest.mark.parametrize("limit", [index.SEARCH_BYTES, 0])
def test_exact_on_random_networks(spark, monkeypatch, limit):
    monkeypatch.setattr(index.searched_seeds, "__defaults__", (limit,))
    rng = random.Random(11)
    n = 60
    edges = {(min(a, b), max(a, b)): rng.choice([1, 1, 2, 3, 5, 40, 1 << 60]) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(150)) if a != b}
    rows = [(3 * a, 3 * b, w) for (a, b), w in edges.items()]
    nodes = spark.range(n).select((3 * F.col("id")).alias("node"), F.lit(None).alias("x"), F.lit(None).alias("y"))
    net = network.normalize(spark.createDataFrame(rows, "a bigint, b bigint, w bigint"), nodes)
    tags = [(k, 3 * rng.randrange(n)) for k in "pqr" for _ in range(4)]
    pmap = partition.hashed(net, 3)
    built = index.build_searched(net, pmap, index.IndexConfig(3, 9), keywords.invert(spark.createDataFrame(tags, "keyword string, node bigint"), pmap))
    ix = index.PortalIndex.load(spark, built.save(shared_folder(spark, "searched")))
    for words, r in ((["p"], 0), (["p", "q"], 4), (["p", "q", "r"], 9)):
        got = {(x["node"], x["keyword"], x["dist"], x["holder"]) for x in query.run(ix, words, r).collect()}
        assert got == baselines.brute([3 * i for i in range(n)], rows, tags, words, r)
    with pytest.raises(ValueError, match="entries"):
        query.distance(ix, spark.createDataFrame([(0, 3)], "u bigint, p bigint"))


@pytest.mark.parametrize("limit", [index.SEARCH_BYTES, 0])
def test_without_a_cap(spark, monkeypatch, limit):
    """A path of 30 nodes, whose far end is found at any radius."""
    monkeypatch.setattr(index.searched_seeds, "__defaults__", (limit,))
    rows = [(i, i + 1, 1000 + i) for i in range(29)]
    net = network.normalize(spark.createDataFrame(rows, "a bigint, b bigint, w bigint"))
    pmap, tags = partition.ranged(net, 3), [("p", 0), ("p", 3), ("q", 29)]
    built = index.build_searched(net, pmap, index.IndexConfig(3, None), keywords.invert(spark.createDataFrame(tags, "keyword string, node bigint"), pmap))
    for r in (3000, 10**5):
        got = {(x["node"], x["keyword"], x["dist"], x["holder"]) for x in query.run(built, ["p", "q"], r).collect()}
        assert got == baselines.brute(list(range(30)), rows, tags, ["p", "q"], r)


def test_heavy_edges_stay_off_the_driver(spark, monkeypatch):
    """Supply's edges beyond the cap lie on no path within it; no more than the others are collected."""
    from conftest import SF

    from netreach import catalog, derive

    asked, csr = [], network.RoadNetwork.csr
    monkeypatch.setattr(network.RoadNetwork, "csr", lambda net, *rest: asked.append(net.edges.count()) or csr(net, *rest))
    monkeypatch.setattr(catalog, "_built", {})
    catalog.saved_index(spark, SF, "supply")
    assert asked == [derive.supply(spark, SF).edges.filter("w <= 12").count()]


def test_spread_equals_reach():
    import numpy as np

    from netreach.paths import reach, spread

    rng = np.random.default_rng(5)
    for r in (0, 3, 12):
        n = 80
        a, b = rng.integers(0, n, 300), rng.integers(0, n, 300)
        csr = network.Csr.of(np.arange(n), a[a != b], b[a != b], rng.integers(1, 9, (a != b).sum()))
        dist, node = rng.integers(0, 14, 9), rng.integers(0, n, 9)
        want = reach(network.Adjacency(csr.offs, csr.nbr, csr.wt), list(zip(dist.tolist(), range(9), node.tolist())), r)
        got = spread(csr.offs, csr.nbr, csr.wt, (dist, np.arange(9), node), r)
        assert {u: (d, h) for u, d, h in zip(*(x.tolist() for x in got))} == want
    with pytest.raises(OverflowError):
        spread(csr.offs, csr.nbr, csr.wt, (dist, np.arange(9), node), 1 << 60)


def test_graph_on_the_driver_is_no_rows(spark):
    """Where a session leaves Arrow out of toPandas, edges reach the driver as arrays all the same: 24 bytes each and what sorting takes."""
    import tracemalloc

    n = 100_000
    net = network.RoadNetwork(spark.range(n + 1).select(F.col("id").alias("node")), spark.range(n).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"), F.lit(7).cast("bigint").alias("w")))
    spark.conf.set("spark.sql.execution.arrow.pyspark.enabled", "false")
    try:
        tracemalloc.start()
        csr = net.csr()
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
        spark.conf.set("spark.sql.execution.arrow.pyspark.enabled", "true")
    assert csr.ids.tolist() == list(range(n + 1)) and csr.nbr[:5].tolist() == [1, 2, 0, 3, 1] and set(csr.wt.tolist()) == {7}
    assert most < 200 * n, most / n


def _many(spark):
    """A network with 14 keywords, some of them on nodes of all parts."""
    rng = random.Random(5)
    n = 90
    rows = [(a, b, rng.choice([1, 2, 3, 7])) for a, b in {tuple(sorted((rng.randrange(n), rng.randrange(n)))) for _ in range(220)} if a != b]
    net = network.normalize(spark.createDataFrame(rows, "a bigint, b bigint, w bigint"), spark.range(n).select(F.col("id").alias("node")))
    tags = [(f"k{j}", rng.randrange(n)) for j in range(14) for _ in range(1 + j % 6)]
    pmap = partition.hashed(net, 3)
    return n, rows, tags, net, pmap, keywords.invert(spark.createDataFrame(tags, "keyword string, node bigint"), pmap)


@pytest.mark.parametrize("by", ["driver", "shuffle", "frontier"])
def test_more_keywords_than_tasks(spark, monkeypatch, by):
    """However the graph reaches the searches, a keyword has one row of seeds a part, and the seeds of all its nodes."""
    monkeypatch.setattr(index, "WORKER_BYTES", 0 if by == "frontier" else index.WORKER_BYTES)
    monkeypatch.setattr(index.searched_seeds, "__defaults__", (index.SEARCH_BYTES if by == "driver" else 0,))
    monkeypatch.setattr(index, "BLOCK_BYTES", 500)
    n, rows, tags, net, pmap, inverted = _many(spark)
    if by != "driver":
        monkeypatch.setattr(network.RoadNetwork, "csr", None)  # no graph on the driver
    built = index.build_searched(net, pmap, index.IndexConfig(3, 8), inverted)
    ix = index.PortalIndex.load(spark, built.save(shared_folder(spark, "searched")))
    held = [(x["part"], x["keyword"]) for x in ix.fragments.select("part", "keyword").collect()]
    assert len(held) == len(set(held))
    requests = [query.Request(i, (f"k{i}", f"k{j}"), r) for i in range(14) for j in (5, 11) for r in (8,) if i not in (5, 11)]
    got = {(x["query_id"], x["node"], x["keyword"], x["dist"], x["holder"]) for x in query.run_many(ix, requests[::2] + [query.Request(99, ("k5", "k11", "k13"), 5)]).collect()}
    want = {(q.query_id, *x) for q in requests[::2] + [query.Request(99, ("k5", "k11", "k13"), 5)] for x in baselines.brute(list(range(n)), rows, tags, list(q.keywords), q.r)}
    assert got == want
    assert ix.seed.filter("dist = 0 and node = holder").count() == len(set(tags))


def test_only_the_keywords_asked_for_are_decoded(spark):
    """The long rows of searched seeds have a page each: of 15 rows a part, the graph's and two keywords' are read."""
    from netreach import measure

    *_, net, pmap, inverted = _many(spark)
    ix = index.PortalIndex.load(spark, index.build_searched(net, pmap, index.IndexConfig(3, 8), inverted).save(shared_folder(spark, "searched")))
    assert measure.scanned(ix.fragments.filter("keyword = ''"))["rows"] == 3
    assert measure.scanned(ix.fragments.filter("keyword in ('', 'k5', 'k11')"))["rows"] <= 9


def test_parts_searched_by_arrays(monkeypatch):
    """A part's search finds the same whether it goes by objects or by arrays, also from more holders than the part has nodes."""
    from types import SimpleNamespace

    import numpy as np

    rng = np.random.default_rng(3)
    a, b = rng.integers(0, 40, 90), rng.integers(0, 40, 90)
    csr = network.Csr.of(7 * np.arange(40), 7 * a[a != b], 7 * b[a != b], rng.integers(1, 9, (a != b).sum()))
    part, dist = query._Part(0), np.sort(rng.integers(0, 12, 200))
    part.take(SimpleNamespace(keyword="", ids=csr.ids, offs=csr.offs, nbr=csr.nbr, wt=csr.wt))
    part.take(SimpleNamespace(keyword="k", seed_dist=dist, seed_holder=rng.permutation(1000)[:200], seed_node=7 * rng.integers(0, 40, 200)))
    calls = []
    monkeypatch.setattr(query, "MANY", 1)
    monkeypatch.setattr(query, "spread", lambda *x: calls.append(1) or paths.spread(*x))
    for r in (3, 10):
        want = part.expand("k", r)
        assert {u: (d, h) for u, d, h in zip(*(x.tolist() for x in part.expanded("k", r)))} == want
    assert calls
