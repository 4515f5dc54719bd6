"""Worked examples, exactness, invariants and semantics of the index and the queries."""

import random
import re
from heapq import heappop, heappush

import pytest
from conftest import SF
from pyspark.sql import functions as F

from netreach import baselines, derive, index, keywords, measure, network, partition, query, results, service, sources
from netreach.session import shared_folder

TAGS = [("a", 1), ("b", 12), ("b", 6), ("c", 5), ("c", 14), ("d", 13)]


def entries(df):
    return {(r["node"], r["portal"], r["dist"]) for r in df.collect() if r["node"] != r["portal"]}


def pairs(df):
    return {(r["u"], r["v"], r["dist"]) for r in df.collect()}


@pytest.fixture(scope="module")
def toy(spark):
    net = derive.toy(spark)
    return net, net.nodes.select("node", F.when(F.col("node") < 10, 0).otherwise(1).alias("part"))


PART0 = {(10, 1, 4), (10, 2, 4), (10, 3, 5), (11, 1, 5), (11, 2, 3), (11, 3, 6), (12, 1, 6), (12, 2, 6), (12, 3, 3), (13, 4, 1), (13, 5, 1), (14, 1, 2)}
PART1 = {(1, 10, 4), (1, 14, 2), (2, 11, 3), (2, 13, 10), (3, 12, 3), (3, 13, 4), (4, 12, 6), (4, 13, 1), (5, 13, 1), (6, 10, 8), (6, 12, 8), (6, 13, 9), (6, 14, 6)}


@pytest.mark.parametrize("method", list(index.BUILDS))
def test_toy_index(toy, method):
    net, pmap = toy
    _, entry, short = index.BUILDS[method](net, pmap, 100)
    assert entries(entry.filter("part = 0")) == PART0
    assert entries(entry.filter("part = 1")) == PART1
    assert pairs(short.filter("part = 0")) == {(1, 2, 8), (2, 3, 6), (3, 4, 3), (4, 5, 2)}
    assert pairs(short.filter("part = 1")) == {(10, 11, 1), (10, 12, 2), (10, 14, 6), (12, 13, 7)}
    slim = index.lean(net, short)
    assert pairs(slim.filter("part = 0")) == {(1, 2, 8), (4, 5, 2)} and pairs(slim.filter("part = 1")) == {(10, 14, 6), (12, 13, 7)}


def test_existential_rule_adds_ties(toy):
    net, pmap = toy
    _, entry, short = index.build_local(net, pmap, 100, "some")
    assert entries(entry.filter("part = 0")) == PART0 | {(14, 3, 11)}
    assert (1, 3, 9) in pairs(short.filter("part = 0"))


def test_toy_distances(spark, toy):
    net, pmap = toy
    built = index.build(net, pmap, index.IndexConfig(2, 100))
    got = query.distance(built, spark.createDataFrame([(10, 5), (3, 5), (10, 6)], "u bigint, p bigint"))
    assert {(r["u"], r["p"]): r["dist"] for r in got.collect()} == {(10, 5): 10, (3, 5): 5, (10, 6): 8}
    cost = query.spatial_cost(built, spark.createDataFrame([(0, 5), (0, 6)], "set_id bigint, node bigint"), spark.createDataFrame([(10,)], "node bigint"))
    assert [(r["dist"], r["holder"]) for r in cost.collect()] == [(8, 6)]


@pytest.mark.parametrize("tie_rule", ["all", "some", "none"])
def test_exact_on_random_networks(spark, tie_rule):
    rng = random.Random(tie_rule)
    n = 40
    edges = {(min(a, b), max(a, b)): rng.randint(1, 4) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(75)) if a != b}
    rows = [(a, b, w) for (a, b), w in edges.items()]
    nodes = spark.range(n).select(F.col("id").alias("node"), F.lit(None).alias("x"), F.lit(None).alias("y"))
    net = network.normalize(spark.createDataFrame(rows, "a bigint, b bigint, w bigint"), nodes)
    tags = [(k, rng.randrange(n)) for k in "pqr" for _ in range(4)]
    tag_df = spark.createDataFrame(tags, "keyword string, node bigint")
    pmap = partition.hashed(net, 3)
    built = index.build(net, pmap, index.IndexConfig(3, 9, tie_rule, method="local"), keywords.invert(tag_df, pmap))
    for words, r in ((["p"], 0), (["p", "q"], 4), (["p", "q", "r"], 9)):
        got = {(x["node"], x["keyword"], x["dist"], x["holder"]) for x in query.run(built, words, r).collect()}
        assert got == baselines.brute(list(range(n)), rows, tags, words, r)


def test_unit_grid_sizes_are_ordered(spark):
    net = derive.grid(spark)
    pmap = partition.blocks(net, 2, 2)
    sizes = {t: [x.count() for x in index.build_local(net, pmap, 8, t)] for t in ("all", "some", "none")}
    assert sizes["all"] == [76, 828, 72] and sizes["some"][1] == 4412
    assert sizes["all"][1] <= sizes["some"][1] <= sizes["none"][1]


def test_interior_holders_are_seeds(spark, toy):
    net, pmap = toy
    inv = keywords.invert(spark.createDataFrame([("b", 6)], "keyword string, node bigint"), pmap)
    built = index.build(net, pmap, index.IndexConfig(2, 100), inv)
    whole = {r["node"] for r in query.run(built, ["b"], 5).collect()}
    assert whole == {1, 3, 6}
    assert {r["node"] for r in query.portal_only(built, net, inv, ["b"], 5).collect()} != whole


def test_semantics(spark, toy):
    net, pmap = toy
    inv = keywords.invert(spark.createDataFrame(TAGS, "keyword string, node bigint"), pmap)
    built = index.build(net, pmap, index.IndexConfig(2, 10), inv)
    for bad in (([], 3), (["a"], -1)):
        with pytest.raises(query.InvalidRequest):
            query.run(built, *bad)
    with pytest.raises(query.RadiusExceedsIndex):
        query.run(built, ["a"], 11)
    far = query.run(built, ["a", "b"], 30, on_exceed="scan", fallback=lambda k, r: baselines.by_frontier(net, inv, k, r))
    assert far.select("node").distinct().count() == 11
    assert query.run(built, ["a", "nothing"], 10).count() == 0
    once, twice = query.run(built, ["a", "b"], 6), query.run(built, ["a", "b", "a"], 6)
    assert sorted(once.collect()) == sorted(twice.collect())
    sizes = [query.run(built, ["a", "b"], r).select("node").distinct().count() for r in (0, 3, 6, 10)]
    assert sizes == sorted(sizes)
    assert query.run(built, ["a", "b", "c"], 6).select("node").distinct().count() <= sizes[2]


def test_one_part_has_an_empty_index(spark, toy):
    net, _ = toy
    pmap = net.nodes.select("node", F.lit(0).alias("part"))
    built = index.build(net, pmap, index.IndexConfig(1, 100), keywords.invert(spark.createDataFrame(TAGS, "keyword string, node bigint"), pmap))
    assert built.portals.count() == built.entry.count() == built.shortcut.count() == 0
    assert {r["node"] for r in query.run(built, ["a"], 4).collect()} == {1, 6, 10, 14}


def test_raising_the_cap_keeps_entries(toy):
    net, pmap = toy
    small, large = (entries(index.build_local(net, pmap, cap)[1]) for cap in (4, 8))
    assert small < large and all(d <= 4 for _, _, d in small)


def test_normalize(spark):
    make = lambda rows: spark.createDataFrame(rows, "a bigint, b bigint, w bigint")
    net = network.normalize(make([(1, 6, 4), (6, 1, 9), (6, 6, 1)]))
    assert [tuple(r) for r in net.edges.collect()] == [(1, 6, 4)]
    for bad in ((1, 2, 0), (1, None, 3)):
        with pytest.raises(network.InvalidNetwork):
            network.normalize(make([bad]))
    assert network.tile(net, 3).edges.count() == 5


def test_disconnected_node_is_never_reached(spark):
    net = derive.toy(spark)
    net = network.RoadNetwork(net.nodes.union(spark.createDataFrame([(99, None, None)], "node bigint, x double, y double")), net.edges)
    pmap = net.nodes.select("node", F.when(F.col("node") < 10, 0).otherwise(1).alias("part"))
    built = index.build(net, pmap, index.IndexConfig(2, 100), keywords.invert(spark.createDataFrame([("a", 99), ("a", 1)], "keyword string, node bigint"), pmap))
    found = {r["node"]: r["holder"] for r in query.run(built, ["a"], 100).collect()}
    assert found.pop(99) == 99 and set(found.values()) == {1}


def test_multilevel_partition(spark):
    net = derive.street(spark, SF)
    pmap = partition.multilevel(net, 4, driver_nodes=0, small=20).cache()
    q, h = measure.partition_quality(net, pmap).first(), measure.partition_quality(net, partition.hashed(net, 4)).first()
    assert pmap.count() == q["nodes"] == 150 and q["parts"] == 4
    assert q["largest"] <= 1.1 * 150 / 4 + 1 and q["cut_edges"] < h["cut_edges"] / 2


def test_plans(spark):
    from netreach import catalog

    built = catalog.saved_index(spark, SF)
    assert measure.exchanges(query.run(built, catalog.W8, 8000)) == 0
    plan = query.run(built, catalog.W8, 8000, prune=True)._jdf.queryExecution().executedPlan().toString()
    assert re.search(r"PartitionFilters: \[[^]]*part#\d+ IN", plan) and re.search(r"PushedFilters: \[[^]]*(In|EqualTo)\(keyword", plan)
    scan = sources.table(spark, SF, "lineitem").filter("l_quantity > 49").select("l_orderkey")._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(l_quantity,49.0)" in scan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double>" in scan


def test_measures(spark, toy):
    net, pmap = toy
    built = index.build(net, pmap, index.IndexConfig(2, 100))
    assert measure.entry_ratio(built) == pytest.approx((25 + 10) / 2 / 15) and measure.entry_ratio(built, False) == pytest.approx(25 / 2 / 15)
    assert measure.shortcut_ratio(built) == pytest.approx(8 / 2 / 15)
    assert measure.total_size(built) == {"entries": 35, "shortcuts": 8}
    with pytest.raises(ValueError):
        measure.index_bytes(built)
    saved = index.PortalIndex.load(spark, built.save(shared_folder(spark, "measured")))
    assert set(measure.index_bytes(saved)) == {"pmap", "portals", "entry", "shortcut", "fragments"} and min(measure.index_bytes(saved).values()) > 0
    assert measure.modelled_speedup([1, 1, 1, 1], 2) == 2
    one = spark.createDataFrame([(1,), (2,)], "x int")
    assert measure.accuracy(one, one) == {"precision": 1.0, "recall": 1.0}


def test_variance_key_orders_like_variance(spark):
    rng = random.Random(3)
    res = spark.createDataFrame([(n, f"k{j}", rng.randrange(50), 0) for n in range(30) for j in range(3)], "node bigint, keyword string, dist bigint, holder bigint")
    from netreach.functions import cost_spread

    rows = results.costs(res).join(res.groupBy("node").agg(F.var_pop("dist").alias("v")), "node").join(res.groupBy("node").agg(cost_spread(F.col("dist").cast("double")).alias("u")), "node").collect()
    assert all(r["spread_key"] / 9 == pytest.approx(r["v"]) == pytest.approx(r["u"]) for r in rows)
    with pytest.raises(ValueError):
        results.rank(res, "median")


def test_bearing_twins(spark):
    from netreach import functions

    moves = spark.createDataFrame([(1.0, 0.0), (0.0, 2.0), (-3.0, 1.5), (0.0, 0.0), (None, 1.0)], "dx double, dy double")
    for r in moves.select(functions.bearing(F.col("dx"), F.col("dy")).alias("a"), functions.bearing_arrow("dx", "dy").alias("b")).collect():
        assert r["a"] == (r["b"] if r["b"] is None else pytest.approx(r["b"]))


def test_late_rows_are_dropped_behind_the_watermark(spark):
    from netreach import streaming

    where = shared_folder(spark, "late")
    schema = "query_id bigint, ts timestamp, r bigint"
    out = shared_folder(spark, "late-out")

    def run(rows):
        spark.createDataFrame(rows, "query_id bigint, ts string, r bigint").select("query_id", F.col("ts").cast("timestamp"), "r").write.mode("append").parquet(where)
        stream = streaming.windowed(spark.readStream.schema(schema).parquet(where), "1 hour", late="1 hour")
        stream.writeStream.format("parquet").outputMode("append").option("path", f"{out}/data").option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start().awaitTermination()

    run([(1, "2024-01-01 00:10:00", 1), (2, "2024-01-01 05:00:00", 1)])
    run([(3, "2024-01-01 00:20:00", 1), (4, "2024-01-01 04:30:00", 1)])  # 3 lies before the watermark of 04:00, 4 behind it
    run([(5, "2024-01-01 09:00:00", 1)])
    run([(6, "2024-01-01 12:00:00", 1)])
    got = {str(r["start"]): r["n"] for r in spark.read.parquet(f"{out}/data").collect()}
    assert got["2024-01-01 00:00:00"] == 1 and got["2024-01-01 04:00:00"] == 1 and got["2024-01-01 05:00:00"] == 1


def test_ranks_over_many_ranges(spark):
    rng = random.Random(4)
    rows = [(n, f"k{j}", rng.randrange(40), 0) for n in range(400) for j in range(2)]
    res = spark.createDataFrame(rows, "node bigint, keyword string, dist bigint, holder bigint").repartition(7)
    ranked = results.rank(res).collect()
    assert sorted(r["rank"] for r in ranked) == list(range(1, 401))
    order = sorted(ranked, key=lambda r: (r["max_cost"], r["node"]))
    assert [r["rank"] for r in order] == list(range(1, 401))
    assert results.rank(res.limit(0)).count() == 0
    assert [(r["rank"], r["node"]) for r in sorted(results.page(res, 11, 5).collect(), key=lambda r: r["rank"])] == [(r["rank"], r["node"]) for r in order[10:15]]
    steps = {r["rank"]: (r["previous"], r["next"]) for r in results.neighbours(results.rank(res)).collect()}
    assert steps[1] == (None, order[1]["node"]) and steps[400] == (order[398]["node"], None) and steps[7] == (order[5]["node"], order[7]["node"])


def test_queries_are_spread_and_read_what_they_need(spark):
    net = network.tile(derive.street(spark, SF), 8)
    pmap = partition.blocks(net, 8, 1)
    tags = derive.vocab_draws(spark, 1200, 400, 40)
    built = index.build(net, pmap, index.IndexConfig(8, 8000), keywords.invert(tags, pmap))
    ix = index.PortalIndex.load(spark, built.save(shared_folder(spark, "spread")))
    assert spark.sparkContext.defaultParallelism == 4
    words = [f"v{j}" for j in range(400)]
    one, all_words = query.run(ix, words[:1], 6000), query.run_many(ix, [query.Request(0, (w,), 6000) for w in words])
    a = measure.work(one)
    assert a["tasks"] >= 4 and a["shuffle_bytes"] == 0
    assert 4 * measure.scanned(one)["rows"] < measure.scanned(all_words)["rows"]
    near = tags.filter("keyword = 'v0'").join(pmap, "node").select("part").distinct().count()
    local = spark.createDataFrame([("here", 3), ("here", 5)], "keyword string, node bigint")
    built = index.build(net, pmap, index.IndexConfig(8, 8000), keywords.invert(local, pmap))
    ix = index.PortalIndex.load(spark, built.save(shared_folder(spark, "pruned")))
    assert near == 8 and len(query.live_parts(ix, ["here"], 500)) < 3
    whole, pruned = query.run(ix, ["here"], 500), query.run(ix, ["here"], 500, prune=True)
    assert sorted(whole.collect()) == sorted(pruned.collect())
    assert measure.scanned(whole)["files"] == 8 and measure.scanned(pruned)["files"] < 3
    assert {r["part"] for r in query.part_seconds(ix, [query.Request(0, ("here",), 500)]).collect()} == set(range(8))
    inv = keywords.invert(tags, pmap)
    full = index.build(net, pmap, index.IndexConfig(8, 8000), inv)
    assert sorted(query.seedless(full, inv, words[:2], 6000).collect()) == sorted(query.run(full, words[:2], 6000).collect())


def test_rows_of_a_part_in_two_tasks_are_refused(spark, toy):
    from dataclasses import replace

    net, pmap = toy
    built = index.build(net, pmap, index.IndexConfig(2, 10), keywords.invert(spark.createDataFrame(TAGS, "keyword string, node bigint"), pmap))
    torn = replace(built, fragments=built.fragments.filter("keyword <> ''").unionAll(built.fragments.filter("keyword = ''")))
    with pytest.raises(Exception, match="not in one task"):
        query.run(torn, ["a"], 4).collect()


def test_tiles_are_joined_along_a_column(spark):
    net = derive.grid(spark, 5)
    three = network.tile(net, 3)
    assert three.nodes.count() == 75 and three.edges.count() == 3 * 40 + 2 * 5
    assert three.nodes.agg(F.max("x")).first()[0] == 14 and three.nodes.select("node").distinct().count() == 75


def test_large_graphs_are_refused_on_the_driver(spark, monkeypatch):
    net = derive.grid(spark, 20)
    with pytest.raises(MemoryError):
        net.csr(limit=100)
    monkeypatch.setattr(partition, "DRIVER_MOST", 10)
    with pytest.raises(MemoryError):
        partition.multilevel(net, 2)


def test_bearing_is_null_without_coordinates(spark, toy):
    net, _ = toy
    res = spark.createDataFrame([(1, "a", 4, 6)], "node bigint, keyword string, dist bigint, holder bigint")
    assert results.bearing(res, net.nodes).first()["bearing"] is None


def test_files_and_sources(spark, tmp_path, toy):
    net, pmap = toy
    path = tmp_path / "edges.txt"
    path.write_text("# roads\n" + "\n".join(f"{r['a']} {r['b']} {r['w']}" for r in net.edges.collect()) + "\n1 2\n")
    spark.dataSource.register(sources.RoadNetworkSource)
    read = spark.read.format("roadnet").option("partitions", 5).load(str(path))
    assert sorted(map(tuple, read.filter("_corrupt is null").drop("_corrupt").collect())) == sorted(map(tuple, net.edges.select("a", "b", "w").collect()))
    assert [r["_corrupt"] for r in read.filter("_corrupt is not null").collect()] == ["1 2"]
    small = spark.read.format("roadnet").option("sliceBytes", 16).load(str(path))
    assert small.rdd.getNumPartitions() > 4 and sorted(map(repr, small.collect())) == sorted(map(repr, read.collect()))
    parsed = sources.edge_list(spark, str(path))
    assert parsed.filter("_corrupt is null").count() == 15 and parsed.filter("_corrupt is not null").count() == 1
    assert service.parse("a, b\n6", 3) == query.Request(3, ("a", "b"), 6)
    inv = keywords.invert(spark.createDataFrame(TAGS, "keyword string, node bigint"), pmap)
    built = index.build(net, pmap, index.IndexConfig(2, 10), inv)
    where = built.save(shared_folder(spark, "toy"))
    again = index.PortalIndex.load(spark, where)
    assert again.config == built.config and sorted(again.entry.collect()) == sorted(built.entry.select(*again.entry.columns).collect())
    (tmp_path / "request.txt").write_text("a b\n6\n")
    (tmp_path / "nodes.txt").write_text("1\n6\n")
    out = service.run_file(spark, str(tmp_path / "request.txt"), where, str(tmp_path / "out"), filter_path=str(tmp_path / "nodes.txt"))
    assert {r["node"] for r in out.collect()} <= {1, 6}
    service.register_sql(spark, again, "answers", query.Request(0, ("a",), 4))
    assert spark.sql("select count(distinct node) from answers").first()[0] == 4
    service.register_reach(spark, again)
    got = spark.sql("select node, part from reach_from('a', cast(4 as bigint), table(select * from fragments where keyword in ('', 'a')) partition by part order by keyword)")
    assert {r["node"] for r in got.collect()} == {1, 6, 10, 14}
    keywords.save(inv, str(tmp_path / "inv"))
    assert keywords.postings(spark.read.parquet(str(tmp_path / "inv")), ["b"]).count() == 2


def test_counters(spark, toy):
    net, pmap = toy
    built = index.build(net, pmap, index.IndexConfig(2, 10), keywords.invert(spark.createDataFrame(TAGS, "keyword string, node bigint"), pmap))
    rows = query.run_many(built, [query.Request(0, ("a", "b"), 6)], counters=True).collect()
    assert {r["part"] for r in rows} == {0, 1} and all(r["settled"] >= r["results"] for r in rows)


def test_entry_distances_are_true_distances(toy):
    net, pmap = toy
    adjacent = {}
    for r in net.edges.collect():
        adjacent.setdefault(r["a"], []).append((r["b"], r["w"]))
        adjacent.setdefault(r["b"], []).append((r["a"], r["w"]))

    def dist(s):
        found, heap = {}, [(0, s)]
        while heap:
            d, u = heappop(heap)
            if u not in found:
                found[u] = d
                for v, w in adjacent[u]:
                    heappush(heap, (d + w, v))
        return found

    for r in index.build_local(net, pmap, None)[1].collect():
        assert dist(r["portal"])[r["node"]] == r["dist"]


def test_streamed_requests_beyond_the_cap(spark):
    from dataclasses import replace

    from netreach import baselines, streaming
    from netreach.catalog import saved_index

    net, whole = derive.street(spark, SF), saved_index(spark, SF, tags="vocab")
    small = replace(whole, config=replace(whole.config, max_radius=1500))
    stream = streaming.requests(streaming.events(spark, SF)).filter("query_id < 20 and r < 3000")
    out, answers = shared_folder(spark, "answers"), []
    far = lambda words, r: baselines.by_frontier(net, derive.vocab(net), words, r)
    for name, ix, fallback in (("whole", whole, None), ("small", small, far)):
        streaming.answer(stream, ix, f"{out}/{name}", f"{out}/state-{name}", fallback=fallback).awaitTermination()
        answers.append({tuple(x) for x in spark.read.parquet(f"{out}/{name}/answers").select("query_id", "part", "node", "keyword", "dist", "holder").collect()})
    assert answers[0] == answers[1] and max(x[4] for x in answers[0]) > 1500
    with pytest.raises(Exception, match="1500"):
        streaming.answer(stream, small, f"{out}/none", f"{out}/state-none").awaitTermination()


def test_streams(spark):
    from netreach import streaming
    from netreach.catalog import saved_index

    stream = streaming.requests(streaming.events(spark, SF))
    assert streaming.replay(streaming.dedup(stream).select("query_id", "r")).count() == 1000
    assert streaming.replay_complete(streaming.windowed(stream, "1 day")).agg(F.sum("n")).first()[0] == 1000
    out = shared_folder(spark, "answers")
    streaming.answer(stream, saved_index(spark, SF, tags="vocab"), f"{out}/data", f"{out}/state").awaitTermination()
    assert spark.read.parquet(f"{out}/data/answers").select("query_id").distinct().count() > 0
    odd = stream.filter("query_id < 6").withColumns({"r": F.expr("case query_id when 1 then null when 2 then -5L else 3000L end"), "keywords": F.expr("case query_id when 3 then array() when 4 then array('v1', '') when 5 then null else keywords end")})
    streaming.answer(odd, saved_index(spark, SF, tags="vocab"), f"{out}/odd", f"{out}/odd-state").awaitTermination()
    assert {r["query_id"] for r in spark.read.parquet(f"{out}/odd/rejected").collect()} == {1, 2, 3, 4, 5}
    assert {r["query_id"] for r in spark.read.parquet(f"{out}/odd/answers").collect()} <= {0}


def test_cursor(spark):
    from netreach import streaming

    where = shared_folder(spark, "steps")
    spark.createDataFrame([(1, 3, -1), (1, 1, 1), (2, 1, -1), (1, 2, 1)], "user_id bigint, seq bigint, step int").write.parquet(where)
    steps = spark.readStream.schema("user_id bigint, seq bigint, step int").parquet(where)
    q = streaming.cursors(steps).writeStream.format("memory").queryName("ranks").outputMode("update").option("checkpointLocation", shared_folder(spark, "state")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert {r["user_id"]: r["rank"] for r in spark.table("ranks").collect()} == {1: 2, 2: 1}
