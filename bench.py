"""Headline measurements on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one line of JSON.

queries: seconds of each, start-up excluded (a warm-up first). measures: index sizes over the grid of parts and caps; time of the
20 queries over networks of growing size, up to tiles of the street network of a million nodes, by the index and without, with
the network sent to the workers for each query, as the method is described, or kept there; build times and stored bytes;
bytes shuffled; the same queries on 1, 2, 4 and 8 cores; and the speed-up that the kernel's own times for each part allow.
"""

from __future__ import annotations

import json
import os
import time

from netreach import baselines, catalog, derive, index, keywords, measure, network, partition, query, results, sources
from netreach.session import session, shared_folder

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
SIZES = (1102, 1816, 4462, 7881, 15000)
TILES = tuple(int(t) for t in os.environ.get("BENCH_TILES", "16 64").split())
DEFAULT, CAP, R = 7881, 30000, 8000
WIDE_CAP = 215_700  # 56.6 mean edges, the default setting's share


def noop(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def timed(f):
    began = time.perf_counter()
    out = f()
    return out, time.perf_counter() - began


def start(cores: str):
    spark = session(f"local[{cores}]", "bench", **{"spark.sql.shuffle.partitions": CPUS, "spark.driver.memory": "12g", "spark.ui.showConsoleProgress": "false"})
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def built(net, pmap, cap, inv, method):
    made, seconds = timed(lambda: index.build(net, pmap, index.IndexConfig(10, cap, method=method), inv))
    where, more = timed(lambda: made.save(shared_folder(net.nodes.sparkSession, "bench")))
    return index.PortalIndex.load(net.nodes.sparkSession, where), seconds + more


def compared(net, inv, ix, n) -> dict:
    """Means over the 20 queries, after an untimed pass over a quarter of them."""
    shared = baselines.share(net)
    net = network.RoadNetwork(net.nodes.cache(), net.edges.cache())
    noop(net.nodes), noop(net.edges)
    ways = {
        "index_mean_s": [lambda w=w: query.run(ix, w, R) for w in catalog.draws()],
        "index_pruned_mean_s": [lambda w=w: query.run(ix, w, R, prune=True) for w in catalog.draws(5)],
        "unindexed_kept_mean_s": [lambda w=w: baselines.unindexed(net, inv, w, R, shared=shared) for w in catalog.draws()],
        "unindexed_mean_s": [lambda w=w: baselines.unindexed(net, inv, w, R) for w in catalog.draws(5)],  # five: it is slow on large networks
    }
    out = {"nodes": n, **{k: round(measure.timed(v, warmup=5)["mean"], 4) for k, v in ways.items()}}
    net.nodes.unpersist(), net.edges.unpersist()
    return out


def main() -> None:
    spark = start(CPUS)
    customers = sources.table(spark, SF_DIR, "customer").count()
    sizes = sorted({min(n, customers) for n in SIZES})
    default = min(DEFAULT, customers)
    took: dict[str, float] = {}
    measures: dict = {"exp1": [], "index_size": []}

    for n in sizes:
        net = derive.street(spark, SF_DIR, n)
        pmap = partition.blocks(net, 2, 5)
        inv = keywords.invert(derive.vocab(net), pmap).cache()
        if n == sizes[0]:
            compared(net, inv, built(net, pmap, CAP, inv, "local")[0], n)  # nothing of the session's start counts
        method = "halo" if n == default else "local"
        ix, seconds = built(net, pmap, CAP, inv, method)
        measures["exp1"].append(compared(net, inv, ix, n) | {f"build_{method}_s": round(seconds, 2)})
        if n == default:
            took |= {"index_build": seconds, "gkrq_k4_mean_of_20": measures["exp1"][-1]["index_mean_s"], "unindexed_k4_mean": measures["exp1"][-1]["unindexed_kept_mean_s"]}
            batch = [query.Request(i, tuple(w), R) for i, w in enumerate(catalog.draws())]
            took["gkrq_batch20"] = timed(lambda: noop(query.run_many(ix, batch)))[1]
            took["rank_top10"] = timed(lambda: noop(results.top(query.run(ix, catalog.draws()[0], R), 10)))[1]
            took["rank_all"] = timed(lambda: noop(results.rank(query.run(ix, catalog.draws()[0], R))))[1]
            took["frontier_k4"] = timed(lambda: noop(baselines.by_frontier(net, inv, catalog.draws()[0], R)))[1]
            measures["exchanges_per_query"] = measure.exchanges(query.run(ix, catalog.draws()[0], R))
            measures["work_of_a_query"] = {"index": measure.work(query.run(ix, catalog.draws()[0], R)), "unindexed": measure.work(baselines.unindexed(net, inv, catalog.draws()[0], R))}
            measures["build_s"] = {m: round(built(net, pmap, 15000, inv, m)[1], 2) for m in index.BUILDS}
            wide, seconds = built(net, pmap, WIDE_CAP, inv, "local")
            measures["default_setting"] = {"parts": 10, "cap": WIDE_CAP, "build_s": round(seconds, 2), "query_mean_s": round(measure.timed([lambda w=w: query.run(wide, w, R) for w in catalog.draws()], 5)["mean"], 4), "bytes": measure.index_bytes(wide), **measure.total_size(wide), "entry_ratio": round(measure.entry_ratio(wide), 4), "shortcut_ratio": round(measure.shortcut_ratio(wide), 5)}
        inv.unpersist()

    base = derive.street(spark, SF_DIR)
    where = None
    for copies in TILES:
        net, n = network.tile(base, copies), customers * copies
        pmap = partition.blocks(net, 5, 2)
        inv = keywords.invert(derive.vocab_draws(spark, n, 40), pmap).cache()
        ix, seconds = built(net, pmap, CAP, inv, "local")
        measures["exp1"].append(compared(net, inv, ix, n) | {"build_local_s": round(seconds, 2)})
        where, last = ix.path, n
        batch = [query.Request(i, tuple(w), R) for i, w in enumerate(catalog.draws())]
        noop(query.part_seconds(ix, batch))
        kernel = [r["seconds"] for r in query.part_seconds(ix, batch).collect()]
        measures["modelled_speedup"] = {"nodes": n, "kernel_s": [round(x, 4) for x in kernel]} | {w: round(measure.modelled_speedup(kernel, w), 2) for w in range(1, 16, 2)}
        inv.unpersist()

    edges = base.edges.count()
    for px, py in ((2, 5), (4, 5), (5, 6)):
        pmap = partition.blocks(base, px, py)
        for cap in (15000, 30000, 45000):
            (_, entry, short), seconds = timed(lambda: index.build_local(base, pmap, cap))
            e, s = entry.count(), short.count()
            measures["index_size"].append({"parts": px * py, "cap": cap, "entries": e, "shortcuts": s, "entry_ratio": round(e / px / py / edges, 4), "shortcut_ratio": round(s / px / py / edges, 5), "build_s": round(seconds, 2)})
    for name in ("net_supply_edges", "kw_doc_tokens", "op_join_star", "op_agg_hash", "op_window_rank"):
        took[name] = timed(lambda: noop(catalog.ENTRIES[name][0](spark, SF_DIR)))[1]

    if where:
        measures["exp2"] = []
        for cores in (1, 2, 4, 8):
            if cores > (os.cpu_count() or 1):
                break
            spark.stop()
            spark = start(str(cores))
            ix = index.PortalIndex.load(spark, where)
            one = measure.timed([lambda w=w: query.run(ix, w, R) for w in catalog.draws()], 5)["mean"]
            noop(query.run_many(ix, batch))
            measures["exp2"].append({"nodes": last, "cores": cores, "index_mean_s": round(one, 4), "batch20_s": round(min(timed(lambda: noop(query.run_many(ix, batch)))[1] for _ in range(3)), 4)})
    took = {k: round(v, 4) for k, v in took.items()}
    print(json.dumps({"metric": "mean seconds of a 4-keyword group keyword range query by the index", "value": took["gkrq_k4_mean_of_20"], "unit": "sec", "queries": took, "sf": SF_DIR.rpartition("sf")[2], "measures": measures}))


if __name__ == "__main__":
    main()
