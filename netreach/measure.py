"""Cost and accuracy measures."""

from __future__ import annotations

import statistics
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import partition
from .index import PortalIndex
from .network import RoadNetwork


def index_counts(index: PortalIndex) -> DataFrame:
    """(part, entries, self_entries, shortcuts) of every part that has portals."""
    e = index.entry.groupBy("part").agg(F.count("*").alias("entries"), F.count_if(F.col("node") == F.col("portal")).alias("self_entries"))
    s = index.shortcut.groupBy("part").agg(F.count("*").alias("shortcuts"))
    return e.join(s, "part", "left").select("part", "entries", "self_entries", F.coalesce("shortcuts", F.lit(0)).alias("shortcuts"))


def entry_ratio(index: PortalIndex, include_self: bool = True) -> float:
    """Mean over the parts of entries, divided by the network's edges."""
    kept = index.entry if include_self else index.entry.filter("node <> portal")
    return kept.count() / index.config.n_parts / index.config.edges


def shortcut_ratio(index: PortalIndex) -> float:
    return index.shortcut.count() / index.config.n_parts / index.config.edges


def index_bytes(index: PortalIndex) -> dict[str, int]:
    """Bytes that each table of a saved index takes in its files, over all parts."""
    if index.path is None:
        raise ValueError("the index is not saved")
    sc = index.pmap.sparkSession.sparkContext
    size = {}
    for name in index.TABLES:
        if getattr(index, name) is not None:
            where = sc._jvm.org.apache.hadoop.fs.Path(f"{index.path}/{name}")
            size[name] = where.getFileSystem(sc._jsc.hadoopConfiguration()).getContentSummary(where).getLength()
    return size


def total_size(index: PortalIndex) -> dict[str, int]:
    """Rows of both structures over all parts, i.e. the ratios' numerators times the number of parts."""
    return {"entries": index.entry.count(), "shortcuts": index.shortcut.count()}


def work(df: DataFrame) -> dict[str, int]:
    """Run df and count tasks and the bytes shuffled between them."""
    sc = df.sparkSession.sparkContext
    group = uuid.uuid4().hex
    sc.setJobGroup(group, "measured")
    try:
        df.write.format("noop").mode("overwrite").save()
    finally:
        sc._jsc.clearJobGroup()
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store, tracker = sc._jsc.sc().statusStore(), sc.statusTracker()
    total = {"tasks": 0, "shuffle_bytes": 0}
    for job in tracker.getJobIdsForGroup(group):
        for stage in tracker.getJobInfo(job).stageIds:
            seen = store.lastStageAttempt(stage)
            total["tasks"] += seen.numCompleteTasks()
            total["shuffle_bytes"] += seen.shuffleWriteBytes()
    return total


def scanned(df: DataFrame) -> dict[str, int]:
    """Run df and count what its first scan opened and decoded: files, rows. Rows in pages and files that the pushed filters
    exclude are not decoded. (Bytes read are not told apart here: Parquet's vectored reads escape Spark's byte counter.)"""
    df = df.select("*")  # planned anew: a plan that has run lists its files no more, and counts none
    df.collect()
    found = {m._1(): m._2().value() for m in _each(df._jdf.queryExecution().executedPlan().collectLeaves().head().metrics().iterator())}
    return {"files": found["numFiles"], "rows": found["numOutputRows"]}


def _each(it):
    while it.hasNext():
        yield it.next()


def partition_quality(net: RoadNetwork, pmap: DataFrame) -> DataFrame:
    """One row: parts, cut_edges, portals, largest, nodes. Balance is largest * parts / nodes."""
    sizes = pmap.groupBy("part").count().agg(F.count("*").alias("parts"), F.max("count").alias("largest"), F.sum("count").alias("nodes"))
    cut_edges = partition.cross_edges(net, pmap).agg(F.count("*").alias("cut_edges"))
    ports = partition.portals(net, pmap).agg(F.count("*").alias("portals"))
    return sizes.crossJoin(cut_edges).crossJoin(ports).select("parts", "cut_edges", "portals", "largest", "nodes")


def network_stats(net: RoadNetwork) -> DataFrame:
    """One row: nodes, edges, arcs, total_weight, least_weight. The mean edge length is total_weight / edges."""
    e = net.edges.agg(F.count("*").alias("edges"), (2 * F.count("*")).alias("arcs"), F.sum("w").alias("total_weight"), F.min("w").alias("least_weight"))
    return net.nodes.agg(F.count("*").alias("nodes")).crossJoin(e)


def exchanges(df: DataFrame) -> int:
    """Exchange nodes in the plan that runs, broadcasts included."""
    return sum("Exchange" in line for line in df._jdf.queryExecution().executedPlan().toString().splitlines())


def timed(queries: list[Callable[[], DataFrame]], warmup: int = 1) -> dict[str, float]:
    """Seconds of full evaluation: mean, p50, p95. The first `warmup` run untimed, so that no start-up time counts."""
    def one(q) -> float:
        began = time.perf_counter()
        q().write.format("noop").mode("overwrite").save()
        return time.perf_counter() - began

    for q in queries[:warmup]:
        one(q)
    taken = sorted(map(one, queries))
    return {"mean": statistics.mean(taken), "p50": statistics.median(taken), "p95": taken[min(len(taken) - 1, int(0.95 * len(taken)))]}


def accuracy(got: DataFrame, truth: DataFrame) -> dict[str, float]:
    """Precision and recall of result rows."""
    n, m, both = got.count(), truth.count(), got.intersectAll(truth.select(*got.columns)).count()
    return {"precision": both / n if n else 1.0, "recall": both / m if m else 1.0}


def modelled_speedup(seconds: list[float], workers: int) -> float:
    """Total time of independent tasks over their longest-first schedule on so many workers."""
    load = [0.0] * workers
    for s in sorted(seconds, reverse=True):
        load[load.index(min(load))] += s
    return sum(seconds) / max(load) if seconds else 1.0
