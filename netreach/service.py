"""Requests and results through files, and a SQL entry point."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import results, sources
from .index import PortalIndex
from .query import Request, run, run_many


def parse(text: str, query_id: int = 0) -> Request:
    """A request from text: a line of keywords, separated by commas or blanks, and a line with the radius."""
    words, r = [line for line in text.strip().splitlines() if line.strip()][:2]
    return Request(query_id, tuple(w for w in words.replace(",", " ").split() if w), int(r))


def run_file(spark: SparkSession, request_path: str, index_dir: str, out_dir: str, by: str = "max", filter_path: str | None = None, fmt: str = "parquet") -> DataFrame:
    """Read a request file and a saved index, answer, restrict to a filter file's nodes, rank, and write the result directory."""
    row = sources.requests(spark, request_path).first()
    request = Request(0, tuple(row["keywords"]), row["r"])
    res = run(PortalIndex.load(spark, index_dir), list(request.keywords), request.r)
    if filter_path:
        res = results.restrict(res, sources.node_filter(spark, filter_path))
    sources.write(results.rank(res, by), out_dir, fmt)
    return spark.read.parquet(out_dir) if fmt == "parquet" else spark.read.format(fmt).option("header", True).load(out_dir)


def register_sql(spark: SparkSession, index: PortalIndex, name: str, request: Request) -> None:
    """A temporary view with a request's result rows."""
    run_many(index, [request]).createOrReplaceTempView(name)


def register_reach(spark: SparkSession, index: PortalIndex, name: str = "reach_from") -> None:
    """A SQL table function over the fragments, a part at a time: reach_from(keyword, r, TABLE(fragments)
    PARTITION BY part ORDER BY keyword) gives (part, node, dist, holder). Rows of other keywords may be filtered out before; rows of the empty keyword,
    the graphs, may not."""
    from pyspark.sql.functions import udtf
    from pyspark.sql.types import Row

    @udtf(returnType="part int, node bigint, dist bigint, holder bigint")
    class ReachFrom:
        def __init__(self):
            self.graph, self.seeds, self.r = None, None, 0

        def eval(self, keyword: str, r: int, row: Row):
            self.r = r
            if row["keyword"] == "":
                self.graph = row
            elif row["keyword"] == keyword:
                self.seeds = row

        def terminate(self):
            import numpy as np

            from .network import Adjacency
            from .paths import reach

            if self.graph is not None and self.seeds is not None:
                ids, offs, nbr, wt = (np.array(self.graph[c]) for c in ("ids", "offs", "nbr", "wt"))
                dist, holder, node = (self.seeds[f"seed_{c}"] for c in ("dist", "holder", "node"))
                for u, (d, h) in reach(Adjacency(offs, nbr, wt), list(zip(dist, holder, np.searchsorted(ids, node).tolist())), self.r).items():
                    yield int(self.graph["part"]), int(ids[u]), d, h

    spark.udtf.register(name, ReachFrom)
    index.fragments.createOrReplaceTempView("fragments")
