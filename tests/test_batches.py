"""Many requests at once."""

import random

from conftest import SF
from pyspark.sql import functions as F

from netreach import baselines, derive, index, keywords, query, streaming
from netreach.session import shared_folder


def test_many_requests_equal_brute_force(spark, monkeypatch):
    """Requests that share keywords in any order, with equal radii and numbers, results in several pieces."""
    monkeypatch.setattr(query, "ROWS", 7)
    rng = random.Random(2)
    net = derive.toy(spark)
    pmap = net.nodes.select("node", F.when(F.col("node") < 10, 0).otherwise(1).alias("part"))
    tags = [(k, rng.choice([1, 2, 3, 4, 5, 6, 10, 11, 12, 13, 14])) for k in "abcd" for _ in range(2)]
    built = index.build(net, pmap, index.IndexConfig(2, 20), keywords.invert(spark.createDataFrame(tags, "keyword string, node bigint"), pmap))
    asked = [query.Request(i, tuple(rng.sample("abcde", rng.randint(1, 3))), rng.randint(0, 12)) for i in range(200)]
    got = [tuple(r) for r in query.run_many(built, asked).select("query_id", "node", "keyword", "dist", "holder").collect()]
    edges = [tuple(r) for r in net.edges.select("a", "b", "w").collect()]
    nodes = [r["node"] for r in net.nodes.collect()]
    assert len(got) == len(set(got))
    assert set(got) == {(q.query_id, *row) for q in asked for row in baselines.brute(nodes, edges, tags, list(q.keywords), q.r)}


def test_a_stream_goes_to_the_index_in_few_jobs(spark, monkeypatch):
    """A thousand events are one batch of requests and one look at the fragments, not a job for every few hundred."""
    from netreach.catalog import saved_index

    calls, run_many = [], query.run_many
    monkeypatch.setattr(query, "run_many", lambda ix, requests, **o: calls.append(len(requests)) or run_many(ix, requests, **o))
    out = shared_folder(spark, "answers")
    streaming.answer(streaming.requests(streaming.events(spark, SF)), saved_index(spark, SF, tags="vocab"), f"{out}/data", f"{out}/state").awaitTermination()
    assert calls == [1000]


def test_stream_equals_sql(spark, duck):
    from util import rows, sql_rows

    from netreach import catalog

    query_, sql = catalog.ENTRIES["stream_gkrq"]
    assert rows(query_(spark, SF)) == sql_rows(duck, sql)
