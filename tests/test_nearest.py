"""Nearest neighbours against a comparison of all pairs, and networks from them."""

import random

import pytest
from pyspark.sql import functions as F

from netreach import derive, nearest
from netreach.session import shared_folder


def brute(vectors, k):
    out = set()
    for a, p in vectors:
        found = []
        for b, q in vectors:
            both = [(x - y) ** 2 for x, y in zip(p or [], q or []) if x is not None and y is not None]
            if a != b and both:
                found.append((sum(both), b))
        out |= {(a, b, sq, i + 1) for i, (sq, b) in enumerate(sorted(found)[:k])}
    return out


@pytest.mark.parametrize("scale", [3, 3000, 10**6, 3 * 10**8])
def test_nearest_equals_all_pairs(spark, scale):
    rng = random.Random(scale)
    made = [(7 * i, [rng.randint(-scale, scale) for _ in range(6)]) for i in range(90)]
    made += [(7 * i + 3, made[0][1]) for i in range(30)]  # exact copies, so ties
    made += [(1001, None), (1002, [None] * 6), (1003, [None, 1, 2, 3, 4, 5]), (1004, [1, 2]), (1005, [])]
    rng.shuffle(made)
    df = spark.createDataFrame(made, "node bigint, q array<bigint>")
    for block in (17, 8192):
        got = {tuple(r) for r in nearest.nearest(df, 3, block).select("node", "other", "sq", "k").collect()}
        assert got == brute(made, 3)


def test_distances_beyond_64_bits_are_refused(spark):
    df = spark.createDataFrame([(1, [1 << 62]), (2, [-(1 << 62)])], "node bigint, q array<bigint>")
    with pytest.raises(Exception, match="does not fit"):
        nearest.nearest(df, 1).collect()


def test_proximity_takes_vectors_with_gaps(spark):
    """A vector without components is a node without neighbours, and no failure."""
    where = shared_folder(spark, "vectors")
    rows = [(i, [i / 100, 0.5], 1) for i in range(6)] + [(6, None, 1), (7, [None, 0.25], 1)]
    spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int").write.parquet(f"{where}/embeddings.parquet")
    net = derive.proximity(spark, where)
    assert net.nodes.count() == 8 and net.edges.filter("a = 6 or b = 6").count() == 0
    assert net.edges.filter("b = 7").count() == 3 and net.edges.filter(F.col("w") <= 0).count() == 0


def test_an_index_reads_a_stored_network(spark, duck, monkeypatch):
    """A build reads the network many times, so proximity is derived once and then scanned."""
    from util import rows, sql_rows

    from netreach import catalog, index, measure

    seen, build = [], index.build
    monkeypatch.setattr(index, "build", lambda net, *rest: seen.append(net) or build(net, *rest))
    monkeypatch.setattr(catalog, "_built", {})
    monkeypatch.setattr(catalog, "_bare", {})
    query, sql = catalog.ENTRIES["gkrq_proximity"]
    assert rows(query(spark, "/root/testdata/sf0.001")) == sql_rows(duck, sql)
    assert [measure.exchanges(net.edges) for net in seen] == [0]
