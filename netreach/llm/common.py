"""Helpers shared by the corpus operators: table reads, checkpoints, name clashes, components."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor shares: spark.checkpoint.dir. Where it is unset a local one serves a local master (tests); a
    cluster is refused, as each of its machines would write to a disk of its own."""
    sc = spark.sparkContext
    have = sc._jsc.sc().getCheckpointDir()
    if have.isDefined():
        return have.get()
    place = spark.conf.get("spark.checkpoint.dir", None)
    if not place and not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the whole cluster shares")
    sc.setCheckpointDir(place or f"file://{tempfile.mkdtemp(prefix='netreach-')}")
    return sc._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage with files in the shared folder, so that a lost executor costs no recomputation."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def quoted(name: str) -> Column:
    return F.col(f"`{name.replace('`', '``')}`")


def without(df: DataFrame, *names: str) -> DataFrame:
    """df less the columns that an operator is about to add: what the operator returns wins a name clash."""
    taken = {n.lower() for n in names}
    keep = [c for c in df.columns if c.lower() not in taken]
    return df.select(*[quoted(c) for c in keep]) if len(keep) < len(df.columns) else df


def with_unique_prefix(df: DataFrame) -> str:
    """A prefix for working columns that no column of df begins with."""
    prefix = "_w"
    while any(c.lower().startswith(prefix) for c in df.columns):
        prefix += "w"
    return prefix


def removed(spark: SparkSession, folder: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def connected_components(edges: DataFrame, jumps: int = 2) -> DataFrame:
    """Components of an undirected graph given as edges(a bigint, b bigint).

    Returns (id, component) for every id that has an edge to another; component is the smallest id reachable.
    Each round points every vertex at its smallest neighbour, shortens the pointers and contracts the graph, so the
    edges shrink until none is left; there is no limit on rounds. Edges with a null end and loops are ignored.
    What a round makes is written as Parquet in the shared folder and dropped at the end: a checkpoint would carry along
    the constraints that Catalyst has inferred, which multiply from round to round until planning takes minutes.
    """
    spark = edges.sparkSession
    folder = f"{shared_dir(spark)}/components-{uuid.uuid4().hex}"

    def stored(df: DataFrame) -> DataFrame:
        path = f"{folder}/{uuid.uuid4().hex}"
        df.write.parquet(path)
        return spark.read.schema(df.schema).parquet(path)

    edges = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).filter("a <> b")
    edges = stored(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    roots = edges.select(F.col("a").alias("id"), F.col("a").alias("component")).distinct()
    while not edges.isEmpty():
        parent = stored(edges.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("id"), F.least("a", "b").alias("up")))
        for _ in range(jumps):
            above = parent.select(F.col("id").alias("up"), F.col("up").alias("top"))
            parent = stored(parent.join(above, "up").select("id", F.col("top").alias("up")))
        left, right = parent.select(F.col("id").alias("a"), F.col("up").alias("ra")), parent.select(F.col("id").alias("b"), F.col("up").alias("rb"))
        edges = stored(edges.join(left, "a").join(right, "b").filter("ra <> rb").select(F.col("ra").alias("a"), F.col("rb").alias("b")).distinct())
        step = parent.select(F.col("id").alias("component"), "up")
        roots = stored(roots.join(step, "component", "left").select("id", F.coalesce("up", "component").alias("component")))
    roots = checkpointed(roots)
    removed(spark, folder)
    return roots
