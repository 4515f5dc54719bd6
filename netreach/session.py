"""Sessions with the defaults that the library is written for."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import SparkSession

DEFAULTS = {
    "spark.sql.session.timeZone": "UTC",
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.ansi.enabled": "true",
    "spark.sql.execution.arrow.pyspark.enabled": "true",
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.ui.enabled": "false",
}


def session(master: str = "local[*]", app: str = "netreach", **conf: str) -> SparkSession:
    builder = SparkSession.builder.master(master).appName(app)
    for k, v in (DEFAULTS | conf).items():
        builder = builder.config(k, v)
    return builder.getOrCreate()


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new path under the folder that the cluster shares (spark.checkpoint.dir). Where it is unset, a local folder serves a
    local master; a cluster, whose machines would each write to a disk of their own, is refused."""
    have = spark.sparkContext._jsc.sc().getCheckpointDir()
    if not have.isDefined():
        place = spark.conf.get("spark.checkpoint.dir", None)
        if not place and not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the whole cluster shares")
        spark.sparkContext.setCheckpointDir(place or f"file://{tempfile.mkdtemp(prefix='netreach-')}")
        have = spark.sparkContext._jsc.sc().getCheckpointDir()
    return f"{have.get()}/{name}-{uuid.uuid4().hex}"


def cut(df):
    """Materialise df in the shared folder and drop its lineage."""
    shared_folder(df.sparkSession, "")
    return df.checkpoint(eager=True)


def stored(df):
    """df written to the shared folder as Parquet and read again. Unlike a checkpoint this also drops the constraints that
    Catalyst knows of, which multiply in long loops of joins; the files stay until the folder is cleaned."""
    path = shared_folder(df.sparkSession, "stored")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Scratch:
    """Parquet tables of a loop, in a folder of the shared one that is deleted when the loop ends."""

    def __init__(self, spark: SparkSession):
        self.spark, self.folder = spark, shared_folder(spark, "scratch")
        self.paths, self.kept = {}, []

    def keep(self, df):
        path = f"{self.folder}/{uuid.uuid4().hex}"
        df.write.parquet(path)
        made = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(made)] = path
        self.kept.append(made)
        return made

    def read(self, kept: list):
        """Tables of the same columns that keep gave, as one scan."""
        return self.spark.read.schema(kept[0].schema).parquet(*[self.paths[id(k)] for k in kept])

    def finish(self, df):
        """df as a checkpoint; the folder goes."""
        out = cut(df)
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.folder)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        return out
