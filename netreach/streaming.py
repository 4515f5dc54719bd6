"""Requests as a stream: answers, joins with the static index, windows, late rows, and user cursors."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from . import query
from .index import PortalIndex
from .session import shared_folder
from .sources import SCHEMAS


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream, ts a timestamp (watermarks reject timestamps without zone)."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def requests(stream: DataFrame, groups: dict[str, list[str]] | None = None, vocabulary: int = 40) -> DataFrame:
    """(query_id, ts, user_id, keywords, r): a keyword of the event's type's group, one by the event's number, r by its value."""
    word = F.concat(F.lit("v"), F.pmod(F.get_json_object("props", "$.k").cast("bigint"), F.lit(vocabulary)))
    words = F.array(word)
    if groups:
        chosen = F.create_map(*[x for k, v in groups.items() for x in (F.lit(k), F.array(*map(F.lit, v)))])
        words = F.coalesce(F.concat(chosen[F.col("event_type")], words), words)
    return stream.select(F.col("event_id").alias("query_id"), "ts", "user_id", words.alias("keywords"), (1000 + F.floor(F.col("value") * 20)).alias("r"))


CHUNK = 1 << 16  #: requests that go to the fragments together, as two numbers each


def answer(stream: DataFrame, index: PortalIndex, out: str, checkpoint: str, available_now: bool = True, fallback=None):
    """Answer every micro-batch with run_many and write to out/answers/batch=N; a batch that runs again writes the same place, so each
    (batch_id, query_id) is there once. The request rows of a batch go to the fragments in chunks.
    A request beyond the index's cap is answered by fallback(keywords, r), which gives (node, keyword, dist, holder) as the
    unindexed methods do; without a fallback the stream fails with RadiusExceedsIndex. Requests without a keyword or with a
    null or negative radius are written whole to out/rejected/batch=N, with the reason."""
    cap = index.config.max_radius

    def work(batch: DataFrame, batch_id: int) -> None:
        batch = batch.select("query_id", "keywords", "r").persist()
        words = F.size(F.filter(F.coalesce("keywords", F.array().cast("array<string>")), lambda k: (k != "").eqNullSafe(True)))
        reason = F.when(F.col("r").isNull() | (F.col("r") < 0), "the radius is 0 or more").when((words == 0) | (words < F.size("keywords")), "a request needs a keyword, and no empty one")
        rejected = batch.withColumn("reason", reason).filter("reason is not null")
        if not rejected.isEmpty():
            rejected.write.mode("overwrite").parquet(f"{out}/rejected/batch={batch_id}")
        rows = batch.filter(reason.isNull())
        target, made = f"{out}/answers/batch={batch_id}", False
        chunk: list[query.Request] = []

        def put(rows: DataFrame):
            nonlocal made
            rows.write.mode("append" if made else "overwrite").parquet(target)
            made = True

        def flush():
            put(query.run_many(index, chunk))

        for r in rows.toLocalIterator():
            if fallback and cap is not None and r["r"] > cap:
                far = fallback(list(r["keywords"]), r["r"]).join(index.pmap.select("node", "part"), "node").withColumn("query_id", F.lit(r["query_id"]))
                put(far.select(*[F.col(name).cast(kind).alias(name) for name, kind in (c.split() for c in query.RESULT.split(", "))]))
                continue
            chunk.append(query.Request(r["query_id"], tuple(r["keywords"]), r["r"]))
            if len(chunk) == CHUNK:
                flush()
                chunk = []
        if chunk or not made:
            flush()
        batch.unpersist()

    writer = stream.writeStream.foreachBatch(work).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def join_seeds(stream: DataFrame, index: PortalIndex) -> DataFrame:
    """(query_id, part): the parts that hold a seed within r for every keyword of a request; stream-static join."""
    asked = stream.select("query_id", "r", F.explode(F.array_distinct("keywords")).alias("keyword"), F.size(F.array_distinct("keywords")).alias("k"))
    return asked.join(index.seed.groupBy("part", "keyword").agg(F.min("dist").alias("least")), "keyword").filter("least <= r").select("query_id", "k", "part", "keyword")


def windowed(stream: DataFrame, length: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Requests and users per window of event time."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.sum("r").alias("r_sum")).select(F.col("w.start").alias("start"), "n", "r_sum")


def sessions(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    w = F.session_window("ts", gap)
    return stream.withWatermark("ts", late).groupBy("user_id", w.alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def dedup(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["query_id"])


def follow_ups(stream: DataFrame, minutes: int = 10, late: str = "1 hour") -> DataFrame:
    """Pairs of a user's requests no more than so many minutes apart; stream-stream interval join with two watermarks."""
    a = stream.select("user_id", F.col("query_id").alias("first"), F.col("ts").alias("t1")).withWatermark("t1", late)
    b = stream.select(F.col("user_id").alias("u2"), F.col("query_id").alias("second"), F.col("ts").alias("t2")).withWatermark("t2", late)
    return a.join(b, F.expr(f"user_id = u2 and t2 > t1 and t2 <= t1 + interval {minutes} minutes")).select("first", "second")


class Cursor(StatefulProcessor):
    """A user's place in a ranked list: +1 for next, -1 for previous, never below rank 1. As this floor makes the order of steps
    matter, the steps of a micro-batch are taken in the order of their sequence number seq."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.rank = handle.getValueState("rank", "rank long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        at = self.rank.get()[0] if self.rank.exists() else 1
        steps = pd.concat([batch[["seq", "step"]] for batch in rows])
        for step in steps.sort_values(["seq", "step"])["step"]:
            at = max(1, at + int(step))
        self.rank.update((at,))
        yield pd.DataFrame({"user_id": [key[0]], "rank": [at]})

    def close(self) -> None:
        pass


def cursors(stream: DataFrame) -> DataFrame:
    """(user_id, rank) after each batch of (user_id, seq, step) rows; needs the RocksDB state store."""
    return stream.groupBy("user_id").transformWithStateInPandas(Cursor(), "user_id long, rank long", "Update", "None")


def replay(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there to its end and return what it wrote (append), by way of Parquet in the shared folder."""
    spark = stream.sparkSession
    out = shared_folder(spark, "stream")
    q = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{out}/data").option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/data")


def replay_complete(stream: DataFrame) -> DataFrame:
    """The same for aggregates in complete mode: every batch replaces the last, and open windows are in the result."""
    spark = stream.sparkSession
    out = shared_folder(spark, "stream")

    def put(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/data")

    q = stream.writeStream.foreachBatch(put).outputMode("complete").option("checkpointLocation", f"{out}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/data")
