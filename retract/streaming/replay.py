"""Change feeds: events as a stream that keeps models up to date, and windowed views of it.

Removals are applied in foreachBatch, without a watermark, so that none is dropped for being late; watermarks bound only the state of windows and of duplicate
removal. Results and checkpoints are written to the shared folder.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from retract.functions.lineage import shared_folder
from retract.operators import cf, zset
from retract.operators.state import StateStore

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def folder(spark: SparkSession, what: str) -> str:
    return f"{shared_folder(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream."""
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that is there, through one run of micro-batches, as a table."""
    spark, out = stream.sparkSession, folder(stream.sparkSession, "stream")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        query = writer.format("parquet").option("path", f"{out}/rows").start()
    else:  # the whole result of each batch replaces the one before
        query = writer.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{out}/rows")).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    return spark.read.schema(stream.schema).parquet(f"{out}/rows")


def windows(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """start, end (seconds since 1970), n: events a tumbling day, a sliding day every six hours, or a user's session with gaps under six hours."""
    rows = events(spark, sf_dir).withWatermark("ts", "1 day")
    span = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "1 day", "6 hours"), "session": F.session_window("ts", "6 hours")}[kind]
    keys = [span.alias("w"), *(["user_id"] if kind == "session" else [])]
    n = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    out = drained(n, "complete")
    return out.select(*(["user_id"] if kind == "session" else []), F.col("w.start").cast("bigint").alias("start_s"), F.col("w.end").cast("bigint").alias("end_s"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events once each, from a feed that gives every event twice."""
    rows = events(spark, sf_dir).withColumn("twice", F.explode(F.array(F.lit(1), F.lit(2)))).drop("twice")
    once = rows.withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"])
    return drained(once.select("event_id", "user_id", "event_type"))


class History(StatefulProcessor):
    """Number of events and the last type of each user, kept as state."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("history", "n bigint, last bigint, type string")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:  # noqa: ANN001, N802
        n, last, kind = self.state.get() if self.state.exists() else (0, -1, "")
        for part in rows:
            n += len(part)
            top = part.loc[part["event_id"].idxmax()]
            if top["event_id"] > last:
                last, kind = int(top["event_id"]), str(top["event_type"])
        self.state.update((n, last, kind))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last_type": [kind]})

    def close(self) -> None:
        pass


def histories(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user_id, n, last_type after the feed, by a stateful operator over RocksDB."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    rows = events(spark, sf_dir).select("user_id", "event_id", "event_type")
    kept = rows.groupBy("user_id").transformWithStateInPandas(History(), "user_id bigint, n bigint, last_type string", outputMode="Append", timeMode="None")
    return drained(kept).groupBy("user_id").agg(F.max(F.struct("n", "last_type")).alias("x")).select("user_id", "x.n", "x.last_type")


def joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with their customers' segments: stream and table."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    rows = events(spark, sf_dir)
    return drained(rows.join(customers, rows["user_id"] == customers["c_custkey"]).select("event_id", "c_mktsegment"))


def stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of an event of the type 'purchase' and an event of the same user within the hour before: two streams with watermarks."""
    left = events(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("p"), F.col("user_id").alias("u"), F.col("ts").alias("pt")).withWatermark("pt", "1 day")
    right = events(spark, sf_dir).select("event_id", "user_id", "ts").withWatermark("ts", "1 day")
    return drained(left.join(right, F.expr("u = user_id AND ts < pt AND ts >= pt - INTERVAL 1 HOUR")).select("p", "event_id"))


class CFFeed:
    """Co-occurrence counts and item counts that follow a feed of (user_id, item_id, op), op +1 or -1; -1 with a null item withdraws the whole user.

    A batch changes pairs of its items with the user's history and with one another, so only histories of its users are read.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.history = StateStore(spark, f"{path}/history", ["user_id", "item_id"], "n")
        self.pairs = StateStore(spark, f"{path}/pairs", ["item_a", "item_b"], "c")
        self.items = StateStore(spark, f"{path}/items", ["item_id"], "n")
        self.spark = spark

    def start(self, h: DataFrame) -> None:
        self.history.write_base(h.select("user_id", "item_id", F.lit(1).cast("bigint").alias("n")))
        self.pairs.write_base(cf.cooccurrences(h))
        self.items.write_base(cf.item_counts(h))

    def apply(self, changes: DataFrame, batch: int | str) -> None:
        """Within a batch, removals count after insertions."""
        users = changes.select("user_id").distinct()
        old = self.history.read().join(users, "user_id", "left_semi").select("user_id", "item_id")
        added = changes.where("op > 0 AND item_id IS NOT NULL").select("user_id", "item_id")
        all_gone = changes.where("op < 0 AND item_id IS NULL").select("user_id").distinct()
        gone = changes.where("op < 0 AND item_id IS NOT NULL").select("user_id", "item_id").distinct()
        new = old.union(added).distinct().join(gone, ["user_id", "item_id"], "left_anti").join(all_gone, "user_id", "left_anti")
        from retract.functions.lineage import cut

        old, new = cut(old), cut(new)  # the stores change below
        cols = ["item_a", "item_b"]
        steps = (
            (self.pairs, zset.delta(cf.pairs(old).select(*cols), -1).union(zset.delta(cf.pairs(new).select(*cols), 1))),
            (self.items, zset.delta(old.select("item_id"), -1).union(zset.delta(new.select("item_id"), 1))),
            (self.history, zset.delta(old, -1).union(zset.delta(new, 1))),
        )
        for store, change in steps:
            store.append_delta(f"batch-{batch}", change)

    def compact(self) -> None:
        for store in (self.history, self.pairs, self.items):
            store.compact()

    def model(self) -> cf.CFModel:
        return cf.CFModel(self.pairs.read(), self.items.read(), cf.CFParams())


def replayed(spark: SparkSession, sf_dir: str, withdrawn: Callable[[DataFrame], list]) -> DataFrame:
    """Item pairs after all events streamed in and some users withdrew."""
    feed = CFFeed(spark, folder(spark, "feed"))
    feed.start(spark.createDataFrame([], "user_id bigint, item_id string"))
    rows = events(spark, sf_dir).select("user_id", F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("item_id"), F.lit(1).alias("op"))
    query = rows.writeStream.trigger(availableNow=True).option("checkpointLocation", folder(spark, "feed-checkpoint")).foreachBatch(lambda df, n: feed.apply(df, n)).start()
    query.awaitTermination()
    if query.exception():
        raise query.exception()
    ids = withdrawn(feed.history.read())
    feed.apply(spark.createDataFrame([(i, None, -1) for i in ids], "user_id bigint, item_id string, op int"), "withdrawals")
    feed.compact()
    return feed.model().similarity().select("item_a", "item_b", "c", "n_a", "n_b", "s")
