"""Streams: rows form in event-time windows, and a stored repository of closed sets takes them in, batch by batch.

The repository of a bag of rows is a mergeable summary: that of two bags is made of all intersections
across, with summed supports. So each micro-batch is mined by itself at support 1 and merged. Versions are
folders named by batch; a batch that was already taken in is skipped, so repeats change nothing. No
item elimination here: on an unbounded stream nobody knows what is still to come.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from rowmeet.model import TransactionDB
from rowmeet.operators.miners import merge_repositories, mine_cumulative
from rowmeet.storage import shared_path, written

#: Sets beyond which a repository refuses to grow: a stated outcome, never a silent cut.
MOST_SETS = 50_000_000

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def window_rows(events: DataFrame, size: str = "1 day", slide: str | None = None, watermark: str = "1 day", session_gap: str | None = None) -> DataFrame:
    """(user_id, start, items): the kinds of events of a user in a window; final once the watermark has passed, so a row enters once."""
    kinds = events.withColumn("kind", F.concat("event_type", F.lit(":"), F.get_json_object("props", "$.k")))
    kinds = kinds.withWatermark("ts", watermark) if events.isStreaming else kinds
    window = F.session_window("ts", session_gap) if session_gap else F.window("ts", size, slide or size)
    found = kinds.groupBy(window.alias("w"), "user_id").agg(F.sort_array(F.collect_set("kind")).alias("items"))
    return found.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items")


class Repository:
    """A versioned repository of (items, support) in the shared folder."""

    def __init__(self, spark: SparkSession, path: str | None = None, most_sets: int = MOST_SETS) -> None:
        self.spark, self.most_sets = spark, most_sets
        self.path = path or shared_path(spark, "stream-repository")

    def versions(self) -> list[int]:
        """Batches whose version is complete."""
        jvm = self.spark._jvm
        folder = jvm.org.apache.hadoop.fs.Path(self.path)
        system = folder.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not system.exists(folder):
            return []
        names = [s.getPath() for s in system.listStatus(folder)]
        return sorted(int(p.getName()[1:]) for p in names if p.getName().startswith("v") and system.exists(jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS")))

    def sets(self) -> DataFrame:
        """The latest version's sets; empty before the first batch."""
        known = self.versions()
        schema = "items array<string>, support long"
        if not known:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(f"{self.path}/v{known[-1]}")

    def take_in(self, rows: DataFrame, batch: int) -> None:
        """Merge the rows of a batch; does nothing where the batch was taken in before."""
        known = self.versions()
        if known and known[-1] >= batch:
            return
        numbered = rows.select(F.monotonically_increasing_id().alias("tid"), "items")
        db = TransactionDB.from_arrays(numbered).stored()
        new = mine_cumulative(db, 1, fold=False).select("items", "support")
        if known:
            both = self.sets().withColumn("part", F.lit(0)).unionByName(new.withColumn("part", F.lit(1)))
            new = merge_repositories(both).select("items", "support")
        new = written(new, "stream-merged")  # counted before it becomes a version, so a batch that is refused is refused again
        if new.count() > self.most_sets:
            raise RuntimeError("REPOSITORY_TOO_LARGE")
        new.write.mode("overwrite").parquet(f"{self.path}/v{batch}")

    def follow(self, rows: DataFrame, checkpoint: str | None = None, **trigger: object) -> StreamingQuery:
        """Start taking in a stream of rows (append mode)."""
        writer = rows.writeStream.outputMode("append").option("checkpointLocation", checkpoint or shared_path(self.spark, "stream-checkpoint"))
        return writer.foreachBatch(lambda df, batch: self.take_in(df, batch)).trigger(**(trigger or {"availableNow": True})).start()


def late_rows(query: StreamingQuery) -> int:
    """Rows that a finished query dropped because they were later than its watermark."""
    return sum(op["numRowsDroppedByWatermark"] for progress in query.recentProgress for op in progress["stateOperators"])


class ClassState(StatefulProcessor):
    """The sets of one class of items, kept as state; emits those whose support a batch raised.

    A class owns the items whose hash falls to it. It gets each row that has one of them, whole, and is the one to report the sets
    whose first item, in the order of names, it owns: all rows that hold such a set come to it, so supports are complete.
    """

    def __init__(self, classes: int) -> None:
        self.classes = classes

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.held = handle.getMapState("sets", "items string", "support long")

    def handleInputRows(self, key: tuple, rows: Iterator[pd.DataFrame], timerValues: object) -> Iterator[pd.DataFrame]:
        known = {frozenset(json.loads(k[0])): v[0] for k, v in self.held.iterator()}
        raised: dict[frozenset[str], int] = {}
        for batch in rows:
            for items in batch["items"]:
                row = frozenset(items)
                met: dict[frozenset[str], int] = {row: known.get(row, 0)}
                for other, support in known.items():
                    if (both := other & row) and support > met.get(both, -1):
                        met[both] = support
                for both, support in met.items():
                    if any(class_of(i, self.classes) == key[0] for i in both):  # no set without an own item leads to one with it
                        known[both] = raised[both] = support + 1
        told = []
        for items, support in raised.items():
            name = json.dumps(sorted(items))
            self.held.updateValue((name,), (support,))
            if class_of(min(items), self.classes) == key[0]:
                told.append((sorted(items), support))
        yield pd.DataFrame(told, columns=["items", "support"])

    def close(self) -> None:
        pass


def class_of(item: str, classes: int) -> int:
    return zlib.crc32(item.encode()) % classes


def _write_stream(rows: DataFrame, path: str, checkpoint: str | None) -> StreamingQuery:
    writer = rows.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint or shared_path(rows.sparkSession, "stream-checkpoint"))
    return writer.outputMode("append").trigger(availableNow=True).start()


def follow_keyed(rows: DataFrame, classes: int = 64, checkpoint: str | None = None) -> DataFrame:
    """The repository as keyed state instead of merged versions: each class of items keeps its own sets. (items, support) after the stream's end.

    Supports only grow, so the largest that was told of a set is the last.
    """
    spark = rows.sparkSession
    path = shared_path(spark, "keyed-sets")
    own = F.array_distinct(F.transform("items", lambda i: (F.crc32(i.cast("binary")) % classes).cast("int")))
    dealt = rows.select(F.explode(own).alias("class"), "items")
    told = dealt.groupBy("class").transformWithStateInPandas(ClassState(classes), "items array<string>, support long", "Append", "None")
    # This kind of state needs the store that keeps it on disk; the setting holds for queries as they start.
    store, before = "spark.sql.streaming.stateStore.providerClass", spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set(store, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        query = _write_stream(told, path, checkpoint)
    finally:
        spark.conf.set(store, before)
    query.awaitTermination()
    return spark.read.schema("items array<string>, support long").parquet(path).groupBy("items").agg(F.max("support").alias("support"))


def merged(panes: list[DataFrame]) -> DataFrame:
    """The repository of several panes' rows, for sliding windows: pairwise merges, in any order."""
    while len(panes) > 1:
        paired = [merge_repositories(a.withColumn("part", F.lit(0)).unionByName(b.withColumn("part", F.lit(1)))).select("items", "support") for a, b in zip(panes[::2], panes[1::2], strict=False)]
        panes = paired + ([panes[-1]] if len(panes) % 2 else [])
    return panes[0]


def clicks_to_views(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Each click with the views of the same user in the interval before it: an interval join, on streams with watermarks."""
    clicks = events.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("click_ts"))
    views = events.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("vu"), F.col("ts").alias("view_ts"))
    if events.isStreaming:
        clicks, views = clicks.withWatermark("click_ts", "1 day"), views.withWatermark("view_ts", "1 day")
    return clicks.join(views, F.expr(f"cu = vu AND view_ts <= click_ts AND view_ts >= click_ts - INTERVAL {within}")).select("click_id", "view_id", F.col("cu").alias("user_id"), "click_ts", "view_ts")


def follow_events(spark: SparkSession, sf_dir: str, min_support: int) -> DataFrame:
    """Replay the events table as a stream into a repository; its closed sets of at least min_support.

    A day's rows are final, and taken in, once the watermark has passed its end: the table's last day stays open.
    """
    # A stream reads folders or globs: this one is the table, be it a file or a folder of files.
    events = spark.readStream.schema(EVENTS).parquet(f"{sf_dir}/event[s].parquet")
    repository = Repository(spark)
    repository.follow(window_rows(events)).awaitTermination()
    return repository.sets().where(F.col("support") >= min_support)
