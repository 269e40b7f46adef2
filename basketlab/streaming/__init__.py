"""Streams of events: windowed baskets, late data, and a monitor of fixed candidates."""

from __future__ import annotations

import heapq
import uuid
from collections.abc import Collection, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from basketlab.counting import PassLedger, count_pass, unkey
from basketlab.lattice import Itemset
from basketlab.local_miner import SampleLattice
from basketlab.params import MiningSpec, need
from basketlab.runtime import Folder
from basketlab.sampling import bucket

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, d: str) -> DataFrame:
    """The events table as a stream; watermarks need a timestamp with a zone."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(d).withColumn("ts", F.col("ts").cast("timestamp"))


def drain(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return its result as a table in the shared folder or, for complete output, from memory."""
    spark = df.sparkSession
    base = Folder(spark, "stream").path
    if mode == "append":
        df.writeStream.format("parquet").option("checkpointLocation", f"{base}/state").option("path", f"{base}/out").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{base}/out")
    name = f"drained_{uuid.uuid4().hex}"
    df.writeStream.format("memory").queryName(name).option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def windowed_support(events: DataFrame, window: str = "1 day", slide: str | None = None) -> DataFrame:
    """Rows and distinct-user sketches of each event type per window."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def window_baskets(events: DataFrame, window: str = "1 day", watermark: str = "1 hour") -> DataFrame:
    """User baskets of event types per window, emitted when the watermark passes."""
    g = events.withWatermark("ts", watermark).groupBy(F.window("ts", window).alias("w"), "user_id").agg(F.collect_set("event_type").alias("x"))
    return g.select(F.concat_ws(":", F.col("user_id").cast("string"), F.date_format("w.start", "yyyy-MM-dd")).alias("basket_id"), F.array_sort("x").alias("items"))


def deduplicated(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def click_then_purchase(events: DataFrame, within: str = "1 hour", watermark: str = "2 hours") -> DataFrame:
    """Stream-stream interval join of clicks and later purchases of the same user."""
    a = events.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("cts"), F.col("event_id").alias("click_id")).withWatermark("cts", watermark)
    b = events.where("event_type = 'purchase'").select(F.col("user_id").alias("pu"), F.col("ts").alias("pts"), F.col("event_id").alias("purchase_id")).withWatermark("pts", watermark)
    return a.join(b, F.expr(f"cu = pu AND pts > cts AND pts <= cts + INTERVAL {within}")).select("click_id", "purchase_id")


def drain_updates(df: DataFrame, out: str, state: str) -> None:
    """Run an updating stream over what is there; the rows of batch k go to out/batch=k, written anew if the batch is given again."""

    def write(batch: DataFrame, k: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={k}")

    df.writeStream.foreachBatch(write).outputMode("update").option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


def late_support(spark: SparkSession, d: str, watermark: str = "1 hour") -> tuple[DataFrame, int]:
    """Daily rows per event type where every other event arrives after the rest, and how many groups came too late.

    Both arrivals are runs of the same query: the second starts with the watermark that the first one left.
    """
    base = Folder(spark, "late").path
    events = spark.read.parquet(f"{d}/events.parquet")
    dropped = 0
    for arrival in (0, 1):
        events.where(F.col("event_id") % 2 == arrival).write.mode("append").parquet(f"{base}/in")
        rows = spark.readStream.schema(EVENTS).parquet(f"{base}/in").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
        daily = rows.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")
        q = daily.writeStream.format("parquet").option("checkpointLocation", f"{base}/state").option("path", f"{base}/out").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        dropped += sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    return spark.read.schema("day string, event_type string, n long").parquet(f"{base}/out"), dropped


def reservoir(events: DataFrame, key: str = "user_id", row: str = "event_id", size: int = 3, seed: int = 7) -> DataFrame:
    """A sample of `size` rows per key, kept as state: the rows with the smallest hashes, so it does not depend on the order of arrival.

    Every batch gives the whole sample of each key it touched, with the rows seen so far.
    """

    def keep(group: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, rows, hashes = state.get if state.exists else (0, [], [])
        best = list(zip(hashes, rows, strict=True))
        for f in frames:
            seen += len(f)
            best = heapq.nsmallest(size, [*best, *zip(f["h"].tolist(), f["r"].tolist(), strict=True)])
        state.update((seen, [r for _, r in best], [h for h, _ in best]))
        yield pd.DataFrame({"key": group[0], "row": [r for _, r in best], "seen": seen})

    src = events.select(F.col(key).cast("long").alias("k"), F.col(row).cast("long").alias("r"), bucket(seed, F.col(row).cast("string")).alias("h"))
    return src.groupBy("k").applyInPandasWithState(keep, "key long, row long, seen long", "seen long, rows array<long>, hashes array<long>", "update", GroupStateTimeout.NoTimeout)


def reservoir_of_events(spark: SparkSession, d: str) -> DataFrame:
    """The sample of each user after the events came in two arrivals."""
    base = Folder(spark, "reservoir").path
    events = spark.read.parquet(f"{d}/events.parquet")
    for arrival in (0, 1):
        events.where(F.col("event_id") % 2 == arrival).write.mode("append").parquet(f"{base}/in")
        drain_updates(reservoir(spark.readStream.schema(EVENTS).parquet(f"{base}/in")), f"{base}/out", f"{base}/state")
    got = spark.read.schema("key long, row long, seen long, batch int").parquet(f"{base}/out")
    last = got.groupBy("key").agg(F.max("batch").alias("batch"))
    return got.join(last, ["key", "batch"]).select(F.col("key").alias("user_id"), F.col("row").alias("event_id"), "seen")


class CandidateMonitor:
    """Supports of fixed candidates and of all single items, summed over batches; a set outside that becomes frequent raises an alert to mine again.

    The counts of a batch are a table of their own under `store`, written anew if the batch is given again, so a
    monitor that starts over on the same store and checkpoint goes on where it stopped.
    """

    def __init__(self, lattice: SampleLattice, spec: MiningSpec, store: str) -> None:
        self.inside, self.candidates, self.spec, self.store = lattice.inside, set(lattice.counts), spec, store

    def update(self, batch: DataFrame, batch_id: int) -> None:
        _, _, table = count_pass(batch, self.candidates, PassLedger())
        table.write.mode("overwrite").parquet(f"{self.store}/batch={batch_id}")
        table.unpersist()

    def frequent(self, spark: SparkSession) -> tuple[int, dict[Itemset, int]]:
        """Rows so far, and the sets that reach the threshold in them."""
        total = spark.read.schema("itemset string, k int, n_support long").parquet(self.store).groupBy("itemset", "k").agg(F.sum("n_support").alias("n"))
        rows = total.where("k = 0").first()
        n = rows["n"] if rows else 0
        enough = need(n, self.spec.min_fr) if n else 1
        found = total.where((F.col("k") > 0) & (F.col("n") >= enough)).toArrow()
        return n, dict(zip(map(unkey, found.column("itemset").to_pylist()), found.column("n").to_pylist(), strict=True))

    def alerts(self, spark: SparkSession) -> Collection[Itemset]:
        """Frequent sets that the sample left out, items that it never saw among them."""
        return sorted(s for s in self.frequent(spark)[1] if s not in self.inside)

    def run(self, baskets: DataFrame, checkpoint: str) -> None:
        baskets.writeStream.foreachBatch(self.update).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
