"""Priority samples of streams.

The numbers are hashes of the keys, so cuts into batches, restarts and repeated deliveries change
nothing: a stream's sample is the batch sample of the same items.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.items import ItemSpec, with_priority
from ..operators.sample import sample_of_sketch, top_items


class StreamingReservoir:
    """The k+1 best items of an unbounded stream, as a versioned table between batches.

    Each batch is cut to its own best on the executors and merged with the last version; the version is
    named by the batch, so a repeated batch overwrites itself.
    """

    def __init__(self, spark: SparkSession, path: str, spec: ItemSpec, k: int, seed: str | int = "s1", mode: str = "md5"):
        self.spark, self.path, self.spec, self.k, self.seed, self.mode = spark, path, spec, k, seed, mode

    def _version(self, number: int) -> str:
        return f"{self.path}/batch={number}"

    def _last(self, before: int | None = None) -> int | None:
        root = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(root):
            return None
        done = self.spark._jvm.org.apache.hadoop.fs.Path
        found = [int(s.getPath().getName().split("=")[1]) for s in fs.listStatus(root) if "=" in s.getPath().getName() and fs.exists(done(s.getPath(), "_SUCCESS"))]
        found = [n for n in found if before is None or n < before]
        return max(found, default=None)

    def on_batch(self, batch: DataFrame, number: int) -> None:
        """For ``foreachBatch``: merge a batch into the sample."""
        best = top_items(with_priority(batch, self.spec, self.seed, self.mode), self.spec, self.k + 1)
        last = self._last(before=number)
        if last is not None:
            best = best.unionByName(self.spark.read.parquet(self._version(last)))
        kept = top_items(best.dropDuplicates(list(self.spec.keys)), self.spec, self.k + 1)
        kept.coalesce(1).write.mode("overwrite").parquet(self._version(number))

    def sketch(self) -> DataFrame:
        """The k+1 items held now."""
        last = self._last()
        if last is None:
            raise ValueError("no batch has been seen")
        return self.spark.read.parquet(self._version(last))

    def sample(self) -> DataFrame:
        """The sample with its threshold, to ask about any subset."""
        return sample_of_sketch(self.sketch(), self.spec, self.k)


def read_events(spark: SparkSession, path: str, schema, delay: str = "1 day") -> DataFrame:
    """A file stream of events: time made a timestamp, repeats dropped within the watermark."""
    events = spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def keyed_reservoir(events: DataFrame, spec: ItemSpec, by: Column, k: int, seed="s1", mode: str = "md5") -> DataFrame:
    """(key, q, w, item): a reservoir for each key, whose state never holds more than k+1 entries.

    Each batch emits the whole list of every key it touched (update mode).
    """
    item = F.concat_ws("|", *[c.cast("string") for c in spec.hashed])
    ready = with_priority(events, spec, seed, mode).select(by.cast("string").alias("key"), "q", F.col("w").cast("double").alias("w"), item.alias("item"))

    def merge(key, batches, state):
        held = dict(zip(*state.get, strict=True)) if state.exists else {}
        for part in batches:
            for q, w, name in zip(part["q"], part["w"], part["item"], strict=True):
                held[name] = [float(q), float(w)]
            if len(held) > 4 * (k + 1):
                held = dict(sorted(held.items(), key=lambda x: (-x[1][0], x[0]))[: k + 1])
        best = sorted(held.items(), key=lambda x: (-x[1][0], x[0]))[: k + 1]
        state.update(([n for n, _ in best], [list(v) for _, v in best]))
        yield pd.DataFrame({"key": key[0], "q": [v[0] for _, v in best], "w": [v[1] for _, v in best], "item": [n for n, _ in best]})

    out, kept = "key string, q double, w double, item string", "names array<string>, entries array<array<double>>"
    return ready.groupBy("key").applyInPandasWithState(merge, out, kept, "update", "NoTimeout")


def windowed_reservoir(events: DataFrame, spec: ItemSpec, k: int, window: str = "1 day", slide: str | None = None, seed="s1", mode: str = "md5") -> DataFrame:
    """A reservoir for each event-time window (sliding, if ``slide`` is shorter); the key is its start."""
    placed = events.withColumn("__window", F.window("ts", window, slide))
    return keyed_reservoir(placed, spec, F.col("__window.start"), k, seed, mode)


def exact_windows(events: DataFrame, spec: ItemSpec, window: str = "1 day", gap: str | None = None) -> DataFrame:
    """Exact totals by event-time window, or by session with a ``gap``; late rows fall to the watermark."""
    span = F.session_window("ts", gap) if gap else F.window("ts", window)
    return events.groupBy(span.alias("span")).agg(F.sum(F.expr(spec.weight)).alias("total"), F.count(F.lit(1)).alias("n"))


def replay(spark: SparkSession, source: str, schema, folder: str, handle) -> None:
    """Run a file stream to its present end, one file a batch, and hand each batch on."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(source)
    query = stream.writeStream.foreachBatch(handle).option("checkpointLocation", f"{folder}/progress").trigger(availableNow=True).start()
    query.awaitTermination()
