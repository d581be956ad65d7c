"""Edges that arrive as a stream: windows of degrees, succession edges, components that grow batch by batch."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvgraph.core.store import delete
from mvgraph.operators.contraction import contract


def windowed_degrees(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str | None = "1 hour", node: str = "user_id", ts: str = "ts") -> DataFrame:
    """(start, end, node, n): events of each node in tumbling or sliding windows; on a stream rows later than ``late`` are dropped."""
    e = events.withColumn("at", F.col(ts).cast("timestamp"))
    e = e.withWatermark("at", late) if late and e.isStreaming else e
    w = F.window("at", length, slide) if slide else F.window("at", length)
    return e.groupBy(w.alias("w"), node).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), node, "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = "1 hour", node: str = "user_id", ts: str = "ts") -> DataFrame:
    """(start, end, node, n): runs of a node's events no further apart than ``gap``."""
    e = events.withColumn("at", F.col(ts).cast("timestamp"))
    e = e.withWatermark("at", late) if late and e.isStreaming else e
    return e.groupBy(F.session_window("at", gap).alias("w"), node).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), node, "n")


def deduplicated(edges: DataFrame, within: str = "1 hour", ts: str = "ts") -> DataFrame:
    """Edges of a stream, each once within the watermark."""
    e = edges.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, within)
    return e.dropDuplicatesWithinWatermark(["src", "dst"])


def succession(events: DataFrame, key: str, node: str = "user_id", ts: str = "ts") -> DataFrame:
    """(src, dst, ts): within each value of ``key``, the node of an event to that of the next, over a stream.

    The state of a key is its last event. A key's rows of one batch are put in order, as columns of 24 bytes a row; a
    trigger's size bounds them (``maxFilesPerTrigger``, ``maxBytesPerTrigger``). A row older than the state's gives no edge.
    """

    def step(k: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat([b[["node", "ts", "event_id"]] for b in batches]).sort_values(["ts", "event_id"])
        last = state.get if state.exists else None
        if last is not None:
            rows = rows[rows["ts"] >= last[1]]
        if len(rows):
            node, at = rows["node"].to_numpy(), rows["ts"]
            state.update((int(node[-1]), at.iloc[-1]))
            first = [] if last is None else [int(last[0])]
            yield pd.DataFrame({"src": [*first, *node[:-1]], "dst": node[1 - len(first) :], "ts": at.iloc[1 - len(first) :].to_numpy()})

    rows = events.select(F.col(key).alias("k"), F.col(node).alias("node"), F.col(ts).cast("timestamp").alias("ts"), "event_id")
    return rows.groupBy("k").applyInPandasWithState(step, "src long, dst long, ts timestamp", "node long, ts timestamp", "append", "NoTimeout")


class GrowingComponents:
    """Components of all edges so far, merged batch by batch; for ``writeStream.foreachBatch``. Edges are only added.

    The stars of a batch are written under ``folder``, shared storage, by the batch's number before the stream takes the
    batch for done. A restarted stream goes on from the last batch before its own, and a batch that runs again is
    written again: stars depend on the batch and those before it alone.
    """

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")

    def _written(self) -> list[int]:
        """Numbers of the batches whose stars are whole."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.folder)
        files = path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not files.exists(path):
            return []
        names = [f.getPath() for f in files.listStatus(path)]
        done = self.spark._jvm.org.apache.hadoop.fs.Path
        return sorted(int(p.getName()[6:]) for p in names if p.getName().startswith("batch=") and files.exists(done(p, "_SUCCESS")))

    def _read(self, batches: list[int]) -> DataFrame:
        if not batches:
            return self.spark.createDataFrame([], "id long, component long")
        return self.spark.read.schema("id long, component long").parquet(f"{self.folder}/batch={batches[-1]}")

    @property
    def stars(self) -> DataFrame:
        """(id, component) after the last whole batch."""
        return self._read(self._written())

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        done = self._written()
        links = batch.select("src", "dst").union(self._read([b for b in done if b < batch_id]).select("id", "component"))
        found = contract(links)
        lone = links.where("src = dst").select(F.col("src").alias("id")).distinct().join(found, "id", "left_anti")
        found.union(lone.select("id", F.col("id"))).write.mode("overwrite").parquet(f"{self.folder}/batch={batch_id}")
        for old in [b for b in done if b < batch_id][:-1]:  # the one before this stays, should this batch run again
            delete(self.spark, f"{self.folder}/batch={old}")
