"""Streams against batches."""

import datetime as dt

from pyspark.sql import functions as F

from mvgraph.operators.components import components
from mvgraph.sources.schema import Graph
from mvgraph.streaming.edges import GrowingComponents, succession, windowed_degrees


def _written(spark, tmp_path, rows, schema, files):
    for i in range(files):
        spark.createDataFrame(rows[i::files] if files > 1 else rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))


def _run(df, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)


def test_windowed_degrees_equal_batch(spark, sf, tmp_path):
    e = spark.read.parquet(f"{sf}/events.parquet")
    e.repartition(3).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema(e.schema).parquet(str(tmp_path / "in"))
    _run(windowed_degrees(s, "1 day", late="60 days"), "deg", tmp_path, "complete")
    got = sorted(map(tuple, spark.table("deg").collect()))
    assert got == sorted(map(tuple, windowed_degrees(e, "1 day").collect()))


def test_growing_components_and_restart(spark, tmp_path):
    edges = [(i, i + 1) for i in range(0, 20, 2)] + [(1, 4), (5, 8), (30, 30)]
    want = {r["id"]: r["component"] for r in components(Graph.of(spark.createDataFrame(edges, "src long, dst long")), method="contract").df.collect()}
    for part in (edges[:8], edges[8:]):  # the second run is a new stream and a new object over the same folders
        s = _written(spark, tmp_path, part, "src long, dst long", 2)
        grow = GrowingComponents(spark, f"{tmp_path}/stars")
        q = s.writeStream.foreachBatch(grow).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination(120)
    assert {r["id"]: r["component"] for r in grow.stars.collect()} == want
    grow(spark.createDataFrame(edges[8:], "src long, dst long"), 3)  # a batch that runs again
    assert {r["id"]: r["component"] for r in grow.stars.collect()} == want


def test_succession(spark, tmp_path):
    t = dt.datetime(2024, 1, 1)
    rows = [(i, i % 3, "a", t + dt.timedelta(minutes=i)) for i in range(6)]
    s = _written(spark, tmp_path, rows, "event_id long, user_id long, k string, ts timestamp", 1)
    _run(succession(s, "k"), "next", tmp_path)
    assert sorted((r["src"], r["dst"]) for r in spark.table("next").select("src", "dst").where(F.lit(True)).collect()) == [(0, 1), (0, 1), (1, 2), (1, 2), (2, 0)]
