"""Edge lists in and out of files and tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvgraph.sources.schema import EDGE


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", sep: str = "\t") -> DataFrame:
    """(src, dst, weight) from Parquet, JSON lines, a catalogue table, or text with ``src dst [value]`` on a line."""
    if kind == "table":
        return spark.table(path).select("src", "dst", "weight")
    if kind in ("parquet", "json"):
        return spark.read.schema(EDGE).format(kind).load(path)
    part = F.split(F.trim("value"), sep)
    rows = spark.read.text(path).where(~F.startswith(F.trim("value"), F.lit("#")) & (F.trim("value") != ""))
    return rows.select(part[0].cast("long").alias("src"), part[1].cast("long").alias("dst"), F.coalesce(F.get(part, F.lit(2)).cast("double"), F.lit(1.0)).alias("weight"))


def write_edges(edges: DataFrame, path: str, kind: str = "parquet", sep: str = "\t", partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    if kind == "text":
        edges.select(F.concat_ws(sep, "src", "dst", "weight").alias("value")).write.mode(mode).text(path)
    else:
        w = edges.write.mode(mode).format(kind)
        (w.partitionBy(*partition_by) if partition_by else w).save(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int, by: str = "src") -> None:
    """A table whose files are dealt by the join key: rounds over it never move the edges."""
    edges.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(name)


def stream_edges(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
