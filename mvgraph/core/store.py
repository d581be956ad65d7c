"""Cutting lineage so that a lost executor costs one re-read, not a replay of all rounds."""

from __future__ import annotations

import tempfile
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Settings of a stored step: its shuffle files go when it ends (should they be read again, the stage runs again), and
#: batches for Python hold so many bytes at most, in the executor and in its workers.
STORING = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.execution.arrow.maxBytesPerBatch": str(8 << 20)}

#: Steps of many columns: stored rows keep what their plan says of its columns, and to infer more from it takes a time that
#: grows as a power of the columns.
WIDE = {"spark.sql.constraintPropagation.enabled": "false"}

#: Bits of an estimate of size beyond which ``cut_lineage`` forgets it.
SIZE_BITS = 256


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder that all executors share, as the session names it; one of our own only where all tasks run in this process, as in tests."""
    sc = spark.sparkContext
    if (now := sc._jsc.sc().getCheckpointDir()).isDefined():
        return now.get()
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        if not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="mvgraph-")
    sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


@contextmanager
def setting(spark: SparkSession, settings: dict[str, str]):
    """Actions inside run under ``settings``; the session's own are as before afterwards."""
    before = {k: spark.conf.get(k, None) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def storing(spark: SparkSession):
    """``setting`` of ``STORING``."""
    return setting(spark, STORING)


def cut_lineage(df: DataFrame) -> DataFrame:
    """df computed now and stored reliably; later plans start from the stored rows. What was shuffled for it goes."""
    checkpoint_folder(df.sparkSession)
    with storing(df.sparkSession):
        out = df.select("*").checkpoint(eager=True)
    return out if out._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().bit_length() <= SIZE_BITS else _without_size(out)


def cut_lineage_summing(df: DataFrame, *sums: Column) -> tuple[DataFrame, list[float]]:
    """``cut_lineage`` of df and the sums over its rows, taken as the rows are stored: one job for both."""
    seen = Observation()
    out = cut_lineage(df.observe(seen, *(F.sum(s).alias(f"c{i}") for i, s in enumerate(sums))))
    found = seen.get
    return out, [float(found.get(f"c{i}") or 0.0) for i in range(len(sums))]


def _without_size(df: DataFrame) -> DataFrame:
    """A stored df without its estimate of size: joins multiply the estimates, and stored rows keep them, so that over rounds the
    number of their digits grows as a power and fills the driver."""
    leaf = df._jdf.queryExecution().analyzed().collectLeaves().apply(0)
    return DataFrame(df.sparkSession._jsparkSession.internalCreateDataFrame(leaf.rdd(), df._jdf.schema(), False), df.sparkSession)


def drop_stored(*stored: DataFrame) -> None:
    """Files of ``cut_lineage`` results, or of plans over them, go now; for what no later plan reads."""
    for df in stored:
        leaves = df._jdf.queryExecution().analyzed().collectLeaves()
        for leaf in (leaves.apply(i) for i in range(leaves.size())):
            if leaf.getClass().getSimpleName() == "LogicalRDD" and (file := leaf.rdd().getCheckpointFile()).isDefined():
                delete(df.sparkSession, file.get())


def delete(spark: SparkSession, folder: str) -> None:
    """Removes a folder of any store that Spark writes to."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
