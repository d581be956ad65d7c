"""Row types, and the graph that methods take."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("dst", T.LongType(), False), T.StructField("weight", T.DoubleType(), False)])
EDGE_T = T.StructType([*EDGE.fields, T.StructField("ts", T.TimestampNTZType(), True)])
NODE = T.StructType([T.StructField("id", T.LongType(), False), T.StructField("key", T.StringType()), T.StructField("kind", T.StringType())])
COO = T.StructType([T.StructField("row", T.LongType()), T.StructField("col", T.LongType()), T.StructField("val", T.DoubleType())])


@dataclass(frozen=True)
class Graph:
    """A sparse square matrix: ``edges`` (src, dst, weight), one row a nonzero, and all its ``nodes`` (id).

    ``cliques`` (id, head), where it is given, says the same as the edges in as many rows as nodes: two nodes of one head,
    the least of them, have an edge of weight 1 each way, and there are no others. Methods that can, read it alone; the
    edges are then a plan that nothing runs.
    """

    edges: DataFrame
    nodes: DataFrame
    directed: bool = True
    cliques: DataFrame | None = None

    @classmethod
    def of(cls, edges: DataFrame, nodes: DataFrame | None = None, directed: bool = True) -> Graph:
        """From (src, dst[, weight]): parallel edges summed up, rows with a null end dropped; nodes are the ends unless given."""
        weight = F.coalesce(F.col("weight").cast("double"), F.lit(1.0)) if "weight" in edges.columns else F.lit(1.0)
        edges = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), weight.alias("weight")).where("src IS NOT NULL AND dst IS NOT NULL")
        edges = edges.groupBy("src", "dst").agg(F.sum("weight").alias("weight"))
        if nodes is None:
            nodes = edges.select(F.col("src").alias("id")).union(edges.select("dst")).distinct()
        return cls(edges, nodes.select(F.col("id").cast("long")).distinct(), directed)

    def reverse(self) -> Graph:
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))

    def symmetrize(self, weighted: bool = True, loops: bool = False) -> Graph:
        """Both directions of every edge; weights of opposite edges add up, or are 1 without ``weighted``."""
        if self.cliques is not None and not weighted:
            return self
        e = self.edges if loops else self.edges.where("src <> dst")
        pair = e.groupBy(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg((F.sum("weight") if weighted else F.lit(1.0)).alias("weight"))
        both = pair.select(F.col("a").alias("src"), F.col("b").alias("dst"), "weight").union(pair.where("a <> b").select("b", "a", "weight"))
        return replace(self, edges=both, directed=False, cliques=None)

    def without_loops(self) -> Graph:
        return replace(self, edges=self.edges.where("src <> dst"))

    def induced(self, ids: DataFrame) -> Graph:
        """The part on the nodes in ids (id)."""
        ids = ids.select("id").distinct()
        e = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return replace(self, edges=e.select("src", "dst", "weight"), nodes=self.nodes.join(ids, "id", "left_semi"), cliques=None)

    def permuted(self, order: DataFrame) -> Graph:
        """Node ids replaced by order (id, new_id)."""
        s, d = (order.select(F.col("id").alias(c), F.col("new_id").alias(f"n{c}")) for c in ("src", "dst"))
        e = self.edges.join(s, "src").join(d, "dst").select(F.col("nsrc").alias("src"), F.col("ndst").alias("dst"), "weight")
        return replace(self, edges=e, nodes=self.nodes.join(order, "id").select(F.col("new_id").alias("id")), cliques=None)

    def clique_sizes(self) -> DataFrame:
        """(id, n) of ``cliques``: nodes of the clique of each node, itself included."""
        n = self.cliques.groupBy("head").agg(F.count(F.lit(1)).alias("n"))
        return self.cliques.join(n, "head").select("id", "n")

    def greatest_weight(self) -> float:
        """Of all nodes, the greatest sum of the sizes of outgoing weights."""
        if self.cliques is not None:
            return float((self.cliques.groupBy("head").count().agg(F.max("count")).first()[0] or 1) - 1)
        return float(self.edges.groupBy("src").agg(F.sum(F.abs("weight")).alias("d")).agg(F.max("d")).first()[0] or 0.0)

    def normalised(self, weighted: bool = True) -> DataFrame:
        """Edges whose weights sum to one over each source."""
        w = F.col("weight") if weighted else F.lit(1.0)
        total = self.edges.groupBy("src").agg(F.sum(w).alias("__t"))
        return self.edges.join(total, "src").where("__t <> 0").select("src", "dst", (w / F.col("__t")).alias("weight"))


def dense_ids(nodes: DataFrame, partitions: int | None = None, by: tuple[str, ...] = ("id",)) -> DataFrame:
    """(id, new_id): consecutive numbers from 0 in the order of id, or of the columns ``by``, id last.

    Two passes: a range partition gives each task a stretch of ids; the sizes of the stretches, one number a task, are
    summed up; no window over all rows.
    """
    from mvgraph.core.store import cut_lineage

    spark = nodes.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = cut_lineage(nodes.select(*by).distinct().repartitionByRange(n, *by).withColumn("part", F.spark_partition_id()))
    before, total = {}, 0
    for r in sorted(placed.groupBy("part").count().collect()):
        before[r["part"]], total = total, total + r["count"]
    from pyspark.sql import Window

    offset = spark.createDataFrame(list(before.items()) or [(0, 0)], "part int, before long")
    return placed.withColumn("rank", F.row_number().over(Window.partitionBy("part").orderBy(*by)) - 1).join(F.broadcast(offset), "part").select("id", (F.col("rank") + F.col("before")).alias("new_id"))
