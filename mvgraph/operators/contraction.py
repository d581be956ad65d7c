"""Components by star contraction: rounds grow with the logarithm of the size, not with the diameter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage


#: Pairs of one partition between rounds.
ROWS = 50_000


def _hooked(pairs: DataFrame, larger: bool) -> DataFrame:
    """Half a round over pairs (u > v): each node ties its larger (or its smaller) neighbours to its least neighbour."""
    if larger:
        pairs = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = pairs.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    met = pairs.join(least, "u")
    if larger:
        out = met.where(F.col("v") > F.col("u")).select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        out = met.select(F.col("v").alias("a"), F.col("m").alias("b")).unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return out.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()


def contract(edges: DataFrame, u: str = "src", v: str = "dst") -> DataFrame:
    """(id, component): least id of each component, for every node that an edge with two different ends touches.

    A round changes the pairs until they are stars around the least id. Direction, repeated edges, loops and rows with
    a null end do not matter.
    """
    pairs = edges.select(F.greatest(u, v).alias("u"), F.least(u, v).alias("v")).where(F.col(u).isNotNull() & F.col(v).isNotNull() & (F.col("u") > F.col("v"))).distinct()
    pairs, last = cut_lineage(pairs), None
    most = pairs.rdd.getNumPartitions()
    while True:
        # stable when the multiset of pairs is: compared by count and an order-free checksum
        state = pairs.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("x"), F.sum(F.xxhash64("v", "u") % 1_000_003).alias("s")).first()
        if not state["n"] or tuple(state) == last:
            break
        last = tuple(state)
        # few pairs in few partitions: a round over small graphs writes small files by the partition, not by the row
        parts = min(most, -(-state["n"] // ROWS))
        pairs = cut_lineage(_hooked(pairs.coalesce(parts), True).coalesce(parts))
        pairs = cut_lineage(_hooked(pairs, False).coalesce(parts))
    return pairs.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(pairs.select(F.col("v").alias("id"), F.col("v").alias("component"))).distinct()
