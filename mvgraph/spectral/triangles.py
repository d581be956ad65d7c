"""Triangles: exactly by wedges of low-degree ends, and from eigenpairs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.sources.schema import Graph
from mvgraph.spectral.products import dot
from mvgraph.spectral.solvers import Eigen


def triangles_exact(g: Graph) -> DataFrame:
    """(id, triangles) of every node, edges taken as undirected and simple.

    Edges point from the end of lower degree to the higher, so that no node has more than the root of twice the edges
    going out, hubs included; each triangle is found once, at its lowest corner.
    """
    if g.cliques is not None:  # any two of a node's neighbours are joined
        return g.nodes.join(g.clique_sizes(), "id", "left").select("id", F.expr("(coalesce(n, 1L) - 1) * (coalesce(n, 1L) - 2) div 2").alias("triangles"))
    e = g.edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    e = cut_lineage(e)
    deg = e.select(F.col("a").alias("id")).union(e.select("b")).groupBy("id").agg(F.count(F.lit(1)).alias("d"))
    e = e.join(deg.select(F.col("id").alias("a"), F.col("d").alias("da")), "a").join(deg.select(F.col("id").alias("b"), F.col("d").alias("db")), "b")
    low, high = (F.struct(F.col(d).alias("d"), F.col(c).alias("id")) for d, c in (("da", "a"), ("db", "b")))
    up = low < high
    arcs = cut_lineage(e.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("lo"), F.when(up, F.col("b")).otherwise(F.col("a")).alias("hi"), F.when(up, high).otherwise(low).alias("rank")))
    x, y = arcs.select("lo", F.col("hi").alias("p"), F.col("rank").alias("rp")), arcs.select("lo", F.col("hi").alias("q"), F.col("rank").alias("rq"))
    wedges = x.join(y, "lo").where("rp < rq").select("lo", "p", "q")
    found = wedges.join(arcs.select(F.col("lo").alias("p"), F.col("hi").alias("q")), ["p", "q"])
    corners = found.select(F.explode(F.array("lo", "p", "q")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("triangles"))
    return g.nodes.join(corners, "id", "left").select("id", F.coalesce("triangles", F.lit(0)).alias("triangles"))


def triangles_spectral(e: Eigen) -> DataFrame:
    """(id, triangles): half the sum of cubed eigenvalues times squared entries."""
    squares = F.transform("vec", lambda x: x * x)
    return e.vectors.select("id", (dot(squares, np.power(e.values, 3)) / 2).alias("triangles"))


def total_triangles_spectral(e: Eigen) -> float:
    return float((np.asarray(e.values) ** 3).sum() / 6)
