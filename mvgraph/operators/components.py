"""Weakly connected components by flooding the least id; see ``contraction`` for graphs of great diameter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.loop import Result, Stop, iterate
from mvgraph.core.spec import least_id
from mvgraph.operators.contraction import contract
from mvgraph.sources.schema import Graph


def components(g: Graph, max_iter: int | None = None, frontier: bool = True, method: str = "flood", layout: str = "raw", width: int = 64) -> Result:
    """(id, component): least id in each component, for every node.

    ``flood`` takes as many rounds as the greatest distance from a component's least id, and one to see that all stands;
    ``contract`` a logarithmic number.
    """
    if method == "contract":
        found = contract(g.edges)
        out = g.nodes.join(found, "id", "left").select("id", F.coalesce("component", "id").alias("component"))
        return Result(out, 0)
    out = iterate(g.without_loops(), g.nodes.select("id", F.col("id").alias("val")), least_id(), Stop.fixpoint(max_iter), frontier, layout=layout, width=width)
    return Result(out.df.select("id", F.col("val").alias("component")), out.rounds, out.trace)


def degrees(g: Graph) -> DataFrame:
    """(id, in_deg, out_deg, deg): entries of each node; a loop counts on both sides."""
    if g.cliques is not None:  # each edge lies both ways
        one = F.coalesce("n", F.lit(1).cast("long")) - 1
        return g.nodes.join(g.clique_sizes(), "id", "left").select("id", one.alias("in_deg"), one.alias("out_deg")).withColumn("deg", F.col("in_deg") + F.col("out_deg"))
    e = g.edges
    both = e.select(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o")).union(e.select("dst", F.lit(1), F.lit(0)))
    d = both.groupBy("id").agg(F.sum("i").alias("in_deg"), F.sum("o").alias("out_deg"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return g.nodes.join(d, "id", "left").select("id", zero("in_deg"), zero("out_deg")).withColumn("deg", F.col("in_deg") + F.col("out_deg"))


def isolated(g: Graph) -> DataFrame:
    """Nodes that no edge to another node touches."""
    e = g.edges.where("src <> dst")
    return g.nodes.join(e.select(F.col("src").alias("id")).union(e.select("dst")), "id", "left_anti")
