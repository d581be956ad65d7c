"""Where the edges of a round lie, and how the state gets to them."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.spec import PLAIN, Spec
from mvgraph.core.store import cut_lineage
from mvgraph.sources.schema import Graph

#: Nodes whose state is broadcast at most; 16 bytes a value, so 32 MB for one value a node.
BROADCAST_NODES = 2_000_000
#: Entries of one sender beyond which its state is copied to several tasks.
HUB = 1_000_000


@dataclass(frozen=True)
class Arcs:
    """Entries (frm, to, weight), stored as they lie; ``join`` is ``broadcast``, ``shuffle_hash`` or ``salted``."""

    entries: DataFrame
    join: str
    salts: int = 1

    def meet(self, state: DataFrame) -> DataFrame:
        """Entries with their sender's state."""
        sender = state.withColumnRenamed("id", "frm")
        if self.join == "broadcast":
            return self.entries.join(F.broadcast(sender), "frm")
        if self.join == "salted":
            copies = sender.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(self.salts - 1))))
            return self.entries.join(copies.hint("shuffle_hash"), ["frm", "salt"])
        return self.entries.join(sender.hint("shuffle_hash"), "frm")

    def folded(self, state: DataFrame, spec: Spec) -> DataFrame:
        """(id, keys, new_state): what each node's messages fold to."""
        sent = self.meet(state).select(F.col("to").alias("id"), *spec.keys, *(spec.message(n, F.col("weight")).alias(n) for n in spec.state))
        return sent.groupBy("id", *spec.keys).agg(*(spec.fold(n, F.col(n)).alias(f"new_{n}") for n in spec.state))


@dataclass(frozen=True)
class CliqueArcs:
    """Entries of cliques, folded by sums: up to each clique's head, down to its members, less what a node sent itself.

    ``up`` and ``down`` are the members' arcs to and from their heads in any layout: two steps linear in the nodes in place
    of one step over all pairs.
    """

    up: object
    down: object

    def totals(self, sent: DataFrame, names: tuple[str, ...]) -> DataFrame:
        """(id, new_name): sums over the clique of each node, the node's own value included."""
        wide = replace(PLAIN, state=names)
        heads = self.up.folded(sent, wide).select("id", *(F.col(f"new_{n}").alias(n) for n in names))
        return self.down.folded(heads, wide)

    def folded(self, state: DataFrame, spec: Spec) -> DataFrame:
        """(id, new_state): what each node's messages fold to."""
        kinds = dict(state.dtypes)
        sent = state.select("id", *(spec.message(n, F.lit(1.0)).cast("double").alias(n) for n in spec.state))
        came = self.totals(sent, spec.state).join(sent, "id", "left")
        less = lambda n: F.col(f"new_{n}") - F.coalesce(F.col(n), F.lit(0.0))
        return came.select("id", *((less(n) if kinds[n] in ("double", "float") else F.round(less(n)).cast(kinds[n])).alias(f"new_{n}") for n in spec.state))


@dataclass(frozen=True)
class HeadArcs:
    """Cliques whose heads lie in the rows of the state: a round moves the sums by head only, which are broadcast if ``few``."""

    heads: DataFrame
    few: bool

    def placed(self, nodes: DataFrame) -> DataFrame:
        """nodes with their heads, null where a node is in no clique."""
        return cut_lineage(nodes.join(self.heads, "id", "left"))

    def product(self, state: DataFrame, value: Column) -> DataFrame:
        """state with ``w``: of ``value``, the sum over the other nodes of the clique."""
        sums = state.where("head IS NOT NULL").groupBy("head").agg(F.sum(value).alias("w"))
        met = state.join(F.broadcast(sums) if self.few else sums, "head", "left")
        return met.withColumn("w", F.coalesce(F.col("w") - value, F.lit(0.0)))


def arcs_of(graph: Graph, flow: str, weighted: bool = True) -> DataFrame:
    """(frm, to, weight) in the direction that state moves."""
    e = graph.edges if weighted else graph.edges.withColumn("weight", F.lit(1.0))
    ahead = e.select(F.col("src").alias("frm"), F.col("dst").alias("to"), "weight")
    back = e.select(F.col("dst").alias("frm"), F.col("src").alias("to"), "weight")
    return {"forward": lambda: ahead, "backward": lambda: back, "both": lambda: ahead.union(back)}[flow]()


def choose(nodes: int, values: int = 1, hub: int = 0) -> str:
    """The join of a round, from the number of nodes, the values of each, and the entries of the largest sender."""
    if nodes * values <= BROADCAST_NODES:
        return "broadcast"
    return "salted" if hub > HUB else "shuffle_hash"


def place(graph: Graph, spec: Spec | str, weighted: bool = True, join: str | None = None, partitions: int | None = None, layout: str = "raw", width: int = 64, copies: int = 1):
    """Entries dealt by the sender once, so that in each round only states and folded messages move.

    Small states are broadcast, their size counted first; then the entries stay as the graph gives them. Senders beyond
    ``HUB`` entries are salted. ``layout`` other than ``raw`` gives blocks (``layouts.Blocks``): ``block``, ``packed``,
    ``gzip``, ``clustered``; these take methods that blocks can fold. ``copies``: rows of state that a node can have, as
    where each query or root has its own.
    """
    flow, uses, values = (spec.flow, spec.uses_weight, len(spec.state)) if isinstance(spec, Spec) else (spec, weighted, 1)
    if isinstance(spec, Spec) and graph.cliques is not None and flow != "both" and not spec.keys and spec.block and spec.block[0] == "sum":
        tree = Graph(cut_lineage(graph.cliques.select(F.col("head").alias("src"), F.col("id").alias("dst"), F.lit(1.0).alias("weight"))), graph.nodes)
        return CliqueArcs(*(place(tree, replace(spec, flow=f), weighted, join, partitions, layout, width, copies) for f in ("backward", "forward")))
    if layout != "raw":
        from mvgraph.plans.layouts import Blocks

        return Blocks(graph, flow, uses, layout, width)
    values *= copies
    entries = arcs_of(graph, flow, uses)
    spark, hub = entries.sparkSession, 0
    if join is None:
        n = graph.nodes.count()
        if n * values > BROADCAST_NODES:
            hub = entries.groupBy("frm").count().agg(F.max("count")).first()[0] or 0
        join = choose(n, values, hub)
    p = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    if join == "broadcast":
        return Arcs(cut_lineage(entries), join)
    if join == "salted":
        salts = -(-hub // HUB) if hub else 16  # no copy has more than HUB entries of a sender
        salted = entries.withColumn("salt", F.pmod(F.xxhash64("to"), F.lit(salts)).cast("int"))
        return Arcs(cut_lineage(salted.repartition(p, "frm", "salt")), join, salts)
    return Arcs(cut_lineage(entries.repartition(p, "frm")), join)
