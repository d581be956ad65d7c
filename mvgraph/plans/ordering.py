"""Node orders that bring entries together in few dense blocks: (id, new_id), new ids dense."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.plans.planner import arcs_of
from mvgraph.sources.schema import Graph


def _numbered(keyed: DataFrame, *keys: Column | str) -> DataFrame:
    """Dense numbers in the order of keys and id: a range partition, one count a task, ranks within tasks."""
    from pyspark.sql import Window

    spark = keyed.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    keyed = keyed.select("id", *((k if isinstance(k, Column) else F.col(k)).alias(f"k{i}") for i, k in enumerate(keys)))
    names = [c for c in keyed.columns if c != "id"] + ["id"]
    placed = cut_lineage(keyed.repartitionByRange(n, *names).withColumn("part", F.spark_partition_id()))
    before, total = [], 0
    for r in sorted(placed.groupBy("part").count().collect()):
        before.append((r["part"], total))
        total += r["count"]
    offset = spark.createDataFrame(before or [(0, 0)], "part int, before long")
    rank = F.row_number().over(Window.partitionBy("part").orderBy(*names)) - 1
    return placed.withColumn("rank", rank).join(F.broadcast(offset), "part").select("id", (F.col("rank") + F.col("before")).alias("new_id"))


def identity(g: Graph) -> DataFrame:
    return _numbered(g.nodes)


def random(g: Graph, seed: int = 0) -> DataFrame:
    return _numbered(g.nodes, F.xxhash64(F.lit(seed), "id"))


def by_degree(g: Graph) -> DataFrame:
    d = arcs_of(g, "both").groupBy(F.col("frm").alias("id")).agg(F.count(F.lit(1)).alias("d"))
    return _numbered(g.nodes.join(d, "id", "left"), -F.coalesce("d", F.lit(0)))


def by_bfs(g: Graph) -> DataFrame:
    """Component by component, by distance from the component's least id."""
    from mvgraph.core.loop import Stop, iterate
    from mvgraph.core.spec import hops
    from mvgraph.operators.components import components

    cc = cut_lineage(components(g).df)
    start = cc.select("id", F.when(F.col("id") == F.col("component"), F.lit(0)).alias("val"))
    dist = iterate(g.without_loops(), start, hops(), Stop.fixpoint()).df
    return _numbered(cc.join(dist, "id"), "component", "val")


def by_shingle(g: Graph) -> DataFrame:
    """Nodes with like neighbours side by side: two min-hashes of the neighbour set, then the degree."""
    sig = arcs_of(g, "both").groupBy(F.col("frm").alias("id")).agg(F.min(F.xxhash64(F.lit(1), "to")).alias("h1"), F.min(F.xxhash64(F.lit(2), "to")).alias("h2"), F.count(F.lit(1)).alias("d"))
    return _numbered(g.nodes.join(sig, "id", "left"), "h1", "h2", "d")


def by_hub_removal(g: Graph, share: float = 0.005, rounds: int = 20) -> DataFrame:
    """Again and again: the nodes of highest degree to the front, what falls off the largest component to the back."""
    from mvgraph.operators.components import components

    left = Graph(cut_lineage(g.symmetrize(False).edges), cut_lineage(g.nodes), False)
    parts: list[DataFrame] = []
    for r in range(rounds):
        n = left.nodes.count()
        if n <= 2:
            break
        d = left.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("d"))
        hubs = cut_lineage(d.orderBy(F.desc("d"), "id").limit(max(1, int(n * share))))
        parts.append(hubs.select("id", F.lit(r).alias("a"), (-F.col("d")).alias("b"), F.lit(0).cast("long").alias("c")))
        rest = left.induced(left.nodes.join(hubs, "id", "left_anti"))
        rest = Graph(cut_lineage(rest.edges), cut_lineage(rest.nodes), False)
        cc = cut_lineage(components(rest, method="contract").df)
        sizes = cc.groupBy("component").agg(F.count(F.lit(1)).alias("n"))
        giant = sizes.orderBy(F.desc("n"), "component").first()
        if giant is None:
            left = rest
            break
        off = cc.where(F.col("component") != giant["component"]).join(sizes, "component")
        parts.append(cut_lineage(off.select("id", F.lit(2 * rounds - r).alias("a"), F.col("n").alias("b"), F.col("component").alias("c"))))
        left = rest.induced(cc.where(F.col("component") == giant["component"]).select("id"))
        left = Graph(cut_lineage(left.edges), cut_lineage(left.nodes), False)
    parts.append(left.nodes.select("id", F.lit(rounds).alias("a"), F.lit(0).cast("long").alias("b"), F.lit(0).cast("long").alias("c")))
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return _numbered(out, "a", "b", "c")


def by_partition(g: Graph, rounds: int = 5, most: int | None = None) -> DataFrame:
    """Label propagation inside components: each node takes its neighbours' most frequent label, the least on ties.

    ``most`` caps the nodes of a part: a label beyond it is cut into equal parts, by distance-free pieces of the nodes'
    min-hash order, so that like nodes stay side by side.
    """
    from mvgraph.operators.components import components

    cc = cut_lineage(components(g, method="contract").df)
    arcs = cut_lineage(arcs_of(g.without_loops(), "both").select("frm", "to"))
    label = g.nodes.select("id", F.col("id").alias("label"))
    for _ in range(rounds):
        votes = arcs.join(label.withColumnRenamed("id", "frm"), "frm").groupBy(F.col("to").alias("id"), "label").agg(F.count(F.lit(1)).alias("n"))
        best = votes.groupBy("id").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("new"))
        label = cut_lineage(label.join(best, "id", "left").select("id", F.coalesce("new", "label").alias("label")))
    if most is None:
        return _numbered(cc.join(label, "id"), "component", "label")
    sized = label.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    near = arcs.groupBy(F.col("frm").alias("id")).agg(F.min(F.xxhash64("to")).alias("h"))
    piece = F.pmod(F.coalesce("h", F.xxhash64("id")), F.ceil(F.col("n") / most))
    return _numbered(cc.join(label.join(sized, "label").join(near, "id", "left").select("id", "label", piece.alias("piece")), "id"), "component", "label", "piece")


def by_coclusters(g: Graph, groups: int = 16, rounds: int = 4) -> DataFrame:
    """Alternating co-clusters: rows and columns start in min-hash groups; each goes to the group whose profile over the
    other side's groups encodes its entries in the fewest bits. The profiles, groups by groups, are broadcast."""
    e = cut_lineage(g.edges.select("src", "dst"))
    side = {c: cut_lineage(e.groupBy(F.col(c).alias("id")).agg(F.pmod(F.min(F.xxhash64(o)), F.lit(groups)).alias("g"))) for c, o in (("src", "dst"), ("dst", "src"))}
    for r in range(rounds):
        own, other = ("src", "dst") if r % 2 == 0 else ("dst", "src")
        met = e.join(side[other].select(F.col("id").alias(other), F.col("g").alias("h")), other).groupBy(F.col(own).alias("id"), "h").agg(F.count(F.lit(1)).alias("n"))
        met = cut_lineage(met.join(side[own], "id"))
        profile = met.groupBy("g", "h").agg(F.sum("n").alias("n")).join(met.groupBy("g").agg((F.sum("n") + groups).alias("t")), "g")
        costs = profile.select(F.col("g").alias("to"), "h", (-F.log2((F.col("n") + 1) / F.col("t"))).alias("bits"))
        empty = profile.groupBy(F.col("g").alias("to")).agg(F.first("t").alias("t")).select("to", F.log2("t").alias("most"))
        by_group = empty.join(costs, "to").groupBy("to").agg(F.first("most").alias("most"), F.map_from_entries(F.collect_list(F.struct("h", "bits"))).alias("bits"))
        table = by_group.agg(F.collect_list(F.struct("to", "most", "bits")).alias("groups"))  # groups * groups numbers
        rows = met.groupBy("id").agg(F.collect_list(F.struct("h", "n")).alias("cells"))  # at most ``groups`` cells a row
        score = F.expr("transform(groups, c -> struct(aggregate(cells, 0D, (s, x) -> s + x.n * coalesce(try_element_at(c.bits, x.h), c.most)) AS cost, c.to AS to))")
        side[own] = cut_lineage(rows.join(F.broadcast(table)).select("id", F.array_min(score)["to"].alias("g")))
    both = g.nodes.join(side["src"], "id", "left").join(side["dst"].withColumnRenamed("g", "h"), "id", "left")
    return _numbered(both, F.coalesce("g", "h"), "h")
