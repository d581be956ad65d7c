"""Stationary ranks and proximities by the damped walk."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.loop import Result, Stop, iterate
from mvgraph.core.spec import Spec, folded
from mvgraph.core.store import cut_lineage
from mvgraph.plans.planner import place
from mvgraph.sources.schema import Graph, dense_ids

#: Arcs that are broadcast at most for walks inside tasks, 12 bytes each; beyond, messages are shuffled.
LOCAL_ARCS = 16_000_000
#: Queries of a task that walk together, arcs that they take at a time, and rows of what they give out.
TOGETHER, STRETCH, ROWS = 16, 100_000, 50_000


def _walk(damping: float, jump, keys: tuple[str, ...] = ()) -> Spec:
    """Each node sends its damped share along normalised links and gets the jump on top."""
    return Spec("walk", ("val",), lambda n, w: damping * w * F.col(n), lambda n, c: F.sum(c), lambda n: jump + folded(n, 0.0), keys=keys, block=("sum", lambda n: damping * F.col(n)))


def pagerank(g: Graph, damping: float = 0.85, tol: float = 1e-9, norm: str = "l1", max_iter: int = 100, iters: int | None = None, dangling: str = "leak", weighted: bool = True, layout: str = "raw", width: int = 64) -> Result:
    """(id, rank). ``iters`` fixes the rounds; else rounds go on until the change is at most ``tol``.

    ``dangling``, nodes without outgoing weight: ``leak`` loses their mass, ``uniform`` deals it to all nodes, ``self``
    gives it back to them. ``layout`` stores the entries as ``place`` does. An empty graph gives no rows.
    """
    if dangling not in ("leak", "uniform", "self"):
        raise ValueError(dangling)
    nodes = cut_lineage(g.nodes)
    n = nodes.count()
    stop = Stop.after(iters) if iters is not None else Stop.delta(tol, norm, max_iter)
    if not n:
        return Result(nodes.select("id", F.lit(0.0).alias("rank")), 0)
    edges = cut_lineage(g.normalised(weighted))
    ends = nodes.join(edges.select(F.col("src").alias("id")).distinct(), "id", "left_anti")
    if dangling == "self":
        edges = cut_lineage(edges.union(ends.select("id", "id", F.lit(1.0))))
    walk = Graph(edges, nodes)
    start = nodes.select("id", F.lit(1.0 / n).alias("val"))
    if dangling != "uniform":
        out = iterate(walk, start, _walk(damping, F.lit((1 - damping) / n)), stop, layout=layout, width=width)
        return Result(out.df.select("id", F.col("val").alias("rank")), out.rounds, out.trace)
    # the mass of dangling nodes is one number a round
    ends, arcs = cut_lineage(ends), place(walk, _walk(damping, F.lit(0.0)), layout=layout, width=width)
    state, rounds, trace = cut_lineage(start), 0, []
    while rounds < (iters if iters is not None else max_iter):
        lost = state.join(ends, "id", "left_semi").agg(F.sum("val")).first()[0] or 0.0
        one = iterate(walk, state, _walk(damping, F.lit((1 - damping) / n + damping * lost / n)), Stop.delta(-1.0, norm, 1), arcs=arcs)
        state, rounds = one.df, rounds + 1
        trace += one.trace
        if iters is None and trace[-1] <= tol:
            break
    return Result(state.select("id", F.col("val").alias("rank")), rounds, trace)


def pagerank_control(g: Graph, damping: float = 0.85, iters: int = 5) -> DataFrame:
    """(id, rank) by a loop of plain joins, as the engine alone would run it: entries are not placed, messages are joined
    and summed as they come, lineage grows from round to round. The control that the placed rounds are measured against."""
    n = g.nodes.count()
    links, state = g.normalised(), g.nodes.select("id", F.lit(1.0 / max(n, 1)).alias("rank"))
    for _ in range(iters):
        came = links.join(state.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(damping * F.col("weight") * F.col("rank")).alias("x"))
        state = g.nodes.join(came, "id", "left").select("id", ((1 - damping) / max(n, 1) + F.coalesce("x", F.lit(0.0))).alias("rank"))
    return state


def proximity(g: Graph, seeds: DataFrame | int, damping: float = 0.85, tol: float = 1e-9, norm: str = "l1", max_iter: int = 100, iters: int | None = None, weighted: bool = True, sparse: bool = True, local: bool = False) -> Result:
    """(query, id, proximity) of the walk that restarts at its query's seeds.

    ``seeds``: one node, or (query, id, mass) for many queries at once; masses are scaled to one a query. With
    ``sparse`` only touched nodes have a row; else every node of the graph has one a query. Seeds outside the graph are
    an error. ``local``: up to ``LOCAL_ARCS`` arcs of positive weight are broadcast and no message is shuffled.
    """
    nodes = cut_lineage(g.nodes)
    if isinstance(seeds, int):
        seeds = nodes.sparkSession.createDataFrame([(seeds, seeds, 1.0)], "query long, id long, mass double")
    total = seeds.groupBy("query").agg(F.sum("mass").alias("t"))
    seeds = cut_lineage(seeds.groupBy("query", "id").agg(F.sum("mass").alias("mass")).join(total, "query").select("query", "id", (F.col("mass") / F.col("t")).alias("mass")))
    if not seeds.join(nodes, "id", "left_anti").isEmpty():
        raise ValueError("a seed is not a node of the graph")
    edges = cut_lineage(g.normalised(weighted))
    if local and sparse and iters is not None and iters <= 40 and edges.count() <= LOCAL_ARCS and not (edges.where("weight <= 0").union(seeds.where("mass <= 0").select("id", "id", "mass")).count()):
        return Result(_local_walks(nodes, edges, seeds, damping, iters), iters)
    arcs = place(Graph(edges, nodes), "forward", copies=max(1, seeds.select("query").distinct().count()))
    state, rounds, trace = seeds.withColumnRenamed("mass", "val"), 0, []
    if not sparse:
        # a row for each query and node, dealt out by id: an equi-join on nothing would put all into one task
        queries = [r["query"] for r in seeds.select("query").distinct().toLocalIterator()]
        every = nodes.withColumn("query", F.explode(F.array(*(F.lit(q) for q in queries))))
        state = every.join(seeds, ["query", "id"], "left").select("query", "id", F.coalesce("mass", F.lit(0.0)).alias("val"))
    last = iters if iters is not None else max_iter
    restart = seeds.select("query", "id", ((1 - damping) * F.col("mass")).alias("x"))
    while rounds < last:
        sent = arcs.meet(state).select("query", F.col("to").alias("id"), (damping * F.col("weight") * F.col("val")).alias("x"))
        parts = sent.union(restart) if sparse else sent.union(restart).union(state.select("query", "id", F.lit(0.0)))
        new = parts.groupBy("query", "id").agg(F.sum("x").alias("val"))
        rounds += 1
        if iters is not None:
            state = cut_lineage(new) if rounds % 5 == 0 or not sparse else new
            continue
        both = new.join(state.withColumnRenamed("val", "old"), ["query", "id"], "full").select("query", "id", F.coalesce("val", F.lit(0.0)).alias("val"), (F.coalesce("val", F.lit(0.0)) - F.coalesce("old", F.lit(0.0))).alias("delta_val"))
        both = cut_lineage(both)
        trace.append(float(both.agg(Stop.delta(tol, norm).change(("val",))).first()[0] or 0.0))
        state = both.select("query", "id", "val")
        if trace[-1] <= tol:
            break
    return Result(state.select("query", "id", F.col("val").alias("proximity")), rounds, trace)


def _local_walks(nodes: DataFrame, edges: DataFrame, seeds: DataFrame, damping: float, iters: int) -> DataFrame:
    """(query, id, proximity) of touched nodes: the arcs are broadcast, and a task walks ``TOGETHER`` queries at a time, so that no
    message is shuffled. Weights and masses are positive, so that a touched node's value is."""
    spark = nodes.sparkSession
    number = cut_lineage(dense_ids(nodes))
    src, dst = (number.select(F.col("id").alias(c), F.col("new_id").cast("int").alias(f"n{c}")) for c in ("src", "dst"))
    table = edges.join(src, "src").join(dst, "dst").select("nsrc", "ndst", "weight").toArrow()
    to = table.column("ndst").to_numpy()
    order = np.argsort(to, kind="stable")
    to = to[order]
    head = np.flatnonzero(np.diff(to, prepend=-1))
    names = number.toArrow()
    ids = np.empty(names.num_rows, np.int64)
    ids[names.column("new_id").to_numpy()] = names.column("id").to_numpy()
    sent = spark.sparkContext.broadcast((table.column("nsrc").to_numpy()[order], table.column("weight").to_numpy()[order] * damping, to[head], np.append(head, len(to)), ids))
    rows = seeds.join(number, "id").groupBy("query").agg(F.collect_list(F.struct("new_id", "mass")).alias("x"))
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows.count() // TOGETHER))

    def walk(batches):
        frm, weight, at, ends, ids = sent.value
        for batch in batches:
            for i in range(0, batch.num_rows, TOGETHER):
                part = batch.slice(i, TOGETHER)
                x = part.column("x")
                col, flat, query = np.repeat(np.arange(part.num_rows), np.diff(np.asarray(x.offsets))), x.flatten(), np.asarray(part.column("query"))
                start = np.zeros((len(ids), part.num_rows))
                start[np.asarray(flat.field("new_id")), col] = np.asarray(flat.field("mass"))
                now = start
                for _ in range(iters):
                    new = (1 - damping) * start
                    lo = 0
                    while lo < len(at):  # stretches of receivers with about STRETCH arcs
                        hi = max(lo + 1, int(np.searchsorted(ends, ends[lo] + STRETCH, "right")) - 1)
                        a, b = ends[lo], ends[hi]
                        new[at[lo:hi]] += np.add.reduceat(now[frm[a:b]] * weight[a:b, None], ends[lo:hi] - a, axis=0)
                        lo = hi
                    now = new
                for k in range(part.num_rows):
                    own = np.flatnonzero(now[:, k] > 0)
                    for j in range(0, len(own), ROWS):
                        some = own[j : j + ROWS]
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), query[k])), pa.array(ids[some]), pa.array(now[some, k])], ["query", "id", "proximity"])

    return rows.repartition(parts, "query").mapInArrow(walk, "query long, id long, proximity double")


def top_k(df: DataFrame, value: str, k: int, id_col: str = "id") -> DataFrame:
    """The k rows of greatest value, ties by least id, with their place from 1."""
    from pyspark.sql import Window

    best = df.orderBy(F.desc(value), id_col).limit(k)
    return best.withColumn("pos", F.row_number().over(Window.orderBy(F.desc(value), id_col)))  # over k rows


def top_k_per_group(df: DataFrame, group: str, value: str, k: int, id_col: str = "id") -> DataFrame:
    from pyspark.sql import Window

    return df.withColumn("pos", F.row_number().over(Window.partitionBy(group).orderBy(F.desc(value), id_col))).where(F.col("pos") <= k)
