"""Radius and diameter: by sketches in rounds linear in the edges, and exactly for graphs that bear the square of their nodes."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from mvgraph.core.loop import Stop, iterate, step
from mvgraph.core.spec import Spec, bits
from mvgraph.core.store import WIDE, cut_lineage, drop_stored, setting
from mvgraph.functions import sketch as S
from mvgraph.operators.components import components
from mvgraph.plans.planner import arcs_of, place
from mvgraph.sources.schema import Graph, dense_ids

#: Nodes of one component that the exact methods take without ``force``; of many components, as many pairs as its square.
EXACT_NODES = 20_000
#: Words of 64 roots in a row of ``exact_pairs`` and ``exact_radii``.
WORDS = 16
#: Roots of a component in a round of ``exact_radii``.
SLOTS = 64 * WORDS
#: First roots of a component in ``exact_radii``, those of most neighbours; and as many of them, of least radius, as all distances are taken to.
BUSY, HUBS = 64, 5
#: Neighbours of a node that ``exact_radii`` compares with those of others at most.
TWIN = 32


@dataclass
class Sketched:
    """strings (id, s0.., last_change, sizes by hop), N(h) by hop, rounds."""

    df: DataFrame
    pairs: list[float]
    rounds: int
    k: int


def hop_sketches(g: Graph, k: int = 32, max_hops: int | None = None, undirected: bool = True, hash: str = "portable", frontier: bool = True, correct: bool = True, layout: str = "raw", width: int = 64) -> Sketched:
    """Strings of what each node reaches within h hops, for h = 0, 1, .. until no string changes.

    ``last_change`` is the last hop that changed a node's strings; ``sizes`` the estimated sizes by hop. ``frontier``:
    only changed nodes send. Directed graphs count what a node reaches along its edges.
    """
    if not 0 < k <= 45:
        raise ValueError("k: 1 to 45, which keeps a round inside whole-stage code generation")
    names = tuple(f"s{i}" for i in range(k))
    spec = bits(names, "both" if undirected else "backward")
    bit = S.portable_bit if hash == "portable" else S.fast_bit
    size = lambda: S.estimate([F.col(n) for n in names], correct)
    state = g.nodes.select("id", *(bit(F.col("id"), i).alias(n) for i, n in enumerate(names)))
    state = cut_lineage(state.withColumn("last_change", F.lit(0)).withColumn("sizes", F.array(size())).withColumn("moved", F.lit(True)))
    arcs = place(g.without_loops(), spec, layout=layout, width=width)
    pairs = [float(state.agg(F.sum(F.element_at("sizes", -1))).first()[0] or 0.0)]
    hop = 0
    while max_hops is None or hop < max_hops:
        hop += 1
        sent = (state.where("moved") if frontier else state).select("id", *names)
        met = step(arcs, state, spec, senders=sent)
        new = [spec.settle(n).alias(n) for n in names]
        moved = F.lit(False)
        for n in names:
            moved = moved | (F.col(n) != spec.settle(n))
        met = met.select("id", *new, moved.alias("moved"), "last_change", "sizes")
        state = cut_lineage(met.select("id", *names, "moved", F.when(F.col("moved"), hop).otherwise(F.col("last_change")).alias("last_change"), F.array_append("sizes", F.when(F.col("moved"), size()).otherwise(F.element_at("sizes", -1))).alias("sizes")))
        changed, total = state.agg(F.count_if("moved"), F.sum(F.element_at("sizes", -1))).first()
        if not changed:
            hop -= 1
            break
        pairs.append(float(total))
    return Sketched(state.drop("moved"), pairs, hop, k)


def hop_hll(g: Graph, max_hops: int, lg_k: int = 10) -> DataFrame:
    """(id, hop, size) with the built-in HyperLogLog sketch in place of bit strings, undirected."""
    state = g.nodes.groupBy("id").agg(F.hll_sketch_agg(F.col("id"), lg_k).alias("s"))
    arcs = place(g.without_loops(), "both", weighted=False)
    out = state.select("id", F.lit(0).alias("hop"), F.hll_sketch_estimate("s").alias("size"))
    for hop in range(1, max_hops + 1):
        state = cut_lineage(arcs.meet(state).select(F.col("to").alias("id"), "s").union(state).groupBy("id").agg(F.hll_union_agg("s").alias("s")))
        out = out.union(state.select("id", F.lit(hop), F.hll_sketch_estimate("s")))
    return out


def radius(s: Sketched, mode: str = "last_change", q: float = 0.9) -> DataFrame:
    """(id, radius): last hop that changed the strings, or the first hop that holds ``q`` of the final set (``effective``)."""
    if mode == "last_change":
        return s.df.select("id", F.col("last_change").alias("radius"))
    reached = F.array_position(F.transform("sizes", lambda x: x >= q * F.element_at("sizes", -1)), True) - 1
    return s.df.select("id", reached.cast("int").alias("radius"))


def distances(g: Graph, roots: DataFrame | None = None, undirected: bool = True, force: bool = False, max_hops: int | None = None) -> DataFrame:
    """(root, node, dist): shortest distances from every node, or from ``roots`` (id), to all they reach. Quadratic."""
    nodes = g.nodes.count()
    pairs = nodes * nodes if roots is None else nodes * roots.count()
    if roots is None and nodes > EXACT_NODES:
        pairs = min(pairs, pairs_in_reach(g))
        if pairs > EXACT_NODES**2 and not force:
            raise ValueError(f"{nodes} nodes, {pairs} pairs in reach: too many; sample roots, or use sketches")
    base = g.nodes if roots is None else roots.select("id")
    seen = cut_lineage(base.select(F.col("id").alias("root"), F.col("id").alias("node"), F.lit(0).alias("dist")))
    arcs, front, hop = place(g.without_loops(), "both" if undirected else "forward", weighted=False, copies=max(1, -(-pairs // max(1, nodes)))), seen, 0
    while max_hops is None or hop < max_hops:
        hop += 1
        met = arcs.meet(front.select("root", F.col("node").alias("id"))).select("root", F.col("to").alias("node")).distinct()
        front = cut_lineage(met.join(seen.select("root", "node"), ["root", "node"], "left_anti").withColumn("dist", F.lit(hop)))
        if front.isEmpty():
            break
        seen = cut_lineage(seen.union(front.select("root", "node", "dist")))
    return seen


def pairs_in_reach(g: Graph) -> int:
    """Pairs of nodes of one component, a node and itself included: as many rows as ``distances`` has of an undirected graph."""
    return _pairs_of(components(g, method="contract").df)


def _pairs_of(cc: DataFrame) -> int:
    size = cc.groupBy("component").agg(F.count(F.lit(1)).alias("n"))
    return int(size.agg(F.sum(F.col("n") * F.col("n"))).first()[0] or 0)


def exact_pairs(g: Graph, undirected: bool = True) -> list[float]:
    """N(h), exactly: pairs within h hops for h = 0, 1, .. until none is added, a node and itself included; only counts leave the rows of ``_reach``."""
    state, pairs = _reach(g, dense_ids(g.nodes), undirected)
    drop_stored(state)
    return pairs


def exact_radii(g: Graph, cc: DataFrame | None = None, force: bool = False) -> DataFrame:
    """(id, radius), exactly, of an undirected graph: the greatest distance of each node, from few roots and bounds for the rest.

    Nodes of equal neighbours (``_twins``) are one node. In rounds, up to ``SLOTS`` roots of each component send out a bit
    (``_flood``): what a node has seen last is its radius at least, and the roots' radii are found. With the distances to a few
    hubs (of the nodes of most neighbours those of least radius), no node is further away than the hub is, and from the hub the farthest node that was no root yet; roots are taken from
    the far end, or among the nodes left open where these are few. At worst each node is a root once. Refused beyond as many
    nodes as ``distances`` takes rows.
    """
    cc = cut_lineage(components(g, method="contract").df) if cc is None else cc
    n = cc.count()
    if n > EXACT_NODES**2 and not force:
        raise ValueError(f"{n} nodes: too many; use sketches")
    with setting(g.edges.sparkSession, WIDE):
        return _radii(g, cc)


def _radii(g: Graph, cc: DataFrame) -> DataFrame:
    arcs = cut_lineage(arcs_of(g.without_loops(), "both").select("frm", "to").distinct())
    deg = arcs.groupBy(F.col("frm").alias("id")).agg(F.count(F.lit(1)).alias("deg"))
    twin = cut_lineage(_twins(arcs, deg))
    own = cut_lineage(twin.where("id = rep").select("id").join(cc, "id").join(deg, "id"))
    inner = arcs.join(own.select(F.col("id").alias("frm")), "frm", "left_semi").join(own.select(F.col("id").alias("to")), "to", "left_semi")
    small = Graph(cut_lineage(inner.select(F.col("frm").alias("src"), F.col("to").alias("dst"), F.lit(1.0).alias("weight"))), own.select("id"))
    arcs = place(small, "forward", weighted=False, copies=2 * WORDS)
    busy = cut_lineage(_leading(own, [F.desc("deg"), F.asc("id")], BUSY))
    last, known = _flood(arcs, own.select("id", "component"), busy.select("id", "component", "slot"))
    hubs = cut_lineage(_leading(busy.drop("slot").join(known, "id"), [F.asc("radius"), F.desc("deg"), F.asc("id")], HUBS).select("id", "slot"))
    d = [f"d{i}" for i in range(HUBS)]
    start = own.join(hubs, "id", "left").select("id", *(F.when(F.col("slot") == i, 0).alias(c) for i, c in enumerate(d)))
    least = Spec("hops", tuple(d), lambda c, w: F.col(c) + 1, lambda c, x: F.min(x), lambda c: F.least(F.col(c), F.col(f"new_{c}")), "forward", True, False, True)
    dist = iterate(small, cut_lineage(start), least, Stop.fixpoint()).df
    # a component of fewer nodes than hubs has no distances for the rest: least and greatest pass over nulls
    to = own.select("id", "component").join(dist, "id").join(last, "id").join(known, "id", "left")
    rows = cut_lineage(to.select("id", "component", *d, F.coalesce("radius", F.greatest("last", *d)).alias("least"), F.col("radius").isNotNull().alias("done")))
    while True:
        far = rows.groupBy("component").agg(*(F.max(F.when(~F.col("done"), F.col(c))).alias(f"f{c}") for c in d))
        most = F.least(*(F.col(c) + F.col(f"f{c}") for c in d))
        left = rows.join(far, "component").withColumn("open", ~F.col("done") & (F.col("least") < most))
        left = cut_lineage(left.select(*rows.columns, "open"))
        count = left.groupBy("component").agg(F.count_if("open").alias("n")).where("n > 0")
        few = F.col("n") <= SLOTS
        seen = F.least(*d), sum((F.coalesce(c, F.lit(0)) for c in d), F.lit(0))
        order = [F.desc(few & F.col("open")), F.desc(seen[0]), F.desc(seen[1]), F.asc("id")]
        roots = cut_lineage(_leading(left.where("NOT done").join(count, "component"), order, SLOTS).select("id", "component", "slot"))
        if roots.isEmpty():
            break
        last, own_radius = _flood(arcs, left.join(count.select("component"), "component", "left_semi").select("id", "component"), roots)
        met = left.join(last, "id", "left").join(own_radius, "id", "left")
        known = F.col("radius").isNotNull()
        least_ = F.when(F.col("done"), F.col("least")).when(known, F.col("radius")).otherwise(F.greatest("least", "last"))
        rows = cut_lineage(met.select("id", "component", *d, least_.alias("least"), (F.col("done") | known).alias("done")))
        drop_stored(left)
    of = twin.join(rows.select(F.col("id").alias("rep"), "least"), "rep").select("id", F.when(F.col("n") > 1, F.greatest("least", F.lit(2))).otherwise(F.col("least")).alias("radius"))
    return cut_lineage(cc.select("id").join(of, "id", "left").select("id", F.coalesce("radius", F.lit(0)).alias("radius")))


def _twins(arcs: DataFrame, deg: DataFrame) -> DataFrame:
    """(id, rep, n): the least of the n nodes with the same neighbours as a node; one of over ``TWIN`` neighbours stands alone.

    Twins have the same distances to all others, and two between them.
    """
    low = arcs.join(deg.where(F.col("deg") <= TWIN).select(F.col("id").alias("frm")), "frm", "left_semi")
    near = cut_lineage(low.groupBy(F.col("frm").alias("id")).agg(F.array_sort(F.collect_list("to")).alias("near")))
    same = near.groupBy("near").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("n"))
    alone = deg.where(F.col("deg") > TWIN).select("id", F.col("id").alias("rep"), F.lit(1).cast("long").alias("n"))
    return near.join(same, "near").select("id", "rep", "n").union(alone)


def _leading(rows: DataFrame, order: list[Column], k: int) -> DataFrame:
    """The first k rows of each component with their place from 0 as ``slot``: first of each of some parts, so that no component is sorted in one task."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    place_ = lambda *by: F.row_number().over(Window.partitionBy("component", *by).orderBy(*order)) - 1
    dealt = rows.withColumn("__p", F.pmod(F.xxhash64("id"), F.lit(parts)))
    first = dealt.withColumn("slot", place_("__p")).where(F.col("slot") < k)
    return first.withColumn("slot", place_()).where(F.col("slot") < k).drop("__p")


def _flood(arcs, nodes: DataFrame, roots: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(id, last) of nodes (id, component), the hop at which the last root was seen, and (id, radius) of the roots (id, component, slot).

    A root is one bit in its component; only bits that are new to a node are sent on.
    """
    b, f = [f"b{i}" for i in range(WORDS)], [f"f{i}" for i in range(WORDS)]
    bit = [F.when(F.expr("slot div 64") == i, F.expr("shiftleft(1L, slot % 64)")).otherwise(F.lit(0).cast("long")) for i in range(WORDS)]
    state = cut_lineage(nodes.join(roots.select("id", "slot"), "id", "left").select("id", "component", *(x.alias(c) for x, c in zip(bit, b, strict=True)), *(x.alias(c) for x, c in zip(bit, f, strict=True)), F.col("slot").isNotNull().alias("moved"), F.lit(0).alias("last")))
    hop, tops = 0, []
    while True:
        hop += 1
        came = arcs.meet(state.where("moved").select("id", *f)).groupBy(F.col("to").alias("id")).agg(*(F.bit_or(c).alias(f"new_{c}") for c in f))
        met = state.select("id", "component", *b, "last").join(came, "id", "left")
        fresh = [F.coalesce(f"new_{c}", F.lit(0).cast("long")).bitwiseAND(F.bitwise_not(x)) for c, x in zip(f, b, strict=True)]
        met = met.select("id", "component", "last", *b, *(x.alias(c) for x, c in zip(fresh, f, strict=True)))
        moved = sum((F.col(c) != 0).cast("int") for c in f) > 0
        new = cut_lineage(met.select("id", "component", *(F.col(x).bitwiseOR(F.col(c)).alias(x) for x, c in zip(b, f, strict=True)), *f, moved.alias("moved"), F.when(moved, hop).otherwise(F.col("last")).alias("last")))
        drop_stored(state)
        state, top = new, cut_lineage(new.where("moved").groupBy("component").agg(F.array(*(F.bit_or(c) for c in f)).alias("words")).withColumn("hop", F.lit(hop)))
        if top.isEmpty():
            break
        tops.append(top)
    held = reduce(DataFrame.union, tops) if tops else top
    slots = held.select("component", "hop", F.posexplode("words").alias("w", "x")).where("x <> 0").select("component", "hop", F.explode(F.expr("transform(filter(sequence(0, 63), i -> (shiftrightunsigned(x, i) & 1) = 1), i -> w * 64 + i)")).alias("slot"))
    radius_ = slots.groupBy("component", "slot").agg(F.max("hop").alias("radius"))
    found = cut_lineage(roots.join(radius_, ["component", "slot"], "left").select("id", F.coalesce("radius", F.lit(0)).alias("radius")))
    return state.select("id", "last"), found


def _reach(g: Graph, number: DataFrame, undirected: bool = True) -> tuple[DataFrame, list[float]]:
    """(id, part, bits, size, moved, last) of what reaches each node in the end, and N(h) by hop; number (id, new_id).

    Each node holds the set of roots that reach it as bits, ``64 * WORDS`` roots a row, and sends it on where it grew, at
    hop ``last`` for the last time: an eighth of a byte a pair. Rows are never broadcast as a whole: ``place`` counts them.
    """
    names = tuple(f"b{i}" for i in range(WORDS))
    number = number.select("id", F.col("new_id").alias("n"))
    bit = F.expr("shiftleft(1L, int(pmod(n, 64)))")
    own = [F.when(F.expr(f"pmod(n div 64, {WORDS})") == i, bit).otherwise(F.lit(0).cast("long")).alias(c) for i, c in enumerate(names)]
    state = cut_lineage(number.select("id", F.expr(f"n div {64 * WORDS}").alias("part"), *own, F.lit(1).cast("long").alias("size"), F.lit(True).alias("moved"), F.lit(0).alias("last")))
    total = state.count()
    arcs = place(g.without_loops(), "both" if undirected else "forward", weighted=False, copies=WORDS * max(1, -(-total // (64 * WORDS))))
    size = sum((F.bit_count(c).cast("long") for c in names), F.lit(0).cast("long"))
    pairs, hop = [float(total)], 0
    while total:
        hop += 1
        sent = arcs.meet(state.where("moved").select("id", "part", *names)).select(F.col("to").alias("id"), "part", *names, F.lit(0).cast("long").alias("size"), F.lit(0).alias("last"))
        met = state.drop("moved").unionByName(sent).groupBy("id", "part").agg(*(F.bit_or(c).alias(c) for c in names), F.max("size").alias("was"), F.max("last").alias("last"))
        grew = size > F.col("was")
        new = cut_lineage(met.select("id", "part", *names, size.alias("size"), grew.alias("moved"), F.when(grew, hop).otherwise(F.col("last")).alias("last")))
        drop_stored(state)
        state, (changed, sum_) = new, new.agg(F.count_if("moved"), F.sum("size")).first()
        if not changed:
            break
        pairs.append(float(sum_))
    return state, pairs


def radius_exact(dist: DataFrame) -> DataFrame:
    """(id, radius): greatest distance to a node in reach."""
    return dist.groupBy(F.col("root").alias("id")).agg(F.max("dist").alias("radius"))


def neighbourhood(dist: DataFrame) -> DataFrame:
    """(hop, pairs): pairs within each distance, a node and itself included. The histogram has as many rows as the diameter."""
    return dist.groupBy(F.col("dist").alias("hop")).agg(F.count(F.lit(1)).alias("n")).select("hop", F.sum("n").over(Window.orderBy("hop")).alias("pairs"))


def effective_diameter(pairs: list[float], q: float = 0.9) -> dict[str, float]:
    """From N(h): the last hop, the first hop that holds ``q`` of all pairs, and the same interpolated between hops."""
    if not pairs or not pairs[-1]:
        return {"diameter": 0, "effective": 0, "interpolated": 0.0}
    goal = q * pairs[-1]
    h = next(i for i, n in enumerate(pairs) if n >= goal)
    before = pairs[h - 1] if h else 0.0
    return {"diameter": len(pairs) - 1, "effective": h, "interpolated": h - 1 + (goal - before) / (pairs[h] - before) if h else 0.0}


def bfs(g: Graph, root: int, undirected: bool = True) -> DataFrame:
    """(id, hops) from one node along the min-plus round; unreached nodes have null."""
    from mvgraph.core.spec import hops

    start = g.nodes.select("id", F.when(F.col("id") == root, F.lit(0)).alias("val"))
    return iterate(g.without_loops(), start, hops("both" if undirected else "forward"), Stop.fixpoint()).df.select("id", F.col("val").alias("hops"))


__all__ = ["Sketched", "arcs_of", "bfs", "distances", "effective_diameter", "exact_pairs", "exact_radii", "hop_hll", "hop_sketches", "neighbourhood", "radius", "radius_exact"]
