"""Registered queries: each method, variant, baseline, measure and workload on the given tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mvgraph import oracles
from mvgraph.core.loop import Stop, iterate, step
from mvgraph.core.spec import PLAIN, bits, least_id, tally
from mvgraph.core.store import cut_lineage
from mvgraph.operators import components as C
from mvgraph.operators import patterns as M
from mvgraph.operators import radius as D
from mvgraph.operators import rank
from mvgraph.operators.rank import pagerank, proximity, top_k, top_k_per_group
from mvgraph.measure import accuracy
from mvgraph.plans import layouts, ordering
from mvgraph.plans.planner import place
from mvgraph.sources import build, views
from mvgraph.sources.schema import Graph
from mvgraph.spectral import products, solvers, tensor, triangles
from mvgraph.sql.register import decoded
from mvgraph.streaming import edges as stream

QUERIES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def r6(c: Column | str) -> Column:
    return F.round(c, 6) + 0.0


# ---- edges


@query
def next_edges(spark, sf):
    return views.next_edges(spark, sf)


@query
def web_edges(spark, sf):
    return views.web_edges(spark, sf)


@query
def site_edges(spark, sf):
    return views.site_edges(spark, sf)


@query
def copy_edges(spark, sf):
    return views.copy_edges(spark, sf).select("src", "dst")


@query
def sim_edges(spark, sf):
    return build.from_similarity(views.table(spark, sf, "embeddings"), "vec_id", "embedding", 0.3).select("src", "dst", r6("weight").alias("cosine"))


@query
def label_edges(spark, sf):
    return build.from_label(views.table(spark, sf, "embeddings"), "vec_id", "label").select("src", "dst")


@query
def fk_edges(spark, sf):
    return views.fk_edges(spark, sf)


@query
def trade_edges(spark, sf):
    return views.trade_edges(spark, sf)


@query
def leak_edges(spark, sf):
    return views.g_leak(spark, sf).edges.select("src", "dst")


# ---- rounds


def _ids(g: Graph) -> DataFrame:
    return g.nodes.select("id", F.col("id").alias("val"))


def _one(g: Graph, spec) -> DataFrame:
    state = _ids(g)
    return step(place(g, spec), state, spec, g.nodes).select("id", spec.settle("val").alias("val"))


@query
def degrees_next(spark, sf):
    return C.degrees(views.g_next(spark, sf)).select("id", "in_deg", "out_deg")


@query
def matvec_plain(spark, sf):
    return _one(views.g_next(spark, sf), PLAIN).select("id", r6("val").alias("val"))


@query
def step_sum(spark, sf):
    return _one(views.g_next(spark, sf), tally())


@query
def step_min(spark, sf):
    return _one(views.g_next(spark, sf), least_id())


@query
def step_or(spark, sf):
    return _one(views.g_next(spark, sf), bits(("val",)))


@query
def bfs_hops(spark, sf):
    g, names = views.g_site(spark, sf)
    root = names.agg(F.min_by("id", "key")).first()[0]
    return D.bfs(g, root).join(names, "id").select(F.col("key").alias("node"), "hops")


@query
def pagerank_next(spark, sf):
    return pagerank(views.g_next(spark, sf), iters=20).df.select("id", r6("rank").alias("rank"))


@query
def pagerank_control(spark, sf):
    """Five rounds of the plain loop of joins."""
    return rank.pagerank_control(views.g_next(spark, sf), iters=5).select("id", r6("rank").alias("rank"))


@query
def pagerank_unweighted(spark, sf):
    return pagerank(views.g_next(spark, sf), iters=20, weighted=False).df.select("id", r6("rank").alias("rank"))


@query
def pagerank_fk(spark, sf):
    return pagerank(views.g_fk(spark, sf), tol=1e-12).df.select("id", r6("rank").alias("rank"))


def _web(spark, sf, dangling, layout="raw"):
    g, names = views.g_web(spark, sf)
    return pagerank(g, iters=10, dangling=dangling, layout=layout).df.join(names, "id").select(F.col("key").alias("node"), r6("rank").alias("rank"))


@query
def pagerank_web_leak(spark, sf):
    return _web(spark, sf, "leak")


@query
def pagerank_web_uniform(spark, sf):
    return _web(spark, sf, "uniform")


@query
def pagerank_web_self(spark, sf):
    return _web(spark, sf, "self")


@query
def rwr_next(spark, sf):
    return proximity(views.g_next(spark, sf), 0, iters=20, sparse=False).df.select("id", r6("proximity").alias("proximity"))


@query
def rwr_queries(spark, sf):
    """Every user whose number is divisible by 100 is a query, against all users."""
    g = views.g_next(spark, sf)
    seeds = g.nodes.where("id % 100 = 0").select(F.col("id").alias("query"), "id", F.lit(1.0).alias("mass"))
    return proximity(g, seeds, iters=20, local=True).df.select("query", "id", r6("proximity").alias("proximity"))


@query
def rwr_seedset(spark, sf):
    """Users of the first day's errors, all seeds of one query."""
    e = views.table(spark, sf, "events")
    day = e.agg(F.min(F.to_date("ts"))).first()[0]
    seeds = e.where((F.to_date("ts") == F.lit(day)) & (F.col("event_type") == "error")).groupBy(F.col("user_id").alias("id")).agg(F.count(F.lit(1)).cast("double").alias("mass"))
    return proximity(views.g_next(spark, sf), seeds.withColumn("query", F.lit(0).cast("long")), iters=20).df.select("query", "id", r6("proximity").alias("proximity"))


@query
def rwr_leak(spark, sf):
    g = views.g_leak(spark, sf)
    seeds = g.edges.select(F.col("src").alias("query"), F.col("src").alias("id"), F.lit(1.0).alias("mass")).distinct()
    return proximity(g, seeds, tol=1e-9).df.where("proximity > 0").select("query", "id", r6("proximity").alias("proximity"))


# ---- components


def _copy_cc(spark, sf, method="flood") -> DataFrame:
    found = C.components(views.g_copy_lines(spark, sf), method=method).df
    named = found.groupBy("component").agg(F.min(F.when(F.col("id") >= 0, F.col("id"))).alias("least"))
    return cut_lineage(found.where("id >= 0").join(named, "component").select("id", F.col("least").alias("component")))


@query
def components_copy(spark, sf):
    return _copy_cc(spark, sf).select(F.col("id").alias("doc_id"), "component")


@query
def components_contract(spark, sf):
    return _copy_cc(spark, sf, "contract").select(F.col("id").alias("doc_id"), "component")


@query
def components_conv(spark, sf):
    return C.components(views.g_conv(spark, sf)).df.select(F.col("id").alias("node"), "component")


@query
def component_sizes(spark, sf):
    return M.component_sizes(_copy_cc(spark, sf, "contract"))


@query
def giant(spark, sf):
    return M.giant_component(_copy_cc(spark, sf, "contract")).select("component", "size", r6("share").alias("share"))


@query
def powerlaw_fit(spark, sf):
    out = M.power_law(cut_lineage(M.component_sizes(_copy_cc(spark, sf, "contract"))))
    return out.select(*(r6(c).alias(c) for c in out.columns))


@query
def spikes_conv(spark, sf):
    out = M.spikes(M.component_sizes(C.components(views.g_conv(spark, sf)).df))
    return out.select("size", "n_components", r6("expected").alias("expected"), r6("log_ratio").alias("log_ratio"), "is_spike")


@query
def spike_shape_share(spark, sf):
    """Share of the most frequent shape among the components of each size."""
    g = views.g_conv(spark, sf)
    top = M.isomorphic_share(g, cut_lineage(C.components(g, method="contract").df)).groupBy("size")
    return top.agg(F.max("share").alias("share"), F.sum("n").alias("components")).select("size", "components", r6("share").alias("share"))


def _attributes(spark, sf) -> DataFrame:
    return views.table(spark, sf, "documents").join(views.table(spark, sf, "labels"), "doc_id", "left").withColumnRenamed("doc_id", "id")


@query
def attribute_share(spark, sf):
    """Shares of languages among the nodes of the components of each size."""
    return M.attribute_share(_copy_cc(spark, sf, "contract"), _attributes(spark, sf), None, "lang").select("size", "lang", "n", r6("share").alias("share"))


@query
def attribute_share_source(spark, sf):
    return M.attribute_share(_copy_cc(spark, sf, "contract"), _attributes(spark, sf), None, "source").select("size", "source", "n", r6("share").alias("share"))


@query
def attribute_share_toxic(spark, sf):
    """Shares of toxic, other and unlabelled documents: what a spike of sizes is made of."""
    return M.attribute_share(_copy_cc(spark, sf, "contract"), _attributes(spark, sf), None, "toxic").select("size", "toxic", "n", r6("share").alias("share"))


@query
def slope_over_time(spark, sf):
    last = views.table(spark, sf, "documents").agg(F.max("doc_id")).first()[0] or 0
    snapshots = []
    for q in (25, 50, 75, 100):
        until = int(last * q / 100)
        g = views.g_copy_lines(spark, sf, until)
        snapshots.append((q, Graph(g.edges, g.nodes.union(views.documents_as_nodes(spark, sf, until)).distinct(), False)))
    out = spark.createDataFrame(M.slope_over_time(snapshots, "id >= 0"), "snapshot int, slope double, r2 double")
    return out.select("snapshot", r6("slope").alias("slope"), r6("r2").alias("r2"))


# ---- radius


@query
def radius_exact_site(spark, sf):
    g, names = views.g_site(spark, sf)
    return D.radius_exact(D.distances(g)).join(names, "id").select(F.col("key").alias("node"), "radius")


@query
def radius_conv(spark, sf):
    return D.radius_exact(D.distances(views.g_conv(spark, sf)))


@query
def radius_sketch_conv(spark, sf):
    return D.radius(D.hop_sketches(views.g_conv(spark, sf), 32))


@query
def radius_sketch_next(spark, sf):
    return D.radius(D.hop_sketches(views.g_next(spark, sf), 32), "effective")


@query
def sketch_bits_conv(spark, sf):
    return D.hop_sketches(views.g_conv(spark, sf), 4, max_hops=8).df.select("id", "s0", "s1", "s2", "s3")


@query
def hop_hll_conv(spark, sf):
    return D.hop_hll(views.g_conv(spark, sf), 8)


@query
def neighbourhood_exact(spark, sf):
    return D.neighbourhood(D.distances(views.g_site(spark, sf)[0]))


@query
def diameter_site(spark, sf):
    pairs = [float(r["pairs"]) for r in sorted(D.neighbourhood(D.distances(views.g_site(spark, sf)[0])).collect())]
    d = D.effective_diameter(pairs)
    return spark.createDataFrame([(d["diameter"], d["effective"], round(d["interpolated"], 6))], "diameter int, effective int, interpolated double")


def _copy_radius(spark, sf) -> DataFrame:
    g = views.g_copy(spark, sf)
    return D.exact_radii(Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False))


@query
def radius_plot(spark, sf):
    return M.radius_plot(_copy_radius(spark, sf))


@query
def modes(spark, sf):
    return M.modes(M.radius_plot(_copy_radius(spark, sf)))


def _areas(spark, sf) -> tuple[Graph, DataFrame]:
    g = views.g_copy(spark, sf)
    g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
    cc = cut_lineage(C.components(g, method="contract").df)
    return g, M.areas(cc, D.exact_radii(g, cc))


@query
def areas(spark, sf):
    return _areas(spark, sf)[1]


@query
def area_profile(spark, sf):
    g, area = _areas(spark, sf)
    return M.area_profile(area, C.degrees(g)).select("area", "n", r6("avg_deg").alias("avg_deg"), r6("share_top").alias("share_top"))


def _copy_sketch(spark, sf) -> tuple[Graph, DataFrame]:
    """The copy graph and its radii by sketches, which take any number of nodes."""
    g = views.g_copy(spark, sf)
    g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
    return g, cut_lineage(D.radius(D.hop_sketches(g, 32)))


@query
def radius_plot_sketch(spark, sf):
    return M.radius_plot(_copy_sketch(spark, sf)[1])


@query
def modes_sketch(spark, sf):
    return M.modes(M.radius_plot(_copy_sketch(spark, sf)[1]))


def _areas_sketch(spark, sf) -> tuple[Graph, DataFrame]:
    g, rad = _copy_sketch(spark, sf)
    return g, M.areas(cut_lineage(C.components(g, method="contract").df), rad)


@query
def areas_sketch(spark, sf):
    return _areas_sketch(spark, sf)[1]


@query
def area_profile_sketch(spark, sf):
    g, area = _areas_sketch(spark, sf)
    return M.area_profile(area, C.degrees(g)).select("area", "n", r6("avg_deg").alias("avg_deg"), r6("share_top").alias("share_top"))


@query
def diameter_site_sketch(spark, sf):
    d = D.effective_diameter(D.hop_sketches(views.g_site(spark, sf)[0], 32).pairs)
    return spark.createDataFrame([(d["diameter"], d["effective"], round(d["interpolated"], 6))], "diameter int, effective int, interpolated double")


@query
def evolution_sketch(spark, sf):
    out = []
    for day in oracles.DAYS:
        g = Graph.of(views.next_edges(spark, sf, day).where("src <> dst"), directed=False)
        g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
        share = M.giant_component(C.components(g, method="contract").df).first()["share"]
        out.append({"day": day, "eff_diam": round(D.effective_diameter(D.hop_sketches(g, 32).pairs)["interpolated"], 6), "gcc_share": round(share, 6)})
    return spark.createDataFrame([(s["day"], s["eff_diam"], s["gcc_share"]) for s in M.evolution(out)], "day string, eff_diam double, gcc_share double")


def _evolution(spark, sf) -> list[dict]:
    out = []
    for day in oracles.DAYS:
        g = Graph.of(views.next_edges(spark, sf, day).where("src <> dst"), directed=False)
        g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
        share = M.giant_component(C.components(g, method="contract").df).first()["share"]
        out.append({"day": day, "eff_diam": round(D.effective_diameter(D.exact_pairs(g))["interpolated"], 6), "gcc_share": round(share, 6)})
    return M.evolution(out)


@query
def evolution(spark, sf):
    return spark.createDataFrame([(s["day"], s["eff_diam"], s["gcc_share"]) for s in _evolution(spark, sf)], "day string, eff_diam double, gcc_share double")


@query
def tensor_next(spark, sf):
    """Two components of user by user by day: their weights and the share of the squared entries that they explain."""
    e = views.table(spark, sf, "events").select("user_id", "ts", "event_id")
    step = build.from_sequence(e.withColumn("node", F.unix_date(F.to_date("ts")) * F.lit(1 << 32) + F.col("user_id")), "node", ["ts", "event_id"], F.to_date("ts"))
    day = F.expr("src div 4294967296")
    parts = step.select(day.alias("at"), F.pmod("src", F.lit(1 << 32)).alias("src"), F.pmod("dst", F.lit(1 << 32)).alias("dst"), "weight")
    c = tensor.decompose(tensor.over_time(parts, F.col("at")), 2, 4)
    return spark.createDataFrame([(i, round(float(w), 3) + 0.0, round(c.fit, 4) + 0.0) for i, w in enumerate(c.weights)], "i int, weight double, fit double")


# ---- products


def _factors(spark, sf) -> tuple[DataFrame, DataFrame, np.ndarray, DataFrame]:
    rows = views.table(spark, sf, "embeddings")
    cells = [(r, c, float((r * 7 + c * 13) % 11 - 5)) for r in range(64) for c in range(4) if (r * 7 + c * 13) % 11 != 5]
    dense = np.zeros((64, 4))
    for r, c, x in cells:
        dense[r, c] = x
    return products.coo(rows, "vec_id", "embedding"), spark.createDataFrame(cells, "row long, col long, val double"), dense, rows


def _cells(df: DataFrame) -> DataFrame:
    return df.select("row", "col", r6("val").alias("val"))


@query
def matmul_two_stage(spark, sf):
    a, b, _, _ = _factors(spark, sf)
    return _cells(products.two_stage(a, b))


@query
def matmul_broadcast(spark, sf):
    a, b, _, _ = _factors(spark, sf)
    return _cells(products.broadcast_product(a, b))


@query
def matmul_rows(spark, sf):
    _, _, dense, rows = _factors(spark, sf)
    out = products.by_rows(rows.select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec")), dense)
    return _cells(products.coo(out, "id", "vec"))


@query
def matmul_cost(spark, sf):
    a, b, _, _ = _factors(spark, sf)
    rows = [(m, *(int(v[k]) for k in ("disk_read", "disk_write", "network", "intermediate"))) for m, v in products.product_cost(a, b).items()]
    return spark.createDataFrame(rows, "method string, disk_read long, disk_write long, network long, intermediate long")


# ---- eigenpairs


def _label(spark, sf) -> Graph:
    g = views.label_cliques(spark, sf)
    edges = g.edges if g.cliques is not None else cut_lineage(g.edges)  # all pairs: a plan that most methods never run
    return Graph(edges, cut_lineage(g.nodes), False, g.cliques)


@query
def spectrum_label(spark, sf, layout="raw"):
    e = solvers.lanczos(_label(spark, sf), 5, m=13, vectors=False, layout=layout)
    return spark.createDataFrame([(round(float(v), 4) + 0.0,) for v in e.values], "eigenvalue double")


@query
def eigen_star(spark, sf):
    """Power method on the star of the customer with most orders (the least number on ties)."""
    o = views.table(spark, sf, "orders")
    top = o.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).agg(F.max_by("o_custkey", F.struct("n", -F.col("o_custkey")))).first()[0]
    g = Graph.of(build.from_fk(o.where(F.col("o_custkey") == top), F.col("o_orderkey") * 2 + 1, F.col("o_custkey") * 2)).symmetrize()
    e = solvers.power_method(Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False), tol=1e-10, max_iter=60)
    return spark.createDataFrame([(round(float(e.values[0]), 4) + 0.0,)], "eigenvalue double")


@query
def eigen_label(spark, sf):
    """Power method on the whole label graph."""
    e = solvers.power_method(_label(spark, sf), tol=1e-10, max_iter=120)
    return spark.createDataFrame([(round(float(e.values[0]), 3) + 0.0,)], "eigenvalue double")


@query
def solvers_label(spark, sf):
    """The principal eigenvalue by each solver on one graph."""
    g = _label(spark, sf)
    found = {"power": solvers.power_method(g, tol=1e-10, max_iter=120), "simultaneous": solvers.simultaneous_iteration(g, 2, iters=60)}
    found |= {f"lanczos_{r}": solvers.lanczos(g, 2, m=13, reorth=r, vectors=False) for r in ("none", "full", "selective")}
    return spark.createDataFrame([(k, round(float(e.values[0]), 3) + 0.0) for k, e in found.items()], "method string, eigenvalue double")


@query
def solvers_cost(spark, sf):
    """Rounds and vectors subtracted of each solver, for three pairs, on graphs of different spectra."""
    graphs = {"label": _label(spark, sf), "copy": _copy_sym(spark, sf), "next": views.g_next(spark, sf).symmetrize()}
    rows = []
    for name, g in graphs.items():
        g = g if g.cliques is not None else Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
        runs = {"power": lambda g=g: solvers.power_method(g, max_iter=30), "simultaneous": lambda g=g: solvers.simultaneous_iteration(g, 3, iters=20)}
        runs |= {f"lanczos_{r}": lambda g=g, r=r: solvers.lanczos(g, 3, m=16, reorth=r, vectors=False) for r in ("none", "full", "selective")}
        for method, run in runs.items():
            e = run()
            rows.append((name, method, round(float(e.values[0]), 4) + 0.0, e.steps, e.orthogonalisations))
    return spark.createDataFrame(rows, "graph string, method string, eigenvalue double, rounds int, orthogonalisations int")


def _copy_sym(spark, sf) -> Graph:
    g = views.g_copy(spark, sf).symmetrize(False)
    return Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)


def _report(spark, e: solvers.Eigen, name: str) -> DataFrame:
    return spark.createDataFrame([(name, i, round(float(v), 4), e.steps, e.orthogonalisations) for i, v in enumerate(e.values)], "method string, i int, eigenvalue double, steps int, orthogonalisations int")


@query
def lanczos_selective(spark, sf):
    return _report(spark, solvers.lanczos(_copy_sym(spark, sf), 3, m=20, vectors=False), "selective")


@query
def lanczos_full(spark, sf):
    return _report(spark, solvers.lanczos(_copy_sym(spark, sf), 3, m=20, reorth="full", vectors=False), "full")


@query
def lanczos_none(spark, sf):
    return _report(spark, solvers.lanczos(_copy_sym(spark, sf), 3, m=20, reorth="none", vectors=False), "none")


@query
def simultaneous(spark, sf):
    return _report(spark, solvers.simultaneous_iteration(_copy_sym(spark, sf), 2, iters=20, shift=3.0), "simultaneous")


@query
def svd_trade(spark, sf):
    values, _ = solvers.svd(views.g_trade(spark, sf), 2, m=12)
    return spark.createDataFrame([(i, round(float(v), 2)) for i, v in enumerate(values)], "i int, singular_value double")


@query
def communities_label(spark, sf):
    e = solvers.lanczos(_label(spark, sf), 5, m=13)
    return solvers.communities(e, 0.05).groupBy("community").agg(F.count(F.lit(1)).alias("n"))


# ---- triangles and what they show


@query
def triangles_exact(spark, sf):
    return triangles.triangles_exact(views.g_copy(spark, sf))


@query
def triangles_next(spark, sf):
    return triangles.triangles_exact(views.g_next(spark, sf))


@query
def triangles_label(spark, sf):
    return triangles.triangles_exact(_label(spark, sf))


@query
def triangles_spectral_label(spark, sf):
    """Triangles of the label graph out of the pairs of all its cliques."""
    return spark.createDataFrame([(round(triangles.total_triangles_spectral(_label_all(spark, sf, False)[1]), 2) + 0.0,)], "total double")


def _label_all(spark, sf, vectors: bool = True) -> tuple[Graph, solvers.Eigen]:
    """As many pairs as there are labels, each a clique."""
    k = views.table(spark, sf, "embeddings").agg(F.count_distinct("label")).first()[0]
    g = _label(spark, sf)
    return g, solvers.lanczos(g, k, vectors=vectors)


@query
def triangles_spectral_label_all(spark, sf):
    return spark.createDataFrame([(round(triangles.total_triangles_spectral(_label_all(spark, sf, False)[1]), 2) + 0.0,)], "total double")


@query
def communities_label_all(spark, sf):
    return solvers.communities(_label_all(spark, sf)[1], 0.05).groupBy("community").agg(F.count(F.lit(1)).alias("n"))


@query
def near_cliques_all(spark, sf):
    g, e = _label_all(spark, sf)
    return M.near_cliques(g, e).select("size", r6("density").alias("density"))


@query
def triangles_spectral_node(spark, sf):
    """Triangles of each node of the label graph out of its eigenpairs."""
    return triangles.triangles_spectral(solvers.polished(*_label_all(spark, sf))).select("id", F.round("triangles", 3).alias("triangles"))


@query
def triangle_accuracy_label(spark, sf):
    """Triangles out of ten eigenpairs against the exact number."""
    g, e = _label_all(spark, sf, False)
    exact = triangles.triangles_exact(g).agg(F.sum("triangles")).first()[0] / 3
    approx = triangles.total_triangles_spectral(e)
    return spark.createDataFrame([(round(approx, 2) + 0.0, int(exact), round(accuracy.triangle_accuracy(approx, exact), 6) + 0.0)], "approx double, exact long, error double")


@query
def outliers_spectral_label(spark, sf):
    """Triangles to degree of each node, both axes of the plot, with triangles out of eigenpairs."""
    g, e = _label_all(spark, sf)
    return M.degree_triangle_outliers(g, triangles.triangles_spectral(solvers.polished(g, e))).select("id", "degree", F.round("triangles", 3).alias("triangles"), F.round("ratio", 4).alias("ratio"))


@query
def outliers_spectral_copy(spark, sf):
    """Nodes of the copy graph far above the line of triangles over degree, by eigenpairs."""
    g = _copy_sym(spark, sf)
    t = triangles.triangles_spectral(solvers.lanczos(g, 4, m=20)).where("triangles >= 0.5")
    return M.degree_triangle_outliers(g, t).select("id", "degree", F.round("triangles", 2).alias("triangles"), F.round("ratio", 4).alias("ratio"), F.round("residual", 4).alias("residual"))


@query
def near_cliques_noise(spark, sf):
    """Cliques under noise: of the members of each axis, the share of the most frequent label. As many pairs as labels, turned to
    one clique each, since noise mixes the vectors of cliques about as large; the four largest near-cliques, by label on ties."""
    g = views.g_label_noise(spark, sf).symmetrize(False)
    g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
    labels = views.table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), "label")
    held = M.spoke_members(solvers.turned(solvers.lanczos(g, labels.agg(F.count_distinct("label")).first()[0])))
    by = held.join(labels, "id").groupBy("axis", "label").agg(F.count(F.lit(1)).alias("n"))
    found = by.groupBy("axis").agg(F.max_by("label", "n").alias("label"), r6(F.max("n") / F.sum("n")).alias("purity"), F.sum("n").alias("size"))
    by_size = Window.orderBy(F.desc("size"), "label")  # a row a label
    return found.withColumn("axis", F.row_number().over(by_size) - 1).where("axis < 4")


@query
def ee_plot_label(spark, sf):
    """Scores of every node on the first two eigenvectors."""
    ties = views.table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("label").alias("key"))
    e = solvers.lanczos(_label(spark, sf), 3, m=13, ties=ties)
    return M.ee_plot(e, 0, 1).select("id", F.round(F.abs("x"), 4).alias("x"), F.round(F.abs("y"), 4).alias("y"))


@query
def sketch_accuracy_conv(spark, sf):
    """Sketches against exact radii: error of the last N(h), share of radii that are right, number too large."""
    g = views.g_conv(spark, sf)
    dist = cut_lineage(D.distances(g))
    pairs = [float(r["pairs"]) for r in sorted(D.neighbourhood(dist).collect())]
    a = accuracy.sketch_accuracy(D.hop_sketches(g, 32), D.radius_exact(dist), pairs)
    return spark.createDataFrame([(round(a["pairs_error"], 6) + 0.0, round(a["hit_rate"], 6) + 0.0, a["over"], a["nodes"])], "pairs_error double, hit_rate double, over long, nodes long")


@query
def degree_plot(spark, sf):
    """Nodes by powers of two of the degree, for the log-log plot."""
    return M.log_bins(C.degrees(views.g_next(spark, sf)), "deg").select("bin", "n", "low")


@query
def triangles_spectral_next(spark, sf):
    g = views.g_next(spark, sf).symmetrize(False)
    e = solvers.lanczos(Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False), 4, m=16)
    return triangles.triangles_spectral(e).select("id", F.round("triangles").cast("long").alias("triangles"))


@query
def degree_triangle_outliers(spark, sf):
    g = views.g_copy(spark, sf)
    return M.degree_triangle_outliers(g, triangles.triangles_exact(g)).select("id", "degree", "triangles", r6("ratio").alias("ratio"))


@query
def clustering_coefficient(spark, sf):
    g = views.g_copy(spark, sf)
    return M.clustering_coefficient(g, triangles.triangles_exact(g)).select("id", r6("coefficient").alias("coefficient"))


@query
def near_cliques(spark, sf):
    g = _label(spark, sf)
    return M.near_cliques(g, solvers.lanczos(g, 3, m=13)).select("size", r6("density").alias("density"))


@query
def eigenspokes_label(spark, sf):
    e = solvers.lanczos(_label(spark, sf), 3, m=13)
    return M.eigenspokes(e).select("i", "j", r6("spoke_score").alias("spoke_score"))


# ---- layouts


def _dense_next(spark, sf) -> tuple[Graph, DataFrame]:
    g = views.g_next(spark, sf)
    g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes))
    return g, g.nodes.select("id", F.col("id").cast("double").alias("val"))


def _val(df: DataFrame) -> DataFrame:
    return df.select("id", r6("val").alias("val"))


@query
def raw_matvec(spark, sf):
    g, v = _dense_next(spark, sf)
    return _val(layouts.RawLayout(g).step(v))


@query
def block_matvec(spark, sf):
    g, v = _dense_next(spark, sf)
    return _val(layouts.BlockLayout(g, 16).step(v))


@query
def packed_gamma_matvec(spark, sf):
    g, v = _dense_next(spark, sf)
    return _val(layouts.PackedLayout(g, 16, "gamma").step(v))


@query
def packed_gzip_matvec(spark, sf):
    g, v = _dense_next(spark, sf)
    return _val(layouts.PackedLayout(g, 16, "gzip").step(v))


@query
def clustered_matvec(spark, sf):
    g, v = _dense_next(spark, sf)
    return _val(layouts.ClusteredLayout(g, ordering.by_shingle(g), 16).step(v))


def _in_layouts(name: str, run, layouts_: tuple[str, ...]):
    """Registers a method once for each layout of its entries; all have the oracle of the raw one."""
    for layout in layouts_:
        def one(spark, sf, layout=layout):
            return run(spark, sf, layout)

        one.__name__, one.__doc__ = f"{name}_{layout}", f"{name} with its entries laid out as {layout}."
        query(one)


BLOCKS = ("block", "packed", "gzip", "clustered")
_in_layouts("pagerank_next", lambda spark, sf, x: pagerank(views.g_next(spark, sf), iters=20, layout=x, width=32).df.select("id", r6("rank").alias("rank")), BLOCKS)
_in_layouts("pagerank_web_uniform", lambda spark, sf, x: _web(spark, sf, "uniform", x), ("packed",))
_in_layouts("components_conv", lambda spark, sf, x: C.components(views.g_conv(spark, sf), layout=x).df.select(F.col("id").alias("node"), "component"), ("packed", "clustered"))
_in_layouts("sketch_bits_conv", lambda spark, sf, x: D.hop_sketches(views.g_conv(spark, sf), 4, max_hops=8, layout=x).df.select("id", "s0", "s1", "s2", "s3"), ("packed", "clustered"))
_in_layouts("spectrum_label", lambda spark, sf, x: spectrum_label(spark, sf, x), ("packed", "clustered"))


def _trade(spark, sf) -> Graph:
    e = views.table(spark, sf, "lineitem").select(F.col("l_partkey").alias("src"), F.col("l_suppkey").alias("dst")).distinct()
    return Graph.of(e)


@query
def block_stats(spark, sf):
    s = layouts.BlockLayout(_trade(spark, sf), 64).stats()
    return spark.createDataFrame([(s["blocks"], s["nnz"], round(s["density"], 6) + 0.0)], "blocks long, nnz long, density double")


@query
def packed_roundtrip(spark, sf):
    return decoded(layouts.PackedLayout(_trade(spark, sf), 64).blocks, 64, "gamma").select(F.col("src").cast("long"), F.col("dst").cast("long"))


@query
def storage_ladder(spark, sf):
    """Bytes of each layout, and how many times smaller than text it is, on cliques under a random order."""
    g = views.g_label(spark, sf).symmetrize(False)
    g = g.permuted(cut_lineage(ordering.random(g)))
    g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), False)
    text = layouts.raw_text_bytes(g)
    made = [("block", layouts.BlockLayout(g, 64)), ("gzip", layouts.PackedLayout(g, 64, "gzip")), ("gamma", layouts.PackedLayout(g, 64)), ("clustered", layouts.ClusteredLayout(g, ordering.by_partition(g), 64))]
    rows = [("raw", text, 1.0)] + [(name, int(s["bytes"]), round(text / s["bytes"], 4)) for name, x in made for s in [x.stats()]]
    return spark.createDataFrame(rows, "layout string, bytes long, ratio double")


# ---- tables, time and windows


@query
def snapshot_delta(spark, sf):
    def day(d):
        e = views.table(spark, sf, "events").where(F.to_date("ts") == F.lit(d).cast("date"))
        return build.from_sequence(e, "user_id", ["ts", "event_id"], F.to_date("ts")).select("src", "dst")

    a, b = day("2024-01-01"), day("2024-01-02")
    mark = lambda df, w: df.withColumn("change", F.lit(w))
    return mark(a.subtract(b), "gone").union(mark(b.subtract(a), "new")).union(mark(a.intersect(b), "kept"))


@query
def asof_snapshot(spark, sf):
    """The latest noon snapshot at or before each event: both sides in one order a day, the last snapshot carried on.

    The day before a snapshot's day holds none later, so each event looks at its own day and else at the last snapshot
    of earlier days; snapshots are few and are broadcast as such.
    """
    e = views.table(spark, sf, "events").select("event_id", "ts", F.to_date("ts").alias("d"))
    s = e.select("d").distinct().select(F.col("d").alias("sd"), (F.col("d").cast("timestamp_ntz") + F.expr("INTERVAL 12 HOURS")).alias("at"))
    s = s.withColumn("prev", F.lag("at").over(Window.orderBy("sd")))
    met = e.join(F.broadcast(s), F.col("d") == F.col("sd"))
    at = F.when(F.col("ts") >= F.col("at"), F.col("at")).otherwise(F.col("prev"))
    return met.select("event_id", F.date_format(at, "yyyy-MM-dd HH:mm:ss").alias("snapshot"))


@query
def interval_join(spark, sf):
    """Pairs within ten minutes of the same user: an equi-join on user and time bucket, neighbours included."""
    e = views.table(spark, sf, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").alias("t"), "event_type")
    bucket = F.floor(F.unix_micros("t") / 600_000_000)
    a = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("t").alias("te"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("b"))
    b = e.select(F.col("event_id").alias("near_id"), "user_id", F.col("t").alias("tn"), bucket.alias("b"))
    near = F.abs(F.unix_micros("te") - F.unix_micros("tn")) <= 600_000_000
    return a.join(b, ["user_id", "b"]).where(near & (F.col("error_id") != F.col("near_id"))).select("error_id", "near_id")


@query
def rollup_profile(spark, sf):
    return views.table(spark, sf, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"))


@query
def cube_profile(spark, sf):
    return views.table(spark, sf, "documents").join(views.table(spark, sf, "labels"), "doc_id").cube("lang", "quality").agg(F.count(F.lit(1)).alias("n"))


@query
def grouping_sets_profile(spark, sf):
    c, n, r = (views.table(spark, sf, t) for t in ("customer", "nation", "region"))
    rows = c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.groupingSets([["r_name", "n_name"], ["c_mktsegment"], []], "r_name", "n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query
def pivot_events(spark, sf):
    e = views.table(spark, sf, "events")
    return e.groupBy("user_id").pivot("event_type", ["click", "error"]).agg(F.count(F.lit(1))).na.fill(0)


@query
def session_windows(spark, sf):
    out = stream.sessions(views.table(spark, sf, "events"), "30 minutes")
    return out.select("user_id", F.col("start").cast("timestamp_ntz").cast("string").alias("start"), "n")


@query
def tumbling_degree(spark, sf):
    out = stream.windowed_degrees(views.table(spark, sf, "events"), "1 day")
    return out.select("user_id", F.to_date("start").cast("string").alias("day"), "n")


@query
def sliding_degree(spark, sf):
    out = stream.windowed_degrees(views.table(spark, sf, "events"), "1 day", "6 hours")
    return out.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query
def isolated_nodes(spark, sf):
    return C.isolated(views.g_sim(spark, sf))


@query
def topk_rank(spark, sf):
    return top_k(pagerank_next(spark, sf), "rank", 10)


@query
def topk_per_group(spark, sf):
    c, n = views.table(spark, sf, "customer"), views.table(spark, sf, "nation")
    by = c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_regionkey", F.col("n_nationkey").alias("id")).agg(F.count(F.lit(1)).alias("n"))
    return top_k_per_group(by, "n_regionkey", "n", 2)


@query
def json_props_graph(spark, sf):
    return build.from_json(views.table(spark, sf, "events"), "user_id", "props", "k")


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return {k: oracles.SQL[k] for k in QUERIES if k in oracles.SQL}


def unused() -> set[str]:
    return set(oracles.SQL) - set(QUERIES)


__all__ = ["SparkSession", "Stop", "iterate", "oracle_sql", "queries"]
