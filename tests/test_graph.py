"""Methods against numpy and plain Python on small graphs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from mvgraph.core.loop import Stop, iterate
from mvgraph.core.spec import greatest_id, hops
from mvgraph.operators import components as C
from mvgraph.operators import patterns as M
from mvgraph.operators import radius as D
from mvgraph.operators.rank import pagerank, proximity
from mvgraph.plans import layouts, ordering
from mvgraph.plans.planner import place
from mvgraph.sources.schema import Graph, dense_ids
from mvgraph.spectral import products, solvers, triangles


def graph(spark, arcs, nodes=None, directed=True):
    e = spark.createDataFrame([(int(a), int(b), float(w)) for a, b, w in ((*x, 1.0)[:3] for x in arcs)], "src long, dst long, weight double")
    n = spark.createDataFrame([(int(i),) for i in nodes], "id long") if nodes is not None else None
    return Graph.of(e, n, directed)


def rows(df):
    return {r[0]: r[1] for r in df.collect()}


ARCS = [(0, 1), (1, 2), (2, 0), (2, 3), (4, 5), (6, 6)]
NODES = range(8)


def dense(arcs, n):
    m = np.zeros((n, n))
    for a, b, *w in arcs:
        m[a, b] += w[0] if w else 1.0
    return m


@pytest.mark.parametrize("dangling", ["leak", "uniform", "self"])
def test_pagerank_matches_numpy(spark, dangling):
    m = dense(ARCS, 8)
    if dangling == "self":
        m[m.sum(1) == 0] = np.eye(8)[m.sum(1) == 0]
    total = m.sum(1, keepdims=True)
    e = np.divide(m, total, out=np.zeros_like(m), where=total > 0)
    p = np.full(8, 1 / 8)
    for _ in range(4):
        lost = p[total[:, 0] == 0].sum() if dangling == "uniform" else 0.0
        p = 0.85 * (e.T @ p + lost / 8) + 0.15 / 8
    got = rows(pagerank(graph(spark, ARCS, NODES), iters=4, dangling=dangling).df)
    assert [got[i] for i in range(8)] == pytest.approx(list(p))


def test_pagerank_stops_and_empty(spark):
    out = pagerank(graph(spark, ARCS, NODES), damping=0.3, tol=1e-3)
    assert out.trace[-1] <= 1e-3 and len(out.trace) == out.rounds
    assert pagerank(graph(spark, [], [])).df.count() == 0


def test_proximity_sparse_and_dense_agree(spark):
    g = graph(spark, ARCS, NODES)
    a, b = (proximity(g, 2, iters=6, sparse=s).df.where("proximity > 0").select("id", "proximity") for s in (True, False))
    assert rows(a) == pytest.approx(rows(b))
    with pytest.raises(ValueError):
        proximity(g, 99)


def test_components_all_ways(spark):
    arcs = [*ARCS, *((10 + i, 11 + i) for i in range(5))]
    g = graph(spark, arcs, [*NODES, *range(10, 16)])
    flood, plain, star = C.components(g), C.components(g, frontier=False), C.components(g, method="contract")
    assert rows(flood.df) == rows(plain.df) == rows(star.df)
    assert rows(flood.df)[15] == 10 and rows(flood.df)[7] == 7 and rows(flood.df)[3] == 0
    assert flood.rounds == 6 and flood.trace[-1] == 0  # distance from the least id, and a round that changes nothing


def test_other_specs(spark):
    g = graph(spark, ARCS, NODES)
    start = g.nodes.select("id", F.col("id").alias("val"))
    assert rows(iterate(g, start, greatest_id(), Stop.fixpoint()).df)[0] == 3
    start = g.nodes.select("id", F.when(F.col("id") == 0, 0.0).alias("val"))
    far = rows(iterate(graph(spark, [(0, 1, 5.0), (0, 2, 1.0), (2, 1, 1.0)], [0, 1, 2]), start.where("id < 3"), hops("forward", True), Stop.fixpoint()).df)
    assert far == {0: 0.0, 1: 2.0, 2: 1.0}


def test_joins_of_a_round_agree(spark):
    g = graph(spark, ARCS, NODES)
    start = g.nodes.select("id", F.col("id").alias("val"))
    outs = [rows(iterate(g, start, greatest_id(), Stop.fixpoint(), arcs=place(g, greatest_id(), join=j)).df) for j in ("broadcast", "shuffle_hash", "salted")]
    assert outs[0] == outs[1] == outs[2]


def test_placed_edges_do_not_move_again(spark):
    g = graph(spark, ARCS, NODES)
    arcs = place(g, "forward", join="shuffle_hash")
    plan = arcs.meet(g.nodes.withColumn("val", F.lit(1.0)))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(frm") <= 1  # the state's


def test_radius_exact_and_sketch(spark):
    chain = [(i, i + 1) for i in range(6)]
    g = graph(spark, chain, range(8), False)
    exact = rows(D.radius_exact(D.distances(g)))
    assert exact == {**{i: max(i, 6 - i) for i in range(7)}, 7: 0}
    s = D.hop_sketches(g, 16)
    assert all(r <= exact[i] for i, r in rows(D.radius(s)).items())
    assert rows(D.bfs(g, 0))[6] == 6 and rows(D.bfs(g, 0))[7] is None
    assert s.pairs == sorted(s.pairs)
    hll = {(r["id"], r["hop"]): r["size"] for r in D.hop_hll(g, 2).collect()}
    assert hll[(3, 0)] == 1 and hll[(3, 1)] == 3 and hll[(3, 2)] == 5


def test_triangles_exact_and_spectral(spark):
    rng = np.random.default_rng(1)
    m = np.triu(rng.random((8, 8)) < 0.5, 1)
    arcs = np.argwhere(m)
    g = graph(spark, arcs, range(8), False)
    a = (m | m.T).astype(int)
    assert rows(triangles.triangles_exact(g)) == {i: int(x) // 2 for i, x in enumerate(np.diag(a @ a @ a))}
    e = solvers.lanczos(g.symmetrize(), 8, m=8, reorth="full")
    assert triangles.total_triangles_spectral(e) == pytest.approx(np.trace(a @ a @ a) / 6, abs=1e-4)
    values = np.linalg.eigvalsh(a.astype(float))
    assert sorted(np.abs(e.values)) == pytest.approx(sorted(np.abs(values)), abs=1e-6)


@pytest.mark.parametrize("reorth", ["selective", "full"])
def test_lanczos_pairs(spark, reorth):
    rng = np.random.default_rng(2)
    m = np.triu(rng.random((10, 10)) < 0.4, 1)
    g = graph(spark, np.argwhere(m), range(10), False).symmetrize()
    e = solvers.lanczos(g, 2, m=10, reorth=reorth)
    values = np.linalg.eigvalsh((m | m.T).astype(float))
    best = values[np.argsort(-np.abs(values))][:2]
    assert list(e.values) == pytest.approx(list(best), abs=1e-6)
    assert max(solvers.residual_norms(g, e)) < 1e-4
    assert solvers.orthogonality_loss(e.basis, e.steps) < 1e-6


def test_power_and_simultaneous(spark):
    star = graph(spark, [(0, i) for i in range(1, 10)], None, False).symmetrize()
    assert solvers.power_method(star, tol=1e-7, max_iter=20).values[0] == pytest.approx(3.0, abs=1e-4)
    two = graph(spark, [(i, j) for i in range(6) for j in range(i)] + [(10 + i, 10 + j) for i in range(4) for j in range(i)], None, False).symmetrize()
    e = solvers.simultaneous_iteration(two, 2, iters=14, shift=1.0)
    assert sorted(e.values) == pytest.approx([3.0, 5.0], abs=1e-2)


def test_products_and_their_cost(spark):
    a = spark.createDataFrame([(1, 1, 1.0), (2, 1, 1.0), (2, 2, 1.0), (3, 2, 1.0)], "row long, col long, val double")
    b = spark.createDataFrame([(1, 1, 1.0), (2, 1, 1.0), (2, 2, 1.0)], "row long, col long, val double")
    one, two = (sorted(map(tuple, f(a, b).collect())) for f in (products.two_stage, products.broadcast_product))
    assert one == two and len(one) == 5
    cost = products.product_cost(a, b)
    assert cost["two_stage"] == {"disk_read": 26, "disk_write": 24, "network": 13, "intermediate": 6}
    assert cost["broadcast"] == {"disk_read": 13, "disk_write": 11, "network": 6, "intermediate": 6}
    plan = products.broadcast_product(a, b)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan


def test_layouts_agree(spark):
    rng = np.random.default_rng(3)
    arcs = [(int(a), int(b), float(rng.integers(1, 4))) for a, b in np.argwhere(rng.random((23, 23)) < 0.2)]
    g = graph(spark, arcs, range(23))
    v = g.nodes.select("id", (F.col("id") + 1).cast("double").alias("val"))
    want = {k: dict(rows(layouts.RawLayout(g).step(v, k if k != "or" else "sum"))) for k in ("sum", "min")}
    orders = [ordering.by_degree, ordering.by_shingle, lambda g: ordering.by_partition(g, 1), lambda g: ordering.by_hub_removal(g, 0.1, 1), lambda g: ordering.by_coclusters(g, 4, 2)]
    made = [layouts.BlockLayout(g, 5), *(layouts.PackedLayout(g, 5, c) for c in ("gamma", "gzip", "zstd", "none"))]
    for x in made:
        assert rows(x.step(v)) == pytest.approx(want["sum"])
    assert rows(made[1].step(v, "min")) == pytest.approx(want["min"])
    for order in orders:
        o = order(g)
        assert sorted(r["new_id"] for r in o.collect()) == list(range(23))
        assert rows(layouts.ClusteredLayout(g, o, 5).step(v)) == pytest.approx(want["sum"])
    bits = g.nodes.select("id", F.expr("shiftleft(1L, int(pmod(id, 20)))").alias("val"))
    assert rows(layouts.BlockLayout(g, 5).step(bits, "or")) == rows(layouts.RawLayout(g).step(bits, "or"))
    assert sorted((r["src"], r["dst"]) for r in made[1].neighbours([3, 7]).collect()) == sorted((a, b) for a, b, _ in arcs if a in (3, 7))


@pytest.mark.parametrize("layout", ["block", "packed", "gzip", "clustered"])
def test_methods_on_blocks(spark, layout):
    """Rounds over blocks give what rounds over single entries give; ids may be negative and far apart."""
    rng = np.random.default_rng(5)
    far = lambda k: int(k) * 2**55 - 2**60 if k % 3 else int(k)
    arcs = [(far(a), far(b), float(rng.integers(1, 4))) for a, b in np.argwhere(rng.random((19, 19)) < 0.12)]
    g = graph(spark, arcs, map(far, range(22)))
    for dangling in ("leak", "uniform", "self"):
        want = dict(rows(pagerank(g, iters=4, dangling=dangling).df))
        assert dict(rows(pagerank(g, iters=4, dangling=dangling, layout=layout, width=5).df)) == pytest.approx(want)
    assert rows(C.components(g, layout=layout, width=5).df) == rows(C.components(g).df)
    sketch = lambda **o: sorted(tuple(r) for r in D.hop_sketches(g, 3, **o).df.select("id", "s0", "s1", "s2", "last_change").collect())
    assert sketch(layout=layout, width=5) == sketch()
    sym = g.symmetrize()
    assert solvers.lanczos(sym, 2, m=8, layout=layout, width=5, vectors=False).values == pytest.approx(solvers.lanczos(sym, 2, m=8, vectors=False).values, abs=1e-8)


def test_blocks_refuse_what_they_cannot_fold(spark):
    g = graph(spark, [(0, 1, 2.0)], range(2))
    start = g.nodes.select("id", F.lit(0.0).alias("val"))
    with pytest.raises(ValueError):
        iterate(g, start, hops("both", True), Stop.after(1), layout="packed")


def test_parts_are_capped(spark):
    g = graph(spark, [(a, b, 1.0) for a in range(12) for b in range(a)], range(12))
    o = {r["id"]: r["new_id"] for r in ordering.by_partition(g, 2, most=4).collect()}
    assert sorted(o.values()) == list(range(12))


def test_sequence_over_many_tasks(spark):
    """One group's rows are shared by all tasks; the steps are those of the whole order."""
    from mvgraph.sources import build

    e = spark.range(500).select((F.col("id") * 7 % 11).alias("node"), "id", (F.col("id") % 2 * (F.col("id") > 400).cast("int")).alias("k")).repartition(5)
    got = {(r["src"], r["dst"]): r["weight"] for r in build.from_sequence(e, "node", ["id"], F.col("k")).collect()}
    want = {}
    for k in (0, 1):
        own = [i * 7 % 11 for i in range(500) if (i % 2 if i > 400 else 0) == k]
        for p in zip(own, own[1:]):
            want[p] = want.get(p, 0) + 1
    assert got == want


def test_patterns(spark):
    hist = spark.createDataFrame([(s, int(1000 / s**2) + (400 if s == 6 else 0) + 1) for s in range(1, 12)], "size long, n_components long")
    assert [r["size"] for r in M.spikes(hist).where("is_spike").collect()] == [6]
    plot = spark.createDataFrame([(0, 5), (1, 9), (2, 3), (4, 4)], "radius int, n_nodes long")
    assert [r["radius"] for r in M.modes(plot).where("is_mode").orderBy("radius").collect()] == [1, 4]
    assert [s["gelled"] for s in M.evolution([{"eff_diam": d} for d in (2.0, 3.0, 2.5, 2.6)])] == [False, False, True, True]
    g = graph(spark, [(0, 1), (1, 2), (5, 6), (6, 7), (10, 11), (10, 12), (11, 12)], None, False)
    cc = C.components(g, method="contract").df
    shares = sorted(r["share"] for r in M.isomorphic_share(g, cc, 3).collect())
    assert shares == pytest.approx([1 / 3, 2 / 3])


def test_dense_ids(spark):
    out = sorted(map(tuple, dense_ids(spark.createDataFrame([(5,), (-3,), (10**12,), (5,)], "id long")).collect()))
    assert out == [(-3, 0), (5, 1), (10**12, 2)]


def test_slope_over_time_keeps_frequent_lines(spark, sf):
    """Component sizes over lines of any frequency, and documents alone."""
    from mvgraph import queries as Q
    from mvgraph.sources import views

    d = {r.doc_id: r.text for r in views.table(spark, sf, "documents").select("doc_id", "text").collect()}
    root = {k: k for k in d}

    def top(k):
        while root[k] != k:
            k = root[k]
        return k

    first = {}
    for k, text in d.items():
        for line in {x.strip(" ") for x in (text or "").split("\n")}:
            if len(line) >= 20:
                root[top(k)] = top(first.setdefault(line, k))
    sizes = {}
    for k in d:
        sizes[top(k)] = sizes.get(top(k), 0) + 1
    want = M.power_law(spark.createDataFrame([(s, sum(n == s for n in sizes.values())) for s in set(sizes.values())], M.component_sizes(spark.createDataFrame([(1, 1)], "id long, component long")).schema)).first()
    got = Q.slope_over_time(spark, sf).where("snapshot = 100").first()
    assert (got.slope, got.r2) == pytest.approx((want.slope, want.r2))


def test_radius_plots_above_the_limit_of_exact_distances(spark, sf, monkeypatch):
    from mvgraph import queries as Q

    exact = {r.radius: r.n_nodes for r in Q.radius_plot(spark, sf).collect()}
    monkeypatch.setattr(D, "EXACT_NODES", 5)
    with pytest.raises(ValueError):
        Q.radius_plot(spark, sf)
    plot = {r.radius: r.n_nodes for r in Q.radius_plot_sketch(spark, sf).collect()}
    assert sum(plot.values()) == sum(exact.values()) and max(plot) <= max(exact)
    assert Q.areas_sketch(spark, sf).count() == sum(plot.values())


def test_exact_radii_without_a_row_a_pair(spark, sf, monkeypatch):
    """Exact radii where ``distances`` refuses: components of several sizes, a node alone, hop counts of a path."""
    from mvgraph import queries as Q

    want = {r.radius: r.n_nodes for r in Q.M.radius_plot(D.radius_exact(D.distances(Q.views.g_copy(spark, sf)))).collect()}
    monkeypatch.setattr(D, "EXACT_NODES", 20)  # 400 pairs
    with pytest.raises(ValueError):
        D.distances(Q.views.g_copy(spark, sf))
    assert {r.radius: r.n_nodes for r in Q.radius_plot(spark, sf).collect()} == want
    assert {r.area for r in Q.areas(spark, sf).collect()} <= {"core", "whisker", "outsider"}
    path = spark.createDataFrame([(i, i + 1) for i in range(6)] + [(10, 11), (11, 12), (12, 10)], "src long, dst long")
    nodes = spark.createDataFrame([(i,) for i in [*range(7), 10, 11, 12, 20]], "id long")
    got = {r.id: r.radius for r in D.exact_radii(Graph.of(path, nodes, directed=False)).collect()}
    assert got == {0: 6, 1: 5, 2: 4, 3: 3, 4: 4, 5: 5, 6: 6, 10: 1, 11: 1, 12: 1, 20: 0}


def test_whole_label_spectrum(spark, sf):
    from mvgraph import queries as Q
    from mvgraph.sources import views

    sizes = [r["count"] for r in views.table(spark, sf, "embeddings").groupBy("label").count().collect()]
    assert Q.triangles_spectral_label_all(spark, sf).first().total == pytest.approx(sum((n - 1) ** 3 for n in sizes) / 6, abs=0.1)


def test_tensor_components(spark):
    """Two planted blocks over time come back; the fit is that of the dense tensor."""
    from mvgraph.spectral import tensor

    x = np.zeros((9, 8, 6))
    x[:4, :3, :3] = 2.0
    x[5:, 4:, 3:] = 5.0
    cells = [(int(a), int(b), int(c), float(x[a, b, c])) for a, b, c in np.argwhere(x)]
    got = tensor.decompose(spark.createDataFrame(cells, "src long, dst long, at long, val double"), 2, 6)
    f = {m: {r["id"]: np.array(r["vec"]) for r in d.collect()} for m, d in got.factors.items()}
    back = np.array([[[float((got.weights * f["src"].get(a, 0) * f["dst"].get(b, 0) * f["at"].get(c, 0)).sum()) for c in range(6)] for b in range(8)] for a in range(9)])
    assert got.fit == pytest.approx(1 - ((x - back) ** 2).sum() / (x**2).sum(), abs=1e-6) and got.fit > 0.999
    assert got.weights == pytest.approx([5 * (4 * 4 * 3) ** 0.5, 2 * (4 * 3 * 3) ** 0.5], rel=1e-2)


def test_exact_pairs_in_several_parts(spark, monkeypatch):
    """N(h) of bits equals that of the table of distances, with one word a row, so that roots fill several rows."""
    monkeypatch.setattr(D, "WORDS", 1)
    g = graph(spark, [*((i, i + 1) for i in range(68)), (0, 40), (80, 81)], [*range(70), 80, 81], False)
    want = [float(r["pairs"]) for r in sorted(D.neighbourhood(D.distances(g)).collect())]
    assert D.exact_pairs(g) == want and want[-1] == 69**2 + 1 + 4
    assert D.exact_pairs(graph(spark, [], [], False)) == [0.0]


def test_state_of_many_rows_a_node_is_not_broadcast(spark, monkeypatch):
    """Queries and roots multiply the rows of a round's state; ``place`` counts them."""
    from mvgraph.operators import rank
    from mvgraph.plans import planner

    monkeypatch.setattr(planner, "BROADCAST_NODES", 10)
    placed = []
    for module in (D, rank):
        monkeypatch.setattr(module, "place", lambda *a, **k: placed.append(place(*a, **k)) or placed[-1])
    g = graph(spark, ARCS, NODES)
    seeds = g.nodes.select(F.col("id").alias("query"), "id", F.lit(1.0).alias("mass"))
    want = {(q, r["id"]): r["proximity"] for q in range(8) for r in proximity(g, q, iters=2).df.collect()}
    assert placed[-1].join == "broadcast"
    got = {(r["query"], r["id"]): r["proximity"] for r in proximity(g, seeds, iters=2).df.collect()}
    assert got == pytest.approx(want) and placed[-1].join == "shuffle_hash"
    assert D.distances(g).count() == 4 * 4 + 2 * 2 + 1 + 1 and placed[-1].join == "shuffle_hash"


def label_graphs(spark):
    """Cliques of 7, 5, 4 and 1 nodes with two nodes alone, in the linear form and as a table of edges."""
    heads = [(10 * h + i, 10 * h) for h, n in ((0, 7), (1, 5), (2, 4), (3, 1)) for i in range(n)]
    g = graph(spark, [(a, b) for a, h in heads for b, k in heads if h == k and a < b], [*(i for i, _ in heads), 90, 91], False).symmetrize()
    return Graph(g.edges.where(F.raise_error(F.lit("edges were read")).isNull()), g.nodes, False, spark.createDataFrame(heads, "id long, head long")), g


def test_solvers_on_cliques_without_their_edges(spark):
    cliques, edges = label_graphs(spark)
    for layout in ("raw", "packed"):
        e = solvers.lanczos(cliques, 3, m=8, layout=layout, width=5)
        assert list(e.values) == pytest.approx([6.0, 4.0, 3.0], abs=1e-8)
    assert max(solvers.residual_norms(edges, e)) < 1e-6
    near = lambda g: sorted((r.size, r.density, r.kind) for r in M.near_cliques(g, e).collect())
    assert near(cliques) == near(edges) == [(4, 1.0, "near-clique"), (5, 1.0, "near-clique"), (7, 1.0, "near-clique")]
    assert cliques.greatest_weight() == edges.greatest_weight() == 6.0
    assert solvers.simultaneous_iteration(cliques, 2, iters=30).values == pytest.approx([6.0, 4.0], abs=1e-4)


def test_label_pairs_are_not_gathered(spark):
    """Pairs of one label and of several, nulls and repeated rows; no shuffle comes after the pairs are made."""
    from mvgraph.sources import build

    held = [(i, i % 3) for i in range(120)] + [(i, 7) for i in range(0, 120, 4)] + [(5, 2), (None, 1), (8, None)]
    got = build.from_label(spark.createDataFrame(held, "v long, label long"), "v", "label")
    of = {}
    for v, label in held:
        of.setdefault(v, set()).add(label)
    want = sorted((a, b, 1.0) for a in range(120) for b in range(a + 1, 120) if (of[a] & of[b]) - {None})
    assert sorted(map(tuple, got.collect())) == want
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan[: plan.index("Generate")]


def test_polished_pairs_lose_what_rounding_left(spark):
    cliques, edges = label_graphs(spark)
    e = solvers.lanczos(cliques, 3, m=8)
    rough = e.vectors.select("id", F.transform("vec", lambda x: x + 1e-4 * F.sin("id")).alias("vec"))
    before = solvers.Eigen(e.values, rough, e.steps)
    after = solvers.polished(cliques, before)
    assert list(after.values) == pytest.approx([6.0, 4.0, 3.0], abs=1e-6)
    assert max(solvers.residual_norms(edges, after)) < max(solvers.residual_norms(edges, before)) / 5


def test_power_and_simultaneous_where_eigenvalues_are_close(spark):
    """Cliques of 40, 39 and 38 nodes: plain powers gain 2 % a round."""
    heads = [(100 * h + i, 100 * h) for h, n in enumerate((40, 39, 38, 12)) for i in range(n)]
    e = spark.createDataFrame([], "src long, dst long, weight double")
    g = Graph(e, spark.createDataFrame(heads, "id long, head long").select("id"), False, spark.createDataFrame(heads, "id long, head long"))
    one = solvers.power_method(g, tol=1e-10, max_iter=25)
    assert one.values[0] == pytest.approx(39.0, abs=1e-6) and one.steps < 25
    assert rows(one.vectors.where("vec[0] > 0.1").selectExpr("id div 100 AS h", "1").distinct()) == {0: 1}
    assert list(solvers.simultaneous_iteration(g, 2, iters=25).values) == pytest.approx([39.0, 38.0], abs=1e-6)


def test_triangles_and_degrees_of_cliques_without_their_edges(spark):
    cliques, edges = label_graphs(spark)
    assert rows(triangles.triangles_exact(cliques)) == rows(triangles.triangles_exact(edges))
    both = [sorted(map(tuple, C.degrees(g).collect())) for g in (cliques, edges)]
    assert both[0] == both[1]


def test_size_estimates_do_not_grow_over_rounds(spark):
    from mvgraph.core.store import SIZE_BITS

    cliques, _ = label_graphs(spark)
    e = solvers.power_method(cliques, tol=0.0, max_iter=12)
    assert e.values[0] == pytest.approx(6.0, abs=1e-2)
    assert e.vectors._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().bit_length() <= 8 * SIZE_BITS


def test_distances_of_many_small_components(spark, monkeypatch):
    """The limit of exact distances is one of pairs in reach, not of nodes."""
    monkeypatch.setattr(D, "EXACT_NODES", 9)
    g = graph(spark, [(3 * k + i, 3 * k + i + 1) for k in range(8) for i in range(2)], range(24), False)
    assert rows(D.radius_exact(D.distances(g))) == {3 * k + i: 1 if i == 1 else 2 for k in range(8) for i in range(3)}
    with pytest.raises(ValueError):
        D.distances(graph(spark, [(i, i + 1) for i in range(9)], range(10), False))


def test_communities_of_many_nodes(spark):
    """Scores of a community of 900 nodes are 1/30 each: small as such, but the largest of their axis."""
    two = spark.range(1000).select("id", F.array(F.when(F.col("id") < 900, 1 / 30).otherwise(1e-9), F.when(F.col("id") >= 950, 50**-0.5).otherwise(0.0)).alias("vec"))
    got = solvers.communities(solvers.Eigen(np.array([899.0, 49.0]), two, 1), 0.05).groupBy("community").count()
    assert rows(got) == {0: 900, 1: 50, None: 50}


def cliques_of(spark, sizes):
    """The cliques of some sizes, from node 100 * their number on."""
    heads = spark.createDataFrame([(100 * h + i, 100 * h) for h, n in enumerate(sizes) for i in range(n)], "id long, head long")
    return Graph(spark.createDataFrame([], "src long, dst long, weight double"), heads.select("id"), False, heads)


@pytest.mark.parametrize("layout", ["raw", "packed"])
def test_repeated_eigenvalues_of_cliques(spark, layout):
    """Cliques of one size: each has its own eigenvector, in the order of a key."""
    g = cliques_of(spark, (12, 9, 12, 7, 5))
    key = g.cliques.select("id", (-F.col("head")).alias("key"))
    e = solvers.lanczos(g, 3, m=13, layout=layout, ties=key)
    assert list(e.values) == pytest.approx([11.0, 11.0, 8.0], abs=1e-8)
    got = {tuple(r) for r in e.vectors.selectExpr("id div 100 AS h", "transform(vec, x -> round(abs(x), 6)) AS v").distinct().selectExpr("h", "v[0]", "v[1]", "v[2]").collect()}
    a, b = round(12**-0.5, 6), round(1 / 3, 6)
    assert got == {(2, a, 0.0, 0.0), (0, 0.0, a, 0.0), (1, 0.0, 0.0, b), (3, 0.0, 0.0, 0.0), (4, 0.0, 0.0, 0.0)}
    assert sorted((r.size, r.density) for r in M.near_cliques(g, e).collect()) == [(9, 1.0), (12, 1.0), (12, 1.0)]


def test_rounds_take_few_jobs(spark):
    g, jobs = cliques_of(spark, (12, 10, 8, 6, 4)), []
    tracker, sc = spark.sparkContext.statusTracker(), spark.sparkContext
    for m in (2, 4):
        sc.setJobGroup(f"rounds {m}", "")
        solvers.lanczos(g, 2, m=m, reorth="none", vectors=False, restarts=0)
        jobs.append(len(tracker.getJobIdsForGroup(f"rounds {m}")))
    sc._jsc.clearJobGroup()
    assert jobs[1] - jobs[0] <= 2 * 6  # two rounds: a product with its sums, one aggregation, each with the jobs of its stages


def test_noise_does_not_mix_cliques_of_like_sizes(spark):
    """Two cliques of 12 and one of 11 with edges across: the vectors of all three are mixed, the turned axes are not."""
    sizes = (12, 12, 11)
    edges = [(100 * h + i, 100 * h + j) for h, n in enumerate(sizes) for i in range(n) for j in range(i)] + [(i, 100 + (5 * i) % 12) for i in range(8)] + [(100 + i, 200 + (3 * i) % 11) for i in range(6)]
    e = solvers.lanczos(graph(spark, edges, None, False).symmetrize(False), 3)
    assert M.spoke_members(e).where("axis = 0").selectExpr("id div 100").distinct().count() > 1
    held = rows(M.spoke_members(solvers.turned(e)).groupBy("axis").agg(F.min(F.expr("id div 100 * 1000 + id % 100")).alias("a"), F.count("id").alias("n")).selectExpr("a div 1000", "n"))
    assert held == {0: 12, 1: 12, 2: 11}


def test_spectral_triangles_of_all_labels(spark, sf):
    """The query sums over the cliques of all labels, not of the five largest."""
    from mvgraph import queries as Q
    from mvgraph.sources import views

    sizes = [r["count"] for r in views.table(spark, sf, "embeddings").groupBy("label").count().collect()]
    assert len(sizes) > 5
    assert Q.triangles_spectral_label(spark, sf).first().total == pytest.approx(sum((n - 1) ** 3 for n in sizes) / 6, abs=0.1)


def eccentricities(n, edges):
    near, out = {i: set() for i in range(n)}, {}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    for r in range(n):
        dist, front = {r: 0}, [r]
        while front:
            front = [b for b in {b for a in front for b in near[a]} if b not in dist and not dist.update({b: dist[front[0]] + 1})]
        out[r] = max(dist.values())
    return out


def test_exact_radii_of_more_pairs_than_words(spark, monkeypatch):
    """A component of more pairs than 64 times those of ``distances`` has exact radii all the same, few roots a round included."""
    n = 60
    edges = [(i // 3, i) for i in range(1, 40)] + [(39, 40), (40, 41), (2, 42), (2, 43), (3, 42), (3, 43), (50, 51), (51, 52), (52, 50), (54, 55), (5, 5)]
    g = graph(spark, edges, range(n), False)
    monkeypatch.setattr(D, "EXACT_NODES", 8)
    monkeypatch.setattr(D, "WORDS", 1)
    monkeypatch.setattr(D, "SLOTS", 12)
    monkeypatch.setattr(D, "BUSY", 6)
    assert rows(D.exact_radii(g)) == eccentricities(n, edges)
    with pytest.raises(ValueError):
        D.exact_radii(graph(spark, [], range(65), False))
    monkeypatch.setattr(D, "EXACT_NODES", 9)  # 81 rows; 5,184 words held fewer than the star's pairs
    star = graph(spark, [(0, i) for i in range(1, 80)], range(80), False)
    assert rows(D.exact_radii(star)) == {0: 1} | dict.fromkeys(range(1, 80), 2)


def test_walks_of_many_queries_shuffle_no_messages(spark, monkeypatch):
    from mvgraph.operators import rank

    g = graph(spark, [*((i, (i * 7 + 1) % 40) for i in range(40)), *((i, i // 2) for i in range(1, 40)), (50, 51)], None)
    seeds = spark.createDataFrame([(0, 0, 1.0), (1, 5, 2.0), (1, 6, 1.0), (2, 50, 1.0)], "query long, id long, mass double")
    monkeypatch.setattr(rank, "STRETCH", 9)
    out = rank.proximity(g, seeds, iters=6, local=True).df
    assert "MapInArrow" in out._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(rank, "LOCAL_ARCS", 0)
    want = {(r.query, r.id): r.proximity for r in rank.proximity(g, seeds, iters=6, local=True).df.collect()}
    assert {(r.query, r.id): r.proximity for r in out.collect()} == pytest.approx(want)
