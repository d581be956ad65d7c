"""Patterns and anomalies: component sizes and spikes, radius plots and areas, spokes and near-cliques, triangle outliers.

Histograms have at most as many rows as there are sizes, radii or degrees; windows without a partition run over those only.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage
from mvgraph.operators.components import components, degrees
from mvgraph.sources.schema import Graph
from mvgraph.spectral.solvers import Eigen


def component_sizes(cc: DataFrame) -> DataFrame:
    """(size, n_components)."""
    return cc.groupBy("component").agg(F.count(F.lit(1)).alias("size")).groupBy("size").agg(F.count(F.lit(1)).alias("n_components"))


def giant_component(cc: DataFrame) -> DataFrame:
    """One row (component, size, share): the largest, the least id on ties."""
    sizes = cc.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    one = sizes.agg(F.max_by("component", F.struct("size", -F.col("component"))).alias("component"), F.max("size").alias("size"), F.sum("size").alias("n"))
    return one.where("component IS NOT NULL").select("component", "size", (F.col("size") / F.col("n")).alias("share"))


def power_law(hist: DataFrame, without_largest: bool = True, log_bins: bool = False, size: str = "size", count: str = "n_components") -> DataFrame:
    """One row (slope, intercept, r2) of the line through ln count over ln size; ``log_bins`` sums counts by powers of two first."""
    h = hist.where(F.col(size) < hist.agg(F.max(size).alias("m")).first()["m"]) if without_largest and not hist.isEmpty() else hist
    if log_bins:
        bin_ = F.floor(F.log2(size))
        h = h.groupBy(bin_.alias("b")).agg((F.sum(count) / F.pow(F.lit(2.0), "b")).alias(count)).select(F.pow(F.lit(2.0), F.col("b") + 0.5).alias(size), count)
    x, y = F.ln(size), F.ln(count)
    return h.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def spikes(hist: DataFrame, z: float = 3.0, reach: int = 3, size: str = "size", count: str = "n_components") -> DataFrame:
    """(size, count, expected, log_ratio, is_spike): counts far above the ``reach`` populated sizes on either side.

    ``expected`` is the median of those neighbours' counts, scaled along the power law between the sizes; the distance
    is measured in median absolute deviations over all sizes, at least a factor of two.
    """
    fit = power_law(hist, True, False, size, count).first()
    slope = fit["slope"] if fit and fit["slope"] is not None and math.isfinite(fit["slope"]) else 0.0
    level = F.ln(count) - slope * F.ln(size)
    w = Window.orderBy(size)
    h = hist.withColumn("level", level)
    near = F.concat(F.collect_list("level").over(w.rowsBetween(-reach, -1)), F.collect_list("level").over(w.rowsBetween(1, reach)))
    h = h.withColumn("near", F.array_sort(near))
    k = F.size("near")
    mid = F.when(k > 0, (F.get("near", F.floor((k - 1) / 2).cast("int")) + F.get("near", F.floor(k / 2).cast("int"))) / 2)
    h = cut_lineage(h.withColumn("log_ratio", F.col("level") - F.coalesce(mid, F.col("level"))))
    mad = h.agg(F.median(F.abs("log_ratio")).alias("m")).first()["m"] or 0.0
    least = max(math.log(2), z * 1.4826 * mad)
    return h.select(size, count, F.exp(F.ln(count) - F.col("log_ratio")).alias("expected"), "log_ratio", (F.col("log_ratio") > least).alias("is_spike"))


def isomorphic_share(g: Graph, cc: DataFrame, size: int | None = None, rounds: int = 2) -> DataFrame:
    """(size, signature, n, share): components of each size (of one, if given) by an invariant; components of one shape share it.

    The invariant is the sorted list of node colours: degrees, refined ``rounds`` times by the neighbours' colours.
    """
    sized = cc.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    own = cut_lineage(cc.join(sized if size is None else sized.where(F.col("size") == size), "component"))
    e = g.symmetrize(False).edges.select("src", "dst")
    e = cut_lineage(e.join(own.select(F.col("id").alias("src")), "src", "left_semi"))
    colour = cut_lineage(own.select("id").join(e.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("c")), "id", "left").select("id", F.coalesce("c", F.lit(0)).cast("long").alias("c")))
    for _ in range(rounds):
        met = e.join(colour.withColumnRenamed("id", "dst"), "dst").groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("c")).alias("near"))
        colour = cut_lineage(colour.join(met, "id", "left").select("id", F.xxhash64("c", F.coalesce("near", F.array().cast("array<bigint>"))).alias("c")))
    sig = own.join(colour, "id").groupBy("size", "component").agg(F.xxhash64(F.array_sort(F.collect_list("c"))).alias("signature"))
    by = cut_lineage(sig.groupBy("size", "signature").agg(F.count(F.lit(1)).alias("n")))
    return by.join(by.groupBy("size").agg(F.sum("n").alias("all")), "size").select("size", "signature", "n", (F.col("n") / F.col("all")).alias("share"))


def attribute_share(cc: DataFrame, attributes: DataFrame, size: int | None, attribute: str) -> DataFrame:
    """(size, attribute, n, share) over the nodes of components of each size (of one, if given); attributes (id, attribute)."""
    sized = cc.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    rows = cc.join(sized if size is None else sized.where(F.col("size") == size), "component").join(attributes.select("id", attribute), "id", "left")
    by = cut_lineage(rows.groupBy("size", attribute).agg(F.count(F.lit(1)).alias("n")))
    return by.join(by.groupBy("size").agg(F.sum("n").alias("all")), "size").select("size", attribute, "n", (F.col("n") / F.col("all")).alias("share"))


def slope_over_time(snapshots: list[tuple[object, Graph]], counted: str = "true") -> list[tuple[object, float | None, float | None]]:
    """(snapshot, slope, r2) of the component sizes of each, in nodes for which the condition ``counted`` holds."""
    out = []
    for name, g in snapshots:
        row = power_law(cut_lineage(component_sizes(components(g, method="contract").df.where(counted)))).first()
        out.append((name, row["slope"], row["r2"]))
    return out


def radius_plot(radius: DataFrame) -> DataFrame:
    """(radius, n_nodes)."""
    return radius.groupBy("radius").agg(F.count(F.lit(1)).alias("n_nodes"))


def modes(plot: DataFrame) -> DataFrame:
    """(radius, n_nodes, is_mode): counts above the one before and not below the one after, missing radii counting as 0."""
    w = Window.orderBy("radius")
    before = F.when(F.lag("radius").over(w) == F.col("radius") - 1, F.lag("n_nodes").over(w)).otherwise(0)
    after = F.when(F.lead("radius").over(w) == F.col("radius") + 1, F.lead("n_nodes").over(w)).otherwise(0)
    return plot.select("radius", "n_nodes", ((F.col("n_nodes") > before) & (F.col("n_nodes") >= after)).alias("is_mode"))


def areas(cc: DataFrame, radius: DataFrame, cut: int | None = None) -> DataFrame:
    """(id, area): ``outsider`` beyond the largest component; inside it ``core`` up to radius ``cut``, else ``whisker``.

    Without ``cut`` it is the most frequent radius inside the largest component (the least on ties).
    """
    top = giant_component(cc).select("component", F.lit(True).alias("in_giant"))
    rows = cut_lineage(cc.join(F.broadcast(top), "component", "left").join(radius, "id").select("id", F.coalesce("in_giant", F.lit(False)).alias("in_giant"), "radius"))
    if cut is None:
        by = rows.where("in_giant").groupBy("radius").agg(F.count(F.lit(1)).alias("n"))
        cut = by.agg(F.max_by("radius", F.struct("n", -F.col("radius"))).alias("r")).first()["r"] or 0
    return rows.select("id", F.when(~F.col("in_giant"), "outsider").when(F.col("radius") <= cut, "core").otherwise("whisker").alias("area"))


def area_profile(area: DataFrame, deg: DataFrame) -> DataFrame:
    """(area, n, avg_deg, share_top): mean degree, and the share of the area's nodes in the top tenth of degrees."""
    rows = cut_lineage(area.join(deg.select("id", "deg"), "id"))
    top = rows.agg(F.percentile("deg", F.lit(0.9)).alias("p")).first()["p"]
    return rows.groupBy("area").agg(F.count(F.lit(1)).alias("n"), F.avg("deg").alias("avg_deg"), F.avg((F.col("deg") > F.lit(top)).cast("double")).alias("share_top"))


def evolution(series: list[dict]) -> list[dict]:
    """Snapshots (each with eff_diam, gcc_share) marked ``gelled`` from the first at which the effective diameter turned down on."""
    peak, gelled, out = -1.0, False, []
    for s in series:
        gelled = gelled or s["eff_diam"] < peak
        peak = max(peak, s["eff_diam"])
        out.append(s | {"gelled": gelled})
    return out


def ee_plot(e: Eigen, i: int, j: int) -> DataFrame:
    """(id, x, y): entries of two eigenvectors."""
    return e.vectors.select("id", F.get("vec", F.lit(i)).alias("x"), F.get("vec", F.lit(j)).alias("y"))


def eigenspokes(e: Eigen, least: float = 1e-6, degrees_off: float = 10.0) -> DataFrame:
    """(i, j, spoke_score): of the nodes with weight on two eigenvectors, the share within ``degrees_off`` of an axis."""
    k = len(e.values)
    out = None
    for i in range(k):
        for j in range(i + 1, k):
            p = ee_plot(e, i, j).where((F.abs("x") > least) | (F.abs("y") > least))
            angle = F.degrees(F.atan2(F.least(F.abs("x"), F.abs("y")), F.greatest(F.abs("x"), F.abs("y"))))
            one = p.agg(F.avg((angle <= degrees_off).cast("double")).alias("spoke_score")).select(F.lit(i).alias("i"), F.lit(j).alias("j"), "spoke_score")
            out = one if out is None else out.union(one)
    return out


def spoke_members(e: Eigen, top: int | None = None, share: float = 0.5) -> DataFrame:
    """(axis, id, score): for each eigenvector the nodes whose score is at least ``share`` of the largest (``top`` of them at most)."""
    scored = e.vectors.select("id", F.posexplode("vec").alias("axis", "score"))
    best = scored.groupBy("axis").agg(F.max(F.abs("score")).alias("m"))
    held = scored.join(F.broadcast(best), "axis").where(F.abs("score") >= share * F.col("m"))
    if top is not None:
        held = held.withColumn("r", F.row_number().over(Window.partitionBy("axis").orderBy(F.desc(F.abs("score")), "id"))).where(F.col("r") <= top)
    return held.select("axis", "id", "score")


def near_cliques(g: Graph, e: Eigen, top: int | None = None, share: float = 0.5) -> DataFrame:
    """(axis, size, density, kind) of the ``spoke_members`` of each eigenvector.

    ``density`` is that of the part they induce; ``kind`` tells a near-clique from a bipartite core, whose edges join
    scores of opposite signs.
    """
    held = cut_lineage(spoke_members(e, top, share))
    if g.cliques is not None:  # pairs of one clique, counted by its members of each sign
        of = held.join(g.cliques, "id").groupBy("axis", "head").agg(F.count(F.lit(1)).alias("k"), F.count_if(F.col("score") > 0).alias("up"), F.count_if(F.col("score") < 0).alias("down"))
        inner = of.groupBy("axis").agg(F.sum(F.expr("k * (k - 1) div 2")).alias("m"), F.sum(F.col("up") * F.col("down")).alias("x")).where("m > 0").select("axis", "m", (F.col("x") / F.col("m")).alias("across"))
    else:
        edges = cut_lineage(g.edges.where("src < dst").select("src", "dst"))
        a, b = (held.select("axis", F.col("id").alias(c), F.col("score").alias(f"s{c}")) for c in ("src", "dst"))
        inner = edges.join(a, "src").join(b, ["axis", "dst"]).groupBy("axis").agg(F.count(F.lit(1)).alias("m"), F.avg((F.col("ssrc") * F.col("sdst") < 0).cast("double")).alias("across"))
    size = held.groupBy("axis").agg(F.count(F.lit(1)).alias("size"))
    density = F.when(F.col("size") > 1, 2.0 * F.coalesce("m", F.lit(0)) / (F.col("size") * (F.col("size") - 1))).otherwise(0.0)
    return size.join(inner, "axis", "left").select("axis", "size", density.alias("density"), F.when(F.col("across") > 0.5, "bipartite core").otherwise("near-clique").alias("kind"))


def degree_triangle_outliers(g: Graph, triangles: DataFrame) -> DataFrame:
    """(id, degree, triangles, ratio, residual) of nodes with triangles: ``ratio`` triangles to possible ones (null where there can be none); ``residual`` the distance above the line through ln triangles over ln degree."""
    deg = degrees(g.symmetrize(False)).select("id", F.col("out_deg").alias("degree"))
    rows = cut_lineage(deg.join(triangles, "id").where("triangles > 0"))
    fit = rows.agg(F.regr_slope(F.ln("triangles"), F.ln("degree")).alias("a"), F.regr_intercept(F.ln("triangles"), F.ln("degree")).alias("b")).first()
    a, b = fit["a"] or 0.0, fit["b"] or 0.0
    return rows.select("id", "degree", "triangles", F.try_divide(2.0 * F.col("triangles"), F.col("degree") * (F.col("degree") - 1)).alias("ratio"), (F.ln("triangles") - a * F.ln("degree") - b).alias("residual"))


def clustering_coefficient(g: Graph, triangles: DataFrame) -> DataFrame:
    """(id, coefficient): triangles to pairs of neighbours; 0 below two neighbours."""
    deg = degrees(g.symmetrize(False)).select("id", F.col("out_deg").alias("d"))
    return deg.join(triangles, "id").select("id", F.when(F.col("d") > 1, 2.0 * F.col("triangles") / (F.col("d") * (F.col("d") - 1))).otherwise(0.0).alias("coefficient"))


def log_bins(df: DataFrame, value: str, base: float = 2.0) -> DataFrame:
    """(bin, low, n): counts in bins that grow by ``base``, for plots."""
    b = F.floor(F.ln(value) / math.log(base))
    return df.where(F.col(value) > 0).groupBy(b.alias("bin")).agg(F.count(F.lit(1)).alias("n")).withColumn("low", F.pow(F.lit(base), "bin"))
