"""How far approximations and layouts are from the exact and the raw."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.operators.radius import Sketched, radius
from mvgraph.plans.layouts import raw_text_bytes
from mvgraph.sources.schema import Graph


def sketch_accuracy(s: Sketched, exact_radius: DataFrame, exact_pairs: list[float]) -> dict[str, float]:
    """Relative error of the last N(h), share of radii that are right, and how many are too large (never any)."""
    met = radius(s).withColumnRenamed("radius", "r").join(exact_radius, "id")
    hit, over, n = met.agg(F.avg((F.col("r") == F.col("radius")).cast("double")), F.count_if(F.col("r") > F.col("radius")), F.count(F.lit(1))).first()
    return {"pairs_error": s.pairs[-1] / exact_pairs[-1] - 1, "hit_rate": hit or 0.0, "over": over, "nodes": n}


def storage_ratio(g: Graph, stats: dict[str, float]) -> float:
    """Bytes of the entries as text over bytes of a layout."""
    return raw_text_bytes(g) / stats["bytes"] if stats["bytes"] else 0.0


def triangle_accuracy(approx: float, exact: float) -> float:
    return approx / exact - 1 if exact else 0.0


def speedup(base_s: float, s: float) -> float:
    return base_s / s


def timed(run) -> tuple[float, object]:
    """Seconds and the outcome of a call that ends in an action."""
    began = time.perf_counter()
    out = run()
    return time.perf_counter() - began, out


def linear_fit(x: list[float], y: list[float]) -> tuple[float, float, float]:
    """Slope, intercept and r2 of time over edges (or over 1/cores): what scale-up is judged by."""
    n, mx, my = len(x), sum(x) / len(x), sum(y) / len(y)
    sxx, sxy, syy = (sum((a - p) * (b - q) for a, b in zip(u, v, strict=True)) for u, v, p, q in ((x, x, mx, mx), (x, y, mx, my), (y, y, my, my)))
    slope = sxy / sxx if sxx else 0.0
    return slope, my - slope * mx, sxy * sxy / (sxx * syy) if sxx and syy and n > 1 else 1.0
