"""Seconds of a round: by layout, apart from building it, and over growing parts of a graph."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.core.spec import PLAIN
from mvgraph.core.store import cut_lineage, drop_stored
from mvgraph.measure.accuracy import linear_fit, timed
from mvgraph.plans.planner import place
from mvgraph.sources.schema import Graph

LAYOUTS = ("raw", "block", "packed", "clustered")


def _run(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def rounds(g: Graph, layout: str, width: int, times: int = 3) -> tuple[float, float]:
    """(seconds to build, least seconds of a round of the plain product)."""
    state = cut_lineage(g.nodes.select("id", F.lit(1.0).alias("val")))
    build, arcs = timed(lambda: place(g, PLAIN, layout=layout, width=width))
    took = [timed(lambda: _run(arcs.folded(state, PLAIN)))[0] for _ in range(times)]
    drop_stored(state)
    return build, min(took)


def ladder(g: Graph, width: int = 256, times: int = 3, layouts: tuple[str, ...] = LAYOUTS) -> dict[str, tuple[float, float]]:
    """Build and round of each layout, on one graph."""
    return {x: rounds(g, x, width, times) for x in layouts}


def scale_up(part: Callable[[float], Graph], shares: tuple[float, ...] = (0.25, 0.5, 0.75, 1.0), layout: str = "raw", width: int = 256) -> tuple[list[tuple[int, float]], float]:
    """(edges, seconds of a round) of growing parts of a graph, and the r2 of the line through them."""
    points = []
    for s in shares:
        g = part(s)
        g = Graph(cut_lineage(g.edges), cut_lineage(g.nodes), g.directed)
        points.append((g.edges.count(), rounds(g, layout, width)[1]))
    return points, linear_fit([float(e) for e, _ in points], [t for _, t in points])[2]
