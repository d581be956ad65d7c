"""Codecs, effective diameter, fits: no Spark."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from mvgraph.functions import codec
from mvgraph.measure.accuracy import linear_fit
from mvgraph.operators.radius import effective_diameter
from mvgraph.plans.planner import BROADCAST_NODES, HUB, choose


@settings(max_examples=60, deadline=None)
@given(st.sets(st.integers(0, 64 * 64 - 1), min_size=1, max_size=200))
@pytest.mark.parametrize("kind", ["gamma", "gzip", "zstd", "none"])
def test_positions_come_back(kind, cells):
    p = np.array(sorted(cells))
    assert (codec.decode(codec.encode(p, kind), len(p), kind) == p).all()


def test_gamma_of_small_and_large_values():
    v = np.array([1, 1, 2, 3, 4, 7, 8, 1023, 1024, 2**31])
    assert (codec.gamma_decode(codec.gamma_encode(v), len(v)) == v).all()
    assert codec.gamma_encode(np.array([1] * 8)) == b"\xff"
    assert codec.gamma_encode(np.array([], int)) == b""


def test_effective_diameter():
    assert effective_diameter([]) == {"diameter": 0, "effective": 0, "interpolated": 0.0}
    d = effective_diameter([10.0, 50.0, 100.0])
    assert (d["diameter"], d["effective"]) == (2, 2) and d["interpolated"] == pytest.approx(1.8)


def test_join_choice():
    assert choose(10) == "broadcast"
    assert choose(BROADCAST_NODES + 1) == "shuffle_hash"
    assert choose(BROADCAST_NODES + 1, hub=HUB + 1) == "salted"


def test_linear_fit():
    assert linear_fit([1, 2, 3], [5, 7, 9]) == (2.0, 3.0, 1.0)


def test_scale_up_counts_growing_parts(spark):
    from mvgraph.measure import scale
    from mvgraph.sources.schema import Graph

    part = lambda s: Graph.of(spark.range(int(400 * s)).selectExpr("id AS src", "id * 7 % 100 AS dst"))
    points, r2 = scale.scale_up(part, (0.5, 1.0))
    assert [e for e, _ in points] == [200, 400] and all(t > 0 for _, t in points) and r2 == 1.0
    found = scale.ladder(part(0.5), 16, 1)
    assert set(found) == set(scale.LAYOUTS) and all(b > 0 and t > 0 for b, t in found.values())
