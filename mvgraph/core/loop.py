"""One round, and rounds until a stop rule says so."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.spec import Spec
from mvgraph.core.store import cut_lineage
from mvgraph.plans.planner import Arcs, place
from mvgraph.sources.schema import Graph


def step(arcs: Arcs, state: DataFrame, spec: Spec, nodes: DataFrame | None = None, senders: DataFrame | None = None) -> DataFrame:
    """New state of all nodes (those of the state, or of ``nodes`` where the update does not need the old state).

    ``arcs`` are single entries or blocks of them (``place`` with a layout): either gives the folded messages.
    """
    came = arcs.folded(senders if senders is not None else state, spec)
    base = state if spec.needs_old or nodes is None else nodes
    return base.join(came, ["id", *spec.keys], "left")


@dataclass(frozen=True)
class Stop:
    """When to end: after ``rounds``, at the first round that changes nothing, or when the change is small."""

    kind: str
    rounds: int | None = None
    tol: float = 0.0
    norm: str = "l1"

    @staticmethod
    def after(rounds: int) -> Stop:
        return Stop("rounds", rounds)

    @staticmethod
    def fixpoint(most: int | None = None) -> Stop:
        return Stop("fixpoint", most)

    @staticmethod
    def delta(tol: float, norm: str = "l1", most: int = 100) -> Stop:
        return Stop("delta", most, tol, norm)

    def change(self, names: tuple[str, ...]) -> Column:
        """Aggregate over the columns ``delta_name``."""
        parts = [F.abs(F.col(f"delta_{n}")) for n in names]
        if self.norm == "linf":
            return F.max(F.greatest(*parts, F.lit(0.0)) if len(parts) > 1 else parts[0])
        if self.norm == "l2":
            return F.sqrt(F.sum(sum((p * p for p in parts), F.lit(0.0))))
        return F.sum(sum(parts, F.lit(0.0)))


@dataclass
class Result:
    df: DataFrame
    rounds: int
    trace: list[float] = field(default_factory=list)


def iterate(graph: Graph, start: DataFrame, spec: Spec, stop: Stop, frontier: bool = True, every: int = 5, arcs: Arcs | None = None, layout: str = "raw", width: int = 64) -> Result:
    """Rounds from ``start`` (id, keys, state), each round's output the next one's input.

    The edges are placed by their join key once, as ``layout`` says: single entries, blocks of ``width``, packed blocks,
    or packed blocks of clustered nodes; the rounds' results are the same. Where messages are idempotent, only nodes that changed in the last
    round send (``frontier``). Lineage is cut each round if the stop rule or the update looks at the old state, since
    the plan would double otherwise, and each ``every`` rounds if not.
    """
    arcs = arcs or place(graph, spec, layout=layout, width=width)
    state, trace, rounds = start, [], 0
    nodes = start.select("id", *spec.keys) if spec.needs_old or spec.keys else graph.nodes
    looks = stop.kind != "rounds"
    moved: DataFrame | None = None
    while stop.rounds is None or rounds < stop.rounds:
        met = step(arcs, state, spec, nodes, moved)
        if spec.idempotent:
            settled = met.select("id", *spec.keys, *(spec.settle(n).alias(n) for n in spec.state), _differs(spec).alias("moved"))
            state = cut_lineage(settled)
            changed = state.where("moved")
            if frontier:
                moved = changed.drop("moved")
            trace.append(float(changed.count()) if looks or frontier else 0.0)
            state = state.drop("moved")
            rounds += 1
            if (looks or frontier) and not trace[-1]:
                break
            continue
        if looks:
            old = state.select("id", *spec.keys, *(F.col(n).alias(f"old_{n}") for n in spec.state))
            new = met.select("id", *spec.keys, *(spec.settle(n).alias(n) for n in spec.state))
            both = cut_lineage(new.join(old, ["id", *spec.keys], "left").select("id", *spec.keys, *spec.state, *((F.col(n) - F.coalesce(f"old_{n}", F.lit(0))).alias(f"delta_{n}") for n in spec.state)))
            trace.append(float(both.agg(stop.change(spec.state)).first()[0] or 0.0))
            state = both.select("id", *spec.keys, *spec.state)
        else:
            state = met.select("id", *spec.keys, *(spec.settle(n).alias(n) for n in spec.state))
            if (rounds + 1) % every == 0:
                state = cut_lineage(state)
        rounds += 1
        if looks and trace[-1] <= stop.tol:
            break
    return Result(state, rounds, trace)


def _differs(spec: Spec) -> Column:
    out = F.lit(False)
    for n in spec.state:
        out = out | ~F.col(n).eqNullSafe(spec.settle(n))
    return out
