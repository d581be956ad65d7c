"""What a round does: message along an entry, fold at a node, update of its state. All three are column expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Spec:
    """One method on the iterated step.

    ``state``: names of the value columns of a node. ``message``, ``fold``, ``settle`` give a column for each of them:
    message(name, weight) of the sender's state; fold(name, column) an aggregate of messages; settle(name) of the
    columns ``name`` (old state) and ``new_name`` (folded, null where nothing came in). ``flow``: ``forward`` sends
    along edges, ``backward`` against them, ``both`` either way. ``idempotent``: repeated messages change nothing, so
    that nodes whose state stands may stay silent. ``keys``: columns besides id that a state belongs to.
    """

    name: str
    state: tuple[str, ...]
    message: Callable[[str, Column], Column]
    fold: Callable[[str, Column], Column]
    settle: Callable[[str], Column]
    flow: str = "forward"
    idempotent: bool = False
    uses_weight: bool = True
    needs_old: bool = False
    keys: tuple[str, ...] = ()
    #: How blocks of entries fold this method, if they can: the kind of fold (``layouts.FOLDS``; sums weigh by the entry), and
    #: what a sender puts in for a state column before it.
    block: tuple[str, Callable[[str], Column]] | None = None


def folded(name: str, identity) -> Column:
    """What came in, or the fold of nothing."""
    return F.coalesce(F.col(f"new_{name}"), identity if isinstance(identity, Column) else F.lit(identity))


#: The plain product: each output entry sums products along its row.
PLAIN = Spec("product", ("val",), lambda n, w: w * F.col(n), lambda n, c: F.sum(c), lambda n: folded(n, 0.0), block=("sum", F.col))


def least_id(flow: str = "both") -> Spec:
    """Least value in reach floods."""
    return Spec("least", ("val",), lambda n, w: F.col(n), lambda n, c: F.min(c), lambda n: F.least(F.col(n), F.col(f"new_{n}")), flow, True, False, True, block=("min", F.col))


def greatest_id(flow: str = "both") -> Spec:
    return Spec("greatest", ("val",), lambda n, w: F.col(n), lambda n, c: F.max(c), lambda n: F.greatest(F.col(n), F.col(f"new_{n}")), flow, True, False, True, block=("max", F.col))


def hops(flow: str = "both", weighted: bool = False) -> Spec:
    """Length of the shortest path from nodes that start at 0; null is unreached."""
    return Spec("hops", ("val",), lambda n, w: F.col(n) + (w if weighted else 1), lambda n, c: F.min(c), lambda n: F.least(F.col(n), F.col(f"new_{n}")), flow, True, weighted, True, block=None if weighted else ("min", lambda n: F.col(n) + 1))


def bits(names: tuple[str, ...], flow: str = "backward") -> Spec:
    """Union of neighbours' bit strings."""
    return Spec("bits", names, lambda n, w: F.col(n), lambda n, c: F.bit_or(c), lambda n: F.coalesce(F.col(n).bitwiseOR(F.col(f"new_{n}")), F.col(n)), flow, True, False, True, block=("or", F.col))


def tally(flow: str = "forward") -> Spec:
    """Number of entries in each row."""
    return Spec("tally", ("val",), lambda n, w: F.lit(1), lambda n, c: F.sum(c), lambda n: folded(n, 0), flow, uses_weight=False, block=("sum", lambda n: F.lit(1.0)))
