"""Top eigenpairs of a symmetric graph: power method, simultaneous iteration, Lanczos with none, full or selective orthogonalisation.

All basis vectors lie in one table (id, q ARRAY), one element a round: any number of inner products is one aggregation,
and subtracting combinations of basis vectors is arithmetic within a row. Only numbers come to the driver.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.spec import PLAIN
from mvgraph.core.store import cut_lineage, cut_lineage_summing
from mvgraph.plans.planner import BROADCAST_NODES, Arcs, CliqueArcs, HeadArcs, place
from mvgraph.sources.schema import Graph
from mvgraph.spectral.products import by_rows, dot

#: Eigenvalues that differ by this share of the largest at most count as one that is repeated.
ALIKE = 1e-7


@dataclass
class Eigen:
    values: np.ndarray
    vectors: DataFrame | None
    steps: int
    orthogonalisations: int = 0
    residuals: list[float] = field(default_factory=list)
    basis: DataFrame | None = None
    multiplicity_warning: bool = False


def start_value(k: int = 0) -> Column:
    """Pseudo-random in (-1, 1) by node and seed."""
    return F.pmod(F.xxhash64(F.lit(k), "id"), F.lit(2_000_003)) / 1_000_001.5 - 1


def product(arcs: Arcs | CliqueArcs | HeadArcs, state: DataFrame, value: Column) -> DataFrame:
    """state with ``w``, the matrix times ``value``."""
    if isinstance(arcs, HeadArcs):
        return arcs.product(state, value)
    sent = state.select("id", value.alias("val"))
    if isinstance(arcs, CliqueArcs):
        came, own = arcs.totals(sent, ("val",)), value
    else:
        came, own = arcs.folded(sent, PLAIN), F.lit(0.0)
    return state.join(came.select("id", F.col("new_val").alias("w")), "id", "left").withColumn("w", F.coalesce(F.col("w") - own, F.lit(0.0)))


def _scalars(df: DataFrame, *sums: Column) -> list[float]:
    return [float(x or 0.0) for x in df.agg(*(F.sum(s).alias(f"c{i}") for i, s in enumerate(sums))).first()]


def power_method(g: Graph, tol: float = 1e-9, max_iter: int = 200, shift: float | None = None, seed: int = 0, layout: str = "raw", width: int = 64) -> Eigen:
    """Principal pair, one product a round. ``shift`` is added to the diagonal, the root of the greatest degree by default, so
    that of two eigenvalues of one size and opposite signs, as in bipartite graphs, the positive one wins.

    Plain powers gain the ratio of the two largest eigenvalues a round, which is next to nothing where these are close; so the
    next vector is the best combination of the vector, its product and the last step (``_rounds``).
    """
    shift = g.greatest_weight() ** 0.5 if shift is None else shift
    return _rounds(g, [start_value(seed) + 1.5], max_iter, tol, shift, layout, width)


def simultaneous_iteration(g: Graph, k: int, iters: int = 50, tol: float = 1e-9, shift: float = 0.0, seed: int = 0, layout: str = "raw", width: int = 64) -> Eigen:
    """Top k pairs by size, k products and an orthonormalisation of vectors, products and last steps a round (``_rounds``)."""
    e = _rounds(g, [start_value(seed + i) for i in range(k)], iters, tol, shift, layout, width)
    e.orthogonalisations = e.steps * 3 * k * (3 * k + 1) // 2
    return e


def _rounds(g: Graph, start: list[Column], most: int, tol: float, shift: float, layout: str, width: int) -> Eigen:
    """As many pairs as ``start`` has columns, the largest by size with ``shift`` on the diagonal.

    ``s`` holds a node's entries of the vectors, the last steps and the residuals, ``t`` those of their products. A round makes
    the residuals' products only, takes all inner products in one aggregation and goes on with the best combinations in the
    span, found on the driver. It ends when no value moves and the residuals are small.
    """
    k, arcs, wide = len(start), place(g, PLAIN, layout=layout, width=width), replace(PLAIN, state=tuple(f"x{i}" for i in range(len(start))))
    at = lambda c, i: F.get(c, F.lit(int(i)))
    sum_of = lambda c, weights: sum((at(c, i) * float(weights[i]) for i in np.flatnonzero(weights)), F.lit(0.0))
    pairs = [(i, j) for i in range(3 * k) for j in range(i, 3 * k)]
    none = [F.lit(0.0)] * (2 * k)  # the starts stand in the place of residuals
    rows = g.nodes.select("id", F.array(*none, *(x.cast("double") for x in start)).alias("s"), F.array(*none).alias("t"))
    last, residuals, r = None, [], 0
    while True:
        came = arcs.folded(rows.select("id", *(at("s", 2 * k + i).alias(f"x{i}") for i in range(k))), wide)
        made = [F.coalesce(f"new_x{i}", F.lit(0.0)) + shift * at("s", 2 * k + i) for i in range(k)]
        rows = cut_lineage(rows.join(came, "id", "left").select("id", "s", F.concat("t", F.array(*made)).alias("t")))
        sums = _scalars(rows, *(at("s", i) * at("s", j) for i, j in pairs), *(at("s", i) * at("t", j) for i, j in pairs))
        gram, h = np.zeros((3 * k, 3 * k)), np.zeros((3 * k, 3 * k))
        for n, (i, j) in enumerate(pairs):
            gram[i, j] = gram[j, i] = sums[n]
            h[i, j] = h[j, i] = sums[len(pairs) + n]
        size = np.sqrt(np.maximum(np.diag(gram), 0.0))
        scale = np.divide(1.0, size, out=np.zeros(3 * k), where=size > 1e-150)
        weight, u = np.linalg.eigh(gram * np.outer(scale, scale))
        basis = (scale[:, None] * u[:, weight > 1e-12]) / np.sqrt(weight[weight > 1e-12])
        theta, y = np.linalg.eigh(basis.T @ h @ basis)
        order = np.argsort(-np.abs(theta), kind="stable")[:k]
        values, c = np.zeros(k), np.zeros((3 * k, k))
        values[: len(order)], c[:, : len(order)] = theta[order], basis @ y[:, order]
        step = c * (np.arange(3 * k) >= k)[:, None] * bool(r)
        most_of = max(1.0, np.abs(values).max())
        if r:
            residuals.append(float(size[2 * k :].max()))
        r += 1
        if r >= most or last is not None and np.max(np.abs(values - last)) <= tol * most_of and residuals[-1] <= tol**0.5 * most_of:
            break
        last = values
        new = [*(sum_of("s", x) for x in c.T), *(sum_of("s", x) for x in step.T), *(sum_of("t", x) - v * sum_of("s", x) for x, v in zip(c.T, values, strict=True))]
        rows = rows.select("id", F.array(*new).alias("s"), F.array(*(sum_of("t", x) for x in [*c.T, *step.T])).alias("t"))
    return Eigen(values - shift, _signed(rows.select("id", F.array(*(sum_of("s", x) for x in c.T)).alias("vec")), k), r, 0, residuals)


def lanczos(g: Graph, k: int, m: int | None = None, reorth: str = "selective", tol: float = 1e-8, eps: float = 2.0**-52, seed: int = 0, restarts: int | None = None, vectors: bool = True, layout: str = "raw", width: int = 64, ties: DataFrame | None = None) -> Eigen:
    """Top k pairs by size out of at most m rounds (default 2k + 20) from each start.

    ``reorth``: ``selective`` corrects a new vector against Ritz vectors that have converged (bound at most the root of
    ``eps`` times the projection's size), ``full`` against all basis vectors, ``none`` against none. The count of
    vectors subtracted is in ``orthogonalisations``. A Krylov space holds one vector of each eigenspace, so that where it is
    exhausted or its top pairs have converged, a new start orthogonal to the basis looks for repeated eigenvalues, until one finds
    none of the size of the k-th or ``restarts`` (default k + 1) are used up. A repeated eigenvalue's vectors are turned to
    few nodes each (``_picked``; ``ties`` (id, key) orders them), since any turn of them would do as well.

    A round is two jobs: the product, stored and multiplied with its vector at once, and the inner products of what is left.
    """
    if reorth not in ("selective", "full", "none"):
        raise ValueError(reorth)
    n = g.nodes.count()
    m = min(n, m or 2 * k + 20)
    if not n:
        return Eigen(np.zeros(0), None, 0)
    if g.cliques is not None and layout == "raw":
        arcs = HeadArcs(g.cliques, n <= BROADCAST_NODES)
        rows = arcs.placed(g.nodes)
    else:
        arcs, rows = place(g, PLAIN, layout=layout, width=width), g.nodes
    own, w, at = [c for c in ("id", "head") if c in rows.columns], F.col("w"), lambda i: F.get("q", F.lit(i))
    mix = lambda c: sum((at(i) * float(x) for i, x in enumerate(c)), F.lit(0.0))
    sums_of = lambda x, k: _scalars(met.select("q", x.alias("x")), F.col("x") * F.col("x"), *(at(i) * F.col("x") for i in range(k)))
    rest = start_value(seed)
    scale = _scalars(rows, rest * rest)[0] ** 0.5 or 1.0
    met = rows.select(*own, F.array().cast("array<double>").alias("q"))
    alpha, beta, orth, left, first = [], [], 0, k + 1 if restarts is None else restarts, 0
    while True:
        j = len(alpha)
        state = met.select(*own, F.array_append("q", rest / scale).alias("q"))
        met, (a,) = cut_lineage_summing(product(arcs, state, at(j)).select(*own, "q", "w"), at(j) * w)
        alpha.append(a)
        rest = w - a * at(j) - (beta[j - 1] * at(j - 1) if j else 0.0)
        b, *inner = sums_of(rest, j + 1 if reorth != "none" else 0)
        b **= 0.5
        values, y = np.linalg.eigh(_tri(alpha, beta))
        size = max(1e-300, np.abs(values).max())
        directions = np.eye(j + 1) if reorth == "full" else y[:, b * np.abs(y[-1]) <= eps**0.5 * size].T if reorth == "selective" and j else np.zeros((0, j + 1))
        if len(directions):
            c = directions @ np.array(inner)
            rest, orth = rest - mix(c @ directions), orth + len(directions)
            b = (b * b - c @ c) ** 0.5 if c @ c <= 1e-6 * b * b else sums_of(rest, 0)[0] ** 0.5
        if j + 1 >= n:
            break
        spent, here = b <= 1e-10 * size, j + 1 - first
        bounds, lead = b * np.abs(y[-1]), np.argsort(-np.abs(values))[:k]
        if not first:
            over = found = spent or j + 1 >= 2 * k and (bounds[lead] <= tol * size).all()
        else:
            own_values, own_y = np.linalg.eigh(_tri(alpha[first:], beta[first:]))
            off, sizes = b * np.abs(own_y[-1]), np.abs(own_values)
            large = sizes + off >= least
            ahead = least / max(1e-300, (sizes + off).max())  # a vector of that size, of weight 1 / n in the start, has grown so by now
            shown = ahead > 1 and np.cosh(min(300.0, (here - 1) * np.arccosh(ahead))) >= 10 * n**0.5
            over = spent or here > 1 and (off[large] <= tol * size).all() and (large.any() or shown or off[sizes.argmax()] <= 1e-4 * size)
            found = (sizes >= least).any()
        if over:
            if not found or not left:
                break
            left, least = left - 1, (np.sort(np.abs(values))[-k] if j + 1 >= k else 0.0) * (1 - ALIKE)
            fresh, c = start_value(seed + 101 + j), np.zeros(j + 1)
            for _ in range(2):
                fresh = fresh - mix(c)
                norm, *c = sums_of(fresh, j + 1)
            c = np.array(c)
            norm = max(0.0, norm - c @ c) ** 0.5
            if norm < 1e-8:
                break
            rest, scale, b, first = fresh - mix(c), norm, 0.0, j + 1
            orth += 2 * (j + 1)
        elif here >= m:
            break
        else:
            scale = b
        beta.append(b)
    values, y = np.linalg.eigh(_tri(alpha, beta))
    order = np.argsort(-np.abs(values), kind="stable")
    alike = np.abs(values[order] - values[order[min(k, len(order)) - 1]]) <= ALIKE * size
    alike[:k] = True
    order = order[alike]  # those as large as the k-th are turned with it
    top = order[:k]
    out = Eigen(values[top], None, len(alpha), orth, [float(b * abs(y[-1, i])) for i in top], met.select("id", "q"), bool(first))
    if vectors:
        out.vectors = _signed(_apart(cut_lineage(by_rows(met, y[:, order], "q")), values[order], ties, ALIKE * size), len(top))
    return out


def _apart(vectors: DataFrame, values: np.ndarray, ties: DataFrame | None, near: float) -> DataFrame:
    """vectors with those of each repeated eigenvalue turned to few nodes each."""
    turn, i = np.eye(len(values)), 0
    while i < len(values):
        j = i + 1
        while j < len(values) and abs(values[j] - values[j - 1]) <= near:
            j += 1
        if j > i + 1:
            turn[i:j, i:j] = _picked(vectors, range(i, j), ties).T
        i = j
    return vectors if (turn == np.eye(len(values))).all() else by_rows(vectors, turn)


def _picked(vectors: DataFrame, axes: range, ties: DataFrame | None = None) -> np.ndarray:
    """Orthonormal directions, a row each, in the span of ``axes``: that of the node with most weight on them (of nodes about as
    heavy, the first by the key in ``ties`` (id, key), then by id), then of the one with most weight beside it, and so on. On
    vectors that are constant on disjoint sets of nodes and 0 elsewhere, or any turn of such, these are the sets."""
    rows = vectors if ties is None else vectors.join(ties.select("id", "key"), "id", "left")
    x = [F.get("vec", F.lit(i)) for i in axes]
    found = np.zeros((0, len(x)))
    for _ in axes:
        beside = np.eye(len(x)) - found.T @ found
        part = [sum((c * float(z) for c, z in zip(x, r, strict=True)), F.lit(0.0)) for r in beside]
        weight = sum((p * p for p in part), F.lit(0.0))
        most = rows.agg(F.max(weight)).first()[0]
        row = rows.where(weight >= 0.999 * most).agg(F.min_by(F.array(*part), F.struct(*(["key"] if ties is not None else []), "id"))).first()[0]
        found = np.vstack([found, np.array(row) / np.linalg.norm(row)])
    return found


def turned(e: Eigen, most: int = 30, tol: float = 1e-7) -> Eigen:
    """The pairs' span on axes of few nodes each: the turn with the largest sum of fourth powers, from ``_picked`` on.

    Noise between communities mixes the vectors of those about as large; the axes are apart again, each with its Rayleigh quotient.
    """
    k = len(e.values)
    vectors = cut_lineage(e.vectors)
    x, turn = [F.get("vec", F.lit(i)) for i in range(k)], _picked(vectors, range(k)).T
    for _ in range(most):
        to = [dot(F.col("vec"), turn[:, j]) for j in range(k)]
        cubed = vectors.select("vec", F.array(*(t * t * t for t in to)).alias("c"))
        u, _, v = np.linalg.svd(np.array(_scalars(cubed, *(x[i] * F.get("c", F.lit(j)) for i in range(k) for j in range(k)))).reshape(k, k))
        turn, last = u @ v, turn
        if np.abs(turn - last).max() <= tol:
            break
    return replace(e, values=(turn * turn * np.asarray(e.values)[:, None]).sum(0), vectors=_signed(by_rows(vectors, turn), k))


def _tri(alpha: list[float], beta: list[float]) -> np.ndarray:
    return np.diag(alpha) + np.diag(beta[: len(alpha) - 1], 1) + np.diag(beta[: len(alpha) - 1], -1)


def _signed(vectors: DataFrame, k: int) -> DataFrame:
    """(id, vec) with signs such that the entry of largest size (least id on ties) is positive."""
    vectors = cut_lineage(vectors)
    best = vectors.agg(*(F.max_by(F.get("vec", F.lit(i)), F.struct(F.round(F.abs(F.get("vec", F.lit(i))), 9), -F.col("id"))).alias(f"c{i}") for i in range(k))).first()
    signs = [-1.0 if (x or 0.0) < 0 else 1.0 for x in best]
    return vectors.select("id", F.transform("vec", lambda x, i: x * F.get(F.array(*(F.lit(s) for s in signs)), i)).alias("vec"))


def orthogonality_loss(basis: DataFrame, m: int) -> float:
    """Greatest inner product of two basis vectors."""
    pairs = [(i, j) for i in range(m) for j in range(i)]
    return max((abs(x) for x in _scalars(basis, *(F.get("q", F.lit(i)) * F.get("q", F.lit(j)) for i, j in pairs))), default=0.0)


def residual_norms(g: Graph, e: Eigen) -> list[float]:
    """Size of Mu - lu for each pair, from one product of all vectors."""
    arcs, k = place(g, "forward"), len(e.values)
    came = arcs.meet(e.vectors).groupBy(F.col("to").alias("id")).agg(*(F.sum(F.col("weight") * F.get("vec", F.lit(i))).alias(f"y{i}") for i in range(k)))
    met = e.vectors.join(came, "id", "left")
    diffs = [F.coalesce(f"y{i}", F.lit(0.0)) - float(e.values[i]) * F.get("vec", F.lit(i)) for i in range(k)]
    return [x**0.5 for x in _scalars(met, *(d * d for d in diffs))]


def polished(g: Graph, e: Eigen) -> Eigen:
    """The pairs after one more product of all vectors and the best combinations of these: parts along small eigenvalues, which
    rounding leaves in vectors out of many rounds, shrink by the ratio to the pair's own. As given if a value is next to zero."""
    k = len(e.values)
    if not k or np.abs(e.values).min() <= 1e-6 * np.abs(e.values).max():
        return e
    arcs, wide, at = place(g, PLAIN), replace(PLAIN, state=tuple(f"x{i}" for i in range(k))), lambda c, i: F.get(c, F.lit(i))
    sent = lambda df: df.select("id", *(at("vec", i).alias(f"x{i}") for i in range(k)))
    came = lambda df: df.select("id", "vec").join(arcs.folded(sent(df), wide), "id", "left").select("id", "vec", F.array(*(F.coalesce(f"new_x{i}", F.lit(0.0)) / float(e.values[i]) for i in range(k))).alias("t"))
    rows = cut_lineage(came(cut_lineage(came(e.vectors)).select("id", F.col("t").alias("vec"))))
    pairs = [(i, j) for i in range(k) for j in range(i, k)]
    sums = _scalars(rows, *(at("vec", i) * at("vec", j) for i, j in pairs), *(at("vec", i) * at("t", j) * float(e.values[j]) for i, j in pairs))
    gram, h = np.zeros((k, k)), np.zeros((k, k))
    for n, (i, j) in enumerate(pairs):
        gram[i, j] = gram[j, i] = sums[n]
        h[i, j] = h[j, i] = sums[len(pairs) + n]
    inverse = np.linalg.inv(np.linalg.cholesky(gram)).T
    values, u = np.linalg.eigh(inverse.T @ h @ inverse)
    order = np.argsort(-np.abs(values), kind="stable")
    return replace(e, values=values[order], vectors=_signed(by_rows(rows, inverse @ u[:, order], "vec"), k))


def svd(g: Graph, k: int, **options) -> tuple[np.ndarray, DataFrame]:
    """Top k singular values of a rectangular matrix whose rows and columns are disjoint node sets, and (id, vec) of both
    sides, each of unit length: eigenpairs of the symmetric embedding come in pairs of opposite signs."""
    e = lanczos(g.symmetrize(), 2 * k, **options)
    keep = np.flatnonzero(e.values > 0)[:k]
    return e.values[keep], e.vectors.select("id", F.array(*(F.get("vec", F.lit(int(i))) * 2**0.5 for i in keep)).alias("vec"))


def embedding(g: Graph, k: int, **options) -> DataFrame:
    """(id, x): coordinates on the top k eigenvectors."""
    return lanczos(g, k, **options).vectors.select("id", F.col("vec").alias("x"))


def communities(e: Eigen, least: float = 1e-3) -> DataFrame:
    """(id, community): the axis of the largest score; null where that is below ``least`` of the axis's largest, since scores of unit vectors shrink as communities grow."""
    size, k = F.transform("vec", lambda x: F.abs(x)), len(e.values)
    best = e.vectors.agg(*(F.max(F.abs(F.get("vec", F.lit(i)))).alias(f"c{i}") for i in range(k))).first()
    axis = (F.array_position(size, F.array_max(size)) - 1).cast("int")
    bound = F.get(F.array(*(F.lit(least * (x or 1.0)) for x in best)), axis)
    return e.vectors.select("id", F.when(F.array_max(size) >= bound, axis).alias("community"))
