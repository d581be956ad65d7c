"""A graph over time as a three-way tensor, source by destination by time, and its components by alternating least squares."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage, drop_stored
from mvgraph.spectral.products import by_rows

MODES = ("src", "dst", "at")


@dataclass
class Components:
    """Weights of the components, largest first; for each mode (id, vec) with columns of unit length; share of the squared entries explained."""

    weights: np.ndarray
    factors: dict[str, DataFrame]
    fit: float
    rounds: int


def over_time(edges: DataFrame, at: Column) -> DataFrame:
    """(src, dst, at, val): weights of (src, dst, weight) added up by a period, given as a whole number."""
    return edges.groupBy("src", "dst", at.cast("long").alias("at")).agg(F.sum("weight").alias("val"))


def _at(c: str, r: int) -> Column:
    return F.get(c, F.lit(r))


def _gram(f: DataFrame, rank: int) -> np.ndarray:
    pairs = [(i, j) for i in range(rank) for j in range(i, rank)]
    found, out = f.agg(*(F.sum(_at("vec", i) * _at("vec", j)).alias(f"c{i}_{j}") for i, j in pairs)).first(), np.zeros((rank, rank))
    for (i, j), x in zip(pairs, found, strict=True):
        out[i, j] = out[j, i] = x or 0.0
    return out


def decompose(entries: DataFrame, rank: int = 2, rounds: int = 10, seed: int = 0, tol: float = 1e-6) -> Components:
    """Components of (src, dst, at, val): sums of products of one vector a mode.

    A round updates each mode by one product of the entries with the other modes' vectors: two joins and a sum, folded
    before its shuffle, linear in the entries. The driver sees ``rank`` by ``rank`` matrices only.
    """
    entries = cut_lineage(entries)
    square = entries.agg(F.sum(F.col("val") * F.col("val"))).first()[0] or 0.0
    start = lambda m, k: F.array(*(F.pmod(F.xxhash64(F.lit(seed + 31 * k + r), m), F.lit(1_000_003)) / 1_000_003.0 + 0.1 for r in range(rank))).alias("vec")
    factors = {m: cut_lineage(entries.select(F.col(m).alias("id")).distinct().select("id", start(F.col("id"), k))) for k, m in enumerate(MODES)}
    grams = {m: _gram(f, rank) for m, f in factors.items()}
    weights, fit, k = np.ones(rank), 0.0, 0
    for k in range(1, rounds + 1):
        for m in MODES:
            others = [x for x in MODES if x != m]
            met = entries
            for x in others:
                met = met.join(factors[x].select(F.col("id").alias(x), F.col("vec").alias(f"v_{x}")), x)
            made = met.groupBy(F.col(m).alias("id")).agg(*(F.sum(F.col("val") * _at(f"v_{others[0]}", r) * _at(f"v_{others[1]}", r)).alias(f"c{r}") for r in range(rank)))
            made = cut_lineage(made.select("id", F.array(*(F.col(f"c{r}") for r in range(rank))).alias("raw")))
            solved = by_rows(made.withColumnRenamed("raw", "q"), np.linalg.pinv(grams[others[0]] * grams[others[1]]), "q")
            size = np.sqrt(np.maximum(np.diag(_gram(solved, rank)), 1e-300))
            new = cut_lineage(solved.select("id", F.array(*(_at("vec", r) / float(size[r]) for r in range(rank))).alias("vec")))
            inner = made.join(new, "id").agg(*(F.sum(_at("raw", r) * _at("vec", r)).alias(f"c{r}") for r in range(rank))).first()
            drop_stored(factors[m], made)
            factors[m], grams[m], weights = new, _gram(new, rank), size
        model = float(weights @ (grams["src"] * grams["dst"] * grams["at"]) @ weights)
        last, fit = fit, 1.0 - (square - 2 * float(weights @ np.array([x or 0.0 for x in inner])) + model) / square if square else 1.0
        if abs(fit - last) <= tol:
            break
    order = np.argsort(-weights)
    turned = {m: f.select("id", F.array(*(_at("vec", int(r)) for r in order)).alias("vec")) for m, f in factors.items()}
    drop_stored(entries)
    return Components(weights[order], turned, fit, k)
