"""Edges out of tables: by foreign key, sequence, shared key, similarity, links in HTML."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage

#: Packs of a label's items in ``from_label``.
PACKS = 32
#: Vectors of a block of ``from_similarity`` at most.
BLOCK = 20_000


def from_sequence(rows: DataFrame, node: str, order: list[str], within: Column) -> DataFrame:
    """(src, dst, weight): node of a row to node of the next row inside each ``within``; weight counts the steps.

    Rows are dealt by ranges of (within, order), so that a group of any size is shared by as many tasks as it fills:
    steps inside a task come from its own rows, and steps across tasks from each task's first and last row of a group.
    """
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = [f"__o{i}" for i in range(len(order))]
    placed = rows.select(within.alias("__w"), *(F.col(c).alias(k) for c, k in zip(order, keys, strict=True)), F.col(node).alias("src"))
    placed = cut_lineage(placed.repartitionByRange(n, "__w", *keys).withColumn("__p", F.spark_partition_id()))
    inside = placed.select("src", F.lead("src").over(Window.partitionBy("__p", "__w").orderBy(*keys)).alias("dst"))
    at = F.struct(*keys)
    ends = placed.groupBy("__w", "__p").agg(F.min_by("src", at).alias("first"), F.max_by("src", at).alias("src"))  # a row a group and task
    across = ends.select("src", F.lead("first").over(Window.partitionBy("__w").orderBy("__p")).alias("dst"))
    step = inside.unionByName(across)
    return step.where("src IS NOT NULL AND dst IS NOT NULL").groupBy("src", "dst").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def from_fk(child: DataFrame, key: Column, parent: Column) -> DataFrame:
    """(src, dst, weight): child to parent by a foreign key."""
    return child.select(key.cast("long").alias("src"), parent.cast("long").alias("dst"), F.lit(1.0).alias("weight")).where("src IS NOT NULL AND dst IS NOT NULL")


def from_bipartite(rows: DataFrame, left: Column, right: Column, weight: Column) -> DataFrame:
    """(left, right, weight): distinct pairs, weights added up."""
    return rows.groupBy(left.alias("left"), right.alias("right")).agg(F.sum(weight).alias("weight"))


def from_shared_key(rows: DataFrame, item: str, key: str, least: int = 2, cap: int | None = None) -> DataFrame:
    """(item, key), each pair once, of the keys that ``least`` items or more, and ``cap`` at most, share.

    This is the bipartite form: linear in the input. Two items are adjacent if they meet at a key.
    """
    pairs = rows.select(item, key).distinct()
    held = pairs.groupBy(key).agg(F.count(F.lit(1)).alias("__n"))
    held = held.where(F.col("__n").between(least, cap) if cap else F.col("__n") >= least)
    return pairs.join(held.select(key), key, "left_semi").select(item, key)


def to_first(pairs: DataFrame, item: str, key: str) -> DataFrame:
    """(src, dst, weight), src < dst: the least item of each key to its other items; weight counts keys.

    As many edges as the bipartite form has pairs, whatever the frequency of a key, and the same components. A hot key's
    rows meet a single small row, which the adaptive join copies to all parts of them.
    """
    first = pairs.groupBy(key).agg(F.min(item).alias("src"))
    met = pairs.select(key, F.col(item).alias("dst")).join(first, key).where("src < dst")
    return met.groupBy("src", "dst").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def project(pairs: DataFrame, item: str, key: str) -> DataFrame:
    """(src, dst, weight), src < dst: items that share a key; for pairs whose keys are capped, since a key of n items gives n(n-1)/2 rows."""
    a, b = pairs.select(key, F.col(item).alias("src")), pairs.select(key, F.col(item).alias("dst"))
    return a.join(b, key).where("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def from_label(rows: DataFrame, item: str, label: str) -> DataFrame:
    """(src, dst, weight), src < dst: a clique on each label, each pair once.

    Each label's items are dealt into ``PACKS`` packs and pairs of packs are dealt anew, so that no label is paired in one task and
    pairs are written as they are made. Two items that share several labels are paired at the least of these.
    """
    held = rows.select(F.col(item).alias("item"), F.col(label).alias("label")).where("item IS NOT NULL AND label IS NOT NULL")
    of = held.groupBy("item").agg(F.collect_set("label").alias("labels"))
    one = F.struct("item", F.when(F.size("labels") > 1, F.col("labels")).alias("labels"))
    packs = of.select(F.explode("labels").alias("label"), F.pmod(F.xxhash64("item"), F.lit(PACKS)).alias("p"), one.alias("x")).groupBy("label", "p").agg(F.collect_list("x").alias("x"))
    met = packs.join(packs.select("label", F.col("p").alias("q"), F.col("x").alias("y")), "label").where("p <= q").repartition("label", "p", "q")
    met = met.select("label", "p", "q", F.explode("x").alias("x"), "y").select("label", "p", "q", "x", F.explode("y").alias("y"))
    met = met.where("p < q OR x.item < y.item").where("x.labels IS NULL OR y.labels IS NULL OR array_min(array_intersect(x.labels, y.labels)) = label")
    return met.select(F.least("x.item", "y.item").alias("src"), F.greatest("x.item", "y.item").alias("dst"), F.lit(1.0).alias("weight"))


def from_similarity(rows: DataFrame, item: str, vector: str, threshold: float, blocks: int | None = None) -> DataFrame:
    """(src, dst, weight), src < dst: cosine of the vectors at least ``threshold``, in doubles.

    A nested loop over pairs of blocks: each row goes to ``blocks`` groups and no group holds more than two blocks, so a
    task's memory is set by the number of blocks, ``BLOCK`` vectors each unless given. All pairs are compared, since a
    threshold on cosines alone leaves none out; for millions of vectors put blocking first.
    """
    blocks = blocks or max(8, -(-rows.count() // BLOCK))
    block = F.pmod(F.xxhash64(item), F.lit(blocks)).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    placed = rows.where(F.col(item).isNotNull() & F.col(vector).isNotNull()).select(F.col(item).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("x"), block.alias("own")).withColumn("other", other)
    placed = placed.select("id", "x", "own", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"))

    def compare(key, table):
        p, q = key[0].as_py(), key[1].as_py()
        ids, own = np.asarray(table.column("id")), np.asarray(table.column("own"))
        x = np.array(table.column("x").to_pylist(), float).reshape(len(ids), -1)
        norm = np.linalg.norm(x, axis=1, keepdims=True)
        x = x / np.where(norm > 0, norm, 1.0)
        a, b = np.flatnonzero(own == p), np.flatnonzero(own == q)
        c = x[a] @ x[b].T
        i, j = np.nonzero(c >= threshold)
        u, v, w = ids[a[i]], ids[b[j]], c[i, j]
        keep = u != v if p != q else u < v
        return pa.table({"src": np.minimum(u, v)[keep], "dst": np.maximum(u, v)[keep], "weight": w[keep]})

    return placed.groupBy("p", "q").applyInArrow(compare, "src long, dst long, weight double")


def from_links(pages: DataFrame, page: str = "page_id", html: str = "html") -> DataFrame:
    """(page_id, target), each pair once: where the page's links point."""
    found = F.explode(F.regexp_extract_all(html, F.lit('href="([^"]*)"'), F.lit(1)))
    return pages.select(F.col(page).alias("page_id"), found.alias("target")).distinct()


def from_json(rows: DataFrame, node: str, props: str, field: str) -> DataFrame:
    """(user_id, k, weight): node to the value of a JSON field; weight counts rows."""
    value = F.from_json(props, f"{field} long")[field]
    return rows.select(F.col(node).alias("user_id"), value.alias("k")).where("k IS NOT NULL").groupBy("user_id", "k").agg(F.count(F.lit(1)).alias("weight"))
