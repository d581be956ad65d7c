"""The graphs that the given tables hold."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvgraph.core.store import cut_lineage, cut_lineage_summing
from mvgraph.sources import build
from mvgraph.sources.schema import Graph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def next_edges(spark, sf_dir, until=None) -> DataFrame:
    """User to user of the next event of the same day; of the first ``until`` days only, if given."""
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id")
    if until is not None:
        e = e.where(F.to_date("ts") <= F.lit(until).cast("date"))
    return build.from_sequence(e, "user_id", ["ts", "event_id"], F.to_date("ts"))


def g_next(spark, sf_dir, until=None) -> Graph:
    return Graph.of(next_edges(spark, sf_dir, until))


def web_edges(spark, sf_dir) -> DataFrame:
    return build.from_links(table(spark, sf_dir, "pages"))


def g_web(spark, sf_dir) -> tuple[Graph, DataFrame]:
    """Page to link target, and the nodes' names (id, key); targets are numbered by a digest of their text."""
    e = web_edges(spark, sf_dir)
    target = -(F.pmod(F.xxhash64("target"), F.lit(1 << 62)) + 1)
    names = e.select(F.col("page_id").alias("id"), F.concat(F.lit("page:"), F.col("page_id")).alias("key")).union(e.select(target, "target")).distinct()
    return Graph.of(e.select(F.col("page_id").alias("src"), target.alias("dst"))), names


def site_edges(spark, sf_dir) -> DataFrame:
    """(host, target), each pair once."""
    p = table(spark, sf_dir, "pages").select(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), "html")
    return build.from_links(p, "host").withColumnRenamed("page_id", "host")


def g_site(spark, sf_dir) -> tuple[Graph, DataFrame]:
    e = site_edges(spark, sf_dir)
    ids = [F.xxhash64(F.concat(F.lit(kind), F.col(c))) for kind, c in (("h:", "host"), ("t:", "target"))]
    names = e.select(ids[0].alias("id"), F.concat(F.lit("h:"), F.col("host")).alias("key")).union(e.select(ids[1], F.concat(F.lit("t:"), F.col("target")))).distinct()
    return Graph.of(e.select(ids[0].alias("src"), ids[1].alias("dst")), directed=False), names


def shared_lines(spark, sf_dir, until: int | None = None) -> DataFrame:
    """(doc_id, line): trimmed lines of 20 characters or more that two documents or more hold."""
    d = table(spark, sf_dir, "documents").select("doc_id", "text")
    if until is not None:
        d = d.where(F.col("doc_id") <= until)
    lines = d.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.char_length("line") >= 20)
    return build.from_shared_key(lines, "doc_id", "line", 2)


def copy_edges(spark, sf_dir, until: int | None = None) -> DataFrame:
    """First document that holds a line to the later ones: linear in the lines, whatever their frequency."""
    return build.to_first(shared_lines(spark, sf_dir, until), "doc_id", "line")


def documents_as_nodes(spark, sf_dir, until: int | None = None) -> DataFrame:
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("id"))
    return d if until is None else d.where(F.col("id") <= until)


def g_copy(spark, sf_dir, until: int | None = None) -> Graph:
    return Graph.of(copy_edges(spark, sf_dir, until).withColumn("weight", F.lit(1.0)), documents_as_nodes(spark, sf_dir, until), directed=False)


def g_copy_lines(spark, sf_dir, until: int | None = None) -> Graph:
    """Documents and their shared lines, any frequency: the linear form for components. Lines have negative numbers."""
    pairs = shared_lines(spark, sf_dir, until)
    line = -(F.pmod(F.xxhash64("line"), F.lit(1 << 62)) + 1)
    return Graph.of(pairs.select(F.col("doc_id").alias("src"), line.alias("dst")), directed=False)


def g_conv(spark, sf_dir) -> Graph:
    """Turn to next turn of a conversation; a turn's number is conv_id * 100 + turn."""
    c = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).alias("id"), "conv_id", "turn")
    e = build.from_sequence(c, "id", ["turn"], F.col("conv_id"))
    return Graph.of(e, c.select("id"), directed=False)


def g_sim(spark, sf_dir, threshold: float = 0.3) -> Graph:
    v = table(spark, sf_dir, "embeddings")
    return Graph.of(build.from_similarity(v, "vec_id", "embedding", threshold), v.select(F.col("vec_id").alias("id")), directed=False)


def g_label(spark, sf_dir) -> Graph:
    v = table(spark, sf_dir, "embeddings")
    return Graph.of(build.from_label(v, "vec_id", "label"), v.select(F.col("vec_id").alias("id")), directed=False)


def label_cliques(spark, sf_dir) -> Graph:
    """``g_label`` with both directions of its edges, and its cliques where no vector has two labels."""
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("id"), "label").where("id IS NOT NULL AND label IS NOT NULL")
    of = rows.groupBy("id").agg(F.min("label").alias("label"), F.max("label").alias("last"))
    of, (several,) = cut_lineage_summing(of, (F.col("label") != F.col("last")).cast("int"))
    g = g_label(spark, sf_dir).symmetrize()
    if several:
        return g
    head = of.groupBy("label").agg(F.min("id").alias("head"))
    return replace(g, cliques=cut_lineage(of.join(head, "label").select("id", "head")))


def fk_edges(spark, sf_dir) -> DataFrame:
    """(child, parent) along region, nation, customer and order, as ``kind:key``."""
    name = lambda kind, c: F.concat(F.lit(kind), F.col(c))
    o, c, n = (table(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    return (
        o.select(name("o:", "o_orderkey").alias("child"), name("c:", "o_custkey").alias("parent"))
        .union(c.select(name("c:", "c_custkey"), name("n:", "c_nationkey")))
        .union(n.select(name("n:", "n_nationkey"), name("r:", "n_regionkey")))
    )


def g_fk(spark, sf_dir) -> Graph:
    """Order to customer; orders have odd numbers, customers even ones. Customers without orders are nodes too."""
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    order, customer = F.col("o_orderkey") * 2 + 1, F.col("c_custkey") * 2
    nodes = o.select(order.alias("id")).union(c.select(customer)).union(o.select(F.col("o_custkey") * 2))
    return Graph.of(build.from_fk(o, order, F.col("o_custkey") * 2), nodes)


def trade_edges(spark, sf_dir, left: str = "l_partkey", right: str = "l_suppkey") -> DataFrame:
    """(left, right, weight): quantity traded by each pair, out of line items and their orders."""
    rows = table(spark, sf_dir, "lineitem")
    if "o_custkey" in (left, right):
        rows = rows.join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    return build.from_bipartite(rows, F.col(left), F.col(right), F.col("l_quantity"))


def g_trade(spark, sf_dir) -> Graph:
    """Part to supplier; suppliers have negative numbers."""
    e = trade_edges(spark, sf_dir)
    return Graph.of(e.select(F.col("left").alias("src"), (-F.col("right")).alias("dst"), "weight"))


def g_leak(spark, sf_dir, max_items: int = 10_000) -> Graph:
    """Benchmark item to the documents that contain its text; items have negative numbers. The benchmark is broadcast, its size checked."""
    b = table(spark, sf_dir, "benchmark").select("item_id", F.col("text").alias("passage")).where("passage IS NOT NULL")
    if b.count() > max_items:
        raise ValueError(f"more than {max_items} items: join by word n-grams first")
    d = table(spark, sf_dir, "documents").select("doc_id", "text")
    met = d.join(F.broadcast(b), F.contains("text", "passage"))
    return Graph.of(met.select((-F.col("item_id") - 1).alias("src"), F.col("doc_id").alias("dst")))


def g_label_noise(spark, sf_dir, threshold: float = 0.35) -> Graph:
    """Cliques of the labels with edges of like vectors added, as noise across cliques."""
    v = table(spark, sf_dir, "embeddings")
    noise = build.from_similarity(v, "vec_id", "embedding", threshold).select("src", "dst")
    return Graph.of(g_label(spark, sf_dir).edges.select("src", "dst").union(noise).distinct(), v.select(F.col("vec_id").alias("id")), directed=False)
