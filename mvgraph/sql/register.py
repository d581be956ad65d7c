"""What ``spark.sql`` sees."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from mvgraph.functions import codec
from mvgraph.sources import views


@udtf(returnType=T.StructType([T.StructField("r", T.IntegerType()), T.StructField("c", T.IntegerType())]))
class DecodeBlock:
    """Cells of a packed block: decode_block(pos, nnz, w, codec)."""

    def eval(self, pos: bytes, nnz: int, w: int, kind: str) -> Iterator[tuple[int, int]]:
        for p in codec.decode(bytes(pos), nnz, kind).tolist():
            yield p // w, p % w


def register(spark: SparkSession, sf_dir: str) -> list[str]:
    """Temporary views g_next, g_trade, g_conv, g_label (src, dst, weight) and the functions lowest_zero(bits) and decode_block."""
    made = []
    for name in ("g_next", "g_trade", "g_conv", "g_label"):
        getattr(views, name)(spark, sf_dir).edges.createOrReplaceTempView(name)
        made.append(name)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lowest_zero(s BIGINT) RETURNS INT RETURN bit_count(shiftright(s ^ (s + 1), 1))")
    spark.udtf.register("decode_block", DecodeBlock)
    return made


def decoded(blocks: DataFrame, w: int, kind: str) -> DataFrame:
    """(src, dst) out of packed blocks by the table function."""
    spark = blocks.sparkSession
    blocks.createOrReplaceTempView("__packed_blocks")
    spark.udtf.register("decode_block", DecodeBlock)
    return spark.sql(f"SELECT bi * {w} + r AS src, bj * {w} + c AS dst FROM __packed_blocks, LATERAL decode_block(pos, nnz, {w}, '{kind}')")


def rank_view(spark: SparkSession, edges_view: str, name: str, **options) -> DataFrame:
    """PageRank of a view (src, dst, weight), registered as a view of its own."""
    from mvgraph.operators.rank import pagerank
    from mvgraph.sources.schema import Graph

    out = pagerank(Graph.of(spark.table(edges_view)), **options).df.select("id", F.col("rank"))
    out.createOrReplaceTempView(name)
    return out
