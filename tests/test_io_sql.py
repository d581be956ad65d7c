"""Files in and out, SQL front end."""

from mvgraph.sources import io
from mvgraph.sql.register import rank_view, register


def test_edge_files(spark, tmp_path):
    e = spark.createDataFrame([(1, 2, 1.0), (2, 3, 2.5)], "src long, dst long, weight double")
    for kind in ("parquet", "json", "text"):
        io.write_edges(e, str(tmp_path / kind), kind)
        assert sorted(map(tuple, io.read_edges(spark, str(tmp_path / kind), kind).collect())) == [(1, 2, 1.0), (2, 3, 2.5)]
    (tmp_path / "x.txt").write_text("# head\n1\t2\n\n3\t4\t7\n")
    assert sorted(map(tuple, io.read_edges(spark, str(tmp_path / "x.txt"), "text").collect())) == [(1, 2, 1.0), (3, 4, 7.0)]


def test_sql(spark, sf):
    register(spark, sf)
    assert spark.sql("SELECT lowest_zero(7) AS z").first()["z"] == 3
    rank_view(spark, "g_next", "ranks", iters=3)
    assert abs(spark.sql("SELECT sum(rank) AS s FROM ranks").first()["s"] - 1) < 1e-9
