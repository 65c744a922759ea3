"""Files, the generator source and calls from SQL."""

from eccspark.operators import bfs, graph
from eccspark.plans import sqlapi
from eccspark.sources import datasource, files


def pairs(df):
    return sorted((r["src_label"], r["dst_label"]) for r in df.collect())


def test_edge_files(spark, tmp_path):
    (tmp_path / "g.txt").write_text("# a dump\n% other\na b\nb\tc\nc,d\nlonely\n\n")
    assert pairs(files.read_edges(spark, str(tmp_path / "g.txt"))) == [("a", "b"), ("b", "c"), ("c", "d")]
    edges = spark.createDataFrame([("a", "b"), ("b", "c")], "src string, dst string")
    for kind in ("csv", "tsv", "json", "orc", "parquet"):
        files.write_edges(edges, str(tmp_path / kind), kind)
        assert pairs(files.read_edges(spark, str(tmp_path / kind), kind)) == [("a", "b"), ("b", "c")]


def test_generator_source_and_sql(spark):
    datasource.register(spark)
    df = spark.read.format("synthgraph").option("kind", "cycle").option("n", "9").load()
    assert df.count() == 9
    g = graph.build(df)
    assert bfs.bfs_bits(g, [0]).levels == 4
    df.createOrReplaceTempView("ring")
    sqlapi.run(spark, "ecc_exact(ring)", "answer")
    assert spark.sql("SELECT min(est) AS a, max(est) AS b FROM answer").first() == (4, 4)
    assert sqlapi.run(spark, "ecc_cover(ring, k => 3, delta => 0.5)").count() == 9
