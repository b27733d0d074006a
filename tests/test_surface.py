"""Generators, file formats, functions for SQL, and streams against their batch twins."""

from pyspark.sql import functions as F

from tilegraph.functions import sql
from tilegraph.matching import match
from tilegraph.paths import paths
from tilegraph.plans import report
from tilegraph.sources import formats, generators
from tilegraph.streaming import links

EVENTS = "/root/testdata/sf0.001/events.parquet"


def test_generators(spark):
    e = generators.digraph(spark, 60, 0.3)
    n = e.count()
    assert abs(n - 0.3 * 60 * 59) < 0.06 * 60 * 59 and e.filter("src = dst OR w < 1").isEmpty()
    ideal = generators.bipartite_ideal(spark, 40, 4, 0.05)
    assert match.local_stage(ideal).count() == 40
    assert match.local_stage(generators.bipartite_adversarial(spark, 40, 4, 0.1)).count() == 0


def test_formats(spark, tmp_path):
    e = spark.createDataFrame([(1, 2, 3), (2, 3, 4), (3, 1, 5)], formats.SCHEMA)
    for kind in ("parquet", "orc", "csv", "json"):
        formats.write_edges(e, f"file://{tmp_path}/{kind}", kind)
        assert sorted(map(tuple, formats.read_edges(spark, f"file://{tmp_path}/{kind}", kind).collect())) == [(1, 2, 3), (2, 3, 4), (3, 1, 5)]
    (tmp_path / "t.txt").write_text("1 2 3\nbad\n2 x 4\n 3  1\t5\n")
    assert sorted(map(tuple, formats.read_edges(spark, f"file://{tmp_path}/t.txt", "text").collect())) == [(1, 2, 3), (3, 1, 5)]


def test_sql_functions(spark):
    sql.register(spark)
    assert spark.sql("SELECT morton_code(3, 5) AS m, block_size(32768, 4, 8) AS b").first().asDict() == {"m": 0b011011, "b": 36}
    assert spark.sql("SELECT max(step) + 1 AS steps, count(*) AS n FROM tiled_calls(4)").first().asDict() == {"steps": 4, "n": 64}
    assert spark.sql("SELECT max(wave) AS w FROM quadrant_calls(4)").first()["w"] == 24


def test_plan_has_pushdown_and_no_product(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").filter("l_quantity >= 49").select("l_partkey")
    text = report.formatted(df)
    assert "GreaterThanOrEqual(l_quantity" in text and "l_comment" not in text
    assert report.nodes(df)["CartesianProduct"] == 0


def test_what_a_plan_moves(spark):
    df = spark.range(1000).withColumn("k", F.col("id") % 7)
    assert report.moved(df) == {"rows": 1000, "shuffled": 0, "broadcast": 0, "spilled": 0}
    assert report.moved(df.groupBy("k").count())["shuffled"] > 0
    few = spark.range(7).withColumnRenamed("id", "k")
    assert report.moved(df.join(F.broadcast(few), "k"))["broadcast"] > 0


def test_stream_equals_batch(spark, tmp_path):
    batch = spark.read.parquet(EVENTS)
    folder = f"file://{tmp_path}/events"
    batch.repartition(3).write.parquet(folder)
    got = {}
    q = links.routes(links.links(links.source(spark, folder), 15), 0, lambda df, epoch: got.update({epoch: sorted(map(tuple, df.collect()))}), f"file://{tmp_path}/ck")
    q.awaitTermination(120)
    expected = paths.single_source(links.newest(links.links(batch, 15)).filter("src <> dst"), 0)
    assert got[max(got)] == sorted(map(tuple, expected.select("id", "dist").collect()))
    w = links.windowed(links.source(spark, folder)).writeStream.outputMode("update").format("memory").queryName("win").option("checkpointLocation", f"file://{tmp_path}/ck2").trigger(availableNow=True).start()
    w.awaitTermination(120)
    n = spark.table("win").groupBy("start", "event_type").agg(F.max("n").alias("n")).agg(F.sum("n")).first()[0]
    assert n == batch.count()
