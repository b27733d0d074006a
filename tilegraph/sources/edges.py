"""Graphs that the tables hold. Weights are whole numbers, so sums are exact in any order."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilegraph.graph import normalise
from tilegraph.sources.tables import load


def cents(column: str) -> F.Column:
    return F.floor(F.col(column) * 100 + 0.5).cast("long")


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer's nation to supplier's nation, by the cheapest line between them."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", cents("l_extendedprice").alias("w"))
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    customers = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("src"))
    suppliers = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("dst"))
    return normalise(lines.join(orders, "l_orderkey").join(customers, "o_custkey").join(suppliers, "l_suppkey"))


def cosupply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers that share a part, src < dst; w falls with the number of shared parts."""
    of_part = load(spark, sf_dir, "lineitem").filter("l_partkey IS NOT NULL").groupBy("l_partkey").agg(F.sort_array(F.collect_set("l_suppkey")).alias("all"))
    later = of_part.select("all", F.posexplode("all").alias("i", "src")).select("src", F.slice("all", F.col("i") + 2, F.size("all")).alias("later"))
    # what one supplier shares is counted in one place, so pairs are never dealt again
    shared = later.repartition("src").select("src", F.explode("later").alias("dst")).groupBy("src", "dst").count()
    return shared.select("src", "dst", F.greatest(1000 - F.col("count"), F.lit(1)).cast("long").alias("w"))


def thin(edges: DataFrame, percent: int) -> DataFrame:
    """A fixed share of the edges, by arithmetic alone, with weights that follow from the ends."""
    draw = F.pmod(F.col("src") * 7919 + F.col("dst") * 104729, F.lit(9973))
    return edges.filter(F.pmod(F.col("src") * 31 + F.col("dst") * 17, F.lit(100)) < percent).select("src", "dst", (draw + 1).alias("w"))


def user_transition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User to the next event's user; w is the smallest value in cents. The order of events is one for all."""
    e = load(spark, sf_dir, "events").select("ts", "event_id", "user_id", cents("value").alias("w"), F.to_date("ts").alias("day"))
    inside = e.withColumn("dst", F.lead("user_id").over(Window.partitionBy("day").orderBy("ts", "event_id")))
    ends = e.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"))  # a row for each day
    nexts = ends.withColumn("next", F.lead("first").over(Window.orderBy("day"))).select("day", "next")
    joined = inside.join(F.broadcast(nexts), "day").withColumn("dst", F.coalesce("dst", "next"))
    return normalise(joined.select(F.col("user_id").alias("src"), "dst", "w"))


def near(spark: SparkSession, sf_dir: str, limit: int | None = None) -> DataFrame:
    """Squared distances (components in thousandths) of the query vectors, those whose id 100 divides, to all others; below a limit, if given."""
    whole = F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000 + 0.5))
    v = load(spark, sf_dir, "embeddings").select("vec_id", F.col("label").alias("dst_label"), whole.alias("v"))
    queries = v.filter("vec_id % 100 = 0").select(F.col("vec_id").alias("src"), F.col("dst_label").alias("src_label"), F.col("v").alias("u"))
    square = F.aggregate(F.zip_with("v", "u", lambda a, b: (a - b) * (a - b)), F.lit(0).cast("long"), lambda a, b: a + b)
    found = v.join(queries, F.col("vec_id") != F.col("src")).select("src", F.col("vec_id").alias("dst"), square.alias("w"), "src_label", "dst_label")
    return found if limit is None else found.filter(F.col("w") < limit)


def customer_part(spark: SparkSession, sf_dir: str, least_quantity: int = 0) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").filter(F.col("l_quantity") >= least_quantity).select("l_orderkey", F.col("l_partkey").alias("r"))
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("l"))
    return lines.join(orders, "l_orderkey").select("l", "r").distinct()


def supplier_brand_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Few suppliers against (brand, type): small enough to count every subset of a side."""
    lines = load(spark, sf_dir, "lineitem").filter("l_suppkey < 14 AND l_quantity >= 50 AND l_discount >= 0.09")
    parts = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.concat_ws("/", "p_brand", "p_type").alias("kind"))
    rows = lines.join(parts, "l_partkey").select(F.col("l_suppkey").alias("l"), "kind").distinct()
    return rows.select("l", F.dense_rank().over(Window.orderBy("kind")).cast("long").alias("r"))


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = load(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('<a href="([^"]*)"'), 1)).alias("href"))
    return p.distinct()


def document_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return lines.filter(F.length("line") >= 20).select("doc_id", F.md5("line").alias("line")).distinct()
