"""Graphs and visiting sequences built from the supplied tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkprox.operators.graph import Graph, numbered, parts_of_rank
from walkprox.plans.iterate import kept


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def trades(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with their customer and supplier."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderdate")
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity").join(orders, "l_orderkey")


def nation_trade(spark: SparkSession, sf_dir: str) -> Graph:
    """Customer nation to supplier nation, weighted by quantity."""
    customer = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("src"))
    supplier = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("dst"))
    nodes = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("id"))
    return Graph.from_edges(trades(spark, sf_dir).join(customer, "o_custkey").join(supplier, "l_suppkey"), w="l_quantity", nodes=nodes)


def supplier_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers in the order in which each customer met them."""
    return trades(spark, sf_dir).select(F.col("o_custkey").alias("seq_id"), F.struct("o_orderdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").alias("ord"), F.col("l_suppkey").alias("node"))


def event_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """States of each user's events: type and a coarse value."""
    e = table(spark, sf_dir, "events")
    state = F.concat("event_type", F.lit("/"), F.least(F.lit(3), F.floor(F.col("value") / 20)).cast("string"))
    return e.select(F.col("user_id").alias("seq_id"), F.struct("ts", "event_id").alias("ord"), state.alias("node"), "ts")


def event_key_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys of each user's events."""
    e = table(spark, sf_dir, "events")
    return e.select(F.col("user_id").alias("seq_id"), F.struct("ts", "event_id").alias("ord"), F.get_json_object("props", "$.k").cast("long").alias("node"), "ts")


def succession(visits: DataFrame, known: DataFrame | None = None) -> Graph:
    """``known``: the visits as ``transition.followed``, where they have been stored."""
    from walkprox.operators.transition import bigrams

    return Graph.from_edges(bigrams(visits, ["seq_id"], ["ord"], "node", known), w="w")


def buyer_seller(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers and suppliers, both ways, weighted by lines."""
    rows = trades(spark, sf_dir).select(F.concat(F.lit("c"), "o_custkey").alias("src"), F.concat(F.lit("s"), "l_suppkey").alias("dst"))
    return Graph.from_edges(rows, directed=False)


def co_purchase(spark: SparkSession, sf_dir: str, min_w: int = 2, before: str | None = None, since: str | None = None) -> Graph:
    """Parts of one order, both ways, weighted by shared orders."""
    rows = trades(spark, sf_dir)
    if before:
        rows = rows.where(F.col("o_orderdate") < F.lit(before).cast("timestamp"))
    if since:
        rows = rows.where(F.col("o_orderdate") >= F.lit(since).cast("timestamp"))
    parts = rows.select("l_orderkey", "l_partkey").distinct()
    pairs = parts.withColumnRenamed("l_partkey", "src").join(parts.withColumnRenamed("l_partkey", "dst"), "l_orderkey").where("src != dst")
    g = Graph.from_edges(pairs)
    edges = g.edges.where(F.col("w") >= min_w)
    from walkprox.operators.graph import ends

    return Graph(edges, ends(edges))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``host, href``: distinct lower-cased link targets of each host."""
    p = table(spark, sf_dir, "pages")
    host = F.lower(F.regexp_extract("url", r"//([^/?#]+)", 1))
    hrefs = F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")
    return p.select(host.alias("host"), F.explode(hrefs).alias("href")).select("host", F.lower("href").alias("href")).distinct()


def host_links(spark: SparkSession, sf_dir: str) -> Graph:
    """Hosts by number of link targets in common."""
    links = page_links(spark, sf_dir)
    pairs = links.withColumnRenamed("host", "src").join(links.withColumnRenamed("host", "dst"), "href").where("src != dst")
    return Graph.from_edges(pairs)


def host_slug(spark: SparkSession, sf_dir: str) -> Graph:
    """Hosts and their link targets, both ways."""
    rows = page_links(spark, sf_dir).select(F.concat(F.lit("h"), "host").alias("src"), F.concat(F.lit("l"), "href").alias("dst"))
    return Graph.from_edges(rows, directed=False)


def role_succession(spark: SparkSession, sf_dir: str) -> Graph:
    c = table(spark, sf_dir, "conversations")
    return succession(c.select(F.col("conv_id").alias("seq_id"), F.col("turn").alias("ord"), F.col("role").alias("node")))


def priority_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Priorities of each customer's orders: few nodes."""
    o = table(spark, sf_dir, "orders")
    return o.select(F.col("o_custkey").alias("seq_id"), F.struct("o_orderdate", "o_orderkey").alias("ord"), F.col("o_orderpriority").alias("node"))


def toy(spark: SparkSession) -> Graph:
    return Graph.from_edges(spark.createDataFrame([(1, 4), (2, 1), (3, 1), (3, 5), (4, 2), (5, 3)], "src long, dst long"))


def first_dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``src, dst, ts``: when a customer first met a supplier."""
    return trades(spark, sf_dir).groupBy(F.col("o_custkey").alias("src"), F.col("l_suppkey").alias("dst")).agg(F.min("o_orderdate").alias("ts"))


def graded(rows: DataFrame, value: str, parts: int = 5) -> DataFrame:
    """``rows(id, value)`` with ``rank`` from the smallest value on (larger ids first) and ``grade``, even parts of the ranks."""
    ranked = kept(numbered(rows, [value, F.desc("id")], "rank"))
    return ranked.withColumn("grade", parts_of_rank(F.col("rank"), ranked.count(), parts))


def supplier_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``id, revenue, rank, grade``: fifths of suppliers by quantity sold."""
    return graded(table(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("id")).agg(F.sum("l_quantity").alias("revenue")), "revenue")


def text_overlap(spark: SparkSession, sf_dir: str, least_chars: int = 6, least: int = 1) -> DataFrame:
    """``src, dst, w``: benchmark items by the longer words that both hold, both ways."""
    words = F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: F.length(w) >= least_chars)
    rows = table(spark, sf_dir, "benchmark").select("item_id", F.explode(F.array_distinct(words)).alias("word"))
    pairs = rows.select(F.col("item_id").alias("src"), "word").join(rows.select(F.col("item_id").alias("dst"), "word"), "word").where("src != dst")
    return pairs.groupBy("src", "dst").agg(F.count("*").cast("double").alias("w")).where(F.col("w") >= least)
