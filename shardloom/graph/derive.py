"""Graphs made from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..io.sources import table
from .. import rank
from . import model


def order_arcs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed arcs from the customer of one order to that of the next; order keys are consecutive numbers."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    before = orders.select((F.col("o_orderkey") + 1).alias("o_orderkey"), F.col("o_custkey").alias("src"))
    now = orders.select("o_orderkey", F.col("o_custkey").alias("dst"))
    return now.join(before, "o_orderkey").select("src", "dst")


def order_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Those of the arcs whose two orders have the same priority; they link customers without regard to place."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    before = orders.select((F.col("o_orderkey") + 1).alias("o_orderkey"), F.col("o_custkey").alias("src"), "o_orderpriority")
    return orders.withColumnRenamed("o_custkey", "dst").join(before, ["o_orderkey", "o_orderpriority"]).select("src", "dst")


def _ring(spark: SparkSession, sf_dir: str, home: Column) -> DataFrame:
    """Customers of one home, linked to the next four by key.  Places come from distributed ranks, so a home may be of any size."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("node"), home.alias("home"))
    placed = rank.ranked(c, ["home"], "node", "place")
    ahead = placed.select(F.col("node").alias("src"), "home", F.explode(F.array(*[F.col("place") + d for d in range(1, 5)])).alias("place"))
    return ahead.join(placed.select(F.col("node").alias("dst"), "home", "place"), ["home", "place"]).select("src", "dst")


def geo_social(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.undirect(_ring(spark, sf_dir, F.col("c_nationkey")).union(order_links(spark, sf_dir)))


def noisy_home() -> Column:
    """The nation, but another one for three customers of ten."""
    return F.when(F.col("c_custkey") % 10 < 7, F.col("c_nationkey")).otherwise(((F.col("c_custkey") * 7) % 25).cast("int"))


def noisy_geo_social(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.undirect(_ring(spark, sf_dir, noisy_home()).union(order_links(spark, sf_dir)))


def co_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.project(table(spark, sf_dir, "lineitem"), "l_partkey", "l_orderkey")


def _bought(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey").join(o, "l_orderkey")


def buyer_seller(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.bipartite(_bought(spark, sf_dir), "o_custkey", "l_suppkey")


def buyer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return model.bipartite(_bought(spark, sf_dir), "o_custkey", "l_partkey")


def _active(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("user_id", F.date_trunc("hour", F.col("ts").cast("timestamp")).cast("string").alias("hour"))


def co_active(spark: SparkSession, sf_dir: str, keep_bits: bool = False) -> DataFrame:
    """Users of one hour, as pairs: the near-clique of the stress runs."""
    return model.project(_active(spark, sf_dir), "user_id", "hour", keep_bits=keep_bits)


def co_active_groups(spark: SparkSession, sf_dir: str, pairs_up_to: int = 8) -> DataFrame:
    """The same graph without pairs for the hours of more than `pairs_up_to` users."""
    return model.project_groups(_active(spark, sf_dir), "user_id", "hour", pairs_up_to)


def shared_line(spark: SparkSession, sf_dir: str, pairs_up_to: int = 20) -> DataFrame:
    """Documents with a line in common; a line of more than `pairs_up_to` documents is a group (see `project_groups`)."""
    d = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return model.project_groups(d.select("doc_id", F.md5("line").alias("line")), "doc_id", "line", pairs_up_to)


def shared_link(spark: SparkSession, sf_dir: str, pairs_up_to: int = 30) -> DataFrame:
    """Pages with a link target in common; a target of more than `pairs_up_to` pages is a group."""
    p = table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return model.project_groups(p, "page_id", "href", pairs_up_to)


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("dst"), "turn", "conv_id")
    after = Window.partitionBy("conv_id").orderBy("turn")
    return c.select(F.lag("dst").over(after).alias("src"), "dst").where(F.col("src").isNotNull())


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nodes of the social graphs, linked or not."""
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("node"))


def arcs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All arcs between customers of consecutive orders, made undirected."""
    return model.undirect(order_arcs(spark, sf_dir))


GRAPHS = {"geo_social": geo_social, "noisy_geo_social": noisy_geo_social, "arcs": arcs, "co_purchase": co_purchase, "buyer_seller": buyer_seller, "buyer_part": buyer_part, "co_active": co_active, "turn_chain": turn_chain}


def pairs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return GRAPHS[name](spark, sf_dir)


def for_runs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The graph as `propagate.run` takes it: edges, or bitmaps where pairs would be far more than nodes."""
    return co_active(spark, sf_dir, keep_bits=True) if name == "co_active" else pairs(spark, sf_dir, name)
