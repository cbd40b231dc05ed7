"""Graphs that the given tables hold."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from spanforest.functions.portable import pack_id
from spanforest.graph import Graph, canonical_edges, dense_ids
from spanforest.sources.tables import table


def order_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("id"))


def _bipartite(left: DataFrame, right: DataFrame, pairs: DataFrame) -> Graph:
    """left(k), right(k), pairs(a, b) of keys -> ids 2k and 2k + 1."""
    v = left.select(pack_id(F.col("k"), 0, 2).alias("id")).unionByName(right.select(pack_id(F.col("k"), 1, 2).alias("id")))
    return Graph(v, canonical_edges(pairs.select(pack_id(F.col("a"), 0, 2).alias("x"), pack_id(F.col("b"), 1, 2).alias("y")), "x", "y"))


def order_part(spark: SparkSession, sf_dir: str) -> Graph:
    li = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("a"), F.col("l_partkey").alias("b"))
    k = lambda t, c: table(spark, sf_dir, t).select(F.col(c).alias("k"))
    return _bipartite(k("orders", "o_orderkey"), k("part", "p_partkey"), li)


def part_supplier(spark: SparkSession, sf_dir: str) -> Graph:
    li = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("a"), F.col("l_suppkey").alias("b"))
    k = lambda t, c: table(spark, sf_dir, t).select(F.col(c).alias("k"))
    return _bipartite(k("part", "p_partkey"), k("supplier", "s_suppkey"), li)


def customer_order(spark: SparkSession, sf_dir: str) -> Graph:
    o = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("a"), F.col("o_orderkey").alias("b"))
    k = lambda t, c: table(spark, sf_dir, t).select(F.col(c).alias("k"))
    return _bipartite(k("customer", "c_custkey"), k("orders", "o_orderkey"), o)


def event_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """All events in order of time, each joined to the next.  Event ids are dense and follow time, so the next
    one is a join of neighbours in id order, not a window over all events."""
    ev = table(spark, sf_dir, "events").select(F.col("event_id").alias("id"))
    return Graph(ev, canonical_edges(ev.join(ev.select((F.col("id") - 1).alias("id")), "id", "left_semi").select("id", (F.col("id") + 1).alias("next")), "id", "next"))


def user_event_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """Each user's events in order of time as a path."""
    ev = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    nxt = F.lead("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    return Graph(ev.select(F.col("event_id").alias("id")), canonical_edges(ev.select("event_id", nxt.alias("next")), "event_id", "next"))


def conv_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """Turns of each conversation as a path; ids are conv_id * 2^20 + turn."""
    t = table(spark, sf_dir, "conversations").select((F.col("conv_id") * (1 << 20) + F.col("turn")).alias("id"), "conv_id", "turn").distinct()
    nxt = F.lead("id").over(W.partitionBy("conv_id").orderBy("turn"))
    e = canonical_edges(t.select("id", nxt.alias("next")), "id", "next", "id")
    return Graph(t.select("id"), e)


def _with_text_keys(owners: DataFrame, pairs: DataFrame) -> Graph:
    """owners(k), pairs(a, text) -> bipartite graph; texts get dense ids in byte order."""
    names = dense_ids(pairs.select("text").distinct(), F.col("text"), "b")
    keyed = pairs.join(names, "text").select("a", "b")
    return _bipartite(owners, names.select(F.col("b").alias("k")), keyed)


def doc_sharedline(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents and the lines of 20 characters or more (trimmed) that two or more documents share."""
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("a"), F.explode(F.split("text", "\n")).alias("text"))
    d = d.filter(F.length(F.trim("text")) >= 20).distinct()
    shared = d.groupBy("text").agg(F.count("*").alias("n")).filter("n > 1").select("text")
    return _with_text_keys(table(spark, sf_dir, "documents").select(F.col("doc_id").alias("k")), d.join(shared, "text"))


def page_link(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages and the addresses of their links."""
    p = table(spark, sf_dir, "pages")
    links = p.select(F.col("page_id").alias("a"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("text")).distinct()
    return _with_text_keys(p.select(F.col("page_id").alias("k")), links)


def geo_hier(spark: SparkSession, sf_dir: str, backbone: str = "clique") -> Graph:
    """Regions (the backbone), their nations, and the customers and suppliers of each; ids key * 4 + kind."""
    t = lambda n: table(spark, sf_dir, n)
    key = lambda c, kind: pack_id(F.col(c), kind, 4)
    r = t("region").select(key("r_regionkey", 0).alias("id"))
    n, c, s = t("nation"), t("customer"), t("supplier")
    v = r.unionByName(n.select(key("n_nationkey", 1).alias("id"))).unionByName(c.select(key("c_custkey", 2).alias("id"))).unionByName(s.select(key("s_suppkey", 3).alias("id")))
    pairs = (
        n.select(key("n_nationkey", 1).alias("a"), key("n_regionkey", 0).alias("b"))
        .unionByName(c.select(key("c_custkey", 2).alias("a"), key("c_nationkey", 1).alias("b")))
        .unionByName(s.select(key("s_suppkey", 3).alias("a"), key("s_nationkey", 1).alias("b")))
    )
    if backbone == "clique":
        pairs = pairs.unionByName(r.select(F.col("id").alias("a")).join(r.select(F.col("id").alias("b")), F.col("a") < F.col("b")))
    elif backbone == "ring":
        size = r.count()
        pairs = pairs.unionByName(r.select(F.col("id").alias("a"), ((F.col("id") / 4 + 1).cast("long") % size * 4).alias("b")))
    return Graph(v, canonical_edges(pairs, "a", "b"))
