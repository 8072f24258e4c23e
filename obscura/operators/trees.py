"""Trees over the relational tables, and general operations on edge tables.

An edge table has (child, parent); ids carry their kind as a prefix, so that a part
and a customer of the same number never meet.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from obscura.operators.texts import JAVA_PATTERNS
from obscura.sources.sinks import removed, settled

ROOT = "*"


def edges(df: DataFrame, chain: list[Column]) -> DataFrame:
    """Distinct (child, parent) pairs of the neighbours in ``chain``, leaf first."""
    pairs = [F.struct(a.alias("child"), b.alias("parent")) for a, b in zip(chain, chain[1:], strict=False)]
    return df.select(F.explode(F.array(*pairs)).alias("e")).select("e.*").where("child is not null and parent is not null").distinct()


def geo_edges(customer: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    full = customer.join(F.broadcast(nation), customer["c_nationkey"] == nation["n_nationkey"]).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return edges(full, [F.concat(F.lit("c"), F.col("c_custkey").cast("string")), F.col("n_name"), F.col("r_name"), F.lit(ROOT)])


def product_edges(part: DataFrame) -> DataFrame:
    leaf = F.concat(F.lit("p"), F.col("p_partkey").cast("string"))
    name = F.col("p_name")
    return edges(part, [leaf, name, F.substring_index(name, " ", -1), F.lit(ROOT)])


def calendar_edges(dates: DataFrame, column: str) -> DataFrame:
    d = F.col(column)
    q = F.concat(F.year(d).cast("string"), F.lit("-Q"), F.quarter(d).cast("string"))
    return edges(dates, [F.date_format(d, "yyyy-MM-dd"), F.date_format(d, "yyyy-MM"), q, F.year(d).cast("string"), F.lit(ROOT)])


def web_edges(pages: DataFrame) -> DataFrame:
    host = F.regexp_extract("url", r"^https?://([^/?#]+)", 1)
    section = F.concat(host, F.lit("/"), F.regexp_extract("url", r"^https?://[^/?#]+/([^/?#]+)", 1))
    domain = F.regexp_extract(host, r"([^.]+\.[^.]+)$", 1)
    return edges(pages, [F.col("url"), section, host, domain, F.lit(ROOT)]).where("child <> parent")


def contact_edges(docs: DataFrame) -> DataFrame:
    """E-mail addresses by domain and its end, phone numbers by their first digits, IPv4 addresses by /24, /16 and /8 block."""
    found = lambda kind: docs.select(F.explode(F.regexp_extract_all("text", F.lit(JAVA_PATTERNS[kind]), F.lit(0))).alias("x"))
    x = F.col("x")
    block = lambda n: F.concat(F.substring_index(x, ".", n), F.lit(".*"))
    domain = F.substring_index(x, "@", -1)
    digits = F.regexp_replace(x, r"[^\d+]", "")
    start = lambda n: F.concat(F.substring(digits, 1, n), F.lit("*"))
    return (
        edges(found("ip"), [x, block(3), block(2), block(1), F.lit("*ip")])
        .union(edges(found("email"), [x, domain, F.concat(F.lit("*."), F.substring_index(domain, ".", -1)), F.lit("*mail")]))
        .union(edges(found("phone"), [x, start(6), start(3), F.lit("*phone")]))
    )


def user_edges(customer: DataFrame) -> DataFrame:
    """Customers by market segment and by thousands of their balance."""
    band = F.concat(F.col("c_mktsegment"), F.lit("/"), F.floor(F.col("c_acctbal") / 1000).cast("string"))
    return edges(customer, [F.concat(F.lit("u"), F.col("c_custkey").cast("string")), band, F.col("c_mktsegment"), F.lit(ROOT)])


def closure(edge: DataFrame) -> DataFrame:
    """(term, level, node) for every leaf: itself and its ancestors, one join a level up to the last root.

    Each layer is written once and the next one reads it. A path that meets its own
    term again, or is longer than the number of inner nodes, is a cycle, which is an error.
    """
    leaves = edge.join(edge.select(F.col("parent").alias("child")).distinct(), "child", "left_anti").select("child").distinct()
    up = settled(edge.select(F.col("child").alias("node"), "parent"), "edges")
    if not edge.isEmpty() and leaves.isEmpty():
        raise ValueError("the edges have no leaf: they form cycles")
    most = up.select("node").distinct().count()
    layer = settled(leaves.select(F.col("child").alias("term"), F.lit(0).alias("level"), F.col("child").alias("node")), "layer")
    layers = [layer]
    while True:
        layer = settled(layer.join(up, "node").select("term", F.lit(len(layers)).alias("level"), F.col("parent").alias("node")).distinct(), "layer")
        if layer.isEmpty():
            return reduce(DataFrame.unionByName, layers)
        if len(layers) > most:
            raise ValueError("the edges hold a cycle")
        layers.append(layer)


def on_cycles(edge: DataFrame) -> DataFrame:
    """(node): nodes that lie on a cycle or between two: what is left when leaves and roots are taken off, again and again."""
    left = settled(edge.select("child", "parent").distinct(), "left")
    while True:
        down, up = left.select(F.col("child").alias("parent")).distinct(), left.select(F.col("parent").alias("child")).distinct()
        less = settled(left.join(down, "parent", "left_semi").join(up, "child", "left_semi"), "left")
        before, after = left.count(), less.count()
        removed(left)
        left = less
        if before == after:
            return left.select(F.col("child").alias("node")).distinct()


def volumes(closed: DataFrame) -> DataFrame:
    """(node, volume): distinct leaves below each node, itself included."""
    return closed.select("term", "node").distinct().groupBy("node").agg(F.count(F.lit(1)).alias("volume"))


def violations(edge: DataFrame) -> DataFrame:
    """(kind, node): nodes with several parents, roots, self-loops, and nodes on longer cycles."""
    multi = edge.groupBy("child").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select(F.lit("parents").alias("kind"), F.col("child").alias("node"))
    loops = edge.where("child = parent").select(F.lit("loop").alias("kind"), F.col("child").alias("node"))
    cycles = on_cycles(edge.where("child <> parent")).select(F.lit("cycle").alias("kind"), "node")
    tops = edge.select(F.col("parent").alias("child")).distinct().join(edge.select("child"), "child", "left_anti").select(F.lit("root").alias("kind"), F.col("child").alias("node"))
    return multi.unionByName(loops).unionByName(tops).unionByName(cycles)


def paths(closed: DataFrame) -> DataFrame:
    """(term, nodes, vols): nodes from each leaf to its root, and their volumes."""
    steps = closed.join(volumes(closed), "node")
    one = steps.groupBy("term").agg(F.sort_array(F.collect_list(F.struct("level", "node", "volume"))).alias("x"))
    return one.select("term", F.transform("x", lambda s: s["node"]).alias("nodes"), F.transform("x", lambda s: s["volume"]).alias("vols"))
