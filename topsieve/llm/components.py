"""Connected components of a graph of edges, without collecting any of it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def _stars(edges: DataFrame, large: bool) -> DataFrame:
    """One contraction: a node's larger neighbours (large) or its smaller ones and itself (small) point to the smallest of its neighbourhood."""
    if large:
        both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        return both.where("v > u").join(low, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
    low = edges.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
    moved = edges.join(low, edges["a"] == low["u"]).where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionAll(low.select(F.col("u").alias("a"), F.col("m").alias("b"))).distinct()


def connected(edges: DataFrame, most: int = 60) -> DataFrame:
    """(node, root) for every node of an edge (a, b); root is the component's smallest node. Large-star and small-star contractions in turn, each a
    few aggregations and joins by node, until nothing changes; a hub's edges are aggregated before they are shuffled. Nulls and loops are no edges."""
    edges = edges.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    edges, before = materialise(edges, "components"), None
    for _ in range(most):
        n, mark = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if n == 0 or (n, mark) == before:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionAll(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
        before = n, mark
        edges = materialise(_stars(_stars(edges, True), False), "components")
    raise RuntimeError(f"components did not settle in {most} rounds")


#: Parts into which the rows of one root are dealt, so that a large component is spread over tasks.
SALTS = 32


def component_ids(nodes: DataFrame, groups: DataFrame) -> DataFrame:
    """(node, component_id): the smallest `low` of a node's component. nodes: node and low (one row per node), groups: what connected() gives. A large component's rows are dealt by root and a salt;
    its smallest id is aggregated before the shuffle and copied to every salt, so that no task gets them all."""
    member = materialise(nodes.select("node", "low").join(groups, "node", "left"), "components")
    inside = member.where("root is not null")
    salt = F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int")
    part = inside.groupBy("root", salt.alias("salt")).agg(F.min("low").alias("low"))
    least = part.groupBy("root").agg(F.min("low").alias("component_id")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    found = inside.withColumn("salt", salt).join(least, ["root", "salt"]).select("node", "component_id")
    return found.unionAll(member.where("root is null").select("node", F.col("low").alias("component_id")))
