"""Connected components of an undirected edge table by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.runtime import materialize


def _with_least(edges: DataFrame) -> DataFrame:
    """Each (u, v) with m, the least of u and its neighbours.

    The least is pre-aggregated before it is shuffled, and the join is one whose skewed partitions Spark splits: a hub's
    neighbours are never gathered in one task.
    """
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    return edges.join(least, "u").select("u", "v", F.least("u", "m").alias("m"))


def _stars(edges: DataFrame) -> bool:
    """Whether all trees are stars: no node has two parents or is a parent below a parent."""
    one, none = F.lit(1).cast("bigint"), F.lit(0).cast("bigint")
    ends = edges.select(F.col("u").alias("n"), one.alias("child"), none.alias("parent")).unionByName(edges.select(F.col("v").alias("n"), none.alias("child"), one.alias("parent")))
    each = ends.groupBy("n").agg(F.sum("child").alias("child"), F.max("parent").alias("parent"))
    odd = F.max(((F.col("child") > 1) | ((F.col("child") > 0) & (F.col("parent") > 0))).cast("int"))
    return not each.agg(odd.alias("odd")).first().odd


def component_labels(edges: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(node, label) of every node that has an edge: label is the least node reachable. Ends when all trees are stars."""
    now = materialize(edges.where(f"{u} <> {v}").select(F.greatest(u, v).alias("u"), F.least(u, v).alias("v")).distinct(), "edges")
    while not _stars(now):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _with_least(both).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small = _with_least(large)
        now = materialize(small.where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(small.select("u", F.col("m").alias("v"))).distinct(), "edges")
    return now.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())
