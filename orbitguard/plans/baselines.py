"""Weaker protections to compare with: how far a graph is anonymous under each."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from orbitguard.operators import reident
from orbitguard.plans.iterate import running_sum_by
from orbitguard.sources.graph import Graph


def k_degree_level(g: Graph) -> int:
    """The least number of vertices that share a degree."""
    return reident.anonymity_level(reident.degree(g))


def k_neighborhood_level(g: Graph, exact: bool = True) -> int:
    """The least number of vertices with isomorphic neighbourhoods."""
    return reident.anonymity_level(reident.ego_signature(g, exact))


def naive_levels(g: Graph) -> DataFrame:
    """measure, level and unique vertices of the naively anonymised graph, which keeps every structure."""
    n = reident.measure_sizes(reident.feature_table(g))
    return n.groupBy("measure").agg(F.min("n").alias("level"), F.sum((F.col("n") == 1).cast("long")).alias("unique_vertices"))


def k_degree_sequence(g: Graph, k: int) -> DataFrame:
    """id, degree, wanted: in falling order of degree, groups of k (the last takes the rest) raised to their largest degree."""
    d = running_sum_by(reident.degree(g).withColumnRenamed("f", "degree"), [], [F.desc("degree"), "id"], F.lit(1), "r")
    n = g.vertices.count()
    group = F.least(F.floor(F.col("r") / k), F.lit(max(0, n // k - 1)))
    return d.withColumn("group", group).withColumn("wanted", F.max("degree").over(Window.partitionBy("group"))).select("id", "degree", "wanted")
