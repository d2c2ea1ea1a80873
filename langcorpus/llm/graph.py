"""Connected components by alternating star contractions, on DataFrames alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, staged


def _dealt_anew(minima: DataFrame) -> DataFrame:
    """One row per node, whose join then has an exchange on either side: only such joins does adaptive execution split
    where a node has a third of all edges."""
    return minima.select(F.col("a").bitwiseXOR(F.lit(0)).alias("a"), "m")


def _all_stars(edges: DataFrame) -> bool:
    """Whether every node either hangs on one smaller node or has nodes hanging on it, but not both."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("a").alias("node"), F.lit(1).alias("up")), F.struct(F.col("b").alias("node"), F.lit(0).alias("up")))))
    nodes = ends.groupBy("col.node").agg(F.sum("col.up").alias("up"), F.min("col.up").alias("least"))
    return nodes.filter("up > 1 or (up = 1 and least = 0)").isEmpty()


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """(node, component) for every node of ``edges(a, b)``; the component is its smallest node.

    Every round hangs each node's larger neighbours on its smallest one, then each node and its smaller
    neighbours on the smallest.  Both need one minimum per node, pre-aggregated, and a join by node.  Rounds grow with
    the logarithm of the longest path; each is written to the shared folder, which bounds the lineage, and the one
    before it is removed.  Edges that are stars are the answer: no round proves it, one count by node does.
    """
    now = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()
    now = staged(now, name)
    while not _all_stars(now):
        both = now.union(now.select("b", "a"))
        low = _dealt_anew(both.groupBy("a").agg(F.min("b").alias("m"))).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(_dealt_anew(low), "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b")
        fewer = staged(small.union(low.select("a", F.col("m").alias("b"))).distinct(), name)
        discard(now)
        now = fewer
    stars = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return stars.union(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
