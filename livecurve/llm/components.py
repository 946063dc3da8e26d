"""Connected components of an edge table by alternating star contraction.

Both steps are joins and minimum aggregations (partial first), so a node with many edges is no bottleneck;
rounds grow with the logarithm of the longest chain.  Every round is written to the shared folder; rounds end
when the edges are stars around least nodes, which one aggregation tells.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop_cut


def _stars(e: DataFrame) -> bool:
    """Whether every node of ``e`` (u > v) is either a centre or tied to one centre alone."""
    ends = e.select(F.col("u").alias("x"), F.lit(1).alias("out"), F.lit(0).alias("in"))
    ends = ends.union(e.select("v", F.lit(0), F.lit(1))).groupBy("x").agg(F.sum("out").alias("out"), F.max("in").alias("in"))
    return ends.where(F.col("out") + F.col("in") > 1).where("out > 0").isEmpty()


def components(edges: DataFrame) -> DataFrame:
    """(node, label) for every node of ``edges`` (a, b): the least node of its component."""
    e = edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    e = cut(e, "stars")
    while not _stars(e):
        both = e.union(e.select("v", "u")).toDF("u", "v")
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = cut(large, "stars")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", "m"), F.struct(F.col("v").alias("u"), "m"))).alias("x"))
        small = small.select(F.col("x.u").alias("u"), F.col("x.m").alias("v")).where("u <> v").distinct()
        nxt = cut(small, "stars")
        drop_cut(e, large)
        e = nxt
    return e.select(F.col("u").alias("node"), F.col("v").alias("label")).union(e.select("v", "v").distinct())


def extended(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """The labels (node, label) of a graph to which ``edges`` (a, b) are added: only components that these
    touch are contracted anew, each as one node, its least."""
    at = lambda c: labels.select(F.col("node").alias(c), F.col("label").alias(f"{c}_label"))
    e = edges.join(at("a"), "a", "left").join(at("b"), "b", "left")
    e = e.select(*[F.coalesce(f"{c}_label", c).alias(c) for c in ("a", "b")])
    more = components(e)
    moved = labels.join(more.select(F.col("node").alias("label"), F.col("label").alias("to")), "label", "left")
    return moved.select("node", F.coalesce("to", "label").alias("label")).union(more.join(labels, "node", "left_anti"))
