"""Connected components of an edge table by alternating star contractions; edges stay a distributed table throughout."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first())


def _stars(edges: DataFrame) -> DataFrame:
    """Large star, then small star: every node's greater neighbours, then the node itself, move to its smallest neighbour."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least("u", F.min("v")).alias("m"))
    large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
    low = large.groupBy("u").agg(F.min("v").alias("m"))
    moved = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v")
    return moved.unionByName(low.select("u", F.col("m").alias("v"))).distinct()


def components(links: DataFrame, scratch: Scratch, tag: str = "cc", most_rounds: int = 60) -> DataFrame:
    """(node, component) of every node that has a link; a component is named by its smallest node. Links: a, b, unordered.

    A round takes the edge set closer to stars around the smallest nodes; it ends when a round changes nothing, after a number of rounds
    that grows with the logarithm of the longest path."""
    edges = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u > v").distinct()
    edges, before = scratch.keep(edges, f"{tag}-0"), None
    for k in range(1, most_rounds):
        mark = _mark(edges)
        if mark == before or not mark[0]:
            break
        before = mark
        edges = scratch.keep(_stars(edges), f"{tag}-{k}")
        scratch.drop(f"{tag}-{k - 1}")
    else:
        raise RuntimeError("components did not settle")
    member = edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return member.unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
