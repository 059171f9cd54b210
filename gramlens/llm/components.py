"""Connected components by alternating large-star and small-star over a table of links."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from gramlens.llm.common import Workspace


def _large(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select("v", "u"))
    least = both.groupBy("u").agg(F.min("v").alias("m"))
    return both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.least("u", "m").alias("v"))


def _small(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    return down.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))


def components(links: DataFrame, space: Workspace, name: str = "components") -> DataFrame:
    """(node, root) for every node of `links` (u, v): root is the smallest node that links reach.

    Links of a node with itself and repeated links count as one; no link gives no row. Every round is written to the
    workspace, which cuts lineage; a round moves only links, and the minimum of a node's neighbours is combined on
    the map side, so a node that a third of all links meet costs no task of its own.
    """
    edges = space.keep(links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").distinct(), f"{name}-0")
    mark, k = None, 0
    while True:
        k += 1
        edges = space.keep(_small(_large(edges).distinct()).distinct(), f"{name}-{k}")
        seen = edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if k > 1:
            space.drop(f"{name}-{k - 1}")
        if tuple(seen) == mark:
            space.drop(f"{name}-0")
            break
        mark = tuple(seen)
    nodes = edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return nodes.union(nodes.select(F.col("root").alias("node"), "root").distinct())
