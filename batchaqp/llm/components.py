"""Connected components of an edge table by alternating star contractions: joins, no driver-side graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import compacted, few


def _contracted(edges: DataFrame, nearer: DataFrame, keep: str) -> DataFrame:
    """Each edge (u, v) with u's smallest neighbour m; ``keep`` picks the edges that move to (v, m)."""
    least = nearer.groupBy("u").agg(F.min("v").alias("m"))
    return edges.join(least, "u").selectExpr("u", "v", "least(m, u) AS m").where(keep).selectExpr("v AS u", "m AS v")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (columns a, b): root is the smallest node that can be reached.

    Edges may repeat, in any direction; edges from a node to itself and null ends count as absent. An empty table gives an empty result.
    """
    stars = compacted(edges.where("a <> b").selectExpr("greatest(a, b) AS u", "least(a, b) AS v").distinct())
    seen = None
    while True:
        state = stars.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if state == seen or not state["n"]:
            return stars.selectExpr("u AS node", "v AS root").union(stars.selectExpr("v", "v").distinct())
        seen = state
        both = stars.selectExpr("inline(array(struct(u, v), struct(v AS u, u AS v)))")
        large = few(few(_contracted(both, both, "v > u").where("u <> v"), state["n"]).distinct(), state["n"])
        down = large.selectExpr("greatest(u, v) AS u", "least(u, v) AS v")
        least = down.groupBy("u").agg(F.min("v").alias("m"))
        small = few(down.join(least, "u").selectExpr("if(v <> m, v, u) AS u", "m AS v"), state["n"])
        stars = compacted(small.selectExpr("greatest(u, v) AS u", "least(u, v) AS v").distinct())
