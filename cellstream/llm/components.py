"""Distributed connected components by alternating large-star and small-star steps.

Edges never leave the cluster.  Each round writes its edges to the shared folder, so
a lost executor costs one round at most.  The driver reads two numbers a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .skew import join_hot
from .storage import forget, written


def _star(edges: DataFrame, large: bool, total: int) -> DataFrame:
    """One step over edges (u > v).

    Large star: every node ties its larger neighbours to the least node around it.
    Small star: every node ties its smaller neighbours and itself to the least one.
    The least neighbour comes from a partially aggregated minimum and is joined back,
    so a node with very many neighbours is never gathered into one row or one task.
    ``total`` is the count of edges.
    """
    if large:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("least"), F.count(F.lit(1)).alias("size")).select("u", F.least("u", "least").alias("least"), "size")
        out = join_hot(both.filter("v > u"), low, "u", "size", 2 * total).select(F.col("v").alias("u"), F.col("least").alias("v"))
    else:
        low = edges.groupBy("u").agg(F.min("v").alias("least"), F.count(F.lit(1)).alias("size"))
        out = join_hot(edges, low, "u", "size", total).select(F.col("v").alias("u"), F.col("least").alias("v"))
        out = out.unionByName(low.select("u", F.col("least").alias("v")))
    return out.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()


def connected_components(edges: DataFrame, src: str, dst: str) -> DataFrame:
    """Rows (node, component) for every node of ``edges``; component is its least node.

    Null ends and self loops tie nothing: a node with a self loop only is its own
    component, an edge with a null end is left out.  An empty input gives no rows.
    """
    raw = edges.select(F.col(src).alias("u"), F.col(dst).alias("v")).filter("u is not null and v is not null")
    nodes = raw.select("u").union(raw.select("v")).distinct()
    now = written(raw.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "cc")
    mark = None
    total = now.count()
    while total:
        star = written(_star(now, True, total), "cc")
        forget(now)
        now = written(_star(star, False, total), "cc")
        forget(star)
        seen = tuple(now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if seen == mark:
            break
        mark, total = seen, seen[0]
    star = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return nodes.withColumnRenamed("u", "node").join(star, "node", "left").select("node", F.coalesce("root", "node").alias("component"))
