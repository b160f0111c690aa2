"""Connected components of a table of links, by smallest reachable id."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def connected_components(links: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(id, component) for every id in a link; component is the smallest id it can reach.

    Links are replaced round by round: each node's larger neighbours, and then
    each node's smaller ones, are tied to the smallest node next to it, until
    every component is a star. A round keeps the components and shortens the
    paths, so the rounds grow with the logarithm of the longest path. Nulls and
    loops are ignored. Every round is written to the shared folder.
    """
    forward = links.select(F.least(a, b).alias("low"), F.greatest(a, b).alias("high")).where("low < high").distinct()
    edges = written(forward, "links")
    before = None
    for _ in range(max_rounds):
        both = edges.select(F.col("low").alias("x"), F.col("high").alias("y")).union(edges.select(F.col("high").alias("x"), F.col("low").alias("y")))
        least = both.groupBy("x").agg(F.least(F.min("y"), F.first("x")).alias("m"))
        large = both.where("y > x").join(least, "x").select(F.col("m").alias("low"), F.col("y").alias("high")).where("low < high").distinct()
        # now each node towards its smaller neighbours
        down = large.select(F.col("high").alias("x"), F.col("low").alias("y"))
        root = down.groupBy("x").agg(F.min("y").alias("m"))
        small = down.join(root, "x").select(F.col("m").alias("low"), F.col("y").alias("high")).where("low < high")
        edges = written(small.union(root.select(F.col("m").alias("low"), F.col("x").alias("high"))).distinct(), "links")
        state = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("low", "high").cast("decimal(38,0)")).alias("h")).head()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("high").alias("id"), F.col("low").alias("component")).union(edges.select(F.col("low").alias("id"), F.col("low").alias("component")).distinct())
