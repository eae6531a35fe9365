"""Connected components of an edge table by alternating stars; nothing goes to the driver but a checksum."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nway.llm.shared import Workspace


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One star step over undirected edges (a > b): larger neighbours, or smaller ones, move to the least."""
    if large:
        around = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    else:
        around = edges.select(F.col("a").alias("u"), F.col("b").alias("v"))
    least = around.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u"))
    moved = around.join(least, "u")
    if large:
        moved = moved.filter("v > u").select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        moved = moved.select(F.explode(F.array(F.struct(F.col("v").alias("a"), F.col("m").alias("b")), F.struct(F.col("u").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b")
    return moved.filter("a > b").distinct()


def components(space: Workspace, links: DataFrame) -> DataFrame:
    """(node, root) of every node of links(a, b); root is the least node reachable.

    The last round's edges stay in the workspace as "edges", for the returned frame.
    """
    edges = space.write("edges", links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a > b").distinct())
    before = None
    while True:
        fresh = space.write("next_edges", _star(_star(edges, True), False))
        now = tuple(space.first(fresh.select(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")))))
        space.drop("edges")
        space.rename("next_edges", "edges")
        edges = fresh
        if now == before:
            break
        before = now
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
