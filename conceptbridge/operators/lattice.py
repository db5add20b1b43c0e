"""Least upper and greatest lower bounds of location sets in a containment order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .closure import ascend, descend, transitive_closure


def lub(links: DataFrame, locations: DataFrame, candidates: DataFrame | None = None, pick: str | None = None, keep_empty: bool = False, closure: DataFrame | None = None) -> DataFrame:
    """grp, bound: every minimal common ancestor-or-self of a group's locations.

    locations has grp and location; candidates (concept) restricts the bounds; pick="first"
    leaves one per group, the deepest and then least name; keep_empty gives null to groups
    without a bound.  Nodes on a common cycle stand for one another: the least of their names
    bounds.  The closure is metadata; groups and locations are shuffled once per step.
    """
    tc = transitive_closure(links) if closure is None else closure
    loops = tc.where("x = y").select(F.col("x").alias("node"))
    if not loops.isEmpty():
        of = tc.join(tc.select(F.col("x").alias("y"), F.col("y").alias("x")), ["x", "y"]).groupBy(F.col("x").alias("node")).agg(F.min("y").alias("name"))
        named = lambda df, c: df.join(of, F.col(c) == F.col("node"), "left").withColumn(c, F.coalesce("name", c)).drop("node", "name")
        tc = named(named(tc, "x"), "y").where("x <> y").distinct()
        locations = named(locations.select("grp", "location"), "location")
        candidates = None if candidates is None else named(candidates.select("concept"), "concept")
    wanted = locations.select("grp", "location").distinct()
    up = tc.select(F.col("y").alias("location"), F.col("x").alias("bound"))
    above = wanted.join(up, "location").unionByName(wanted.select("location", "grp", F.col("location").alias("bound")))
    if candidates is not None:
        above = above.join(candidates.select(F.col("concept").alias("bound")).distinct(), "bound", "left_semi")
    size = wanted.groupBy("grp").agg(F.count(F.lit(1)).alias("size"))
    common = above.groupBy("grp", "bound").agg(F.count(F.lit(1)).alias("n")).join(size, "grp").where("n = size").select("grp", "bound")
    lower = common.alias("b").join(tc.alias("t"), F.col("b.bound") == F.col("t.x")).join(common.alias("c"), (F.col("c.grp") == F.col("b.grp")) & (F.col("c.bound") == F.col("t.y")) & (F.col("c.bound") != F.col("b.bound")))
    least = common.join(lower.select(F.col("b.grp").alias("grp"), F.col("b.bound").alias("bound")).distinct(), ["grp", "bound"], "left_anti")
    if pick == "first":
        depth = tc.groupBy(F.col("y").alias("bound")).agg(F.count(F.lit(1)).alias("depth"))
        order = Window.partitionBy("grp").orderBy(F.coalesce("depth", F.lit(0)).desc(), "bound")
        least = least.join(depth, "bound", "left").withColumn("k", F.row_number().over(order)).where("k = 1").select("grp", "bound")
    if keep_empty:
        least = size.select("grp").join(least, "grp", "left")
    return least


def glb(links: DataFrame, locations: DataFrame, **how) -> DataFrame:
    """grp, bound: the maximal common descendants-or-self."""
    return lub(links.select(F.col("y").alias("x"), F.col("x").alias("y")), locations, **how)


__all__ = ["ascend", "descend", "glb", "lub"]
