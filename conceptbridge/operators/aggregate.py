"""Aggregates over a domain map below a root.

Facts are reduced to one mergeable state per concept before the map is joined, so the
bulk is shuffled once, combined map-side, and what meets the map is metadata.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .closure import descend, path_counts, transitive_closure

AGGREGATES = ("sum", "count", "min", "max", "avg", "stddev", "approx_distinct", "median")
_SKETCHED = ("approx_distinct", "median")


def _states(measure: Column, agg: str) -> list[Column]:
    """Partial states: sums are exact decimals, so merging in any order gives the same."""
    exact = measure.cast("decimal(18,2)")
    base = [F.count(measure).alias("n")]
    if agg in ("sum", "avg", "count"):
        base.append(F.sum(exact).alias("s"))
    if agg == "stddev":
        base += [F.sum(exact).alias("s"), F.sum((exact * exact).cast("decimal(38,4)")).alias("q")]
    if agg in ("min", "max"):
        base.append(getattr(F, agg)(measure).alias("s"))
    if agg == "approx_distinct":
        base.append(F.hll_sketch_agg(measure.cast("string"), 12).alias("s"))
    if agg == "median":
        base.append(F.kll_sketch_agg_double(measure.cast("double")).alias("s"))
    return base


def _merged(agg: str) -> list[Column]:
    merge = {"min": F.min, "max": F.max, "approx_distinct": F.hll_union_agg, "median": F.kll_merge_agg_double if hasattr(F, "kll_merge_agg_double") else None}.get(agg, F.sum)
    if merge is None:
        raise NotImplementedError("this Spark cannot merge quantile sketches")
    return [F.sum("n").alias("n"), merge("s").alias("s"), *([F.sum("q").alias("q")] if agg == "stddev" else [])]


def _value(agg: str) -> Column:
    s, n = F.col("s"), F.col("n")
    return {
        "sum": s.cast("double"), "count": n.cast("double"), "min": s.cast("double"), "max": s.cast("double"),
        "avg": F.round(s.cast("double") / n, 6), "approx_distinct": F.hll_sketch_estimate(s).cast("double") if agg == "approx_distinct" else s,
        "stddev": F.round(F.sqrt(F.greatest(F.lit(0.0), (F.col("q").cast("double") - s.cast("double") * s.cast("double") / n) / (n - 1))), 6) if agg == "stddev" else s,
        "median": F.expr("kll_sketch_get_quantile_double(s, 0.5D)") if agg == "median" else s,
    }[agg]


def aggregate_over_map(facts: DataFrame, anchor: Column, measure: Column, links: DataFrame, root: str, agg: str = "sum", mode: str = "node", by: tuple[str, ...] = (), isa: DataFrame | None = None, dedupe: str = "count_once", keep_empty: bool = False) -> DataFrame:
    """root, node, depth, value, n (and the by columns) for the concepts reached from the root.

    node: a concept's own facts; level: all facts at one depth; subtree: the concept and the set
    below it.  With isa, facts at sub-concepts count for a concept too; a level takes each anchor
    at the shallowest depth that covers it.  dedupe="per_path" weighs a concept by its link
    paths from the root (sum and count on acyclic links).  Concepts without facts are dropped
    unless keep_empty.
    """
    states = facts.select(anchor.alias("anchor"), measure.alias("m"), *by).groupBy("anchor", *by).agg(*_states(F.col("m"), agg))
    below = descend(links, root)
    cover = below.select("node", "depth", F.col("node").alias("anchor"))
    if isa is not None:
        up = transitive_closure(isa)
        cover = cover.union(below.join(up, below.node == up.y).select("node", "depth", F.col("x").alias("anchor"))).distinct()
    if mode == "subtree":
        pairs = transitive_closure(links)
        tree = below.select("node", "depth").join(pairs, F.col("node") == pairs.x).select("node", "depth", F.col("y").alias("under"))
        tree = tree.union(below.select("node", "depth", F.col("node").alias("under")))
        cover = tree.join(cover.select(F.col("node").alias("under"), "anchor"), "under").select("node", "depth", "anchor").distinct()
    if mode == "level":
        cover = cover.groupBy("anchor").agg(F.min("depth").alias("depth")).select(F.lit(None).cast("string").alias("node"), "depth", "anchor")
    joined = cover.join(states, "anchor")
    if dedupe == "per_path":
        if agg not in ("sum", "count") or mode == "subtree":
            raise ValueError("per_path weighs sums and counts of nodes or levels")
        w = path_counts(links, root).withColumnRenamed("n", "w")
        joined = joined.join(w, joined.node == w.node if mode == "node" else joined.anchor == w.node).drop(w.node)
        joined = joined.withColumns({"n": F.col("n") * F.col("w"), "s": F.col("s") * F.col("w")})
    out = joined.groupBy("node", "depth", *by).agg(*_merged(agg)).withColumn("value", _value(agg))
    if keep_empty and not by:
        left = below.select("node", "depth") if mode != "level" else below.select(F.lit(None).cast("string").alias("node"), "depth").distinct()
        out = left.join(out.select(F.col("node").alias("o_node"), F.col("depth").alias("o_depth"), "value", "n"), F.expr("node <=> o_node and depth = o_depth"), "left").withColumn("n", F.coalesce("n", F.lit(0)))
    return out.select(F.lit(root).alias("root"), "node", "depth", "value", F.col("n").cast("long").alias("n"), *by)
