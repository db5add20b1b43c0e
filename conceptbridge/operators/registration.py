"""Anchoring source data at a domain map, and the semantic index over the anchors."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import bounded
from .closure import transitive_closure
from .domain_map import DomainMap


def anchor(df: DataFrame, source: str, cls: str, key: Column, *concepts: Column) -> DataFrame:
    """obj, src, cls, anchors: lazily derived; an object may stand at several concepts at once."""
    return df.select(key.cast("string").alias("obj"), F.lit(source).alias("src"), F.lit(cls).alias("cls"), F.array_sort(F.array_distinct(F.array(*concepts))).alias("anchors"))


def register_anchors(dm: DomainMap, anchors: DataFrame, source: str) -> DomainMap:
    """The map with one joint concept below the concepts of each anchor set, tagged by source."""
    sets = anchors.select("anchors").where(F.size("anchors") > 0).distinct()
    name = F.concat(F.lit("subc("), F.array_join("anchors", "|"), F.lit(")"))
    edges = sets.select(name.alias("src_c"), F.lit("isa").alias("role"), F.explode("anchors").alias("dst_c"), F.lit(source).alias("origin"))
    return dm.plus(DomainMap(edges))


def register_class(dm: DomainMap, cls: str, concepts: list[str], source: str) -> DomainMap:
    """Hangs a whole source class below concepts."""
    return dm.plus(DomainMap.from_rows(dm.edges.sparkSession, [(f"{source}.{cls}", "isa", c) for c in concepts], source))


def register_context(dm: DomainMap, contexts: DataFrame, source: str, strict: bool = True) -> DomainMap:
    """Adds context edges (obj, edges: array<struct<role, src_c, dst_c>>) to the map; strict: each object's edges must be connected."""
    if strict and (bad := disconnected_contexts(contexts).limit(5).collect()):
        raise ValueError(f"contexts in several pieces: {[r.obj for r in bad]}")
    e = contexts.select(F.explode("edges").alias("e")).select("e.src_c", "e.role", "e.dst_c").distinct()
    return dm.plus(DomainMap(e.withColumn("origin", F.lit(source)).select("src_c", "role", "dst_c", "origin")))


def disconnected_contexts(contexts: DataFrame) -> DataFrame:
    """obj of contexts that aren't one connected graph, found row by row in one pass: an edge joins the components that it touches."""
    touches = lambda c, e: F.coalesce(F.array_contains(c, e["src_c"]) | F.array_contains(c, e["dst_c"]), F.lit(False))
    joined = lambda acc, e: F.array_distinct(F.concat(F.array(e["src_c"], e["dst_c"]), F.flatten(F.filter(acc, lambda c: touches(c, e)))))
    add = lambda acc, e: F.concat(F.filter(acc, lambda c: ~touches(c, e)), F.array(joined(acc, e)))
    parts = F.aggregate("edges", F.array().cast("array<array<string>>"), add)
    return contexts.where(F.size(parts) > 1).select("obj")


def unknown_anchors(dm: DomainMap, anchors: DataFrame) -> DataFrame:
    """src, concept of anchors that the map doesn't have."""
    used = anchors.select("src", F.explode("anchors").alias("concept")).distinct()
    return used.join(dm.concepts(), "concept", "left_anti").select("src", "concept")


def postings(*anchors: DataFrame) -> DataFrame:
    """concept, src, cls, obj; to be written partitioned by concept where lookups need it."""
    return reduce(DataFrame.unionByName, anchors).select(F.explode("anchors").alias("concept"), "src", "cls", "obj")


def build_index(*anchors: DataFrame) -> DataFrame:
    """concept, src, cls, n: objects per concept.  Counts combine map-side, so the bulk isn't shuffled."""
    rows = [a.select("src", "cls", F.explode("anchors").alias("concept")).groupBy("concept", "src", "cls").agg(F.count(F.lit(1)).alias("n")) for a in anchors]
    return reduce(DataFrame.unionByName, rows)


def build_joint_index(*anchors: DataFrame) -> DataFrame:
    """anchors, src, cls, n: objects per set of anchors, which tells what is at a place and of a kind at once."""
    rows = [a.groupBy("anchors", "src", "cls").agg(F.count(F.lit(1)).alias("n")) for a in anchors]
    return reduce(DataFrame.unionByName, rows)


def index_of(joint: DataFrame) -> DataFrame:
    """concept, src, cls, n, from the joint index alone."""
    return joint.select("src", "cls", "n", F.explode("anchors").alias("concept")).groupBy("concept", "src", "cls").agg(F.sum("n").alias("n"))


def merge_joint_index(index: DataFrame, delta: DataFrame) -> DataFrame:
    return index.unionByName(delta).groupBy("anchors", "src", "cls").agg(F.sum("n").alias("n"))


def merge_index(index: DataFrame, delta: DataFrame) -> DataFrame:
    return index.unionByName(delta).groupBy("concept", "src", "cls").agg(F.sum("n").alias("n"))


def below_concepts(dm: DomainMap, wanted: DataFrame, up: DataFrame | None = None) -> DataFrame:
    """concept, wanted: wanted concepts and their isa-descendants, whose instances are theirs too."""
    up = (transitive_closure(dm.role("isa")) if up is None else up).select(F.col("x").alias("concept"), F.col("y").alias("wanted"))
    same = wanted.select("concept", F.col("concept").alias("wanted"))
    return up.join(wanted.select(F.col("concept").alias("wanted")), "wanted", "left_semi").select("concept", "wanted").union(same).distinct()


def select_sources(index: DataFrame, dm: DomainMap, places: DataFrame, kinds: DataFrame | None = None, need: str = "both") -> DataFrame:
    """src, cls of sources with data for some wanted place (and, for pairs, some wanted kind)."""
    at = lambda wanted: index.join(below_concepts(dm, wanted), "concept", "left_semi").select("src", "cls").distinct()
    first = at(places)
    if kinds is None:
        return first
    return first.intersect(at(kinds)) if need == "both" else first.union(at(kinds)).distinct()


def select_sources_for_pairs(joint: DataFrame, dm: DomainMap, pairs: DataFrame, up: DataFrame | None = None) -> DataFrame:
    """src, cls of sources with an object at both ends of some wanted pair (place, kind), or at concepts below them."""
    up = transitive_closure(dm.role("isa")) if up is None else up
    at = lambda c: below_concepts(dm, pairs.select(F.col(c).alias("concept")).distinct(), up).select(F.col("concept").alias(f"at_{c}"), F.col("wanted").alias(c))
    sets = joint.select("src", "cls", "anchors").distinct()
    ends = sets.select("src", "cls", F.explode("anchors").alias("at_place"), "anchors").select("src", "cls", "at_place", F.explode("anchors").alias("at_kind")).distinct()
    return ends.join(at("place"), "at_place").join(at("kind"), "at_kind").join(pairs.select("place", "kind").distinct(), ["place", "kind"], "left_semi").select("src", "cls").distinct()


def presence(dm: DomainMap, index: DataFrame, variant: str = "mixed") -> DataFrame:
    """concept, presence: direct, indirect (data further down, by part or subclass edges) or absent.

    mixed lets a path mix both kinds of edge; separate allows one kind per path.
    """
    have = index.select(F.col("concept").alias("y")).distinct()
    down = dm.role("has_a")
    sub = dm.role("isa").select(F.col("y").alias("x"), F.col("x").alias("y"))
    reach = transitive_closure(down.union(sub)) if variant == "mixed" else transitive_closure(down).union(transitive_closure(sub))
    indirect = reach.join(have, "y", "left_semi").select(F.col("x").alias("concept")).distinct().withColumn("i", F.lit(True))
    direct = have.select(F.col("y").alias("concept")).withColumn("d", F.lit(True))
    state = F.when(F.col("d"), "direct").when(F.col("i"), "indirect").otherwise("absent")
    return dm.concepts().join(direct, "concept", "left").join(indirect, "concept", "left").select("concept", state.alias("presence"))


def selected_names(sources: DataFrame) -> list[str]:
    """Source names for the planner: which scans a plan has depends on them.  Bounded metadata."""
    rows = bounded(sources.select("src").distinct())
    if rows is None:
        raise ValueError("too many sources")
    return sorted(r.src for r in rows)
