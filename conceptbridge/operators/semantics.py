"""Formal semantics of domain maps: texts, entailment, models, assertion."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.terms import skolem
from ..storage import written
from .closure import deductive_closure, transitive_closure
from .domain_map import DomainMap


class UndecidableFragment(ValueError):
    """Reasoning is refused for maps whose concepts are defined by recursive rules with function terms."""


# One template per syntax; isa edges are plain inclusions.
SYNTAX = {
    "fo": ("forall x (%s(x) -> exists y (%s(y) and %s(x,y)))", "forall x (%s(x) -> %s(x))"),
    "fl": ("exists Y (Y:%2$s, %3$s(X,Y)) :- X:%1$s", "%1$s::%2$s"),
    "dl": ("%1$s [= exists %3$s.%2$s", "%1$s [= %2$s"),
}


def edge_semantics(dm: DomainMap, syntax: str) -> DataFrame:
    """src_c, role, dst_c, formula."""
    link, isa = SYNTAX[syntax]
    text = F.when(F.col("role") == "isa", F.format_string(isa, "src_c", "dst_c")).otherwise(F.format_string(link, "src_c", "dst_c", "role"))
    return dm.edges.select("src_c", "role", "dst_c", text.alias("formula")).distinct()


def require_decidable(definitions: list | None) -> None:
    """definitions: rules that define concepts or roles; see plans.rules."""
    if definitions:
        from ..plans.rules import has_function_terms, is_recursive

        if is_recursive(definitions) and has_function_terms(definitions):
            raise UndecidableFragment("recursive concept definitions with function terms")


def subsumptions(dm: DomainMap, definitions: list | None = None) -> DataFrame:
    """sub, sup between named concepts, reflexive pairs left out."""
    require_decidable(definitions)
    return transitive_closure(dm.role("isa")).where("x <> y").select(F.col("x").alias("sub"), F.col("y").alias("sup"))


def equivalent(dm: DomainMap) -> DataFrame:
    """Pairs of different concepts that subsume each other."""
    s = subsumptions(dm)
    return s.join(s.select(F.col("sup").alias("sub"), F.col("sub").alias("sup")), ["sub", "sup"]).where("sub < sup")


def entailed_edges(dm: DomainMap, role: str = "has_a", definitions: list | None = None) -> DataFrame:
    """x, y with: every x has some y, in all models of the map.  For maps of role and isa edges that is isa* r isa*."""
    require_decidable(definitions)
    return deductive_closure(dm.role(role), dm.role("isa"), "two_sided")


def canonical_model(dm: DomainMap) -> tuple[DataFrame, DataFrame]:
    """One element per concept: membership (elem, concept) and role pairs (role, a, b)."""
    star = dm.isa_star()
    roles = dm.edges.where("role <> 'isa'").select("role", F.col("src_c").alias("x"), F.col("dst_c").alias("b"))
    pairs = roles.join(star.select(F.col("x").alias("a"), F.col("y").alias("x")), "x").select("role", "a", "b").distinct()
    return star.select(F.col("x").alias("elem"), F.col("y").alias("concept")), pairs


def violated_edges(dm: DomainMap, members: DataFrame, pairs: DataFrame) -> DataFrame:
    """src_c, role, dst_c, elem for each member that breaks an edge's meaning; none in a model."""
    asked = dm.edges.select("src_c", "role", "dst_c").distinct().join(members.withColumnRenamed("concept", "src_c"), "src_c")
    ok_role = pairs.join(members.select(F.col("elem").alias("b"), F.col("concept").alias("dst_c")), "b").select("role", F.col("a").alias("elem"), "dst_c")
    ok_isa = members.select(F.lit("isa").alias("role"), "elem", F.col("concept").alias("dst_c"))
    return asked.join(ok_role.union(ok_isa).distinct(), ["role", "elem", "dst_c"], "left_anti").select("src_c", "role", "dst_c", "elem")


def unsatisfiable_concepts(dm: DomainMap, disjoint: list[tuple[str, str]] = ()) -> DataFrame:
    """Concepts no model can fill: below two disjoint ones, or needing a part that is."""
    spark, star = dm.edges.sparkSession, dm.isa_star()
    if not disjoint:
        return spark.createDataFrame([], "concept string")
    pairs = spark.createDataFrame(list(disjoint), "p string, q string")
    bad = star.select("x", F.col("y").alias("p")).join(pairs, "p").join(star.select("x", F.col("y").alias("q")), ["x", "q"]).select(F.col("x").alias("concept")).distinct()
    needs = entailed_edges(dm)
    for role in sorted(r.role for r in dm.edges.select("role").distinct().collect() if r.role not in ("isa", "has_a")):
        needs = needs.union(entailed_edges(dm, role))
    needs = written(needs.union(star.where("x <> y")))
    while True:
        more = needs.join(bad.withColumnRenamed("concept", "y"), "y").select(F.col("x").alias("concept")).distinct().join(bad, "concept", "left_anti")
        if more.isEmpty():
            return bad
        bad = written(bad.union(more))


def is_satisfiable(dm: DomainMap, disjoint: list[tuple[str, str]] = ()) -> bool:
    """Is there an interpretation in which every concept has a member?"""
    return unsatisfiable_concepts(dm, disjoint).isEmpty()


def missing_fillers(edges: DataFrame, members: DataFrame, pairs: DataFrame) -> DataFrame:
    """c, role, d, x: members x of c without a role partner in d, for all edges in one anti-join."""
    e = edges.select(F.col("src_c").alias("c"), "role", F.col("dst_c").alias("d")).distinct()
    asked = e.join(members.select(F.col("obj").alias("x"), F.col("concept").alias("c")), "c")
    filled = pairs.join(members.select(F.col("obj").alias("y"), F.col("concept").alias("d")), "y").select("role", "x", "d")
    return asked.join(filled, ["role", "x", "d"], "left_anti").select("c", "role", "d", "x")


def weakly_acyclic(edges: DataFrame) -> bool:
    """No cycle among the edges, so chained assertion ends without a depth bound."""
    r = edges.select(F.col("src_c").alias("x"), F.col("dst_c").alias("y"))
    return transitive_closure(r).where("x = y").isEmpty()


def assert_edges(edges: DataFrame, members: DataFrame, pairs: DataFrame, max_depth: int = 1) -> DataFrame:
    """c, role, d, x, y, depth: placeholders y that the edges assert where the object base has no filler.

    Negation looks at the base only; each further round looks at the round before it, so a
    placeholder gets its own parts, up to max_depth.  The base itself is never changed.
    """
    out, known, links = None, members.select("obj", "concept"), pairs.select("role", "x", "y")
    for depth in range(1, max_depth + 1):
        new = missing_fillers(edges, known, links).withColumn("y", skolem("new", F.col("c"), F.col("role"), F.col("d"), F.col("x"))).withColumn("depth", F.lit(depth))
        if max_depth > 1:
            new = written(new)
            if new.isEmpty():
                break
        out = new if out is None else out.unionByName(new)
        known = known.union(new.select(F.col("y").alias("obj"), F.col("d").alias("concept")))
        links = links.unionByName(new.select("role", "x", "y"))
    return out if out is not None else new
