"""Domain maps: concepts, edges with roles, and who added them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import METADATA_ROWS, bounded, written
from . import closure

EDGE = "src_c string, role string, dst_c string, origin string"


@dataclass(frozen=True)
class DomainMap:
    """A set of edges (src_c, role, dst_c, origin), as a lazy DataFrame."""

    edges: DataFrame

    @staticmethod
    def from_rows(spark: SparkSession, rows, origin: str = "mediator") -> DomainMap:
        return DomainMap(spark.createDataFrame([(*r, origin) for r in rows], EDGE))

    @staticmethod
    def derive(df: DataFrame, src: Column, role: str, dst: Column, origin: str = "mediator") -> DomainMap:
        """Edges read off a table: distinct pairs of two expressions."""
        return DomainMap(df.select(src.alias("src_c"), F.lit(role).alias("role"), dst.alias("dst_c"), F.lit(origin).alias("origin")).where("src_c is not null and dst_c is not null").distinct())

    def settled(self, bound: int = METADATA_ROWS) -> DomainMap:
        """The map evaluated once: a local relation within the bound, a written table beyond it."""
        spark, rows = self.edges.sparkSession, bounded(self.edges, bound)
        return DomainMap(spark.createDataFrame([tuple(r) for r in rows], EDGE) if rows is not None else written(self.edges))

    def plus(self, *others: DomainMap) -> DomainMap:
        edges = self.edges
        for o in others:
            edges = edges.unionByName(o.edges)
        return DomainMap(edges.distinct())

    def role(self, name: str) -> DataFrame:
        return self.edges.where(F.col("role") == name).select(F.col("src_c").alias("x"), F.col("dst_c").alias("y")).distinct()

    def concepts(self) -> DataFrame:
        return self.edges.select(F.explode(F.array("src_c", "dst_c")).alias("concept")).distinct()

    def by_origin(self, origin: str) -> DomainMap:
        return DomainMap(self.edges.where(F.col("origin") == origin))

    def without(self, origin: str) -> DomainMap:
        return DomainMap(self.edges.where(F.col("origin") != origin))

    def isa_star(self) -> DataFrame:
        """Subsumption between named concepts, reflexive."""
        same = self.concepts().select(F.col("concept").alias("x"), F.col("concept").alias("y"))
        return closure.transitive_closure(self.role("isa")).union(same).distinct()

    def part_links(self, variant: str = "base", role: str = "has_a") -> DataFrame:
        """The direct part links that hold, the inferred ones included."""
        return closure.deductive_closure(self.role(role), self.role("isa"), variant)

    def navigate(self, concept: str, role: str, inferred: bool = True) -> DataFrame:
        """concept: what the role leads to from a concept."""
        links = self.part_links("two_sided", role) if inferred and role != "isa" else self.role(role)
        return links.where(F.col("x") == concept).select(F.col("y").alias("concept")).distinct()

    def with_rules(self, rules: list, origin: str = "rule") -> DomainMap:
        """The map with the roles that rules define: each role of the map is a predicate (x, y), and so is each head."""
        from ..plans.rules import Atom, evaluate

        heads = {r.head.pred for r in rules}
        used = {lit.pred for r in rules for lit in r.body if isinstance(lit, Atom)} - heads
        found = evaluate(rules, {p: self.role(p) for p in used})
        new = [DomainMap(df.toDF("src_c", "dst_c").select("src_c", F.lit(role).alias("role"), "dst_c", F.lit(origin).alias("origin"))) for role, df in found.items() if len(df.columns) == 2]
        return self.plus(*new)

    def defined_extent(self, concept: str, rules: list, facts: dict[str, DataFrame]) -> DataFrame:
        """obj, concept of a concept that rules define over facts and the map's roles (predicates role_<name>)."""
        from ..plans.rules import Atom, evaluate

        used = {lit.pred for r in rules for lit in r.body if isinstance(lit, Atom)}
        env = facts | {p: self.role(p[5:]) for p in used if p.startswith("role_")}
        return evaluate(rules, env)[concept].toDF("obj").withColumn("concept", F.lit(concept))

    def extent(self, concept: str, members: DataFrame, mode: str = "isa") -> DataFrame:
        """obj of a concept from rows (obj, concept): those at it (own), at it or subclasses (isa), or also at their parts (parts)."""
        at = members.select("obj", F.col("concept").alias("node"))
        if mode == "own":
            return at.where(F.col("node") == concept).select("obj").distinct()
        down = self.role("isa").select(F.col("y").alias("x"), F.col("x").alias("y"))
        if mode == "parts":
            down = down.union(self.part_links())
        elif mode != "isa":
            raise ValueError(mode)
        return at.join(closure.descend(down, concept).select("node"), "node", "left_semi").select("obj").distinct()

    def to_nodes_edges(self, marked: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(nodes: concept, marked; edges) of the part of the map that leads down to the marked concepts, for drawing a result."""
        up = self.edges.where(F.col("role") != "isa").select(F.col("dst_c").alias("x"), F.col("src_c").alias("y"))
        wanted = marked.select(F.col(marked.columns[0]).alias("root")).distinct()
        kept = closure.descend(up, wanted).select(F.col("node").alias("concept")).distinct()
        nodes = kept.join(wanted.select(F.col("root").alias("concept"), F.lit(True).alias("m")), "concept", "left").select("concept", F.coalesce("m", F.lit(False)).alias("marked"))
        inside = lambda c: kept.select(F.col("concept").alias(c))
        return nodes, self.edges.where(F.col("role") != "isa").join(inside("src_c"), "src_c", "left_semi").join(inside("dst_c"), "dst_c", "left_semi").select("src_c", "role", "dst_c").distinct()

    def depths(self, role: str = "isa") -> DataFrame:
        """concept, depth: the least number of the role's edges up to a concept without one."""
        e = self.role(role)
        tops = e.select(F.col("y").alias("root")).distinct().join(e.select(F.col("x").alias("root")), "root", "left_anti")
        return closure.descend(e.select(F.col("y").alias("x"), F.col("x").alias("y")), tops).groupBy(F.col("node").alias("concept")).agg(F.min("depth").alias("depth"))

    def stats(self) -> DataFrame:
        """concept, out_degree, in_degree, is_root, is_leaf over all roles."""
        ends = self.edges.select(F.col("src_c").alias("concept"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(self.edges.select("dst_c", F.lit(0), F.lit(1)))
        deg = ends.groupBy("concept").agg(F.sum("o").alias("out_degree"), F.sum("i").alias("in_degree"))
        return deg.withColumns({"is_root": F.col("in_degree") == 0, "is_leaf": F.col("out_degree") == 0})

    def weak_components(self) -> DataFrame:
        """concept, component: concepts joined by edges in any direction share the least name."""
        both = self.edges.select(F.col("src_c").alias("x"), F.col("dst_c").alias("y"))
        both = both.union(both.select(F.col("y").alias("x"), F.col("x").alias("y")))
        return closure.condense(both).select(F.col("node").alias("concept"), "component")

    def to_dot(self, marked: DataFrame | None = None) -> str:
        """Graphviz text of the map; marked concepts (a result's nodes) as diamonds.  Metadata only, under the bound."""
        rows = bounded(self.edges.orderBy("src_c", "role", "dst_c"))
        if rows is None:
            raise ValueError("too many edges to draw")
        lines = [f'  "{r.src_c}" -> "{r.dst_c}" [label="{r.role}"];' for r in rows]
        if marked is not None:
            lines += [f'  "{r[0]}" [shape=diamond];' for r in sorted(bounded(marked.distinct()) or [])]
        return "\n".join(["digraph map {", *lines, "}"])
