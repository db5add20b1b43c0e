"""The alternatives a model-based mediator is compared with, each on its own terms."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.closure import transitive_closure


def structural_join(a: DataFrame, b: DataFrame) -> DataFrame:
    """Views over structure alone: worlds join on attributes of equal name and type; without any, nothing joins."""
    shared = [c for c, t in a.dtypes if (c, t) in b.dtypes]
    if not shared:  # no attribute of one world meets one of the other
        attributes = lambda df: df.select(F.explode(F.array(*[F.struct(F.lit(f"{c} {t}").alias("attribute"), F.col(c).cast("string").alias("value")) for c, t in df.dtypes])).alias("of")).select("of.*")
        x, y = attributes(a).withColumnRenamed("value", "left"), attributes(b).withColumnRenamed("value", "right")
        return x.join(y, "attribute").where(F.col("left") == F.col("right")).select("left", "right")
    return a.join(b, shared).select(F.col(shared[0]).cast("string").alias("left"), F.col(shared[0]).cast("string").alias("right"))


def gav(facts: DataFrame, place: str) -> DataFrame:
    """A global view over sources without the map: only data anchored exactly at the place is seen."""
    return facts.where(F.col("place") == place)


def full_closure_contains(links: DataFrame, root: str) -> DataFrame:
    """node below a root from the materialised closure of all links, instead of a traversal from the root."""
    return transitive_closure(links).where(F.col("x") == root).select(F.col("y").alias("node"))


def to_eav(df: DataFrame, key: str) -> DataFrame:
    """entity, attribute, value: a row per attribute; types are lost."""
    rest = [c for c in df.columns if c != key]
    return df.select(F.col(key).cast("string").alias("entity"), *[F.col(c).cast("string").alias(c) for c in rest]).unpivot("entity", rest, "attribute", "value")


def from_eav(eav: DataFrame, attributes: list[str]) -> DataFrame:
    return eav.groupBy("entity").pivot("attribute", attributes).agg(F.first("value"))


def to_triples(df: DataFrame, key: str, prefix: str) -> DataFrame:
    """s, p, o of a class extent."""
    e = to_eav(df, key)
    return e.select(F.concat(F.lit(f"{prefix}/"), "entity").alias("s"), F.col("attribute").alias("p"), F.col("value").alias("o"))


def triple_pattern(triples: DataFrame, p: str, s: str, o: str) -> DataFrame:
    return triples.where(F.col("p") == p).select(F.col("s").alias(s), F.col("o").alias(o))


def convert_context(value: Column, source: str, target: str, factors: dict[str, float]) -> Column:
    """A value of a semantic type moved between contexts (units); it resolves attributes, not worlds."""
    return F.round(value * F.lit(factors[source] / factors[target]), 6)


class NoInverse(ValueError):
    """A recursive view has no inverse rules."""


def lav_answer(views: dict[str, tuple[DataFrame, tuple[str, ...], dict[str, tuple[str, ...]]]], query: list[tuple[str, tuple[str, ...]]], head: list[str]) -> DataFrame:
    """Local-as-view by inverse rules for conjunctive views.

    views: name -> (extension, head variables, {global relation: variables}); variables that
    aren't in the head become function terms of the head.  A view that mentions itself is recursive.
    """
    rels: dict[str, list[DataFrame]] = {}
    for name, (ext, vars_, body) in views.items():
        if name in body:
            raise NoInverse(name)
        ext = ext.toDF(*vars_)
        for rel, args in body.items():
            cols = [F.col(a).cast("string") if a in vars_ else F.concat(F.lit(f"{name}.{a}("), F.concat_ws("|", *vars_), F.lit(")")) for a in args]
            rels.setdefault(rel, []).append(ext.select(*[c.alias(f"c{k}") for k, c in enumerate(cols)]))
    parts = []
    for rel, args in query:
        df = reduce(DataFrame.union, rels[rel]).distinct().toDF(*args)
        parts.append(df)
    out = parts[0]
    for p in parts[1:]:
        out = out.join(p, [c for c in p.columns if c in out.columns])
    for h in head:
        out = out.where(~F.col(h).contains("("))
    return out.select(*head).distinct()


def rewrite(query: str, equivalences: dict[str, str], run: Callable[[str], DataFrame]) -> dict[str, DataFrame]:
    """The query and its reformulations by declared equivalences Q1 ~ Q2, each run."""
    forms, front = [query], [query]
    while front:
        q = front.pop()
        for a, b in [*equivalences.items(), *[(b, a) for a, b in equivalences.items()]]:
            if a in q and (n := q.replace(a, b)) not in forms:
                forms.append(n)
                front.append(n)
    return {f: run(f) for f in forms}


def bounded_unfolding(r: DataFrame, depth: int) -> DataFrame:
    """Pairs joined by at most depth edges: what a query without recursion can say."""
    out, step = r.select("x", "y"), r.select("x", "y")
    for _ in range(depth - 1):
        step = step.alias("p").join(r.alias("q"), F.col("p.y") == F.col("q.x")).select(F.col("p.x").alias("x"), F.col("q.y").alias("y")).distinct()
        out = out.union(step)
    return out.distinct()
