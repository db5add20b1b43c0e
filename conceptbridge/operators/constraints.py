"""Integrity constraints as denials.  Each check returns the rows (constraint, witness, args) of the class ic.

An empty result means that the constraint holds.  Checks are one anti-join or one grouped
count each, so a limit(1) on them stops early.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.terms import skolem
from ..storage import written

#: Rows a side of the tiles in which the pairs of a large group are given out, and the most tasks that share them.
TILE, TASKS = 2_048, 10_000


def witnesses(rows: DataFrame, constraint: str, *args, once: bool = False) -> DataFrame:
    """One ic row per distinct witness: the constraint's name, a term over args, and args as text.  once: the rows are distinct already."""
    cols = [F.col(a) if isinstance(a, str) else a for a in args]
    found = rows.select(F.lit(constraint).alias("constraint"), skolem(constraint, *cols).alias("witness"), F.array(*[c.cast("string") for c in cols]).alias("args"))
    return found if once else found.distinct()


def missing_reflexive(c: DataFrame, r: DataFrame, name: str = "reflexive") -> DataFrame:
    """Objects (x) of c without the pair r(x, x)."""
    loops = r.where("x = y").select("x")
    return witnesses(c.join(loops, "x", "left_anti"), name, "x")


def missing_transitive(c: DataFrame, r: DataFrame, name: str = "transitive") -> DataFrame:
    """x, z, y with r(x, z), r(z, y), not r(x, y).  Costs in times out degree of z; AQE splits hubs in the equi-join."""
    inside = r.join(c, r.x == c.x, "left_semi").join(c.select(F.col("x").alias("c")), F.col("y") == F.col("c"), "left_semi").distinct()
    p, q = inside.alias("p"), inside.alias("q")
    two = p.join(q, F.col("p.y") == F.col("q.x")).select(F.col("p.x").alias("x"), F.col("p.y").alias("z"), F.col("q.y").alias("y"))
    return witnesses(two.join(r.select("x", "y"), ["x", "y"], "left_anti"), name, "x", "z", "y")


def antisymmetry_violations(c: DataFrame, r: DataFrame, name: str = "antisymmetric") -> DataFrame:
    """x, y with r(x, y), r(y, x), x <> y."""
    back = r.select(F.col("y").alias("x"), F.col("x").alias("y"))
    return witnesses(r.select("x", "y").where("x <> y").join(back, ["x", "y"], "left_semi").join(c, "x", "left_semi"), name, "x", "y")


def partial_order(c: DataFrame, r: DataFrame, prefix: str = "") -> DataFrame:
    return union(missing_reflexive(c, r, f"{prefix}reflexive"), missing_transitive(c, r, f"{prefix}transitive"), antisymmetry_violations(c, r, f"{prefix}antisymmetric"))


def alike(rows: DataFrame, keys: list[str]) -> DataFrame | None:
    """x, y of every two rows (each with an x of its own) with the same keys; None if there are none.

    The result is quadratic in a group, so its rows meet in tiles: up to TASKS tasks give out about TILE x TILE pairs each, or fewer.
    """
    groups = rows.groupBy(*keys).agg(F.min("x").alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1")
    tied = written(rows.join(groups, keys).select("x", "least", "n"))
    pairs = tied.agg(F.sum("n")).first()[0]
    if pairs is None:
        return None
    tiles = F.ceil(F.col("n") / TILE)
    own, every = F.pmod(F.xxhash64("x"), tiles), F.explode(F.sequence(F.lit(0).cast("long"), tiles - 1))
    at, tasks = ["least", "i", "j"], min(pairs // TILE**2 + 1, TASKS)
    a = tied.select("x", "least", own.alias("i"), every.alias("j")).repartition(tasks, *at)
    b = tied.select(F.col("x").alias("y"), "least", every.alias("i"), own.alias("j")).repartition(tasks, *at)
    return a.join(b.hint("merge"), at).where("x <> y").select("x", "y")


def partial_order_by_keys(rows: DataFrame, x: str, equal: list[str], at_most: list[str], prefix: str = "") -> DataFrame:
    """partial_order() of the objects x under r(x, y): some row of y has the equal columns of a row of x, and nowhere less in the at_most columns.

    r itself, quadratic in the rows that share the equal columns, is never built.  Comparing keys is transitive row by row: if z has one
    key, r(x, z) and r(z, y) give r(x, y).  So only objects with several keys are looked at as z, and only they can be
    mutual with an object of another key.  Rows with a null among the columns compare with nothing.
    """
    keys = [*equal, *at_most]
    whole = rows.where(reduce(Column.__and__, [F.col(c).isNotNull() for c in (x, *keys)])).select(F.col(x).alias("x"), *keys).distinct()
    n = whole.groupBy("x").agg((F.count(F.lit(1)) > 1).alias("several"))
    whole = written(whole.join(n, "x"))
    one, several = whole.where("not several"), whole.where("several")
    loops = whole.select("x", F.col("x").alias("y"))
    mutual = alike(one, keys)
    out = missing_reflexive(rows.select(F.col(x).alias("x")), loops, f"{prefix}reflexive")
    if mutual is not None:
        out = union(out, witnesses(mutual, f"{prefix}antisymmetric", "x", "y", once=True))
    if several.isEmpty():
        return out

    def related(a: DataFrame, b: DataFrame, *also: Column) -> DataFrame:
        a, b = a.alias("a"), b.alias("b")
        on = [F.col(f"a.`{c}`") == F.col(f"b.`{c}`") for c in equal] + [F.col(f"a.`{c}`") <= F.col(f"b.`{c}`") for c in at_most]
        return a.join(b, reduce(Column.__and__, [*on, *also])).select(F.col("a.x").alias("x"), F.col("b.x").alias("y")).distinct()

    above, below = written(related(several, whole)), written(related(whole, several))
    two = written(below.withColumnRenamed("y", "z").join(above.withColumnRenamed("x", "z"), "z").select("x", "z", "y"))
    asked = two.select("x", "y").distinct()
    left = asked.join(whole, "x").select("x", "y", *keys)
    right = asked.join(whole.withColumnRenamed("x", "y"), "y").select(F.col("x").alias("pair_x"), F.col("y").alias("x"), *keys)
    known = related(left, right, F.col("a.x") == F.col("b.pair_x"), F.col("a.y") == F.col("b.x"))
    some = above.union(below).distinct()
    return union(out, witnesses(two.join(known, ["x", "y"], "left_anti"), f"{prefix}transitive", "x", "z", "y"), antisymmetry_violations(whole.select("x").distinct(), some, f"{prefix}antisymmetric"))


def cycles(r: DataFrame, name: str = "acyclic") -> DataFrame:
    from .closure import transitive_closure

    return witnesses(transitive_closure(r).where("x = y"), name, "x")


def cardinality(r: DataFrame, group: str, counted: str, holds: Column, name: str, extent: DataFrame | None = None) -> DataFrame:
    """Groups whose number N of distinct partners fails holds (over column N).

    Without an extent only values that occur are counted; with one (column x) the
    values that occur nowhere count 0.
    """
    n = r.where(F.col(group).isNotNull()).groupBy(F.col(group).alias("x")).agg(F.count_distinct(counted).alias("N"))
    if extent is not None:
        n = extent.select("x").distinct().join(n, "x", "left").select("x", F.coalesce("N", F.lit(0)).alias("N"))
    return witnesses(n.where(~holds), name, "x", "N")


def functional_dependency(df: DataFrame, lhs: list[str], rhs: list[str], name: str) -> DataFrame:
    many = df.groupBy(*lhs).agg(F.count_distinct(F.struct(*rhs)).alias("N")).where("N > 1")
    return witnesses(many, name, *lhs, "N")


def key(df: DataFrame, columns: list[str], name: str) -> DataFrame:
    return witnesses(df.groupBy(*columns).agg(F.count(F.lit(1)).alias("N")).where("N > 1"), name, *columns, "N")


def inclusion(df: DataFrame, column: str, ref: DataFrame, ref_column: str, name: str) -> DataFrame:
    values = df.where(F.col(column).isNotNull()).select(F.col(column).alias("x")).distinct()
    return witnesses(values.join(ref.select(F.col(ref_column).alias("x")), "x", "left_anti"), name, "x")


def value(df: DataFrame, holds: Column, name: str, *args) -> DataFrame:
    """Rows on which the predicate is false or unknown."""
    return witnesses(df.where(~F.coalesce(holds, F.lit(False))), name, *args)


def aggregate(df: DataFrame, by: list[str], agg: Column, holds: Column, name: str) -> DataFrame:
    """Groups whose aggregate N fails holds."""
    return witnesses(df.groupBy(*by).agg(agg.alias("N")).where(~F.coalesce(holds, F.lit(False))), name, *by, "N")


def composition(r: DataFrame, part: str, owner: str, name: str) -> DataFrame:
    """Parts with more owners than one."""
    return cardinality(r, part, owner, F.col("N") <= 1, name)


def orphans(extent: DataFrame, r: DataFrame, part: str, name: str) -> DataFrame:
    """Objects (x) of the part class without an owner."""
    return witnesses(extent.select("x").distinct().join(r.select(F.col(part).alias("x")), "x", "left_anti"), name, "x")


def denial(body: DataFrame, name: str, *args) -> DataFrame:
    """Any rule body whose every row is a violation."""
    return witnesses(body, name, *args)


def edge(objects: DataFrame, fillers: DataFrame, r: DataFrame, name: str) -> DataFrame:
    """Completeness of a map edge: objects x without r(x, y) for a filler y."""
    return witnesses(objects.select("x").distinct().join(r.join(fillers.select("y"), "y", "left_semi").select("x"), "x", "left_anti"), name, "x")


def union(*checks: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, checks)


def is_consistent(*checks: DataFrame) -> bool:
    """Stops at the first witness of the first check that has one."""
    return all(c.isEmpty() for c in checks)


def report(checks: dict[str, DataFrame]) -> DataFrame:
    """constraint, violations for every check by name, those that hold included."""
    spark = next(iter(checks.values())).sparkSession
    names = spark.createDataFrame([(n,) for n in sorted(checks)], "constraint string")
    found = union(*[c.withColumn("constraint", F.lit(n)) for n, c in checks.items()]).groupBy("constraint").agg(F.count(F.lit(1)).alias("n"))
    return names.join(found, "constraint", "left").select("constraint", F.coalesce("n", F.lit(0)).alias("violations"))
