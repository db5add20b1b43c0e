"""Closures and traversals of binary relations (x, y).

Every strategy gives the same set.  "driver" works on metadata collected under a
checked bound; the others run a round per job and write each round to shared storage.
"auto" takes the driver within the bound and linear rounds beyond it.
"""

from __future__ import annotations

import uuid
from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..storage import METADATA_ROWS, bounded, written

MOST_ROUNDS = 200


@dataclass
class Trace:
    """Rounds of a fixpoint: (round, new pairs, pairs so far)."""

    rounds: list[tuple[int, int, int]] = field(default_factory=list)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rounds, "round int, new_pairs long, total_pairs long")


def _clean(r: DataFrame) -> DataFrame:
    return r.select("x", "y").where("x is not null and y is not null").distinct()


def _local(spark: SparkSession, pairs, schema: str = "x string, y string") -> DataFrame:
    return spark.createDataFrame(sorted(pairs), schema)


#: Pairs that a closure may hold on the driver.
MOST_PAIRS = 1_000_000


def reachable(edges, most: int | None = None) -> set[tuple[str, str]] | None:
    """Pairs joined by a path of one edge or more, by a search from each node; None once there are more than most."""
    out = defaultdict(set)
    for x, y in edges:
        out[x].add(y)
    pairs = set()
    for start in list(out):
        seen, front = set(), list(out[start])
        while front:
            n = front.pop()
            if n not in seen:
                seen.add(n)
                front.extend(out.get(n, ()))
        pairs |= {(start, n) for n in seen}
        if most is not None and len(pairs) > most:
            return None
    return pairs


def transitive_closure(r: DataFrame, strategy: str = "auto", bound: int = METADATA_ROWS, trace: Trace | None = None, most_rounds: int = MOST_ROUNDS) -> DataFrame:
    """Least relation over r that is closed under composition; rows with a null end are left out."""
    spark, base = r.sparkSession, _clean(r)
    if strategy in ("auto", "driver"):
        rows = bounded(base, bound)
        pairs = reachable(((e.x, e.y) for e in rows), MOST_PAIRS) if rows is not None else None
        if pairs is not None:
            if trace is not None:
                trace.rounds.append((1, len(pairs), len(pairs)))
            kind = dict(base.dtypes)
            return _local(spark, pairs, f"x {kind['x']}, y {kind['y']}")
        if strategy == "driver":
            raise ValueError(f"more than {bound} edges or {MOST_PAIRS} pairs; take linear or doubling")
        strategy = "linear"
    if strategy == "sql":
        return _recursive_sql(base)
    base = written(base)
    known, delta, size = base, base, base.count()
    if trace is not None:
        trace.rounds.append((0, size, size))
    hop = lambda a, b: a.alias("p").join(b.alias("q"), F.col("p.y") == F.col("q.x")).select(F.col("p.x").alias("x"), F.col("q.y").alias("y"))
    for k in range(1, most_rounds + 1):
        if strategy == "naive":
            after = written(base.union(hop(known, base)).distinct())
            n = after.count()
            new, known = n - size, after
        elif strategy == "doubling":
            after = written(known.union(hop(known, known)).distinct())
            n = after.count()
            new, known = n - size, after
        elif strategy == "linear":
            delta = written(hop(delta, base).distinct().join(known, ["x", "y"], "left_anti"))
            new = delta.count()
            n = size + new
            known = written(known.union(delta)) if new else known
        else:
            raise ValueError(strategy)
        if trace is not None:
            trace.rounds.append((k, new, n))
        if not new:
            return known
        size = n
    raise RuntimeError(f"no fixpoint in {most_rounds} rounds")


def _recursive_sql(base: DataFrame) -> DataFrame:
    """The closure as one recursive common table expression; Spark runs the rounds, under its own limits of rows and depth.

    Recursion there keeps no set of pairs seen, so paths carry their length, which is at most the number of edges' starts.
    """
    spark, name = base.sparkSession, f"links_{uuid.uuid4().hex}"
    base = written(base)
    base.createOrReplaceTempView(name)
    longest = base.select("x").distinct().count()
    text = f"WITH RECURSIVE walk(x, y, k) AS (SELECT x, y, 1 FROM {name} UNION ALL SELECT w.x, e.y, w.k + 1 FROM (SELECT DISTINCT x, y, k FROM walk) w JOIN {name} e ON w.y = e.x WHERE w.k < {longest}) SELECT DISTINCT x, y FROM walk"
    return written(spark.sql(text))


def identity(*relations: DataFrame) -> DataFrame:
    ends = [r.select(F.col(c).alias("x")) for r in relations for c in ("x", "y")]
    all_ = ends[0]
    for e in ends[1:]:
        all_ = all_.union(e)
    return all_.distinct().select("x", F.col("x").alias("y"))


def compose(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.alias("p").join(b.alias("q"), F.col("p.y") == F.col("q.x")).select(F.col("p.x").alias("x"), F.col("q.y").alias("y"))


def deductive_closure(r: DataFrame, isa: DataFrame, variant: str = "base", strategy: str = "auto") -> DataFrame:
    """Links of r carried along isa: a superclass's link holds for the subclass, a link to a subclass for its superclass.

    literal: one strict step on either side; base: with r itself; two_sided: isa* r isa*;
    fixpoint: literal applied until nothing changes.
    """
    up = transitive_closure(isa, strategy)
    r = _clean(r)
    literal = compose(up, r).union(compose(r, up))
    if variant == "literal":
        return literal.distinct()
    if variant == "base":
        return r.union(literal).distinct()
    if variant == "two_sided":
        star = up.union(identity(isa, r)).distinct()
        return compose(compose(star, r), star).distinct()
    if variant == "fixpoint":
        known = written(r)
        while True:
            after = written(known.union(compose(up, known)).union(compose(known, up)).distinct())
            if after.count() == known.count():
                return after
            known = after
    raise ValueError(variant)


def descend(links: DataFrame, roots: DataFrame | str | list[str], bound: int = METADATA_ROWS, most_rounds: int = MOST_ROUNDS) -> DataFrame:
    """root, node, depth of everything reached along the links, each node at its least depth; the root at 0."""
    spark = links.sparkSession
    if not isinstance(roots, DataFrame):
        roots = spark.createDataFrame([(x,) for x in ([roots] if isinstance(roots, str) else roots)], "root string")
    rows, starts = bounded(_clean(links), bound), bounded(roots.select("root").distinct(), bound)
    if rows is not None and starts is not None:
        out = defaultdict(set)
        for e in rows:
            out[e.x].add(e.y)
        found: list | None = []
        for (start,) in starts:
            if len(found) > MOST_PAIRS:
                found = None  # too many for the driver
                break
            depth, front, k = {start: 0}, [start], 0
            while front:
                k += 1
                front = sorted({m for n in front for m in out.get(n, ()) if m not in depth})
                depth.update(dict.fromkeys(front, k))
            found += [(start, n, d) for n, d in depth.items()]
        if found is not None:
            return spark.createDataFrame(found, "root string, node string, depth int")
    front = roots.select("root", F.col("root").alias("node"), F.lit(0).alias("depth")).distinct()
    known = front = written(front)
    for k in range(1, most_rounds + 1):
        step = front.join(links, front.node == links.x).select("root", F.col("y").alias("node"), F.lit(k).alias("depth")).distinct()
        front = written(step.join(known, ["root", "node"], "left_anti"))
        if front.isEmpty():
            return known
        known = written(known.unionByName(front))
    raise RuntimeError(f"deeper than {most_rounds}")


def ascend(links: DataFrame, nodes: DataFrame | str | list[str], **how) -> DataFrame:
    """root (the node asked for), node (an ancestor or itself), depth."""
    return descend(links.select(F.col("y").alias("x"), F.col("x").alias("y")), nodes, **how)


def contains(links: DataFrame, root: str, **how) -> DataFrame:
    """node of everything strictly reachable from the root."""
    below = transitive_closure(links, **how) if how else None
    if below is not None:
        return below.where(F.col("x") == root).select(F.col("y").alias("node"))
    return descend(links, root).where("depth > 0").select("node")


def segment(links: DataFrame, root: str, locations: list[str]) -> DataFrame:
    """The links on paths from the root down to the locations."""
    down = descend(links, root).select(F.col("node").alias("x"))
    up = ascend(links, locations).select(F.col("node").alias("y")).distinct()
    return _clean(links).join(down, "x", "left_semi").join(up, "y", "left_semi").select("x", "y")


def paths(links: DataFrame, a: str, b: str, longest: int = 6) -> DataFrame:
    """path (nodes joined by >) and hops of the simple paths from a to b."""
    spark = links.sparkSession
    edges = written(_clean(links))
    front = spark.createDataFrame([([a], a)], "nodes array<string>, node string")
    found = None
    for _ in range(longest):
        step = front.join(F.broadcast(edges) if edges.count() <= METADATA_ROWS else edges, front.node == edges.x)
        front = written(step.where(~F.array_contains("nodes", F.col("y"))).select(F.array_append("nodes", F.col("y")).alias("nodes"), F.col("y").alias("node")))
        hit = front.where(F.col("node") == b)
        found = hit if found is None else found.union(hit)
        front = front.where(F.col("node") != b)
        if front.isEmpty():
            break
    return found.select(F.array_join("nodes", ">").alias("path"), (F.size("nodes") - 1).alias("hops"))


def path_counts(links: DataFrame, root: str, most_rounds: int = MOST_ROUNDS) -> DataFrame:
    """node and the number of link paths to it from the root (1 for the root itself); links must be acyclic."""
    edges = written(_clean(links))
    front = links.sparkSession.createDataFrame([(root, 1)], "node string, n long")
    parts = [front]
    for _ in range(most_rounds):
        front = written(front.join(edges, front.node == edges.x).groupBy("y").agg(F.sum("n").alias("n")).withColumnRenamed("y", "node"))
        if front.isEmpty():
            break
        parts.append(front)
    else:
        raise RuntimeError("the links have a cycle")
    all_ = parts[0]
    for p in parts[1:]:
        all_ = all_.unionByName(p)
    return all_.groupBy("node").agg(F.sum("n").alias("n"))


def condense(r: DataFrame, strategy: str = "auto") -> DataFrame:
    """node, component: nodes on a common cycle share the least of their names."""
    up = transitive_closure(r, strategy)
    mutual = up.join(up.select(F.col("x").alias("y"), F.col("y").alias("x")), ["x", "y"])
    return mutual.union(identity(r)).groupBy(F.col("x").alias("node")).agg(F.min("y").alias("component"))


@udtf(returnType="node: string, depth: int")
class Descend:
    """SQL table function over a table of links: everything reached from root, with its least depth.

    SELECT * FROM dm_descend(TABLE(SELECT x, y FROM links) WITH SINGLE PARTITION, 'root'): for maps
    and other metadata; bulk relations take descend().
    """

    def __init__(self):
        self.out, self.root = {}, None

    def eval(self, link, root: str):
        self.root = root
        if len(self.out) > METADATA_ROWS:
            raise ValueError("too many links for a table function; take descend()")
        self.out.setdefault(link[self.start], set()).add(link[self.end])

    start, end = 0, 1

    def terminate(self):
        if self.root is None:
            return
        depth, front, k = {self.root: 0}, [self.root], 0
        while front:
            k += 1
            front = sorted({m for n in front for m in self.out.get(n, ()) if m not in depth})
            depth.update(dict.fromkeys(front, k))
        yield from depth.items()


@udtf(returnType="node: string, depth: int")
class Ascend(Descend.func):
    """The same up the links."""

    start, end = 1, 0


def register_functions(spark: SparkSession) -> None:
    """dm_descend and dm_ascend for SQL users."""
    spark.udtf.register("dm_descend", Descend)
    spark.udtf.register("dm_ascend", Ascend)
