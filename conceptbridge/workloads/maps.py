"""Closures, containment, semantics and statistics of the commerce map."""

from pyspark.sql import functions as F

from ..operators import closure as c
from ..operators import lattice, semantics
from ..operators.commerce import commerce_map, geography
from ..operators.domain_map import DomainMap
from .registry import workload


@workload("dm_edges", "SELECT x AS src_c, 'isa' AS role, y AS dst_c FROM isa UNION ALL SELECT x, 'has_a', y FROM has_a", map_=True)
def edges(spark, d):
    return commerce_map(spark, d).edges.select("src_c", "role", "dst_c").distinct()


def _tc(strategy):
    return lambda spark, d: c.transitive_closure(commerce_map(spark, d).role("isa"), strategy)


for _name, _strategy in (("dm_isa_closure", "auto"), ("dm_isa_closure_linear", "linear"), ("dm_isa_closure_doubling", "doubling"), ("dm_isa_closure_naive", "naive")):
    workload(_name, "SELECT x, y FROM up", map_=True)(_tc(_strategy))


def _dc(variant):
    return lambda spark, d: commerce_map(spark, d).part_links(variant)


for _variant, _of in (("literal", "literal"), ("base", "base"), ("two_sided", "two_sided"), ("fixpoint", "two_sided")):
    workload(f"dm_dc_{_variant}", f"SELECT DISTINCT x, y FROM {_of}", map_=True)(_dc(_variant))

_BELOW = "WITH b(n, k) AS (SELECT 'World', 0 UNION SELECT base.y, b.k + 1 FROM b JOIN base ON b.n = base.x WHERE b.k < 20)"


@workload("dm_contains", f"{_BELOW} SELECT DISTINCT n AS node FROM b WHERE k > 0", map_=True)
def contains(spark, d):
    return c.contains(commerce_map(spark, d).part_links(), "World")


@workload("dm_descend", f"{_BELOW} SELECT 'World' AS root, n AS node, min(k)::INTEGER AS depth FROM b GROUP BY n", map_=True)
def descend(spark, d):
    return c.descend(commerce_map(spark, d).part_links(), "World")


@workload("dm_ascend", "WITH b(n, k) AS (SELECT 'nation:NATION_7', 0 UNION SELECT base.x, b.k + 1 FROM b JOIN base ON b.n = base.y WHERE b.k < 20) SELECT 'nation:NATION_7' AS root, n AS node, min(k)::INTEGER AS depth FROM b GROUP BY n", map_=True)
def ascend(spark, d):
    return c.ascend(commerce_map(spark, d).part_links(), "nation:NATION_7")


@workload("dm_segment", """WITH u(n) AS (SELECT unnest(['nation:NATION_0', 'nation:NATION_1']) UNION SELECT geo.x FROM u JOIN geo ON geo.y = u.n)
    SELECT geo.x, geo.y FROM geo JOIN u ON geo.y = u.n""", map_=True)
def segment(spark, d):
    return c.segment(geography(spark, d), "World", ["nation:NATION_0", "nation:NATION_1"])


@workload("dm_paths", """WITH p(n, path, hops) AS (SELECT 'World', 'World', 0 UNION ALL SELECT base.y, p.path || '>' || base.y, p.hops + 1 FROM p JOIN base ON p.n = base.x WHERE p.hops < 6 AND p.n <> 'lang:en' AND p.n <> 'EventKind')
    SELECT path, hops::INTEGER AS hops FROM p WHERE n = 'EventKind'""", map_=True)
def paths(spark, d):
    return c.paths(commerce_map(spark, d).part_links(), "World", "EventKind")


@workload("dm_path_counts", """WITH p(n, path) AS (SELECT 'World', 'World' UNION ALL SELECT base.y, p.path || '>' || base.y FROM p JOIN base ON p.n = base.x)
    SELECT n AS node, count(*) AS n FROM p GROUP BY n""", map_=True)
def path_counts(spark, d):
    return c.path_counts(commerce_map(spark, d).part_links(), "World")


@workload("dm_closure_sizes", """WITH b2(x, y) AS (SELECT x, y FROM base UNION SELECT b2.x, base.y FROM b2 JOIN base ON b2.y = base.x),
    t2(x, y) AS (SELECT x, y FROM two_sided UNION SELECT t2.x, s.y FROM t2 JOIN two_sided s ON t2.y = s.x)
    SELECT 'base' AS variant, (SELECT count(*) FROM base) AS direct, (SELECT count(*) FROM b2) AS closed
    UNION ALL SELECT 'two_sided', (SELECT count(*) FROM two_sided), (SELECT count(*) FROM t2)""", map_=True)
def closure_sizes(spark, d):
    rows = []
    for variant in ("base", "two_sided"):
        links = commerce_map(spark, d).part_links(variant)
        rows.append((variant, links.count(), c.transitive_closure(links).count()))
    return spark.createDataFrame(rows, "variant string, direct long, closed long")


@workload("dm_closure_trace")
def closure_trace(spark, d):
    out = None
    for strategy in ("naive", "linear", "doubling"):
        trace = c.Trace()
        c.transitive_closure(commerce_map(spark, d).role("isa"), strategy, trace=trace)
        f = trace.frame(spark).withColumn("strategy", F.lit(strategy))
        out = f if out is None else out.union(f)
    return out


def _semantics(syntax):
    return lambda spark, d: semantics.edge_semantics(commerce_map(spark, d), syntax)


_ALL = "(SELECT x, 'isa' AS r, y FROM isa UNION SELECT x, 'has_a', y FROM has_a)"
for _syntax, _link, _isa in (
    ("fo", "'forall x (' || x || '(x) -> exists y (' || y || '(y) and ' || r || '(x,y)))'", "'forall x (' || x || '(x) -> ' || y || '(x))'"),
    ("fl", "'exists Y (Y:' || y || ', ' || r || '(X,Y)) :- X:' || x", "x || '::' || y"),
    ("dl", "x || ' [= exists ' || r || '.' || y", "x || ' [= ' || y"),
):
    workload(f"dm_semantics_{_syntax}", f"SELECT x AS src_c, r AS role, y AS dst_c, CASE WHEN r = 'isa' THEN {_isa} ELSE {_link} END AS formula FROM {_ALL}", map_=True)(_semantics(_syntax))


@workload("dm_subsumption", "SELECT x AS sub, y AS sup FROM up WHERE x <> y", map_=True)
def subsumption(spark, d):
    return semantics.subsumptions(commerce_map(spark, d))


@workload("dm_entailed_edges", "SELECT x, y FROM two_sided", map_=True)
def entailed(spark, d):
    return semantics.entailed_edges(commerce_map(spark, d))


@workload("dm_satisfiable", """SELECT 'plain' AS map, true AS satisfiable, 0::BIGINT AS empty_concepts UNION ALL
    SELECT 'disjoint', false, (SELECT count(*) FROM (SELECT c FROM concepts WHERE c IN (SELECT x FROM star WHERE y IN (SELECT s1.x FROM star s1 JOIN star s2 ON s1.x = s2.x WHERE s1.y = 'MarketSegment' AND s2.y = 'Attribute'))
        UNION SELECT x FROM two_sided WHERE y IN (SELECT s1.x FROM star s1 JOIN star s2 ON s1.x = s2.x WHERE s1.y = 'MarketSegment' AND s2.y = 'Attribute')
        UNION SELECT t.x FROM (SELECT x, y FROM two_sided UNION SELECT x, y FROM up) t JOIN two_sided u ON t.y = u.x WHERE u.y IN (SELECT s1.x FROM star s1 JOIN star s2 ON s1.x = s2.x WHERE s1.y = 'MarketSegment' AND s2.y = 'Attribute')
        UNION SELECT r.x FROM two_sided r JOIN two_sided t ON r.y = t.x JOIN two_sided u ON t.y = u.x WHERE u.y IN (SELECT s1.x FROM star s1 JOIN star s2 ON s1.x = s2.x WHERE s1.y = 'MarketSegment' AND s2.y = 'Attribute')))""", map_=True)
def satisfiable(spark, d):
    dm = commerce_map(spark, d)
    rows = []
    for name, disjoint in (("plain", ()), ("disjoint", (("MarketSegment", "Attribute"),))):
        bad = semantics.unsatisfiable_concepts(dm, list(disjoint))
        n = bad.count()
        rows.append((name, n == 0, n))
    return spark.createDataFrame(rows, "map string, satisfiable boolean, empty_concepts long")


@workload("dm_canonical_model", "SELECT x AS elem, y AS concept FROM star", map_=True)
def canonical(spark, d):
    return semantics.canonical_model(commerce_map(spark, d))[0]


@workload("dm_model_violations", "SELECT x AS src_c, 'isa' AS role, y AS dst_c, count(*) AS n FROM isa WHERE false GROUP BY x, y", map_=True)
def violations(spark, d):
    dm = commerce_map(spark, d)
    return semantics.violated_edges(dm, *semantics.canonical_model(dm)).groupBy("src_c", "role", "dst_c").agg(F.count(F.lit(1)).alias("n"))


@workload("dm_stats", """SELECT c AS concept, (SELECT count(*) FROM (SELECT x, y FROM isa WHERE x = c UNION ALL SELECT x, y FROM has_a WHERE x = c))::BIGINT AS out_degree,
    (SELECT count(*) FROM (SELECT x, y FROM isa WHERE y = c UNION ALL SELECT x, y FROM has_a WHERE y = c))::BIGINT AS in_degree,
    c NOT IN (SELECT y FROM isa UNION SELECT y FROM has_a) AS is_root, c NOT IN (SELECT x FROM isa UNION SELECT x FROM has_a) AS is_leaf FROM concepts""", map_=True)
def stats(spark, d):
    return commerce_map(spark, d).stats()


@workload("concept_equivalence", "SELECT 'Area' AS sub, 'Country' AS sup UNION ALL SELECT 'Area', 'nation:ALIAS' UNION ALL SELECT 'Country', 'nation:ALIAS'")
def equivalence(spark, d):
    dm = commerce_map(spark, d).plus(DomainMap.from_rows(spark, [("Area", "isa", "nation:ALIAS"), ("nation:ALIAS", "isa", "Country")], "test"))
    return semantics.equivalent(dm)


@workload("dm_weak_components", """WITH w(x, y) AS (SELECT x, y FROM isa UNION SELECT x, y FROM has_a UNION SELECT y, x FROM isa UNION SELECT y, x FROM has_a),
    r(x, y) AS (SELECT x, y FROM w UNION SELECT r.x, w.y FROM r JOIN w ON r.y = w.x) SELECT x AS concept, min(y) AS component FROM r GROUP BY x""", map_=True)
def weak(spark, d):
    return commerce_map(spark, d).weak_components()


_LUB = """WITH l(grp, location) AS (VALUES ('same', 'nation:NATION_0'), ('same', 'nation:NATION_5'), ('wide', 'nation:NATION_0'), ('wide', 'nation:NATION_1'), ('self', 'nation:NATION_3'), ('mixed', 'region:ASIA'), ('mixed', 'nation:NATION_2'), ('none', 'nation:NATION_0'), ('none', 'PartType')),
    cm AS (SELECT grp, g.x AS b FROM l JOIN geo_up g ON l.location = g.y GROUP BY grp, g.x HAVING count(*) = (SELECT count(*) FROM l l2 WHERE l2.grp = l.grp))
    SELECT grp, b AS bound FROM cm WHERE NOT EXISTS (SELECT 1 FROM cm c2 JOIN geo_tc t ON t.y = c2.b WHERE c2.grp = cm.grp AND t.x = cm.b)"""


@workload("dm_lub", _LUB, map_=True)
def lub(spark, d):
    rows = [("same", "nation:NATION_0"), ("same", "nation:NATION_5"), ("wide", "nation:NATION_0"), ("wide", "nation:NATION_1"), ("self", "nation:NATION_3"), ("mixed", "region:ASIA"), ("mixed", "nation:NATION_2"), ("none", "nation:NATION_0"), ("none", "PartType")]
    return lattice.lub(geography(spark, d), spark.createDataFrame(rows, "grp string, location string")).select("grp", "bound")


@workload("dm_glb", """WITH cm AS (SELECT y AS b FROM geo_up WHERE x IN ('World', 'region:ASIA') GROUP BY y HAVING count(*) = 2)
    SELECT 'g' AS grp, b AS bound FROM cm WHERE NOT EXISTS (SELECT 1 FROM cm c2 JOIN geo_tc t ON t.x = c2.b WHERE t.y = cm.b)""", map_=True)
def glb(spark, d):
    rows = spark.createDataFrame([("g", "World"), ("g", "region:ASIA")], "grp string, location string")
    return lattice.glb(geography(spark, d), rows).select("grp", "bound")


@workload("navigate_role", "SELECT 'nation:NATION_4' AS origin, y AS concept FROM two_sided WHERE x = 'nation:NATION_4'", map_=True)
def navigate(spark, d):
    return commerce_map(spark, d).navigate("nation:NATION_4", "has_a").select(F.lit("nation:NATION_4").alias("origin"), "concept")
