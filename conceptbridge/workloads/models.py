"""Models, inheritance and rules."""

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import constraints as ic
from ..operators.commerce import commerce_map, shipments, table
from ..plans import gcm
from ..plans import rules as rl
from .registry import workload


def part_model(spark, d):
    """Parts by kind and adjective: Part over kinds over items, with methods and defaults on three levels."""
    m = gcm.ConceptualModel(spark, "parts")
    for k in sorted(r[0] for r in table(spark, d, "part").select(F.split("p_name", " ")[1]).distinct().collect()):
        m.subclass(k, "Part").subclass(f"heavy {k}", k).subclass(f"heavy {k}", "Heavy")
        m.default(k, "shelf", f"shelf-{k}")
    m.method("Part", "name", "string").method("Part", "size", "integer").method("Heavy", "lift", "string", True)
    return m.default("Part", "unit", "piece").default("Heavy", "unit", "pallet").default("Heavy", "shelf", "floor")


_K = "kinds(k) AS (SELECT DISTINCT split_part(p_name, ' ', 2) FROM part), sub(sub, sup) AS (SELECT k, 'Part' FROM kinds UNION SELECT 'heavy ' || k, k FROM kinds UNION SELECT 'heavy ' || k, 'Heavy' FROM kinds)"


@workload("gcm_catalog", f"WITH {_K} SELECT sub, sup, 'parts' AS src FROM sub")
def catalog(spark, d):
    return part_model(spark, d).catalog("subclass")


@workload("gcm_round_trip", "SELECT f AS form, true AS same FROM (VALUES ('subclass'), ('method'), ('relation')) t(f)")
def round_trip(spark, d):
    a = part_model(spark, d).relation("stored", kind="aggregation", part="Part", place="Place").to_gcm()
    b = gcm.ConceptualModel.from_gcm(spark, "parts", a).to_gcm()
    rows = [(f, a[f].exceptAll(b[f]).isEmpty() and b[f].exceptAll(a[f]).isEmpty()) for f in ("subclass", "method", "relation")]
    return spark.createDataFrame(rows, "form string, same boolean")


@workload("instances_upward", """SELECT y AS cls, count(DISTINCT p_partkey) AS n FROM part JOIN star ON star.x = 'item:' || p_name GROUP BY y""", map_=True)
def upward(spark, d):
    direct = table(spark, d, "part").select(F.col("p_partkey").cast("string").alias("obj"), F.concat(F.lit("item:"), "p_name").alias("cls"))
    star = commerce_map(spark, d).isa_star().select(F.col("x").alias("sub"), F.col("y").alias("sup"))
    return gcm.class_counts(direct, star)


@workload("instances_of_class", "SELECT p_partkey::VARCHAR AS obj FROM part WHERE p_name LIKE '% ring'")
def of_class(spark, d):
    direct = table(spark, d, "part").select(F.col("p_partkey").cast("string").alias("obj"), F.concat(F.lit("item:"), "p_name").alias("cls"))
    star = commerce_map(spark, d).isa_star().select(F.col("x").alias("sub"), F.col("y").alias("sup"))
    return gcm.instances_of(direct, star, "kind:ring")


@workload("effective_methods", f"""WITH {_K}, m(c, method, r) AS (VALUES ('Part', 'name', 'string'), ('Part', 'size', 'integer'), ('Heavy', 'lift', 'string'))
    SELECT m.c AS cls, method, r AS result_cls FROM m UNION SELECT k, method, r FROM kinds, m WHERE c = 'Part' UNION SELECT 'heavy ' || k, method, r FROM kinds, m""")
def methods(spark, d):
    m = part_model(spark, d)
    return gcm.effective_methods(m.frame("method"), gcm.subclass_star(m.frame("subclass"), m.classes()))


def _defaults(m):
    return m.spark.createDataFrame(m.defaults, "cls string, method string, value string")


@workload("default_inheritance", f"""WITH {_K} SELECT 'Part' AS cls, 'unit' AS method, 'piece' AS value UNION ALL VALUES ('Heavy', 'unit', 'pallet'), ('Heavy', 'shelf', 'floor')
    UNION ALL SELECT k, 'unit', 'piece' FROM kinds UNION ALL SELECT k, 'shelf', 'shelf-' || k FROM kinds UNION ALL SELECT 'heavy ' || k, 'unit', 'pallet' FROM kinds UNION ALL SELECT 'heavy ' || k, 'shelf', least('floor', 'shelf-' || k) FROM kinds""")
def defaults(spark, d):
    m = part_model(spark, d)
    return gcm.inherited_defaults(m.frame("subclass"), _defaults(m), m.classes())


@workload("inheritance_conflicts", f"WITH {_K} SELECT 'heavy ' || k AS cls, 'shelf' AS method, 2::BIGINT AS n FROM kinds")
def conflicts(spark, d):
    m = part_model(spark, d)
    return gcm.inheritance_conflicts(m.frame("subclass"), _defaults(m), m.classes())


@workload("schema_evolution", "SELECT * FROM (VALUES ('name'), ('weight'), ('lift')) t(method)")
def evolution(spark, d):
    m = part_model(spark, d).evolve("Part", add={"weight": "float"}, drop=("size",))
    return m.catalog("method").select("method").distinct()


@workload("behaviour_inheritance", "SELECT p_partkey, 'small' AS label FROM part WHERE p_size < 10 UNION ALL SELECT p_partkey, 'large' FROM part WHERE p_size >= 10")
def behaviour(spark, d):
    m = part_model(spark, d).derived_method("Part", "label", F.when(F.col("p_size") < 10, "small").otherwise("large"))
    return table(spark, d, "part").select("p_partkey", gcm.resolve_method(m, "heavy ring", "label").alias("label"))


X, Y, Z, N, P, Q = rl.v("X Y Z N P Q")
PARTIAL_ORDER = [
    rl.Rule(rl.Atom("ic", (rl.Term("reflexive", (X,)),)), (rl.Atom("c", (X,)), rl.Not(rl.Atom("r", (X, X))))),
    rl.Rule(rl.Atom("ic", (rl.Term("transitive", (X, Z, Y)),)), (rl.Atom("r", (X, Z)), rl.Atom("r", (Z, Y)), rl.Atom("c", (X,)), rl.Atom("c", (Y,)), rl.Atom("c", (Z,)), rl.Not(rl.Atom("r", (X, Y))))),
    rl.Rule(rl.Atom("ic", (rl.Term("antisymmetric", (X, Y)),)), (rl.Atom("c", (X,)), rl.Atom("r", (X, Y)), rl.Atom("r", (Y, X)), rl.Cmp(X, "!=", Y))),
]
CLOSURE = [
    rl.Rule(rl.Atom("tc", (X, Y)), (rl.Atom("isa", (X, Y)),)),
    rl.Rule(rl.Atom("tc", (X, Y)), (rl.Atom("tc", (X, Z)), rl.Atom("tc", (Z, Y)))),
]


@workload("rules_partial_order", "WITH c(x) AS (SELECT x FROM isa UNION SELECT y FROM isa) SELECT 'reflexive(' || x || ')' AS witness FROM c UNION SELECT 'transitive(' || p.x || '|' || p.y || '|' || q.y || ')' FROM isa p JOIN isa q ON p.y = q.x WHERE NOT EXISTS (SELECT 1 FROM isa r WHERE r.x = p.x AND r.y = q.y)", map_=True)
def rule_order(spark, d):
    r = commerce_map(spark, d).role("isa")
    env = {"r": r, "c": r.select(F.explode(F.array("x", "y")).alias("x")).distinct()}
    return rl.evaluate(PARTIAL_ORDER, env)["ic"].toDF("witness")


def _closure(strategy):
    return lambda spark, d: rl.evaluate(CLOSURE, {"isa": commerce_map(spark, d).role("isa")}, strategy)["tc"].toDF("x", "y")


for _s in ("semi_naive", "naive"):
    workload(f"rules_closure_{_s}", "SELECT x, y FROM up", map_=True)(_closure(_s))


@workload("rules_cardinality", "SELECT 'many(' || l_orderkey || '|' || n || ')' AS witness FROM (SELECT l_orderkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1) WHERE n > 7")
def rule_count(spark, d):
    rule = rl.Rule(rl.Atom("ic", (rl.Term("many", (X, N)),)), (rl.Count(N, Y, (X,), rl.Atom("holds", (X, Y))), rl.Cmp(N, ">", 7)))
    return rl.evaluate([rule], {"holds": table(spark, d, "lineitem").select("l_orderkey", "l_partkey")})["ic"].toDF("witness")


@workload("rules_classify", "SELECT * FROM (VALUES ('partial_order', 'fo'), ('closure', 'positive_recursive'), ('win_move', 'well_founded'), ('unreached', 'stratified')) t(program, rung)")
def classify(spark, d):
    unreached = [*CLOSURE, rl.Rule(rl.Atom("far", (X, Y)), (rl.Atom("c", (X,)), rl.Atom("c", (Y,)), rl.Not(rl.Atom("tc", (X, Y)))))]
    return spark.createDataFrame([(n, rl.classify(p)) for n, p in (("partial_order", PARTIAL_ORDER), ("closure", CLOSURE), ("win_move", WIN_MOVE), ("unreached", unreached))], "program string, rung string")


WIN_MOVE = [rl.Rule(rl.Atom("win", (X,)), (rl.Atom("move", (X, Y)), rl.Not(rl.Atom("win", (Y,)))))]


def moves(spark, d):
    """Each nation's two largest destinations by quantity, ties by name."""
    t = lambda n: table(spark, d, n)
    n = t("nation")
    rows = t("lineitem").select("l_orderkey", "l_suppkey", "l_quantity").join(t("supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    sums = rows.groupBy("s_nationkey", "c_nationkey").agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).alias("q"))
    named = sums.join(n.select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_name").alias("x")), "s_nationkey").join(n.select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("y")), "c_nationkey")
    k = F.row_number().over(Window.partitionBy("x").orderBy(F.desc("q"), "y"))
    return named.where("x <> y").withColumn("k", k).where("k <= 2").select("x", "y")


@workload("wfs_win_move")
def win_move(spark, d):
    true, undefined = rl.well_founded(WIN_MOVE, {"move": moves(spark, d)})
    return true["win"].toDF("nation").withColumn("state", F.lit("true")).union(undefined["win"].toDF("nation").withColumn("state", F.lit("undefined")))


@workload("reach_shipments", """WITH RECURSIVE m AS (SELECT DISTINCT sn.n_name AS x, cn.n_name AS y FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation cn ON c_nationkey = cn.n_nationkey),
    r AS (SELECT x, y FROM m UNION SELECT r.x, m.y FROM r JOIN m ON r.y = m.x) SELECT x, y FROM r""")
def reach(spark, d):
    edges = shipments(spark, d).select(F.col("s_nation").alias("x"), F.col("c_nation").alias("y")).distinct()
    program = [rl.Rule(rl.Atom("reach", (X, Y)), (rl.Atom("ship", (X, Y)),)), rl.Rule(rl.Atom("reach", (X, Y)), (rl.Atom("reach", (X, Z)), rl.Atom("ship", (Z, Y))))]
    return rl.evaluate(program, {"ship": edges})["reach"].toDF("x", "y")


@workload("closed_parts", "SELECT x, y FROM geo_tc", map_=True)
def close_parts(spark, d):
    """The closure property of a whole/part relation."""
    from ..operators.closure import transitive_closure
    from ..operators.commerce import geography

    return transitive_closure(geography(spark, d))


@workload("rules_denial_key", "SELECT DISTINCT 'denied' AS \"constraint\", 'denied(' || p_name || ')' AS witness, p_name AS args FROM part WHERE p_size > 48")
def denial(spark, d):
    return ic.denial(table(spark, d, "part").where("p_size > 48"), "denied", "p_name").withColumn("args", F.array_join("args", "|"))
