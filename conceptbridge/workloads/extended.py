"""What registration brings, rule-defined concepts, relation variables, table functions, and windows of streams."""

from pyspark.sql import functions as F

from ..operators import constraints as ic
from ..operators import lattice
from ..operators.closure import transitive_closure
from ..operators.commerce import commerce_map, geography, table
from ..plans import gcm
from ..plans import mediator as med
from ..plans import rules as rl
from ..storage import workspace
from ..streaming import index as st
from .registering import _IDX
from .registry import workload


@workload("virtual_class", "SELECT DISTINCT item, place, kind FROM measure WHERE amount >= 50", map_=True, facts=True)
def virtual(spark, d):
    """A class that a source's own rules derive, asked as any other."""
    return med.commerce_mediator(spark, d).query(["item", "place", "kind"], [med.Pattern("large_measure", {"item": "?item", "place": "?place", "kind": "?kind"})])


@workload("ic_registered", """SELECT 'text' AS src, 'text_given' AS "constraint", count(DISTINCT doc_id) AS n FROM documents WHERE NOT coalesce(length(text) >= 100, false) HAVING count(*) > 0
    UNION ALL SELECT 'events', 'value_at_least_1', count(DISTINCT event_id) FROM events WHERE NOT coalesce(value >= 1, false) HAVING count(*) > 0
    UNION ALL SELECT 'measures', 'amount_positive', count(*) FROM lineitem WHERE NOT coalesce(l_quantity > 0, false) HAVING count(*) > 0""")
def registered(spark, d):
    return med.commerce_mediator(spark, d).ic().groupBy("src", "constraint").agg(F.count(F.lit(1)).alias("n"))


@workload("source_template", "SELECT organism, count(*) AS n FROM shipment WHERE sending_place = 'nation:NATION_3' GROUP BY organism", map_=True, facts=True)
def template(spark, d):
    return med.commerce_mediator(spark, d).call("T", "from_place", place="nation:NATION_3").groupBy("organism").agg(F.count(F.lit(1)).alias("n"))


@workload("postings_stored", f"WITH {_IDX} SELECT src, cls, count(*) AS n FROM idx WHERE concept = 'ptype:ECONOMY' GROUP BY ALL UNION ALL SELECT 'catalogue', 'entry', count(DISTINCT p_type) FROM part WHERE p_type = 'ECONOMY' HAVING count(*) > 0", map_=True)
def stored(spark, d):
    """A lookup in postings written by concept: the filter on its part prunes folders."""
    found = med.commerce_mediator(spark, d).store_postings(workspace(spark))
    c = F.lit("ptype:ECONOMY")
    return found.where((F.col("part") == F.pmod(F.xxhash64(c), F.lit(64))) & (F.col("concept") == c)).groupBy("src", "cls").agg(F.count(F.lit(1)).alias("n"))


@workload("dm_isa_closure_sql", "SELECT x, y FROM up", map_=True)
def closure_sql(spark, d):
    return transitive_closure(commerce_map(spark, d).role("isa"), "sql")


@workload("dm_descend_function", "SELECT y AS node, CASE WHEN y LIKE 'region:%' THEN 1 ELSE 2 END AS depth FROM geo_tc WHERE x = 'World' UNION ALL SELECT 'World', 0", map_=True)
def descend_function(spark, d):
    med.commerce_mediator(spark, d).publish()
    geography(spark, d).createOrReplaceTempView("geo_links")
    return spark.sql("SELECT node, depth FROM dm_descend(TABLE(SELECT x, y FROM geo_links) WITH SINGLE PARTITION, 'World')")


@workload("dm_ascend_function", "SELECT x AS node, CASE WHEN x LIKE 'region:%' THEN 1 ELSE 2 END AS depth FROM geo_tc WHERE y = 'nation:NATION_7' UNION ALL SELECT 'nation:NATION_7', 0", map_=True)
def ascend_function(spark, d):
    med.commerce_mediator(spark, d).publish()
    geography(spark, d).createOrReplaceTempView("geo_links")
    return spark.sql("SELECT node, depth FROM dm_ascend(TABLE(SELECT x, y FROM geo_links) WITH SINGLE PARTITION, 'nation:NATION_7')")


@workload("dm_rule_defined_role", "SELECT DISTINCT a.y AS x, b.y FROM geo a JOIN geo b ON a.x = b.x WHERE a.y <> b.y", map_=True)
def defined_role(spark, d):
    """beside: two parts of one whole, a role that a rule defines."""
    x, y, w = rl.v("x y w")
    rules = [rl.Rule(rl.Atom("beside", (x, y)), (rl.Atom("has_a", (w, x)), rl.Atom("has_a", (w, y)), rl.Cmp(x, "!=", y)))]
    found = commerce_map(spark, d).with_rules(rules).role("beside")
    area = lambda c: F.col(c).like("region:%") | F.col(c).like("nation:%")
    return found.where(area("x") & area("y"))


@workload("dm_rule_defined_concept", "SELECT DISTINCT c_custkey::VARCHAR AS obj, 'Exporter' AS concept FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey = c_nationkey")
def defined_concept(spark, d):
    """Exporter: a customer with a line from a supplier of the same nation."""
    t = lambda n, *c: table(spark, d, n).select(*c)
    k, o, s, n = rl.v("k o s n")
    rules = [rl.Rule(rl.Atom("Exporter", (k,)), (rl.Atom("places", (k, o)), rl.Atom("line", (o, s)), rl.Atom("at", (k, n)), rl.Atom("from", (s, n))))]
    facts = {"places": t("orders", "o_custkey", "o_orderkey"), "line": t("lineitem", "l_orderkey", "l_suppkey"), "at": t("customer", "c_custkey", "c_nationkey"), "from": t("supplier", "s_suppkey", "s_nationkey")}
    return commerce_map(spark, d).defined_extent("Exporter", rules, facts).withColumn("obj", F.col("obj").cast("string"))


@workload("rules_relation_variable", "SELECT 'has_a' AS r, x, y FROM geo_tc UNION SELECT 'isa', x, y FROM up", map_=True)
def relation_variable(spark, d):
    """One rule closes every relation that is declared transitive; links of others stay out."""
    dm = commerce_map(spark, d)
    r, x, y, z = rl.v("r x y z")
    holds = rl.reified({"has_a": geography(spark, d), "isa": dm.role("isa"), "other": spark.createDataFrame([("a", "b"), ("b", "c")], "x string, y string")})
    rules = [
        rl.Rule(rl.Atom("closed", (r, x, y)), (rl.Atom("transitive", (r,)), rl.Atom("holds", (r, x, y)))),
        rl.Rule(rl.Atom("closed", (r, x, y)), (rl.Atom("closed", (r, x, z)), rl.Atom("holds", (r, z, y)))),
    ]
    env = {"holds": holds, "transitive": spark.createDataFrame([("has_a",), ("isa",)], "r string")}
    return rl.evaluate(rules, env)["closed"].toDF("r", "x", "y")


def _extent(mode):
    members = lambda spark, d: table(spark, d, "part").select(F.col("p_partkey").cast("string").alias("obj"), F.concat(F.lit("item:"), "p_name").alias("concept"))
    return lambda spark, d: commerce_map(spark, d).extent("kind:ring" if mode == "isa" else "item:red ring" if mode == "own" else "World", members(spark, d), mode)


workload("dm_extent_own", "SELECT p_partkey::VARCHAR AS obj FROM part WHERE p_name = 'red ring'")(_extent("own"))
workload("dm_extent_isa", "SELECT p_partkey::VARCHAR AS obj FROM part WHERE split_part(p_name, ' ', 2) = 'ring'")(_extent("isa"))
workload("dm_extent_parts", "SELECT p_partkey::VARCHAR AS obj FROM part")(_extent("parts"))


@workload("dm_result_nodes", "SELECT x AS concept, x = 'nation:NATION_4' AS marked FROM geo_up WHERE y = 'nation:NATION_4'", map_=True)
def result_nodes(spark, d):
    return commerce_map(spark, d).to_nodes_edges(spark.createDataFrame([("nation:NATION_4",)], "concept string"))[0]


@workload("dm_result_edges", "SELECT x AS src_c, 'has_a' AS role, y AS dst_c FROM geo WHERE y = 'nation:NATION_4' OR y IN (SELECT x FROM geo WHERE y = 'nation:NATION_4')", map_=True)
def result_edges(spark, d):
    return commerce_map(spark, d).to_nodes_edges(spark.createDataFrame([("nation:NATION_4",)], "concept string"))[1]


@workload("dm_depths", "WITH t AS (SELECT y AS c FROM isa EXCEPT SELECT x FROM isa), r(c, k) AS (SELECT c, 0 FROM t UNION SELECT isa.x, r.k + 1 FROM r JOIN isa ON isa.y = r.c) SELECT c AS concept, min(k)::INTEGER AS depth FROM r GROUP BY c", map_=True)
def depths(spark, d):
    return commerce_map(spark, d).depths()


@workload("dm_lub_cycle", "SELECT 'g' AS grp, 'a' AS bound")
def lub_cycle(spark, d):
    """a and b contain each other, and c and d: the cycle bounds as its least name."""
    links = spark.createDataFrame([("a", "b"), ("b", "a"), ("a", "c"), ("b", "d")], "x string, y string")
    return lattice.lub(links, spark.createDataFrame([("g", "c"), ("g", "d")], "grp string, location string"))


def _typed_model(spark, d):
    t = lambda n: table(spark, d, n)
    m = gcm.ConceptualModel(spark, "S").instance(t("nation"), "Nation", "n_nationkey").instance(t("region"), "Region", "r_regionkey")
    m.subclass("Nation", "Country").method("Nation", "n_name", "string").method("Region", "r_name", "string")
    located = t("nation").select(F.col("n_nationkey").alias("part"), F.col("n_regionkey").alias("whole"))
    twice = located.where("part < 2").select("part", (F.col("whole") + 100).alias("whole"))  # two nations with a second, unknown region
    return m.relation("located", "composition", located.union(twice), part="Nation", whole="Region").constraint("named", lambda: ic.value(t("nation"), F.length("n_name") > 8, "named", "n_nationkey"))


@workload("gcm_method_instances", "SELECT n_nationkey::VARCHAR AS obj, 'n_name' AS method, n_name AS value, 'S' AS src FROM nation UNION ALL SELECT r_regionkey::VARCHAR, 'r_name', r_name, 'S' FROM region")
def method_instances(spark, d):
    return _typed_model(spark, d).to_gcm()["method_inst"]


@workload("gcm_role_access", "SELECT n_regionkey AS whole, count(*) AS n FROM nation GROUP BY 1 UNION ALL SELECT n_regionkey + 100, count(*) FROM nation WHERE n_nationkey < 2 GROUP BY 1")
def role_access(spark, d):
    return _typed_model(spark, d).role("located", "whole").groupBy("whole").agg(F.count(F.lit(1)).alias("n"))


@workload("gcm_six_forms", "SELECT f AS form, n::BIGINT AS n, 0::BIGINT AS lost FROM (SELECT 'instance', (SELECT count(*) FROM nation) + (SELECT count(*) FROM region) UNION ALL SELECT 'subclass', 1 UNION ALL SELECT 'method', 2 UNION ALL SELECT 'method_inst', (SELECT count(*) FROM nation) + (SELECT count(*) FROM region) UNION ALL SELECT 'relation', 2 UNION ALL SELECT 'relation_inst', (SELECT count(*) FROM nation) + 2) t(f, n)")
def six_forms(spark, d):
    """All six forms survive the way through a model that is built from them."""
    a = _typed_model(spark, d).to_gcm()
    b = gcm.ConceptualModel.from_gcm(spark, "S", a).to_gcm()
    text = lambda df: df.select(F.to_json(F.struct(*df.columns)).alias("row"))
    rows = [(f, a[f].count(), text(a[f]).exceptAll(text(b[f])).count() + text(b[f]).exceptAll(text(a[f])).count()) for f in a]
    return spark.createDataFrame(rows, "form string, n long, lost long")


@workload("ic_of_model", """SELECT 'one_whole_of_located' AS "constraint", 2::BIGINT AS n UNION ALL SELECT 'whole_of_located', count(DISTINCT n_regionkey) FROM nation WHERE n_nationkey < 2 UNION ALL SELECT 'named', count(*) FROM nation WHERE NOT length(n_name) > 8 HAVING count(*) > 0""")
def of_model(spark, d):
    """Constraints that a model declares, and those that its composition and roles imply."""
    return _typed_model(spark, d).ic().groupBy("constraint").agg(F.count(F.lit(1)).alias("n"))


@workload("gcm_views", "SELECT cls, count(*) AS n FROM (SELECT 'Nation' AS cls FROM nation UNION ALL SELECT 'Region' FROM region) GROUP BY cls")
def views(spark, d):
    _typed_model(spark, d).publish()
    return spark.sql("SELECT cls, count(*) AS n FROM gcm_instance GROUP BY cls")


@workload("stream_sliding", """WITH w AS (SELECT event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, 'event:' || event_type AS concept, count(*) AS n FROM w GROUP BY ALL""")
def sliding(spark, d):
    out = st.run_to_end(st.sliding_counts(st.event_stream(spark, d)), f"sliding_{abs(hash(d))}")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "concept", "n")


@workload("stream_sessions", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 1 DAY THEN 0 ELSE 1 END AS fresh FROM events WHERE user_id IS NOT NULL),
    s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(DISTINCT k) AS sessions, count(*) AS n FROM s GROUP BY user_id""")
def sessions(spark, d):
    out = st.run_to_end(st.sessions(st.event_stream(spark, d).where("user_id is not null")), f"sessions_{abs(hash(d))}")
    return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


@workload("csv_round_trip", "SELECT n_nationkey, n_name FROM nation")
def csv(spark, d):
    where = workspace(spark)
    table(spark, d, "nation").select("n_nationkey", "n_name").write.option("header", True).csv(where)
    return spark.read.schema("n_nationkey int, n_name string").option("header", True).csv(where)
