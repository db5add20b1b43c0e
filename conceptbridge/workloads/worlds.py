"""Several worlds at once: federation, correlation, browsing; and the baselines."""

from pyspark.sql import functions as F

from ..functions.terms import concept
from ..operators import closure as c
from ..operators.commerce import commerce_map, measurements, table
from ..plans import baselines as b
from ..plans import mediator as med
from ..sources.capability import Predicate, feasible_order
from ..storage import checked_broadcast
from .registering import _IDX
from .registry import workload


@workload("federate_by_concept", f"""WITH {_IDX}, every AS (SELECT * FROM idx UNION ALL SELECT 'nation:' || n_name, 'catalogue', 'entry', c_custkey::VARCHAR FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT DISTINCT 'ptype:' || p_type, 'catalogue', 'entry', p_type FROM part),
    e(x, y) AS (SELECT x, y FROM base UNION SELECT y, x FROM isa), r(n) AS (SELECT 'Country' UNION SELECT e.y FROM r JOIN e ON r.n = e.x)
    SELECT concept, src, cls, count(*) AS n FROM every WHERE concept IN (SELECT n FROM r) GROUP BY ALL""", map_=True)
def federate(spark, d):
    return med.commerce_mediator(spark, d).federate("Country").groupBy("concept", "src", "cls").agg(F.count(F.lit(1)).alias("n"))


def _worlds(spark, d):
    sales = table(spark, d, "customer").join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).groupBy(concept("nation", F.col("n_name")).alias("place")).agg(F.count(F.lit(1)).alias("customers"))
    text = table(spark, d, "documents").groupBy(concept("lang", F.col("lang")).alias("lang")).agg(F.count(F.lit(1)).alias("documents"))
    return sales, text


@workload("correlate_language_sales", """WITH s AS (SELECT 'nation:' || n_name AS place, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1), t AS (SELECT 'lang:' || lang AS lang, count(*) AS documents FROM documents GROUP BY 1)
    SELECT DISTINCT s.place, t.lang, s.customers, t.documents FROM s JOIN two_sided d ON d.x = s.place JOIN star k ON k.y = d.y JOIN t ON t.lang = k.x""", map_=True)
def correlate(spark, d):
    """Nations have languages; documents are instances of the languages below."""
    m = med.commerce_mediator(spark, d)
    sales, text = _worlds(spark, d)
    up = m.dm.isa_star()
    roots = text.join(up, text.lang == up.x).select(F.col("y").alias("concept"))
    pairs = med.correlate(m, sales.select(F.col("place").alias("concept")), roots)
    linked = pairs.join(up, pairs["concept"] == up.y).select("place", F.col("x").alias("lang")).distinct()
    return linked.join(sales, "place").join(text, "lang").select("place", "lang", "customers", "documents")


@workload("correlate_structural_baseline", "SELECT 'structural' AS method, 0::BIGINT AS pairs")
def structural(spark, d):
    found = b.structural_join(*_worlds(spark, d))
    return found.agg(F.count(F.lit(1)).alias("pairs")).select(F.lit("structural").alias("method"), "pairs")


def _reachable_pairs(spark, d):
    """The pairs that the map relates, by a plain search over its edges; both ends are metadata."""
    up, links = {}, {}
    for e in commerce_map(spark, d).edges.collect():
        (up if e.role == "isa" else links).setdefault(e.src_c, set()).add(e.dst_c)

    def above(c):
        seen, front = {c}, [c]
        while front:
            front = [n for x in front for n in up.get(x, ()) if n not in seen and not seen.add(n)]
        return seen

    sales, text = _worlds(spark, d)
    langs = {r.lang: above(r.lang) for r in text.collect() if r.lang}
    reach = {r.place: set().union(*[above(y) for x in above(r.place) for y in links.get(x, ())]) for r in sales.collect()}
    return {(p, t) for p, ys in reach.items() for t, own in langs.items() if ys & own}


@workload("correlate_recall", """WITH s AS (SELECT DISTINCT 'nation:' || n_name AS place FROM customer JOIN nation ON c_nationkey = n_nationkey), t AS (SELECT DISTINCT 'lang:' || lang AS lang FROM documents),
    f AS (SELECT DISTINCT s.place, t.lang FROM s JOIN two_sided d ON d.x = s.place JOIN star k ON k.y = d.y JOIN t ON t.lang = k.x)
    SELECT 'map' AS method, (SELECT count(*) FROM f) AS pairs, 1.0::DOUBLE AS recall UNION ALL SELECT 'structural', 0, 0.0 UNION ALL SELECT 'gav', 0, 0.0""", map_=True)
def recall(spark, d):
    pairs = correlate(spark, d).select("place", "lang").distinct()
    found = pairs.count()
    right = _reachable_pairs(spark, d)
    share = len(right & {(r.place, r.lang) for r in pairs.collect()}) / len(right)
    plain = b.structural_join(*_worlds(spark, d)).count()
    sales, text = _worlds(spark, d)
    direct = commerce_map(spark, d).role("has_a").join(sales, F.col("x") == F.col("place")).join(text, F.col("y") == F.col("lang")).count()
    rows = [("map", found, share), ("structural", plain, plain / found), ("gav", direct, direct / found)]
    return spark.createDataFrame(rows, "method string, pairs long, recall double")


@workload("drill_down_node", f"WITH {_IDX} SELECT src, cls, obj FROM idx WHERE concept = 'item:red ring'", map_=True)
def drill(spark, d):
    return med.commerce_mediator(spark, d).drill_down("item:red ring")


@workload("browse_keyset", "SELECT c_custkey, c_name FROM customer WHERE c_custkey > 40 ORDER BY c_custkey LIMIT 25")
def browse(spark, d):
    from ..sources.capability import Source

    s = Source("C", {"customer": lambda: table(spark, d, "customer").select("c_custkey", "c_name")}, {"customer": "c_custkey"})
    return s.browse("customer", after=40, limit=25)


@workload("agg_pushdown", "SELECT item, sum(amount::DECIMAL(18,2))::DOUBLE AS total, count(*) AS n FROM measure WHERE kind = 'ptype:ECONOMY' GROUP BY item", map_=True, facts=True)
def pushed_aggregate(spark, d):
    p = med.commerce_sources(spark, d)["measures"]
    return p.aggregate("measure", [med.concept_predicate("ptype:ECONOMY", {"ptype": "p_type"})], ["item"], F.sum(F.col("amount").cast("decimal(18,2)")).cast("double").alias("total"), F.count(F.lit(1)).alias("n"))


@workload("capabilities", """WITH j AS (SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN part ON l_partkey = p_partkey),
    n(src, cls, attr, n_values) AS (SELECT 'T', 'shipment', unnest(['sending_unit', 's_nation', 'c_mktsegment']), unnest([count(DISTINCT s_name), count(DISTINCT sn.n_name), count(DISTINCT c_mktsegment)]) FROM j JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey
        UNION ALL SELECT 'measures', 'measure', unnest(['l_orderkey', 'item', 'c_nation', 'p_type', 'c_mktsegment']), unnest([count(DISTINCT l_orderkey), count(DISTINCT p_brand), count(DISTINCT n_name), count(DISTINCT p_type), count(DISTINCT c_mktsegment)]) FROM j),
    c AS (SELECT * FROM (VALUES ('T', 'shipment', 'key', 'sending_unit', 'browse'), ('T', 'from_place', 'template', '', 'call'), ('measures', 'measure', 'key', 'l_orderkey', 'browse')) t(src, cls, kind, attr, mode)
        UNION ALL SELECT 'T', 'shipment', 'bind', a, m FROM (VALUES ('c_mktsegment'), ('s_nation')) x(a), (VALUES ('='), ('in')) y(m)
        UNION ALL SELECT 'measures', 'measure', 'bind', a, m FROM (VALUES ('item'), ('c_nation'), ('p_type'), ('c_mktsegment')) x(a), (VALUES ('='), ('in')) y(m))
    SELECT c.*, n_values FROM c LEFT JOIN n USING (src, cls, attr)""")
def capabilities(spark, d):
    """What the sources can be asked for, and how many values each attribute has to be asked for."""
    s = med.commerce_sources(spark, d)
    declared, n = (s["T"].capabilities(spark).union(s["measures"].capabilities(spark)), s["T"].values().union(s["measures"].values()))
    return declared.join(n, ["src", "cls", "attr"], "left").select("src", "cls", "kind", "attr", "mode", "n_values")


@workload("residual_predicates", "SELECT item, count(*) AS n FROM measure WHERE place = 'nation:NATION_3' AND amount > 25 GROUP BY item", map_=True, facts=True)
def residual(spark, d):
    p = med.commerce_sources(spark, d)["measures"]
    left = p.query("measure", [Predicate("c_nation", "=", "NATION_3"), Predicate("amount", ">", 25)])[1]
    return left.groupBy("item").agg(F.count(F.lit(1)).alias("n"))


@workload("goal_order", "SELECT * FROM (VALUES (0, 'bindings'), (1, 'measures'), (2, 'root'), (3, 'distribution')) t(pos, goal)")
def goals(spark, d):
    f = frozenset
    order = feasible_order({"distribution": (f({"root", "item"}), f({"value"})), "root": (f({"place", "item"}), f({"root"})), "measures": (f({"place", "kind"}), f({"item"})), "bindings": (f(), f({"place", "kind"}))})
    return spark.createDataFrame(list(enumerate(order)), "pos int, goal string")


@workload("query_template", "SELECT n_name AS nation, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE c_mktsegment = 'MACHINERY' GROUP BY 1")
def template(spark, d):
    table(spark, d, "customer").createOrReplaceTempView("t_customer")
    table(spark, d, "nation").createOrReplaceTempView("t_nation")
    return spark.sql("SELECT n_name AS nation, count(*) AS customers FROM t_customer JOIN t_nation ON c_nationkey = n_nationkey WHERE c_mktsegment = :segment GROUP BY n_name", args={"segment": "MACHINERY"})


@workload("published_views", "SELECT role, count(*) AS n FROM (SELECT 'isa' AS role FROM isa UNION ALL SELECT 'has_a' FROM has_a) GROUP BY role", map_=True)
def published(spark, d):
    med.commerce_mediator(spark, d).publish()
    return spark.sql("SELECT role, count(*) AS n FROM dm_edge GROUP BY role")


# Baselines


@workload("baseline_full_closure", "WITH b2(x, y) AS (SELECT x, y FROM base UNION SELECT b2.x, base.y FROM b2 JOIN base ON b2.y = base.x) SELECT y AS node FROM b2 WHERE x = 'region:ASIA'", map_=True)
def full(spark, d):
    return b.full_closure_contains(commerce_map(spark, d).part_links(), "region:ASIA")


@workload("baseline_gav", "SELECT 'gav' AS method, count(*) AS n FROM measure WHERE place = 'region:ASIA' UNION ALL SELECT 'map', count(*) FROM measure JOIN geo_tc ON geo_tc.y = place AND geo_tc.x = 'region:ASIA'", map_=True, facts=True)
def gav(spark, d):
    m = measurements(spark, d)
    below = c.descend(commerce_map(spark, d).part_links(), "region:ASIA").select(F.col("node").alias("place"))
    one = lambda df, n: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("method"), "n")
    return one(b.gav(m, "region:ASIA"), "gav").union(one(m.join(checked_broadcast(below), "place", "left_semi"), "map"))


@workload("baseline_eav", "SELECT s_suppkey::VARCHAR AS entity, s_name, s_nationkey::VARCHAR AS s_nationkey FROM supplier")
def eav(spark, d):
    e = b.to_eav(table(spark, d, "supplier").select("s_suppkey", "s_name", "s_nationkey"), "s_suppkey")
    return b.from_eav(e, ["s_name", "s_nationkey"])


@workload("baseline_triples", "SELECT s_name AS supplier, n_name AS nation FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def triples(spark, d):
    store = b.to_triples(table(spark, d, "supplier").select("s_suppkey", "s_name", "s_nationkey"), "s_suppkey", "supplier").union(b.to_triples(table(spark, d, "nation").select("n_nationkey", "n_name"), "n_nationkey", "nation"))
    at = b.triple_pattern(store, "s_nationkey", "s", "k").withColumn("n", F.concat(F.lit("nation/"), "k"))
    return at.join(b.triple_pattern(store, "s_name", "s", "supplier"), "s").join(b.triple_pattern(store, "n_name", "n", "nation"), "n").select("supplier", "nation")


@workload("baseline_context", "SELECT c_custkey, round(c_acctbal * (1.1::DOUBLE / 0.9::DOUBLE), 6) AS converted FROM customer")
def context(spark, d):
    return table(spark, d, "customer").select("c_custkey", b.convert_context(F.col("c_acctbal"), "eur", "chf", {"eur": 1.1, "chf": 0.9}).alias("converted"))


@workload("baseline_lav", "SELECT DISTINCT n_name AS nation, c_mktsegment AS segment FROM customer JOIN nation ON c_nationkey = n_nationkey")
def lav(spark, d):
    nation = table(spark, d, "nation").select("n_nationkey", "n_name")
    cust = table(spark, d, "customer").select("c_nationkey", "c_mktsegment").distinct()
    views = {"V1": (nation, ("k", "n"), {"named": ("k", "n"), "lies": ("k", "r")}), "V2": (cust, ("k", "s"), {"buys": ("k", "s")})}
    return b.lav_answer(views, [("named", ("k", "nation")), ("buys", ("k", "segment"))], ["nation", "segment"])


@workload("baseline_fo_bounded", "WITH s(x, y, k) AS (SELECT x, y, 1 FROM isa UNION SELECT s.x, isa.y, k + 1 FROM s JOIN isa ON s.y = isa.x WHERE k < 2) SELECT n AS method, v AS pairs FROM (SELECT 'bounded_2' AS n, (SELECT count(*) FROM (SELECT DISTINCT x, y FROM s)) AS v UNION ALL SELECT 'recursive', (SELECT count(*) FROM up))", map_=True)
def bounded(spark, d):
    r = commerce_map(spark, d).role("isa")
    return spark.createDataFrame([("bounded_2", b.bounded_unfolding(r, 2).count()), ("recursive", c.transitive_closure(r).count())], "method string, pairs long")


@workload("baseline_rewrite", "SELECT 'same' AS form, true AS equal, count(*) AS n FROM customer WHERE c_acctbal > 0")
def rewriting(spark, d):
    table(spark, d, "customer").createOrReplaceTempView("t_customer")
    got = b.rewrite("SELECT c_custkey FROM t_customer WHERE c_acctbal > 0", {"c_acctbal > 0": "NOT c_acctbal <= 0"}, spark.sql)
    first, second = got.values()
    return spark.createDataFrame([("same", first.exceptAll(second).isEmpty() and second.exceptAll(first).isEmpty(), first.count())], "form string, equal boolean, n long")


#: How a document of each formalism says that one class is below another.
_BELOW = {
    "native": '<gcm><subclass sub="{sub}" sup="{sup}"/></gcm>',
    "er": '<er-model><isa child="{sub}" parent="{sup}"/></er-model>',
    "uml": '<uml:Model xmlns:uml="http://www.eclipse.org/uml2/5.0.0/UML" xmlns:xmi="http://www.omg.org/XMI"><packagedElement xmi:type="uml:Class" name="{sub}"><generalization general="{sup}"/></packagedElement></uml:Model>',
    "rdfs": '<rdf:RDF xmlns:rdf="http://www.w3.org/1999/02/22-rdf-syntax-ns#" xmlns:rdfs="http://www.w3.org/2000/01/rdf-schema#"><rdfs:Class rdf:about="{sub}"><rdfs:subClassOf rdf:resource="{sup}"/></rdfs:Class></rdf:RDF>',
    "xsd": '<xs:schema xmlns:xs="http://www.w3.org/2001/XMLSchema"><xs:complexType name="{sub}"><xs:complexContent><xs:extension base="{sup}"/></xs:complexContent></xs:complexType></xs:schema>',
}


@workload("baseline_modules", """WITH p AS (SELECT p_partkey % 5 AS formalism, p_name, p_type FROM part WHERE p_name IS NOT NULL AND p_type IS NOT NULL AND p_partkey IS NOT NULL)
    SELECT 'one module per formalism' AS design, count(DISTINCT formalism) AS engines, count(DISTINCT (p_name, p_type)) AS facts FROM p UNION ALL SELECT 'plug-ins', 1, count(DISTINCT (p_name, p_type)) FROM p""")
def modules(spark, d):
    """Parts are described in five formalisms, by their key; the one engine reads them all, where modules would take one for each that occurs."""
    from ..sources.xmlio import PLUGINS, translate

    text = lambda c: F.replace(F.replace(F.replace(F.col(c), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit('"'), F.lit("&quot;"))
    part = table(spark, d, "part").where("p_name is not null and p_type is not null").select(F.pmod("p_partkey", F.lit(5)).alias("k"), text("p_name").alias("sub"), text("p_type").alias("sup"))
    read = None
    for k, (name, form) in enumerate(_BELOW.items()):
        before, rest = form.split("{sub}")
        between, after = rest.split("{sup}")
        docs = part.where(F.col("k") == k).select(F.concat(F.lit(before), "sub", F.lit(between), "sup", F.lit(after)).alias("xml"))
        got = translate(docs, PLUGINS[name], name)["subclass"]
        read = got if read is None else read.unionByName(got)
    found = read.agg(F.count_distinct("src").alias("modules"), F.count_distinct("sub", "sup").alias("facts"))
    design = F.explode(F.array(F.struct(F.lit("one module per formalism").alias("design"), F.col("modules").alias("engines")), F.struct(F.lit("plug-ins").alias("design"), F.lit(1).cast("long").alias("engines"))))
    return found.select(design.alias("r"), "facts").select("r.design", "r.engines", "facts")


@workload("baseline_schema_reasoning", "SELECT 'subsumptions' AS fact, (SELECT count(*) FROM up WHERE x <> y) AS n UNION ALL SELECT 'instances derived', 0", map_=True)
def schema_only(spark, d):
    from ..operators.semantics import subsumptions

    return spark.createDataFrame([("subsumptions", subsumptions(commerce_map(spark, d)).count()), ("instances derived", 0)], "fact string, n long")
