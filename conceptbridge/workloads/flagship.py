"""The mediated query, its steps, and distributions below a root."""

from pyspark.sql import functions as F

from ..functions.terms import has_member, money
from ..operators import lattice, registration
from ..operators.aggregate import aggregate_over_map
from ..operators.commerce import commerce_map, geography, measurements, shipments, table
from ..plans import mediator as med
from ..storage import written
from .registry import workload

ORGANISM, PLACE = "BUILDING", "nation:NATION_19"


def _mediator(spark, d):
    return med.commerce_mediator(spark, d)


@workload("step1_bindings", "SELECT DISTINCT place, kind FROM bound", map_=True, facts=True)
def step1(spark, d):
    return med.bindings(_mediator(spark, d).sources["T"], ORGANISM, PLACE)[1].select("place", "kind").distinct()


_OBJECTS = """obj(src, cls, p, k) AS (SELECT DISTINCT 'measures', 'measure', place, kind FROM measure
    UNION SELECT 'parts', 'part', 'item:' || p_name, 'ptype:' || p_type FROM part UNION SELECT 'text', 'document', 'lang:' || lang, NULL FROM documents
    UNION SELECT 'events', 'event', 'event:' || event_type, NULL FROM events UNION SELECT 'catalogue', 'entry', 'nation:' || n_name, NULL FROM customer JOIN nation ON c_nationkey = n_nationkey
    UNION SELECT 'catalogue', 'entry', NULL, 'ptype:' || p_type FROM part)"""


@workload("step2_sources", f"WITH {_OBJECTS} SELECT DISTINCT src, cls FROM obj WHERE EXISTS (SELECT 1 FROM bound b JOIN star s ON s.y = b.place JOIN star t ON t.y = b.kind WHERE s.x = obj.p AND t.x = obj.k)", map_=True, facts=True)
def step2(spark, d):
    """The catalogue has all places and all kinds, but nothing at both."""
    m = _mediator(spark, d)
    return registration.select_sources_for_pairs(m.joint_index(), m.dm, med.bindings(m.sources["T"], ORGANISM, PLACE)[1])


@workload("step2_sources_separately", f"WITH {_OBJECTS} SELECT DISTINCT src, cls FROM obj JOIN star s ON s.x = obj.p JOIN bound b ON s.y = b.place INTERSECT SELECT DISTINCT src, cls FROM obj JOIN star s ON s.x = obj.k JOIN bound b ON s.y = b.kind", map_=True, facts=True)
def step2_separately(spark, d):
    """The weaker selection that lets the decoy in: data for some place, and for some kind."""
    m = _mediator(spark, d)
    b = med.bindings(m.sources["T"], ORGANISM, PLACE)[1]
    return registration.select_sources(m.index(), m.dm, b.select(F.col("place").alias("concept")).distinct(), b.select(F.col("kind").alias("concept")).distinct())


@workload("step3_items", "SELECT DISTINCT item, kind, place FROM measure SEMI JOIN bound USING (place, kind, item) WHERE organism = 'BUILDING'", map_=True, facts=True)
def step3(spark, d):
    m = _mediator(spark, d)
    b = written(med.bindings(m.sources["T"], ORGANISM, PLACE)[1])
    facts = m.sources["measures"].query("measure", [med.Predicate("c_mktsegment", "=", ORGANISM), *med.base_predicates(b, med.BASE)])[1]
    return med.bind_join(facts, b, ["place", "kind", "item"]).select("item", "kind", "place").distinct()


_FOUND = """WITH f AS (SELECT DISTINCT item, kind, place FROM measure SEMI JOIN bound USING (place, kind, item) WHERE organism = 'BUILDING'),
    n AS (SELECT item, kind, count(*) AS k FROM f GROUP BY item, kind),
    cm AS (SELECT item, kind, g.x AS b FROM f JOIN geo_up g ON f.place = g.y JOIN n USING (item, kind) GROUP BY item, kind, g.x, k HAVING count(*) = k),
    roots AS (SELECT item, kind, b AS root FROM cm WHERE NOT EXISTS (SELECT 1 FROM cm c2 JOIN geo_tc t ON t.y = c2.b WHERE c2.item = cm.item AND c2.kind = cm.kind AND t.x = cm.b))"""


@workload("step4_root", f"{_FOUND} SELECT item || '|' || kind AS grp, root AS bound FROM roots", map_=True, facts=True)
def step4(spark, d):
    m = _mediator(spark, d)
    groups = step3(spark, d).select(F.concat_ws("|", "item", "kind").alias("grp"), F.col("place").alias("location"))
    return lattice.lub(med.containment(m.dm), groups, candidates=med.areas(m.dm)).select("grp", "bound")


_DIST = "SELECT m.item, m.kind, r.root, m.place AS node, sum(m.amount::DECIMAL(18,2))::DOUBLE AS value, count(*) AS n FROM measure m JOIN roots r ON m.item = r.item AND m.kind = r.kind JOIN geo_up g ON g.x = r.root AND g.y = m.place WHERE m.organism = 'BUILDING' GROUP BY ALL"
_SINGLE = f"{_FOUND.replace('roots AS', 'grp_roots AS')}, roots AS (SELECT DISTINCT item, kind, 'World' AS root FROM f)"


@workload("mediated_answer_grouped", f"{_FOUND} {_DIST}", map_=True, facts=True)
def grouped(spark, d):
    return med.answer(_mediator(spark, d), ORGANISM, PLACE).df


@workload("mediated_answer_single_root", f"{_SINGLE} {_DIST}", map_=True, facts=True)
def single(spark, d):
    return med.answer(_mediator(spark, d), ORGANISM, PLACE, per_group=False).df


@workload("mediated_answer_given_root", f"{_FOUND.replace('roots AS', 'grp_roots AS')}, roots AS (SELECT DISTINCT item, kind, 'region:ASIA' AS root FROM f) {_DIST}", map_=True, facts=True)
def given(spark, d):
    return med.answer(_mediator(spark, d), ORGANISM, PLACE, root="region:ASIA").df


@workload("mediated_answer_flagged", f"{_FOUND} {_DIST.replace('WHERE m.organism', 'WHERE m.item IN (SELECT item FROM measure WHERE flag = ' + chr(39) + 'R' + chr(39) + ' AND organism = ' + chr(39) + 'BUILDING' + chr(39) + ') AND m.organism')}", map_=True, facts=True)
def flagged(spark, d):
    return med.answer(_mediator(spark, d), ORGANISM, PLACE, flag="R").df


@workload("baseline_no_pushdown", f"{_FOUND} {_DIST}", map_=True, facts=True)
def no_pushdown(spark, d):
    return med.answer(_mediator(spark, d), ORGANISM, PLACE, pushdown=False, select=False).df


_TRACE = """WITH pushed AS (SELECT count(*) AS n FROM shipment WHERE organism = 'BUILDING' AND sending_place = 'nation:NATION_19'), plain AS (SELECT count(*) AS n FROM shipment),
    b AS (SELECT DISTINCT place, kind FROM bound), near AS (SELECT count(*) AS n FROM measure WHERE organism = 'BUILDING' AND place IN (SELECT place FROM bound) AND kind IN (SELECT kind FROM bound) AND item IN (SELECT item FROM bound)),
    f AS (SELECT DISTINCT item, kind, place FROM measure SEMI JOIN bound USING (place, kind, item) WHERE organism = 'BUILDING'), n AS (SELECT item, kind, count(*) AS k FROM f GROUP BY item, kind),
    cm AS (SELECT item, kind, g.x AS b FROM f JOIN geo_up g ON f.place = g.y JOIN n USING (item, kind) GROUP BY item, kind, g.x, k HAVING count(*) = k),
    roots AS (SELECT item, kind, b AS root FROM cm WHERE NOT EXISTS (SELECT 1 FROM cm c2 JOIN geo_tc t ON t.y = c2.b WHERE c2.item = cm.item AND c2.kind = cm.kind AND t.x = cm.b)),
    a AS (SELECT DISTINCT m.item, m.kind, r.root, m.place FROM measure m JOIN roots r ON m.item = r.item AND m.kind = r.kind JOIN geo_up g ON g.x = r.root AND g.y = m.place WHERE m.organism = 'BUILDING'),
    v(step, what, pushed, plain) AS (SELECT '1', 'rows sent by T', (SELECT n FROM pushed), (SELECT n FROM plain) UNION ALL SELECT '1', 'bindings', (SELECT count(*) FROM b), (SELECT count(*) FROM b)
    UNION ALL SELECT '2', 'sources registered', 5, 5 UNION ALL SELECT '2', 'sources contacted', 1, 5 UNION ALL SELECT '3', 'rows sent by P', (SELECT n FROM near), (SELECT count(*) FROM measure)
    UNION ALL SELECT '3', 'groups', (SELECT count(*) FROM n), (SELECT count(*) FROM n) UNION ALL SELECT '4', 'answer rows', (SELECT count(*) FROM a), (SELECT count(*) FROM a))
    SELECT step, what, pushed::BIGINT AS n, 'pushed' AS plan FROM v UNION ALL SELECT step, what, plain::BIGINT, 'plain' FROM v"""


@workload("answer_trace", _TRACE, map_=True, facts=True)
def trace(spark, d):
    m = _mediator(spark, d)
    a = med.answer(m, ORGANISM, PLACE, traced=True).trace_frame().withColumn("plan", F.lit("pushed"))
    b = med.answer(m, ORGANISM, PLACE, pushdown=False, select=False, traced=True).trace_frame().withColumn("plan", F.lit("plain"))
    return a.union(b)


@workload("ad_hoc_query", "SELECT DISTINCT s.receiving_place AS place, m.item FROM shipment s JOIN measure m ON s.receiving_place = m.place AND s.receiving_kind = m.kind WHERE s.organism = 'BUILDING' AND s.sending_place = 'nation:NATION_19' AND s.transmitter = 'R'", map_=True, facts=True)
def ad_hoc(spark, d):
    slots = {"c_mktsegment": ORGANISM, "s_nation": "NATION_19", "transmitter": "R", "receiving_place": "?place", "receiving_kind": "?kind"}
    return _mediator(spark, d).query(["place", "item"], [med.Pattern("shipment", slots), med.Pattern("measure", {"place": "?place", "kind": "?kind", "item": "?item"})])


def _facts(spark, d, item="Brand#4"):
    return measurements(spark, d).where((F.col("c_mktsegment") == ORGANISM) & (F.col("item") == item))


def _over(agg="sum", mode="node", root="region:ASIA", **how):
    return lambda spark, d: aggregate_over_map(_facts(spark, d), F.col("place"), F.col("amount"), geography(spark, d), root, agg, mode, **how)


_M = "measure WHERE organism = 'BUILDING' AND item = 'Brand#4'"


def _sql(value, root="region:ASIA"):
    return f"SELECT '{root}' AS root, m.place AS node, g.depth, {value} AS value, count(*) AS n FROM (SELECT * FROM {_M}) m JOIN (SELECT '{root}' AS y, 0 AS depth UNION SELECT y, CASE WHEN '{root}' = 'World' AND y LIKE 'nation:%' THEN 2 ELSE 1 END FROM geo_tc WHERE x = '{root}') g ON m.place = g.y GROUP BY m.place, g.depth"


_SUM = "sum(amount::DECIMAL(18,2))::DOUBLE"
for _n, _a, _v in (("view", "sum", _SUM), ("count", "count", "count(*)::DOUBLE"), ("min", "min", "min(amount)"), ("max", "max", "max(amount)"), ("avg", "avg", f"round({_SUM} / count(*), 6)"), ("stddev", "stddev", "round(stddev_samp(amount), 6)")):
    workload(f"distribution_{_n}", _sql(_v), map_=True, facts=True)(_over(_a))
workload("distribution_per_path", _sql(_SUM, "World"), map_=True, facts=True)(_over(root="World", dedupe="per_path"))
workload("distribution_approx_distinct", None)(_over("approx_distinct"))
workload("distribution_median", _sql("quantile_disc(amount, 0.5)"), map_=True, facts=True)(_over("median"))
workload("distribution_levels", f"SELECT 'World' AS root, NULL::VARCHAR AS node, 2 AS depth, {_SUM} AS value, count(*) AS n FROM (SELECT * FROM {_M}) m", map_=True, facts=True)(_over(mode="level", root="World"))
workload("distribution_subtree", f"SELECT 'World' AS root, g.x AS node, CASE WHEN g.x = 'World' THEN 0 WHEN g.x LIKE 'region:%' THEN 1 ELSE 2 END AS depth, {_SUM} AS value, count(*) AS n FROM (SELECT * FROM {_M}) m JOIN geo_up g ON m.place = g.y GROUP BY g.x", map_=True, facts=True)(_over(mode="subtree", root="World"))


@workload("distribution_all_items", "SELECT 'World' AS root, m.place AS node, 2 AS depth, sum(amount::DECIMAL(18,2))::DOUBLE AS value, count(*) AS n, item FROM measure m GROUP BY place, item", map_=True, facts=True)
def all_items(spark, d):
    return aggregate_over_map(measurements(spark, d), F.col("place"), F.col("amount"), geography(spark, d), "World", by=("item",))


@workload("distribution_instance", f"""WITH m AS (SELECT * FROM {_M}) SELECT 'PartRoot' AS root, s.y AS node, CASE WHEN s.y = 'PartType' THEN 1 ELSE 2 END AS depth, {_SUM} AS value, count(*) AS n
    FROM m JOIN (SELECT x, y FROM star WHERE y = 'PartType' UNION SELECT x, x FROM star WHERE x LIKE 'ptype:%') s ON m.kind = s.x WHERE s.y = 'PartType' GROUP BY s.y""", map_=True, facts=True)
def instance(spark, d):
    links = spark.createDataFrame([("PartRoot", "PartType")], "x string, y string")
    return aggregate_over_map(_facts(spark, d), F.col("kind"), F.col("amount"), links, "PartRoot", isa=commerce_map(spark, d).role("isa"))


@workload("distribution_ion_filter", "WITH s AS (SELECT item, list_sort(list(DISTINCT flag)) AS f FROM measure GROUP BY item) SELECT item, array_to_string(f, ',') AS flags FROM s WHERE list_contains(f, 'R')", map_=True, facts=True)
def ion(spark, d):
    sets = measurements(spark, d).groupBy("item").agg(F.array_sort(F.collect_set("flag")).alias("f"))
    return sets.where(has_member(F.col("f"), "R")).select("item", F.array_join("f", ",").alias("flags"))


@workload("fraction_allocation", """WITH q AS (SELECT l_orderkey, sum(l_quantity::DECIMAL(18,2))::DOUBLE AS total FROM lineitem GROUP BY 1)
    SELECT 'ptype:' || p_type AS kind, round(sum(round(o_totalprice * (l_quantity / total), 6)::DECIMAL(24,6))::DOUBLE, 4) AS amount, count(*) AS n FROM lineitem JOIN q USING (l_orderkey) JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY 1""")
def fractions(spark, d):
    line = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    total = line.groupBy("l_orderkey").agg(F.sum(money(F.col("l_quantity"))).cast("double").alias("total"))
    share = line.join(total, "l_orderkey").join(table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_totalprice"), "l_orderkey")
    share = share.join(table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type"), "l_partkey")
    amount = F.round(F.col("o_totalprice") * (F.col("l_quantity") / F.col("total")), 6).cast("decimal(24,6)")
    return share.groupBy(F.concat(F.lit("ptype:"), "p_type").alias("kind")).agg(F.round(F.sum(amount).cast("double"), 4).alias("amount"), F.count(F.lit(1)).alias("n"))


@workload("neuron_kind_sets", "SELECT receiving_place AS place, array_to_string(list_sort(list(DISTINCT receiving_kind)), ',') AS kinds FROM shipment GROUP BY receiving_place", map_=True, facts=True)
def kind_sets(spark, d):
    return shipments(spark, d).groupBy(F.col("receiving_place").alias("place")).agg(F.array_join(F.array_sort(F.collect_set("receiving_kind")), ",").alias("kinds"))


@workload("transmitters", "SELECT DISTINCT l_returnflag AS name, l_linestatus AS chemical_type, o_orderpriority AS role FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def transmitters(spark, d):
    line = table(spark, d, "lineitem").select("l_orderkey", "l_returnflag", "l_linestatus")
    return line.join(table(spark, d, "orders").select("o_orderkey", "o_orderpriority"), F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("l_returnflag").alias("name"), F.col("l_linestatus").alias("chemical_type"), F.col("o_orderpriority").alias("role")).distinct()
