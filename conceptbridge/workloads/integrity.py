"""Constraints over the given tables; every query returns the rows of the class ic."""

from pyspark.sql import functions as F

from ..operators import constraints as ic
from ..operators.commerce import commerce_map, table
from .registry import workload as _workload


def workload(name, sql, map_=False):
    """Registers a check with its args as text, which compares alike everywhere."""

    def add(fn):
        def run(spark, d):
            rows = fn(spark, d)
            return rows.withColumn("args", F.array_join("args", "|")) if "args" in rows.columns else rows

        _workload(name, sql, map_)(run)
        return fn

    return add


def _ic(name, args, body):
    """SQL for witness rows: body is a FROM clause that offers the args."""
    text = " || '|' || ".join(f"({a})::VARCHAR" for a in args)
    return f"SELECT DISTINCT '{name}' AS \"constraint\", '{name}(' || {text} || ')' AS witness, {text} AS args FROM {body}"


def _dominance(parts, *at_most):
    return ic.partial_order_by_keys(parts.select("p_partkey", "p_type", *at_most), "p_partkey", ["p_type"], list(at_most))


_PRICE = "c(x) AS (SELECT p_partkey FROM part WHERE p_brand = 'Brand#4'), r(x, y) AS (SELECT a.p_partkey, b.p_partkey FROM part a JOIN part b ON a.p_type = b.p_type AND a.p_size <= b.p_size AND a.p_retailprice <= b.p_retailprice WHERE a.p_brand = 'Brand#4' AND b.p_brand = 'Brand#4')"
_SIZE = "c(x) AS (SELECT p_partkey FROM part), r(x, y) AS (SELECT a.p_partkey, b.p_partkey FROM part a JOIN part b ON a.p_type = b.p_type AND a.p_size <= b.p_size)"
_REFL = _ic("reflexive", ["x"], "c WHERE NOT EXISTS (SELECT 1 FROM r WHERE r.x = c.x AND r.y = c.x)")
_TRANS = _ic("transitive", ["p.x", "p.y", "q.y"], "r p JOIN r q ON p.y = q.x WHERE p.x IN (SELECT x FROM c) AND p.y IN (SELECT x FROM c) AND q.y IN (SELECT x FROM c) AND NOT EXISTS (SELECT 1 FROM r WHERE r.x = p.x AND r.y = q.y)")
_ANTI = _ic("antisymmetric", ["p.x", "p.y"], "r p JOIN r q ON p.x = q.y AND p.y = q.x WHERE p.x <> p.y AND p.x IN (SELECT x FROM c)")
_PO = f"{_REFL} UNION ALL {_TRANS} UNION ALL {_ANTI}"


@workload("po_part_dominance", f"WITH {_PRICE} {_PO}")
def dominance(spark, d):
    return _dominance(table(spark, d, "part").where("p_brand = 'Brand#4'"), "p_size", "p_retailprice")


@workload("po_part_size_only", f"WITH {_SIZE} {_PO}")
def size_only(spark, d):
    """Of all parts; every two alike in type and size are witnesses, so that rows grow with the square of the table."""
    return _dominance(table(spark, d, "part"), "p_size")


def _classes(spark, d, closed):
    dm = commerce_map(spark, d)
    r = dm.role("isa")
    ends = r.select(F.explode(F.array("x", "y")).alias("x")).distinct()
    if closed:
        from ..operators.closure import identity, transitive_closure

        r = transitive_closure(r).union(identity(r)).distinct()
    return ends, r


@workload("po_subclass_meta", f"WITH c(x) AS (SELECT x FROM isa UNION SELECT y FROM isa), r(x, y) AS (SELECT x, y FROM up UNION SELECT x, x FROM c) {_PO}", map_=True)
def meta(spark, d):
    return ic.partial_order(*_classes(spark, d, True))


@workload("po_isa_raw", f"WITH c(x) AS (SELECT x FROM isa UNION SELECT y FROM isa), r(x, y) AS (SELECT x, y FROM isa) {_PO}", map_=True)
def raw(spark, d):
    return ic.partial_order(*_classes(spark, d, False))


@workload("isa_acyclic", _ic("acyclic", ["x"], "up WHERE x = y"), map_=True)
def acyclic(spark, d):
    return ic.cycles(commerce_map(spark, d).role("isa"))


def _card(name, group, counted, from_, bad):
    return _ic(name, ["x", "n"], f"(SELECT {group} AS x, count(DISTINCT {counted}) AS n FROM {from_} WHERE {group} IS NOT NULL GROUP BY 1) WHERE {bad}")


@workload("card_part_exactly_one_supplier", _card("one_supplier", "l_partkey", "l_suppkey", "lineitem", "n <> 1"))
def one_supplier(spark, d):
    return ic.cardinality(table(spark, d, "lineitem").select("l_partkey", "l_suppkey"), "l_partkey", "l_suppkey", F.col("N") == 1, "one_supplier")


@workload("card_order_exactly_one_customer", f"SELECT 'one_customer' AS \"constraint\", count(*) AS violations FROM ({_card('one_customer', 'o_orderkey', 'o_custkey', 'orders', 'n <> 1')})")
def one_customer(spark, d):
    return ic.report({"one_customer": ic.cardinality(table(spark, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey", F.col("N") == 1, "one_customer")})


@workload("card_text_exactly_one_document", _card("one_document", "md5(text)", "doc_id", "documents", "n <> 1"))
def one_document(spark, d):
    docs = table(spark, d, "documents").select(F.md5("text").alias("x"), "doc_id")
    return ic.cardinality(docs, "x", "doc_id", F.col("N") == 1, "one_document")


def _parts(n):
    return lambda spark, d: ic.cardinality(table(spark, d, "lineitem").select("l_orderkey", "l_partkey"), "l_orderkey", "l_partkey", F.col("N") <= n, f"at_most_{n}")


for _n in (2, 7):
    workload(f"card_order_at_most_{_n}_parts", _card(f"at_most_{_n}", "l_orderkey", "l_partkey", "lineitem", f"n > {_n}"))(_parts(_n))


def _customers(n):
    return lambda spark, d: ic.cardinality(table(spark, d, "orders").select("o_custkey", "o_orderkey"), "o_custkey", "o_orderkey", F.col("N") <= n, f"orders_{n}")


for _n in (2, 15):
    workload(f"card_customer_at_most_{_n}_orders", _card(f"orders_{_n}", "o_custkey", "o_orderkey", "orders", f"n > {_n}"))(_customers(_n))


@workload("card_total_orders", _ic("has_lines", ["x", "n"], "(SELECT o_orderkey AS x, count(DISTINCT l_linenumber) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1) WHERE n < 1"))
def total(spark, d):
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber")
    extent = table(spark, d, "orders").select(F.col("o_orderkey").alias("x"))
    return ic.cardinality(lines, "l_orderkey", "l_linenumber", F.col("N") >= 1, "has_lines", extent)


def _checks(spark, d):
    """Every other constraint by name: (witness rows, SQL)."""
    t = lambda n: table(spark, d, n)
    line = t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_discount", "l_suppkey", "l_quantity")
    fact = line.join(line.groupBy("l_orderkey").agg(F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double").alias("total")), "l_orderkey").withColumn("f", (F.col("l_quantity") / F.col("total")).cast("decimal(20,12)"))
    nations = t("customer").select(F.col("c_nationkey").alias("k"))
    dated = t("lineitem").select("l_orderkey", "l_linenumber", "l_shipdate").join(t("orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    turns = t("conversations").groupBy("conv_id").agg(F.min("turn").alias("lo"), F.max("turn").alias("hi"), F.count_distinct("turn").alias("n"))
    return {
        "key_lineitem": ic.key(line, ["l_orderkey", "l_linenumber"], "key_lineitem"),
        "fd_part_name": ic.functional_dependency(t("part").select("p_name", "p_type"), ["p_name"], ["p_type"], "fd_part_name"),
        "fd_line_part": ic.functional_dependency(line, ["l_orderkey", "l_linenumber"], ["l_partkey"], "fd_line_part"),
        "inclusion_fk": ic.inclusion(nations, "k", t("nation"), "n_nationkey", "inclusion_fk"),
        "inclusion_labels": ic.inclusion(t("labels"), "doc_id", t("documents"), "doc_id", "inclusion_labels"),
        "value_discount": ic.value(line, F.col("l_discount").between(0.0, 0.09), "value_discount", "l_orderkey", "l_linenumber", "l_partkey"),
        "orphans": ic.orphans(t("orders").select(F.col("o_orderkey").alias("x")), line, "l_orderkey", "orphans"),
        "composition": ic.composition(line, "l_partkey", "l_suppkey", "composition"),
        "dates": ic.denial(dated.where("l_shipdate < o_orderdate"), "dates", "l_orderkey", "l_linenumber"),
        "conversation_turns": ic.denial(turns.where("lo <> 0 or hi <> n - 1"), "conversation_turns", "conv_id"),
        "fractions": ic.aggregate(fact, ["l_orderkey"], F.sum("f"), F.abs(F.col("N") - 1) < 0.000001, "fractions"),
    }


_SQL = {
    "key_lineitem": _ic("key_lineitem", ["l_orderkey", "l_linenumber", "n"], "(SELECT l_orderkey, l_linenumber, count(*) AS n FROM lineitem GROUP BY ALL) WHERE n > 1"),
    "fd_part_name": _ic("fd_part_name", ["p_name", "n"], "(SELECT p_name, count(DISTINCT p_type) AS n FROM part GROUP BY ALL) WHERE n > 1"),
    "fd_line_part": _ic("fd_line_part", ["l_orderkey", "l_linenumber", "n"], "(SELECT l_orderkey, l_linenumber, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY ALL) WHERE n > 1"),
    "inclusion_fk": _ic("inclusion_fk", ["c_nationkey"], "customer WHERE c_nationkey NOT IN (SELECT n_nationkey FROM nation)"),
    "inclusion_labels": _ic("inclusion_labels", ["doc_id"], "labels WHERE doc_id NOT IN (SELECT doc_id FROM documents)"),
    "value_discount": _ic("value_discount", ["l_orderkey", "l_linenumber", "l_partkey"], "lineitem WHERE NOT coalesce(l_discount BETWEEN 0.0::DOUBLE AND 0.09::DOUBLE, false)"),
    "orphans": _ic("orphans", ["o_orderkey"], "orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)"),
    "composition": _ic("composition", ["x", "n"], "(SELECT l_partkey AS x, count(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY 1) WHERE n > 1"),
    "dates": _ic("dates", ["l_orderkey", "l_linenumber"], "lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate < o_orderdate"),
    "conversation_turns": _ic("conversation_turns", ["conv_id"], "(SELECT conv_id, min(turn) AS lo, max(turn) AS hi, count(DISTINCT turn) AS n FROM conversations GROUP BY 1) WHERE lo <> 0 OR hi <> n - 1"),
    "fractions": _ic("fractions", ["l_orderkey", "n"], "(SELECT l_orderkey, sum((l_quantity / total)::DECIMAL(20,12)) AS n FROM lineitem JOIN (SELECT l_orderkey, sum(l_quantity::DECIMAL(18,2))::DOUBLE AS total FROM lineitem GROUP BY 1) USING (l_orderkey) GROUP BY 1) WHERE abs(n - 1) >= 0.000001"),
}


def _one(name):
    return lambda spark, d: _checks(spark, d)[name]


for _name, _sql in _SQL.items():
    workload("fraction_sums_to_one" if _name == "fractions" else f"ic_{_name}", _sql)(_one(_name))


@workload("ic_report", " UNION ALL ".join(f"SELECT '{n}' AS \"constraint\", count(*) AS violations FROM ({s})" for n, s in _SQL.items()))
def report(spark, d):
    return ic.report(_checks(spark, d))


@workload("ic_consistent", "SELECT n AS \"constraint\", v AS consistent FROM (VALUES ('inclusion_fk', true), ('orphans', NOT EXISTS (SELECT 1 FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)))) t(n, v)")
def consistent(spark, d):
    c = _checks(spark, d)
    return spark.createDataFrame([(n, ic.is_consistent(c[n])) for n in ("inclusion_fk", "orphans")], "constraint string, consistent boolean")
