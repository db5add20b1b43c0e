"""Operators around the methods: joins, windows, sets, scalars, grouping, vectors."""

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.terms import cosine, money
from ..operators.commerce import table
from ..storage import checked_broadcast
from .registry import workload


@workload("op_theta_join", "SELECT a.p_partkey AS x, b.p_partkey AS y FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size < b.p_size AND b.p_size - a.p_size <= 2")
def theta(spark, d):
    """Sizes are whole numbers, so a difference of 1 or 2 is one of two equalities; the pairs, not the few parts, set the number of tasks."""
    p = table(spark, d, "part").select("p_partkey", "p_brand", F.col("p_size").cast("long").alias("size"))
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism)
    a = p.select(F.col("p_partkey").alias("x"), "p_brand", F.explode(F.array(F.col("size") + 1, F.col("size") + 2)).alias("size"))
    b = p.select(F.col("p_partkey").alias("y"), "p_brand", "size")
    return a.repartition(tasks, "p_brand", "size").join(b.repartition(tasks, "p_brand", "size"), ["p_brand", "size"]).select("x", "y")


@workload("op_interval_join", "SELECT l_orderkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAY GROUP BY 1")
def interval(spark, d):
    line, o = table(spark, d, "lineitem").select("l_orderkey", "l_shipdate"), table(spark, d, "orders").select("o_orderkey", "o_orderdate")
    on = (F.col("l_orderkey") == F.col("o_orderkey")) & (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") <= F.col("o_orderdate") + F.expr("INTERVAL 30 DAY"))
    return line.join(o, on).groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"))


@workload("op_asof_join", """SELECT e.event_id, max_by(p.event_id, (p.ts, p.event_id)) AS previous FROM events e JOIN events p ON p.user_id = e.user_id AND p.event_type = 'click' AND (p.ts, p.event_id) < (e.ts, e.event_id) WHERE e.event_type = 'error' GROUP BY 1""")
def asof(spark, d):
    e = table(spark, d, "events").where("event_type in ('click', 'error')").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("previous", last).where("event_type = 'error' and previous is not null").select("event_id", "previous")


_G = "SELECT l_returnflag, l_linestatus, sum(l_quantity::DECIMAL(18,2))::DOUBLE AS qty, count(*) AS n FROM lineitem GROUP BY "


def _grouped(kind):
    def run(spark, d):
        t = table(spark, d, "lineitem").select("l_returnflag", "l_linestatus", "l_quantity")
        cols = [F.col("l_returnflag"), F.col("l_linestatus")]
        g = {"rollup": lambda: t.rollup(*cols), "cube": lambda: t.cube(*cols), "sets": lambda: t.groupingSets([[cols[0]], [cols[1]]], *cols)}[kind]()
        return g.agg(F.sum(money(F.col("l_quantity"))).cast("double").alias("qty"), F.count(F.lit(1)).alias("n")).select("l_returnflag", "l_linestatus", "qty", "n")

    return run


for _k, _by in (("rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("cube", "CUBE (l_returnflag, l_linestatus)"), ("sets", "GROUPING SETS ((l_returnflag), (l_linestatus))")):
    workload(f"op_grouping_{_k}", _G + _by)(_grouped(_k))


@workload("op_windows", """SELECT o_orderkey, row_number() OVER w AS k, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS r, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr,
    lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, (sum(o_totalprice::DECIMAL(18,2)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING))::DOUBLE AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)""")
def windows(spark, d):
    o = table(spark, d, "orders")
    w, p = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    running = F.sum(money(F.col("o_totalprice"))).over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("double")
    return o.select("o_orderkey", F.row_number().over(w).cast("long").alias("k"), F.rank().over(p).cast("long").alias("r"), F.dense_rank().over(p).cast("long").alias("dr"), F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), running.alias("running"))


@workload("op_top_k", "SELECT p_brand, sum(l_quantity::DECIMAL(18,2))::DOUBLE AS qty FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1 ORDER BY qty DESC, p_brand LIMIT 5")
def top_k(spark, d):
    rows = table(spark, d, "lineitem").select("l_partkey", "l_quantity").join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.groupBy("p_brand").agg(F.sum(money(F.col("l_quantity"))).cast("double").alias("qty")).orderBy(F.desc("qty"), "p_brand").limit(5)


@workload("op_set_operations", """SELECT 'union' AS op, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier) UNION ALL SELECT 'intersect', count(*) FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier)
    UNION ALL SELECT 'except', count(*) FROM (SELECT c_nationkey FROM customer EXCEPT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'except_all', count(*) FROM (SELECT c_nationkey FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier)""")
def sets(spark, d):
    a, b = table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))
    parts = {"union": a.union(b).distinct(), "intersect": a.intersect(b), "except": a.subtract(b), "except_all": a.exceptAll(b)}
    out = None
    for n, df in parts.items():
        one = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("op"), "n")
        out = one if out is None else out.union(one)
    return out


@workload("op_outer_joins", "SELECT n_name, count(s_suppkey) AS suppliers FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY 1")
def outer(spark, d):
    return table(spark, d, "nation").join(table(spark, d, "supplier"), F.col("s_nationkey") == F.col("n_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("suppliers"))


@workload("op_semi_anti", "SELECT 'with' AS side, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) UNION ALL SELECT 'without', count(*) FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def semi(spark, d):
    o, k = table(spark, d, "orders").select("o_orderkey"), table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    one = lambda how, n: o.join(k, "o_orderkey", how).agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("side"), "n")
    return one("left_semi", "with").union(one("left_anti", "without"))


@workload("op_strings", "SELECT p_partkey, upper(p_name) AS up, replace(p_name, ' ', '_') AS snake, length(p_name)::INTEGER AS n, substr(p_name, 1, 3) AS head, split_part(p_name, ' ', 2) AS noun, lpad(p_brand, 12, '.') AS padded FROM part")
def strings(spark, d):
    return table(spark, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("snake"), F.length("p_name").alias("n"), F.substring("p_name", 1, 3).alias("head"), F.split("p_name", " ")[1].alias("noun"), F.lpad("p_brand", 12, ".").alias("padded"))


@workload("op_dates", "SELECT 'year:' || year(o_orderdate) AS concept, month(o_orderdate)::INTEGER AS m, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE))::INTEGER AS last_day FROM orders GROUP BY ALL")
def dates(spark, d):
    o = table(spark, d, "orders")
    return o.groupBy(F.concat(F.lit("year:"), F.year("o_orderdate").cast("string")).alias("concept"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))).alias("last_day"))


@workload("op_math", "SELECT c_custkey, abs(c_acctbal) AS a, greatest(c_acctbal, 0.0) AS g, floor(c_acctbal)::BIGINT AS f, c_custkey % 7 AS m FROM customer")
def maths(spark, d):
    return table(spark, d, "customer").select("c_custkey", F.abs("c_acctbal").alias("a"), F.greatest("c_acctbal", F.lit(0.0)).alias("g"), F.floor("c_acctbal").cast("long").alias("f"), (F.col("c_custkey") % 7).alias("m"))


@workload("op_collections", "WITH s AS (SELECT o_custkey, list_sort(list(DISTINCT o_orderpriority)) AS p FROM orders GROUP BY 1) SELECT o_custkey, array_to_string(p, ',') AS priorities, len(p)::INTEGER AS n, list_contains(p, '1-URGENT') AS urgent FROM s")
def collections(spark, d):
    s = table(spark, d, "orders").groupBy("o_custkey").agg(F.array_sort(F.collect_set("o_orderpriority")).alias("p"))
    return s.select("o_custkey", F.array_join("p", ",").alias("priorities"), F.size("p").alias("n"), F.exists("p", lambda x: x == "1-URGENT").alias("urgent"))


@workload("op_maps", "SELECT event_type, min((props->>'$.k')::INTEGER) AS least FROM events GROUP BY 1")
def maps(spark, d):
    return table(spark, d, "events").select("event_type", F.from_json("props", "map<string,int>").alias("m")).groupBy("event_type").agg(F.min(F.element_at("m", "k")).alias("least"))


@workload("op_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o FROM orders GROUP BY 1")
def pivot(spark, d):
    p = table(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).count()
    return p.select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@workload("op_predicates", "SELECT count(*) AS n FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#4') AND p_name LIKE '%ring' AND p_type IS DISTINCT FROM 'ECONOMY' AND NOT (p_retailprice < 901)")
def predicates(spark, d):
    c = F.col
    return table(spark, d, "part").where(c("p_size").between(5, 20) & c("p_brand").isin("Brand#1", "Brand#4") & c("p_name").like("%ring") & ~c("p_type").eqNullSafe("ECONOMY") & ~(c("p_retailprice") < 901)).agg(F.count(F.lit(1)).alias("n"))


@workload("op_vector_anchor")
def vector_anchor(spark, d):
    """Each vector anchored at the label whose centroid is nearest by cosine; centroids are one row per label."""
    v = table(spark, d, "embeddings")
    flat = v.select("label", F.posexplode("embedding").alias("i", "x")).groupBy("label", "i").agg(F.avg("x").alias("m"))
    cent = flat.groupBy("label").agg(F.array_sort(F.collect_list(F.struct("i", "m"))).alias("s")).select(F.col("label").alias("near"), F.transform("s", lambda s: s["m"]).alias("c"))
    scored = v.crossJoin(checked_broadcast(cent)).withColumn("score", cosine(F.col("embedding"), F.col("c")))
    return scored.groupBy("vec_id", "label").agg(F.max_by("near", F.struct("score", -F.col("near"))).alias("anchor"))


@workload("op_approximate", "SELECT l_returnflag FROM lineitem GROUP BY 1")
def approximate(spark, d):
    line = table(spark, d, "lineitem")
    e = line.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("n"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 14)).alias("a"))
    return e.where(F.abs(F.col("a") - F.col("n")) <= 0.03 * F.col("n")).select("l_returnflag")
