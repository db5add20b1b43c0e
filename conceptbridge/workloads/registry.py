"""Workloads by name: the Spark query and, where SQL can say it, the DuckDB text of the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

# The commerce map as common table expressions.
MAP = """
isa(x, y) AS (
    SELECT 'item:' || p_name, 'kind:' || split_part(p_name, ' ', 2) FROM part
    UNION SELECT 'kind:' || split_part(p_name, ' ', 2), 'Product' FROM part
    UNION SELECT 'ptype:' || p_type, 'PartType' FROM part
    UNION SELECT 'nation:' || n_name, 'Country' FROM nation
    UNION SELECT 'region:' || r_name, 'Area' FROM region
    UNION SELECT 'segment:' || c_mktsegment, 'MarketSegment' FROM customer
    UNION SELECT 'lang:' || lang, CASE WHEN lang IN ('en', 'de') THEN 'GermanicLang' ELSE 'RomanceLang' END FROM documents WHERE lang IN ('en', 'de', 'fr', 'es')
    UNION SELECT 'event:' || event_type, CASE WHEN event_type = 'error' THEN 'SystemSignal' ELSE 'UserAction' END FROM events
    UNION (VALUES ('GermanicLang', 'Language'), ('RomanceLang', 'Language'), ('Product', 'Good'), ('Country', 'Area'), ('World', 'Area'), ('PartType', 'Attribute'), ('MarketSegment', 'Attribute'), ('UserAction', 'EventKind'), ('SystemSignal', 'EventKind'))),
has_a(x, y) AS (
    SELECT 'World', 'region:' || r_name FROM region
    UNION SELECT 'region:' || r_name, 'nation:' || n_name FROM nation JOIN region ON n_regionkey = r_regionkey
    UNION (VALUES ('Country', 'MarketSegment'), ('Country', 'Language'), ('MarketSegment', 'UserAction'), ('MarketSegment', 'Demand'), ('Product', 'PartType'), ('World', 'Good'))),
concepts(c) AS (SELECT x FROM isa UNION SELECT y FROM isa UNION SELECT x FROM has_a UNION SELECT y FROM has_a),
up(x, y) AS (SELECT x, y FROM isa UNION SELECT up.x, isa.y FROM up JOIN isa ON up.y = isa.x),
star(x, y) AS (SELECT x, y FROM up UNION SELECT c, c FROM concepts),
literal(x, y) AS (SELECT up.x, h.y FROM up JOIN has_a h ON up.y = h.x UNION SELECT h.x, up.y FROM has_a h JOIN up ON h.y = up.x),
base(x, y) AS (SELECT x, y FROM has_a UNION SELECT x, y FROM literal),
two_sided(x, y) AS (SELECT DISTINCT a.x, b.y FROM star a JOIN has_a h ON a.y = h.x JOIN star b ON h.y = b.x),
geo(x, y) AS (SELECT x, y FROM has_a WHERE (x = 'World' OR x LIKE 'region:%') AND (y LIKE 'region:%' OR y LIKE 'nation:%')),
geo_tc(x, y) AS (SELECT x, y FROM geo UNION SELECT t.x, g.y FROM geo_tc t JOIN geo g ON t.y = g.x),
geo_up(x, y) AS (SELECT x, y FROM geo_tc UNION SELECT y, y FROM geo UNION SELECT x, x FROM geo)
"""
FACTS = """
shipment AS (
    SELECT c_mktsegment AS organism, s_name AS sending_unit, 'nation:' || sn.n_name AS sending_place, 'nation:' || cn.n_name AS receiving_place, 'ptype:' || p_type AS receiving_kind, l_returnflag AS transmitter, p_brand AS item
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation cn ON c_nationkey = cn.n_nationkey
    JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN part ON l_partkey = p_partkey),
measure AS (
    SELECT p_brand AS item, c_mktsegment AS organism, 'nation:' || n_name AS place, 'ptype:' || p_type AS kind, l_quantity AS amount, l_returnflag AS flag
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey),
bound AS (SELECT DISTINCT receiving_place AS place, receiving_kind AS kind, item FROM shipment WHERE organism = 'BUILDING' AND sending_place = 'nation:NATION_19')
"""


def workload(name: str, sql: str | None = None, map_: bool = False, facts: bool = False):
    """Registers a query; its SQL may use the map's and the facts' table expressions."""

    def add(fn: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        QUERIES[name] = fn
        if sql is not None:
            ORACLE_SQL[name] = with_(sql, map_, facts)
        return fn

    return add


def with_(sql: str, map_: bool = False, facts: bool = False) -> str:
    used = [t for t, on in ((MAP, map_), (FACTS, facts)) if on]
    if not used:
        return sql
    sql = sql.strip()
    own = sql[5:] if sql.upper().startswith("WITH ") else None
    return "WITH RECURSIVE " + ", ".join(used) + (", " + own if own is not None else " " + sql)
