"""Queries as they are at size: what they compare, read and leave out."""

import re

import pytest

from conceptbridge.operators import commerce
from conceptbridge.workloads import QUERIES


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_theta_join_compares_only_partners(spark, tmp_path):
    rows = [(k, b, s) for k, (b, s) in enumerate((b, s) for b in ("a", "b", None) for s in (1, 2, 3, 5, 7, 2**31 - 1, -(2**31), None, 2))]
    spark.createDataFrame(rows, "p_partkey long, p_brand string, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    got = QUERIES["op_theta_join"](spark, str(tmp_path))
    want = sorted((x, y) for x, a, s in rows for y, b, t in rows if a is not None and a == b and s is not None and t is not None and 0 < t - s <= 2)
    assert sorted(map(tuple, got.collect())) == want
    assert re.search(r"Join \[p_brand#\d+, size#\d+L\]", plan(got)), plan(got)


def tables_with_gaps(spark, where):
    """A customer without orders, an order without lines, and a line of an order."""
    t = {"customer": "c_custkey", "orders": "o_orderkey, o_custkey", "lineitem": "l_orderkey, l_linenumber, l_partkey", "part": "p_partkey"}
    rows = {"customer": [(1,), (2,)], "orders": [(10, 1), (11, 1)], "lineitem": [(10, 1, 5)], "part": [(5,)]}
    for name, columns in t.items():
        spark.createDataFrame(rows[name], ", ".join(f"{c} long" for c in columns.split(", "))).write.parquet(f"{where}/{name}.parquet")


def test_placeholders_follow_the_orders_edge_alone(spark, tmp_path):
    tables_with_gaps(spark, tmp_path)
    line = "new(Order|has_line|Line|o11)"
    assert [tuple(r) for r in QUERIES["edge_placeholders"](spark, str(tmp_path)).collect()] == [("Order", "has_line", "Line", "o11", line, 1)]
    chain = [tuple(r) for r in QUERIES["edge_placeholders_chain"](spark, str(tmp_path)).collect()]
    assert sorted(chain) == [("Line", "of_part", "Part", line, f"new(Line|of_part|Part|{line})", 2), ("Order", "has_line", "Line", "o11", line, 1)]


@pytest.mark.parametrize("name", ["baseline_fo_bounded", "baseline_full_closure", "baseline_schema_reasoning", "closed_parts", "concept_equivalence", "dm_ascend", "dm_canonical_model"])
def test_map_is_read_off_the_tables_each_time(spark, sf, name, monkeypatch):
    QUERIES[name](spark, sf).collect()
    read, table = [], commerce.table
    monkeypatch.setattr(commerce, "table", lambda *a: read.append(a[2]) or table(*a))
    QUERIES[name](spark, sf).collect()
    assert {"part", "customer", "documents", "events", "nation", "region"} <= set(read)


def test_structural_baseline_reads_both_worlds(spark, sf):
    got = QUERIES["correlate_structural_baseline"](spark, sf)
    assert [tuple(r) for r in got.collect()] == [("structural", 0)]
    assert all(f"{t}.parquet" in plan(got) for t in ("customer", "documents"))


def test_contexts_are_those_of_the_orders(spark, tmp_path):
    lines = [(1, 1, 1), (1, 2, 1), (1, 2, 3), (2, 1, 1), (2, 2, 2), (3, 9, 9), (4, 1, 1), (4, 2, 2), (4, 2, 1)]
    spark.createDataFrame(lines, "l_orderkey long, l_suppkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert [tuple(r) for r in QUERIES["context_connected"](spark, str(tmp_path)).collect()] == [("o2",)]


def test_modules_are_those_of_the_formalisms_found(spark, tmp_path):
    rows = [(k, f'p&"<{k % 4}', "t") for k in (0, 5, 1, 6, 3)] + [(7, None, "t")]
    spark.createDataFrame(rows, "p_partkey long, p_name string, p_type string").write.parquet(f"{tmp_path}/part.parquet")
    assert sorted(map(tuple, QUERIES["baseline_modules"](spark, str(tmp_path)).collect())) == [("one module per formalism", 3, 4), ("plug-ins", 1, 4)]


def test_capabilities_count_what_can_be_asked_for(spark, sf):
    got = {(r.src, r.attr, r["mode"]): r.n_values for r in QUERIES["capabilities"](spark, sf).collect()}
    assert len(got) == 15 and got["T", "", "call"] is None and got["measures", "c_mktsegment", "="] == got["T", "c_mktsegment", "in"] == 5
    orders = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey").distinct().count()
    assert got["measures", "l_orderkey", "browse"] == orders
