"""Every workload with SQL against DuckDB, at the smallest scale."""

import math
import os

import duckdb
import pytest

from conceptbridge.workloads import ORACLE_SQL, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: A few from each family; the driver runs all of them.
PICKED = sorted(ORACLE_SQL) if os.environ.get("ALL_ORACLES") else ["dm_edges", "dm_isa_closure", "dm_dc_two_sided", "dm_descend", "dm_lub", "dm_presence", "step2_sources", "mediated_answer_grouped", "distribution_view", "distribution_subtree", "fraction_allocation", "po_part_dominance", "ic_report", "semantic_index", "edge_placeholders_chain", "inheritance_conflicts", "reach_shipments", "correlate_recall", "baseline_gav", "plugin_uml", "lift_pages", "op_asof_join", "op_windows", "stream_index_merge"]


def plain(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return None
    return round(float(v), 6) if isinstance(v, float) or type(v).__name__ == "Decimal" else str(v) if not isinstance(v, (int, bool)) else v


@pytest.mark.parametrize("name", PICKED)
def test_same_rows(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    cur = con.execute(ORACLE_SQL[name])
    cols = [c[0] for c in cur.description]
    want = [dict(zip(cols, r, strict=True)) for r in cur.fetchall()]
    got = QUERIES[name](spark, sf)
    assert sorted(got.columns) == sorted(cols)
    rows = lambda found: sorted(str([plain(r[c]) for c in sorted(cols)]) for r in found)
    assert rows(r.asDict() for r in got.collect()) == rows(want)
