import random

import pytest
from pyspark.sql import functions as F

from conceptbridge.operators import constraints as ic
from conceptbridge.workloads import QUERIES


def args(df):
    return sorted(tuple(r.args) for r in df.collect())


def test_partial_order_witnesses(spark):
    c = spark.createDataFrame([(1,), (2,), (3,)], "x int")
    r = spark.createDataFrame([(1, 1), (2, 2), (1, 2), (2, 3), (2, 1)], "x int, y int")
    assert args(ic.missing_reflexive(c, r)) == [("3",)]
    assert args(ic.missing_transitive(c, r)) == [("1", "2", "3")]
    assert args(ic.antisymmetry_violations(c, r)) == [("1", "2"), ("2", "1")]
    assert {w.witness for w in ic.partial_order(c, r).collect()} == {"reflexive(3)", "transitive(1|2|3)", "antisymmetric(1|2)", "antisymmetric(2|1)"}


def test_cardinalities_literal_and_total(spark):
    r = spark.createDataFrame([("n1", "a1"), ("n1", "a2"), ("n2", "a3"), ("n2", "a4"), ("n2", "a5"), ("n3", "a1")], "neuron string, axon string")
    axons = spark.createDataFrame([(f"a{k}",) for k in range(1, 7)], "x string")
    assert args(ic.cardinality(r, "axon", "neuron", F.col("N") == 1, "one")) == [("a1", "2")]
    assert args(ic.cardinality(r, "axon", "neuron", F.col("N") == 1, "one", axons)) == [("a1", "2"), ("a6", "0")]
    assert args(ic.cardinality(r, "neuron", "axon", F.col("N") <= 2, "two")) == [("n2", "3")]


def test_other_kinds_and_report(spark):
    df = spark.createDataFrame([(1, "a", 5), (1, "b", None), (2, "a", 50)], "k int, v string, n int")
    ref = spark.createDataFrame([(1,)], "k int")
    checks = {
        "key": ic.key(df, ["k"], "key"), "fd": ic.functional_dependency(df, ["k"], ["v"], "fd"), "ref": ic.inclusion(df, "k", ref, "k", "ref"),
        "value": ic.value(df, F.col("n") < 10, "value", "k", "v"), "sum": ic.aggregate(df, ["k"], F.sum("n"), F.col("N") < 10, "sum"), "none": ic.key(df, ["k", "v"], "none"),
    }
    assert {r.constraint: r.violations for r in ic.report(checks).collect()} == {"key": 1, "fd": 1, "ref": 1, "value": 2, "sum": 1, "none": 0}
    assert ic.is_consistent(checks["none"]) and not ic.is_consistent(checks["none"], checks["fd"])
    assert args(ic.cycles(spark.createDataFrame([("a", "b"), ("b", "a"), ("b", "c")], "x string, y string"))) == [("a",), ("b",)]


def test_order_by_keys_is_the_same_check(spark):
    rng, nan = random.Random(3), float("nan")
    rows = [(rng.choice([*range(14), None]), rng.choice(["a", "b", None]), rng.choice([1, 2, 3, None]), rng.choice([0.0, -0.0, 1.5, 2.5, nan, None])) for _ in range(60)]
    rows += [(k, "c", k % 3, 1.0) for k in range(20, 30)]  # objects with one row
    df = spark.createDataFrame(rows, "k int, t string, s int, p double")
    a, b = df.alias("a"), df.alias("b")
    r = a.join(b, (F.col("a.t") == F.col("b.t")) & (F.col("a.s") <= F.col("b.s")) & (F.col("a.p") <= F.col("b.p"))).select(F.col("a.k").alias("x"), F.col("b.k").alias("y"))
    rows_of = lambda found: sorted((f.constraint, f.witness, tuple(f.args)) for f in found.collect())
    want = rows_of(ic.partial_order(df.select(F.col("k").alias("x")), r))
    assert {w[0] for w in want} == {"reflexive", "transitive", "antisymmetric"}
    assert rows_of(ic.partial_order_by_keys(df, "k", ["t"], ["s", "p"])) == want


@pytest.mark.parametrize(("name", "copies"), [("po_part_dominance", 2), ("po_part_size_only", 2)])
def test_large_order_is_checked_without_its_pairs(spark, tmp_path, name, copies):
    """10,000 comparable parts: 50 million pairs, and 10^11 pairs of pairs."""
    part = spark.range(10_000).selectExpr("id as p_partkey", "'Brand#4' as p_brand", "'t' as p_type", f"cast(id div {copies} as int) as p_size", f"cast(id div {copies} as double) as p_retailprice")
    part.write.parquet(f"{tmp_path}/part.parquet")
    got = QUERIES[name](spark, str(tmp_path)).collect()
    assert {g.constraint for g in got} == {"antisymmetric"} and len(got) == len({g.witness for g in got}) == 10_000


def test_size_only_order_is_checked_over_all_parts(spark, tmp_path):
    rows = [(k, f"Brand#{k % 7}", "st"[k % 2], k % 3) for k in range(40)] + [(40, None, "s", 0), (41, "Brand#4", None, 0), (42, "Brand#1", "s", None)]
    spark.createDataFrame(rows, "p_partkey long, p_brand string, p_type string, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    got = sorted((g.constraint, g.args) for g in QUERIES["po_part_size_only"](spark, str(tmp_path)).collect())
    ties = [("antisymmetric", f"{x}|{y}") for x, _, t, s in rows for y, _, u, v in rows if x != y and t is not None and t == u and s is not None and s == v]
    assert got == sorted([*ties, ("reflexive", "41"), ("reflexive", "42")])


@pytest.mark.parametrize("tile", [1, 3, 50])
def test_pairs_alike_do_not_depend_on_their_tiles(spark, monkeypatch, tile):
    monkeypatch.setattr(ic, "TILE", tile)
    rows = [(f"k{k}", "abc"[k % 3] if k < 30 else f"alone{k}", [0.0, -0.0, float("nan"), 1.0][k % 4]) for k in range(36)]
    got = ic.alike(spark.createDataFrame(rows, "x string, t string, p double"), ["t", "p"])
    same = lambda p, q: p == q or p != p and q != q
    assert sorted(map(tuple, got.collect())) == sorted((x, y) for x, t, p in rows for y, u, q in rows if x != y and t == u and same(p, q))
    assert ic.alike(spark.createDataFrame(rows[30:], "x string, t string, p double"), ["t", "p"]) is None
