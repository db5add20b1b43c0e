import random

import pytest

from conceptbridge.operators import closure as c
from conceptbridge.operators import lattice
from conceptbridge.operators.domain_map import DomainMap

ISA = [("purkinje_cell", "neuron"), ("pyramidal_cell", "neuron"), ("axon", "compartment"), ("dendrite", "compartment")]
HAS = [("neuron", "compartment"), ("neuron", "axon"), ("dendrite", "branch"), ("branch", "spine"), ("cerebellum", "purkinje_cell"), ("hippocampus", "pyramidal_cell")]


def rel(spark, pairs):
    return spark.createDataFrame(pairs, "x string, y string")


def pairs(df):
    return {tuple(r) for r in df.select("x", "y").collect()}


def test_strategies_agree(spark):
    rng = random.Random(0)
    edges = [(f"n{rng.randrange(14)}", f"n{rng.randrange(14)}") for _ in range(20)]
    want = c.reachable(edges)
    for strategy in ("auto", "naive", "linear", "doubling"):
        trace = c.Trace()
        assert pairs(c.transitive_closure(rel(spark, edges + [(None, "n1")]), strategy, trace=trace)) == want
        assert trace.rounds[-1][2] == len(want)
    with pytest.raises(ValueError):
        c.transitive_closure(rel(spark, edges), "driver", bound=3)


def test_inferred_links_of_the_toy_anatomy(spark):
    links = {v: pairs(c.deductive_closure(rel(spark, HAS), rel(spark, ISA), v)) for v in ("literal", "base", "two_sided", "fixpoint")}
    assert {("purkinje_cell", "axon"), ("purkinje_cell", "compartment"), ("cerebellum", "neuron")} <= links["base"]
    assert ("cerebellum", "axon") not in links["two_sided"]
    assert links["literal"] <= links["base"] <= links["two_sided"] == links["fixpoint"]


def test_traversals(spark):
    links = rel(spark, [("a", "b"), ("b", "c"), ("a", "c"), ("c", "a"), ("c", "d")])
    depth = {r.node: r.depth for r in c.descend(links, "a").collect()}
    assert depth == {"a": 0, "b": 1, "c": 1, "d": 2}
    assert {r.node: r.depth for r in c.descend(links, "a", bound=1).collect()} == depth
    assert {r.node for r in c.contains(links, "b").collect()} == {"c", "a", "d"}  # b itself is at depth 0
    assert {r.node: r.component for r in c.condense(links).collect()} == {"a": "a", "b": "a", "c": "a", "d": "d"}
    assert {r.path for r in c.paths(links, "a", "d").collect()} == {"a>b>c>d", "a>c>d"}
    assert pairs(c.segment(rel(spark, [("a", "b"), ("b", "c"), ("a", "x")]), "a", ["c"])) == {("a", "b"), ("b", "c")}
    assert {r.node: r.n for r in c.path_counts(rel(spark, [("a", "b"), ("a", "c"), ("b", "d"), ("c", "d")]), "a").collect()}["d"] == 2


def test_bounds(spark):
    links = rel(spark, [("w", "r1"), ("w", "r2"), ("r1", "n1"), ("r1", "n2"), ("r2", "n3"), ("p", "n1"), ("p", "n2"), ("q", "z")])
    where = lambda rows: spark.createDataFrame(rows, "grp string, location string")
    got = {(r.grp, r.bound) for r in lattice.lub(links, where([("g", "n1"), ("g", "n2"), ("h", "n1"), ("h", "n3"), ("s", "n1"), ("e", "n1"), ("e", "z")]), keep_empty=True).collect()}
    assert got == {("g", "r1"), ("g", "p"), ("h", "w"), ("s", "n1"), ("e", None)}
    first = lattice.lub(links, where([("g", "n1"), ("g", "n2")]), pick="first").collect()
    assert [r.bound for r in first] == ["r1"]
    assert {r.bound for r in lattice.glb(links, where([("g", "r1"), ("g", "p")])).collect()} == {"n1", "n2"}


def test_map_by_origin_and_dot(spark):
    dm = DomainMap.from_rows(spark, [("a", "isa", "b")])
    both = dm.plus(DomainMap.from_rows(spark, [("s", "isa", "a")], "S"))
    assert both.by_origin("S").edges.count() == 1 and both.without("S").edges.count() == 1
    dot = both.to_dot(spark.createDataFrame([("a",)], "n string"))
    assert '"a" -> "b" [label="isa"]' in dot and '"a" [shape=diamond]' in dot
