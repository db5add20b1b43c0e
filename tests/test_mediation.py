import pytest

from conceptbridge.operators import semantics
from conceptbridge.operators.aggregate import aggregate_over_map
from conceptbridge.operators.domain_map import DomainMap
from conceptbridge.plans import baselines as b
from conceptbridge.plans import mediator as med
from conceptbridge.sources import xmlio
from conceptbridge.sources.capability import Predicate, RowsSource, Source, feasible_order
from conceptbridge.workloads.wire import DOCUMENTS, METHODS, ROLES, SUBCLASSES


def test_assertion_and_completeness(spark):
    edges = DomainMap.from_rows(spark, [("C", "r", "D")]).edges
    members = spark.createDataFrame([("x1", "C"), ("x2", "C"), ("y1", "D")], "obj string, concept string")
    pairs = spark.createDataFrame([("r", "x1", "y1")], "role string, x string, y string")
    assert [r.x for r in semantics.missing_fillers(edges, members, pairs).collect()] == ["x2"]
    new = semantics.assert_edges(edges, members, pairs).collect()
    assert [(r.x, r.y) for r in new] == [("x2", "new(C|r|D|x2)")]
    loop = DomainMap.from_rows(spark, [("C", "r", "C")]).edges
    assert not semantics.weakly_acyclic(loop) and semantics.weakly_acyclic(edges)
    assert max(r.depth for r in semantics.assert_edges(loop, members, pairs, 3).collect()) == 3


def test_model_and_satisfiability(spark):
    dm = DomainMap.from_rows(spark, [("a", "isa", "b"), ("b", "has_a", "c"), ("d", "isa", "c"), ("d", "isa", "b")])
    members, pairs = semantics.canonical_model(dm)
    assert semantics.violated_edges(dm, members, pairs).isEmpty()
    assert semantics.violated_edges(dm, members, pairs.where("a <> 'a'")).count() == 1
    assert semantics.is_satisfiable(dm) and not semantics.is_satisfiable(dm, [("b", "c")])
    assert {r.concept for r in semantics.unsatisfiable_concepts(dm, [("b", "c")]).collect()} == {"d"}


def test_aggregates_over_a_diamond(spark):
    links = spark.createDataFrame([("r", "a"), ("r", "b"), ("a", "c"), ("b", "c")], "x string, y string")
    facts = spark.createDataFrame([("c", 1.0), ("c", 2.0), ("a", 4.0)], "at string, m double")
    run = lambda **how: {(r.node, r.depth): (r.value, r.n) for r in aggregate_over_map(facts, facts.at, facts.m, links, "r", **how).collect()}
    assert run() == {("a", 1): (4.0, 1), ("c", 2): (3.0, 2)}
    assert run(dedupe="per_path")[("c", 2)] == (6.0, 4)
    assert run(mode="subtree")[("r", 0)] == (7.0, 3)
    assert run(mode="level") == {(None, 1): (4.0, 1), (None, 2): (3.0, 2)}
    assert run(keep_empty=True)[("b", 1)] == (None, 0)
    assert run(agg="max", mode="subtree")[("a", 1)] == (4.0, 3)


def test_push_down_changes_rows_not_answers(spark, sf):
    m = med.commerce_mediator(spark, sf)
    key = lambda a: sorted(map(tuple, a.df.collect()))
    pushed, plain = med.answer(m, "BUILDING", "nation:NATION_19", traced=True), med.answer(m, "BUILDING", "nation:NATION_19", pushdown=False, select=False, traced=True)
    assert key(pushed) == key(plain) and pushed.df.count() > 0
    rows = lambda a: {w: n for _, w, n in a.trace}
    assert rows(pushed)["rows sent by T"] < rows(plain)["rows sent by T"] and rows(pushed)["sources contacted"] == 1 and rows(plain)["sources contacted"] == 5


def test_capabilities(spark, sf):
    s = Source("S", {"c": lambda: spark.range(20).selectExpr("id", "id % 3 as g")}, {"c": "id"}, {"c": {"g": frozenset({"="})}}, {"c": frozenset({"g"})})
    pushed, residual = s.split("c", [Predicate("g", "=", 1), Predicate("id", ">", 5)])
    assert [p.attr for p in pushed] == ["g"] and [p.attr for p in residual] == ["id"]
    assert s.query("c", [Predicate("g", "=", 1), Predicate("id", ">", 5)])[1].count() == 5
    with pytest.raises(ValueError):
        s.query("c", [Predicate("id", ">", 5)])
    with pytest.raises(ValueError):
        feasible_order({"a": (frozenset("x"), frozenset("y"))})
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(RowsSource)
    df = spark.read.format("limited_rows").options(path=f"{sf}/nation.parquet", schema="n_nationkey int, n_name string", bindable="n_name").load()
    assert [r.n_nationkey for r in df.where("n_name = 'NATION_7' and n_nationkey > 1").collect()] == [7]


def test_plug_ins_give_one_model(spark):
    found = {n: xmlio.translate(xmlio.documents(spark, DOCUMENTS[n]), p, "S") for n, p in xmlio.PLUGINS.items()}
    for n in found:
        assert xmlio.same_gcm(found["native"], found[n]), n
    assert sorted((r.rel, r.pos, r.role, r.cls, r.kind) for r in found["er"]["relation"].collect()) == sorted(ROLES)
    assert sorted((r.cls, r.method, r.result_cls, r.multi) for r in found["xsd"]["method"].collect()) == sorted(METHODS)
    assert sorted((r.sub, r.sup) for r in found["rdfs"]["subclass"].collect()) == sorted(SUBCLASSES)
    with pytest.raises(xmlio.UnknownFormalism):
        xmlio.translate(xmlio.documents(spark, "<other/>"), xmlio.PLUGINS["er"], "S")
    with pytest.raises(xmlio.MalformedDocument):
        xmlio.translate(xmlio.documents(spark, "<gcm><subclass sub='a'"), xmlio.PLUGINS["native"], "S")


def test_views_without_inverse(spark):
    with pytest.raises(b.NoInverse):
        b.lav_answer({"V": (spark.range(1), ("x",), {"V": ("x",)})}, [("V", ("x",))], ["x"])


def test_queries_over_large_extents_are_whole(spark):
    m = med.Mediator(spark, DomainMap.from_rows(spark, [("a", "isa", "b")]))
    for name, df in (("A", spark.range(2).toDF("p")), ("B", spark.range(25_000).toDF("q")), ("C", spark.range(25_000).selectExpr("0L as p", "id as q")), ("D", spark.range(3).toDF("p"))):
        m.define_view(name, lambda df=df: df)
    x, y, xy = med.Pattern("A", {"p": "?x"}), med.Pattern("B", {"q": "?y"}), med.Pattern("C", {"p": "?x", "q": "?y"})
    assert m.query(["x", "y"], [x, y, xy]).count() == 25_000
    assert m.query(["x", "y"], [x, y]).count() == 50_000
    assert m.query(["x", "z"], [x, med.Pattern("D", {"p": "?z"})]).count() == 6
