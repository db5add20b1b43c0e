"""The mediator: registered sources, integrated views, and the stepwise answer to a mediated query."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.terms import base_value
from ..operators import commerce, lattice, registration
from ..operators.closure import deductive_closure, descend, register_functions, transitive_closure
from ..operators.domain_map import DomainMap
from ..sources.capability import Predicate, Source
from ..storage import bounded, checked_broadcast, kept, settled, written

#: Bindings that go to a source as an IN list, and those that go as a broadcast semi-join; more are shuffled.
IN_LIST, BROADCAST_BINDINGS = 1000, 100_000


@dataclass
class Answer:
    """A mediated answer and how it came about: trace rows are (step, what, n)."""

    df: DataFrame
    trace: list[tuple[str, str, int]] = field(default_factory=list)

    def trace_frame(self) -> DataFrame:
        return self.df.sparkSession.createDataFrame(self.trace, "step string, what string, n long")


@dataclass(frozen=True)
class Pattern:
    """A class with bound slots (values), free slots (variable names, as "?x") and all others don't care."""

    cls: str
    slots: dict[str, object]


@dataclass
class Mediator:
    spark: SparkSession
    dm: DomainMap
    sources: dict[str, Source] = field(default_factory=dict)
    anchors: dict[tuple[str, str], DataFrame] = field(default_factory=dict)
    views: dict[str, Callable[..., DataFrame]] = field(default_factory=dict)
    _joint: DataFrame | None = None
    _known: dict[str, DataFrame] = field(default_factory=dict)

    def register(self, source: Source, anchors: dict[str, DataFrame] = {}) -> Mediator:  # noqa: B006
        """Adds a source; anchors: class -> rows (obj, src, cls, anchors).

        What its rules derive become classes as any other; its constraints join ic(); a source
        that comes after the index was stored adds its own counts to it.
        """
        self.sources[source.name] = source
        self.anchors |= {(source.name, cls): df for cls, df in anchors.items()}
        for cls in source.derived:
            self.define_view(cls, lambda cls=cls: source.virtual(cls))
        if self._joint is not None and anchors:
            self._joint = written(registration.merge_joint_index(self._joint, registration.build_joint_index(*anchors.values())))
        return self

    def joint_index(self) -> DataFrame:
        """The stored index of anchor sets; the sources are read for it once."""
        if self._joint is None:
            self._joint = written(registration.build_joint_index(*self.anchors.values()))
        return self._joint

    def known(self, name: str) -> DataFrame:
        """What plans need of the map again and again, evaluated once: isa (closed), areas, order (containment), order_closed."""
        if name not in self._known:
            make = {"isa": lambda: transitive_closure(self.dm.role("isa")), "areas": lambda: areas(self.dm), "order": lambda: containment(self.dm), "order_closed": lambda: transitive_closure(self.known("order"))}
            self._known[name] = settled(make[name]())
        return self._known[name]

    def index(self) -> DataFrame:
        return registration.index_of(self.joint_index())

    def store_postings(self, path: str) -> DataFrame:
        """The objects of each concept, written once by concept, so that a lookup reads its own files."""
        found = registration.postings(*self.anchors.values())
        found.withColumn("part", F.pmod(F.xxhash64("concept"), F.lit(64))).repartition(F.col("part"), F.pmod(F.xxhash64("obj"), F.lit(8))).write.mode("overwrite").partitionBy("part").parquet(path)
        return self.spark.read.parquet(path)

    def ic(self) -> DataFrame:
        """src, constraint, witness, args: what breaks the constraints of the registered sources."""
        found = [check().withColumn("src", F.lit(s.name)) for s in self.sources.values() for check in s.constraints.values()]
        if not found:
            return self.spark.createDataFrame([], "src string, constraint string, witness string, args array<string>")
        return reduce(DataFrame.unionByName, found).select("src", "constraint", "witness", "args")

    def call(self, source: str, template: str, **slots) -> DataFrame:
        return self.sources[source].call(template, **slots)

    def define_view(self, name: str, fn: Callable[..., DataFrame]) -> None:
        """A global-as-view class over sources and the map; unfolding is Catalyst's inlining."""
        self.views[name] = fn

    def view(self, name: str, **slots) -> DataFrame:
        return self.views[name](**slots)

    def publish(self) -> None:
        """Temp views for SQL users: dm_edge, part_links, sem_summary, ic, gcm_capability; table functions dm_descend, dm_ascend."""
        register_functions(self.spark)
        self.dm.edges.createOrReplaceTempView("dm_edge")
        self.ic().createOrReplaceTempView("ic")
        if self.sources:
            reduce(DataFrame.unionByName, [s.capabilities(self.spark) for s in self.sources.values()]).createOrReplaceTempView("gcm_capability")
        self.dm.part_links().createOrReplaceTempView("part_links")
        if self.anchors:
            self.index().createOrReplaceTempView("sem_summary")

    def federate(self, concept: str) -> DataFrame:
        """concept, src, cls, obj: a loose union of all objects anchored at a concept or below it."""
        wanted = self.spark.createDataFrame([(concept,)], "concept string")
        down = self.dm.part_links().union(self.dm.role("isa").select(F.col("y").alias("x"), F.col("x").alias("y")))
        below = descend(down, wanted.select(F.col("concept").alias("root"))).select(F.col("node").alias("concept"))
        return registration.postings(*self.anchors.values()).join(checked_broadcast(below), "concept", "left_semi")

    def query(self, head: list[str], patterns: list[Pattern]) -> DataFrame:
        """A conjunctive query over views and source classes: equal variables join, bound slots filter, the rest is free.

        Patterns that share variables, also through others, are joined first, in whatever order they
        are written.  Groups that share none make a product: a group goes to every task up to
        METADATA_ROWS rows; above, Spark is left to deal it.
        """
        parts = []
        for p in patterns:
            df = self.views[p.cls]() if p.cls in self.views else next(s.extents[p.cls]() for s in self.sources.values() if p.cls in s.extents)
            for slot, value in p.slots.items():
                if not (isinstance(value, str) and value.startswith("?")):
                    df = df.where(F.col(slot) == F.lit(value))
            names: dict[str, str] = {}
            for slot, value in p.slots.items():
                if isinstance(value, str) and value.startswith("?"):
                    if value in names:
                        df = df.where(F.col(slot) == F.col(names[value]))
                    names.setdefault(value, slot)
            parts.append(df.select(*[F.col(s).alias(n[1:]) for n, s in names.items()]).distinct())
        groups = []
        while parts:
            found = parts.pop(0)
            while (k := next((k for k, x in enumerate(parts) if set(x.columns) & set(found.columns)), None)) is not None:
                more = parts.pop(k)
                found = found.join(more, [c for c in more.columns if c in found.columns])
            groups.append(found)
        product = lambda a, b: a.crossJoin(b if bounded(b) is None else F.broadcast(b))
        return reduce(product, groups).select(*head).distinct()

    def drill_down(self, concept: str) -> DataFrame:
        """src, cls, obj behind a result node."""
        return registration.postings(*self.anchors.values()).where(F.col("concept") == concept).select("src", "cls", "obj")


def bind_join(facts: DataFrame, bindings: DataFrame, on: list[str]) -> DataFrame:
    """Facts at the bindings: an IN list for few keys of one column, a broadcast semi-join up to a bound, else a shuffled one."""
    keys = bindings.select(*on).distinct()
    if len(on) == 1 and (rows := bounded(keys, IN_LIST)) is not None:
        return facts.where(F.col(on[0]).isin([r[0] for r in rows]))
    return facts.join(checked_broadcast(keys, BROADCAST_BINDINGS), on, "left_semi")


def base_predicates(bindings: DataFrame, columns: dict[str, tuple[str, str]]) -> list[Predicate]:
    """Bindings as IN lists on the base columns behind them, which reach the scans below the joins; columns: bound -> (prefix or "", base column).

    A column with more than IN_LIST values gives none.  The lists let more through than the bindings, which bind_join() settles.
    """
    out = []
    every = bounded(bindings.select(*columns))  # few bindings come in one job
    for bound, (prefix, column) in columns.items():
        rows = {r[bound] for r in every} if every is not None else {r[0] for r in bounded(bindings.select(bound).distinct(), IN_LIST) or ()}
        if 0 < len(rows) <= IN_LIST:
            out.append(Predicate(column, "in", tuple(sorted(base_value(r)[1] if prefix else r for r in rows))))
    return out


def concept_predicate(concept: str, columns: dict[str, str]) -> Predicate:
    """A selection on an anchor as one on its base column, so that scans see it; columns: prefix -> column."""
    prefix, value = base_value(concept)
    return Predicate(columns[prefix], "=", value)


def areas(dm: DomainMap) -> DataFrame:
    """concept: what may be a root of a distribution."""
    return dm.isa_star().where("y = 'Area'").select(F.col("x").alias("concept"))


def containment(dm: DomainMap, variant: str = "base") -> DataFrame:
    """The part links between areas, those inferred along isa included: the order in which roots are looked for and walked down."""
    a = areas(dm)
    return dm.part_links(variant).join(a.withColumnRenamed("concept", "x"), "x", "left_semi").join(a.withColumnRenamed("concept", "y"), "y", "left_semi").select("x", "y")


def walk(links: DataFrame, roots: DataFrame, by: list[str]) -> DataFrame:
    """by columns, root, node, level: down the links from each group's root, a level at a time, the root itself at 0."""
    below = descend(links, roots.select("root").distinct())
    return roots.join(below, "root").select(*by, "root", "node", F.col("depth").alias("level"))


def distribution(facts: DataFrame, below: DataFrame, by: list[str]) -> DataFrame:
    """by columns, root, node, value, n: amounts per place, joined with (by, root, node) after they are summed."""
    states = facts.groupBy(*by, F.col("place").alias("node")).agg(F.sum(F.col("amount").cast("decimal(18,2)")).alias("s"), F.count(F.lit(1)).alias("n"))
    return states.join(below, [*by, "node"]).select(*by, "root", "node", F.col("s").cast("double").alias("value"), "n")


def commerce_sources(spark: SparkSession, sf_dir: str) -> dict[str, Source]:
    """The registered sources of the given tables, with what each evaluates, derives and promises itself."""
    from ..operators import constraints as ic
    from .rules import Atom, Cmp, Rule, v

    t = lambda n: commerce.table(spark, sf_dir, n)
    eq = frozenset({"=", "in"})
    shipment, measure = lambda: commerce.shipments(spark, sf_dir), lambda: commerce.measurements(spark, sf_dir)
    i, p, k, a = v("i p k a")
    large = [Rule(Atom("large_measure", (i, p, k)), (Atom("m", (i, p, k, a)), Cmp(a, ">=", 50)))]
    found = [
        Source("T", {"shipment": shipment}, {"shipment": "sending_unit"}, {"shipment": {"c_mktsegment": eq, "s_nation": eq}}, templates={"from_place": lambda place: shipment().where(concept_predicate(place, {"nation": "s_nation"}).column())}),
        Source(
            "measures", {"measure": measure}, {"measure": "l_orderkey"}, {"measure": {"item": eq, "c_nation": eq, "p_type": eq, "c_mktsegment": eq}},
            rules=large, inputs={"m": ("measure", ("item", "place", "kind", "amount"))}, derived={"large_measure": ("item", "place", "kind")},
            constraints={"amount_positive": lambda: ic.value(t("lineitem"), F.col("l_quantity") > 0, "amount_positive", "l_orderkey", "l_linenumber")},
        ),
        Source("parts", {"part": lambda: t("part")}, {"part": "p_partkey"}),
        Source("text", {"document": lambda: t("documents")}, {"document": "doc_id"}, constraints={"text_given": lambda: ic.value(t("documents"), F.length("text") >= 100, "text_given", "doc_id")}),
        Source("events", {"event": lambda: t("events")}, {"event": "event_id"}, constraints={"value_at_least_1": lambda: ic.value(t("events"), F.col("value") >= 1, "value_at_least_1", "event_id")}),
        # a catalogue of buyers' places and of kinds: each is there, but nothing at both
        Source("catalogue", {"entry": lambda: t("customer")}, {"entry": "c_custkey"}),
    ]
    return {s.name: s for s in found}


def commerce_anchors(spark: SparkSession, sf_dir: str) -> dict[tuple[str, str], DataFrame]:
    """All anchored classes of the given tables: measures at place and kind, parts, texts, events."""
    from ..functions.terms import concept

    t = lambda n: commerce.table(spark, sf_dir, n)
    a, c = registration.anchor, F.col
    return {
        ("measures", "measure"): _measure_anchors(spark, sf_dir),
        ("parts", "part"): a(t("part"), "parts", "part", c("p_partkey"), concept("item", c("p_name")), concept("ptype", c("p_type"))),
        ("text", "document"): a(t("documents"), "text", "document", c("doc_id"), concept("lang", c("lang"))),
        ("events", "event"): a(t("events"), "events", "event", c("event_id"), concept("event", c("event_type"))),
    }


def _measure_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..functions.terms import concept

    m = commerce.measurements(spark, sf_dir)
    return registration.anchor(m, "measures", "measure", F.concat_ws("-", "l_orderkey", "l_partkey"), concept("nation", F.col("c_nation")), concept("ptype", F.col("p_type")))


def _decoy_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The catalogue's entries: buyers at their places, and types of parts, never at both."""
    from ..functions.terms import concept

    t, a, c = lambda n: commerce.table(spark, sf_dir, n), registration.anchor, F.col
    buyers = t("customer").join(t("nation"), c("c_nationkey") == c("n_nationkey"))
    kinds = t("part").select("p_type").distinct()
    return a(buyers, "catalogue", "entry", c("c_custkey"), concept("nation", c("n_name"))).unionByName(a(kinds, "catalogue", "entry", c("p_type"), concept("ptype", c("p_type"))))


def commerce_mediator(spark: SparkSession, sf_dir: str) -> Mediator:
    """The mediator over the given tables: map, sources and index are registered once for an application and kept."""
    return kept(spark, "mediator", sf_dir, lambda: _register_commerce(spark, sf_dir))


def _register_commerce(spark: SparkSession, sf_dir: str) -> Mediator:
    m = Mediator(spark, commerce.commerce_map(spark, sf_dir))
    anchors = commerce_anchors(spark, sf_dir) | {("catalogue", "entry"): _decoy_anchors(spark, sf_dir)}
    for name, source in commerce_sources(spark, sf_dir).items():
        m.register(source, {cls: df for (src, cls), df in anchors.items() if src == name})
    m.define_view("shipment", m.sources["T"].extents["shipment"])
    m.define_view("measure", m.sources["measures"].extents["measure"])
    return m


def bindings(t: Source, organism: str, place: str, pushdown: bool = True) -> tuple[DataFrame, DataFrame]:
    """(rows the source sends, the distinct places and kinds that receive, with the item that does)."""
    preds = [Predicate("c_mktsegment", "=", organism), concept_predicate(place, {"nation": "s_nation"})]
    sent, left = t.query("shipment", preds, pushdown)
    return sent, left.select(F.col("receiving_place").alias("place"), F.col("receiving_kind").alias("kind"), "item").distinct()


#: Bound variables of the mediated query and the base columns of a measuring source behind them.
BASE = {"place": ("nation", "c_nation"), "kind": ("ptype", "p_type"), "item": ("", "item")}


def answer(m: Mediator, organism: str, place: str, root: str | None = None, per_group: bool = True, pushdown: bool = True, select: bool = True, traced: bool = False, flag: str | None = None) -> Answer:
    """Distributions of the items measured where the place's shipments arrive.

    1 push the selections to T and bind places and kinds; 2 pick, of all registered sources, those that
    have objects at both ends of a bound pair; 3 push the bindings to the base columns of those that measure; then root
    each item (and kind) at the least upper bound of its places, or all at one, or at the root
    given; 4 walk down from the root and sum.  pushdown=False and select=False give the same
    answer from more rows and sources.
    """
    by = ["item", "kind"]
    sent, bound = bindings(m.sources["T"], organism, place, pushdown)
    bound = settled(bound, BROADCAST_BINDINGS)  # used by each of the next steps
    anchored = sorted({src for src, _ in m.anchors})
    contacted = registration.selected_names(registration.select_sources_for_pairs(m.joint_index(), m.dm, bound, m.known("isa"))) if select else anchored
    preds = [Predicate("c_mktsegment", "=", organism)]
    sought = [*preds, *base_predicates(bound, BASE)] if pushdown else preds
    asked = [m.sources[n].query("measure", sought, pushdown) for n in contacted if "measure" in m.sources[n].extents]
    if asked:
        got, facts = (reduce(DataFrame.unionByName, side) for side in zip(*asked, strict=True))
    else:
        got = facts = m.view("measure").limit(0)
    if flag is not None:
        flags = m.view("measure").where(preds[0].column()).groupBy("item").agg(F.collect_set("flag").alias("flags")).where(F.array_contains("flags", flag)).select("item")
        facts = facts.join(flags, "item", "left_semi")
    found = bind_join(facts, bound, ["place", "kind", "item"])
    groups = settled(found.select(*by, "place").distinct())
    order = m.known("order")
    if root is not None:
        roots = groups.select(*by).distinct().withColumn("root", F.lit(root))
    else:
        grp = F.concat_ws("|", *by) if per_group else F.lit("all")
        bounds = lattice.lub(order, groups.select(grp.alias("grp"), F.col("place").alias("location")), candidates=m.known("areas"), closure=m.known("order_closed"))
        roots = groups.select(*by, grp.alias("grp")).distinct().join(bounds, "grp").select(*by, F.col("bound").alias("root"))
    roots = settled(roots)
    # a group's distribution covers all of its root, so all rows of the bound items and kinds count, wherever they are
    sums = [m.sources[n].query("measure", [*preds, *[p for p in sought[1:] if p.attr != BASE["place"][1]]], pushdown)[1] for n in contacted if "measure" in m.sources[n].extents]
    if flag is not None:
        sums = [s.join(flags, "item", "left_semi") for s in sums]
    out = Answer(distribution(reduce(DataFrame.unionByName, sums) if sums else facts, walk(order, roots, by), by))
    if traced:
        n = len(m.sources) - 1  # T is asked in any case
        out.trace = [("1", "rows sent by T", sent.count()), ("1", "bindings", bound.select("place", "kind").distinct().count()), ("2", "sources registered", n), ("2", "sources contacted", len(contacted)), ("3", "rows sent by P", got.count()), ("3", "groups", groups.select(*by).distinct().count()), ("4", "answer rows", out.df.count())]
    return out


def correlate(m: Mediator, a: DataFrame, b: DataFrame) -> DataFrame:
    """place, concept: pairs of anchors of two worlds (columns concept) that part links relate, the inferred ones included."""
    links = deductive_closure(m.dm.role("has_a"), m.dm.role("isa"), "two_sided")
    return links.join(a.select(F.col("concept").alias("x")).distinct(), "x", "left_semi").join(b.select(F.col("concept").alias("y")).distinct(), "y", "left_semi").select(F.col("x").alias("place"), F.col("y").alias("concept"))
