"""The generic conceptual meta-model: a catalog of six forms, and inheritance over it.

Bulk data stays in wide class extents; only metadata takes the form of facts.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.closure import transitive_closure

# The columns of the six forms.
FORMS = {
    "instance": "obj string, cls string, src string",
    "subclass": "sub string, sup string, src string",
    "method": "cls string, method string, result_cls string, multi boolean, src string",
    "method_inst": "obj string, method string, value string, src string",
    "relation": "rel string, pos int, role string, cls string, kind string, src string",
    "relation_inst": "rel string, args map<string,string>, src string",
}


@dataclass
class ConceptualModel:
    """One source's classes, methods, relations, extents and rules."""

    spark: SparkSession
    src: str
    rows: dict[str, list[tuple]] = field(default_factory=lambda: {f: [] for f in FORMS})
    extents: dict[str, tuple[DataFrame, str]] = field(default_factory=dict)
    relations: dict[str, DataFrame] = field(default_factory=dict)
    derived: dict[tuple[str, str], Column] = field(default_factory=dict)
    defaults: list[tuple[str, str, str]] = field(default_factory=list)
    constraints: dict[str, Callable[[], DataFrame]] = field(default_factory=dict)
    #: Rows of the instance forms that came with a model in generic form.
    given: dict[str, DataFrame] = field(default_factory=dict)

    def constraint(self, name: str, check: Callable[[], DataFrame]) -> ConceptualModel:
        self.constraints[name] = check
        return self

    def role(self, relation: str, role: str) -> DataFrame:
        """A relation's values in one role."""
        return self.relations[relation].select(role)

    def ic(self) -> DataFrame:
        """constraint, witness, args: what breaks the declared constraints and those that relation kinds imply.

        The first role of a composition is the part, which has one whole at most; values of a role are
        in the extent of its class, if the model has that.
        """
        from ..operators import constraints as ic

        found = [check() for check in self.constraints.values()]
        kinds = {name: kind for name, _, _, _, kind, _ in self.rows["relation"]}
        for name, df in self.relations.items():
            if kinds[name] == "composition":
                found.append(ic.composition(df, df.columns[0], df.columns[1], f"one_whole_of_{name}"))
            for _, _, role, cls, _, _ in (r for r in self.rows["relation"] if r[0] == name):
                if cls in self.extents:
                    extent, key = self.extents[cls]
                    found.append(ic.inclusion(df, role, extent, key, f"{role}_of_{name}"))
        return ic.union(*found) if found else self.spark.createDataFrame([], "constraint string, witness string, args array<string>")

    def part_links(self) -> DataFrame:
        """x (whole), y (part) of all aggregations and compositions, whose closure reaches parts of parts."""
        kinds = {name: kind for name, _, _, _, kind, _ in self.rows["relation"]}
        out = self.spark.createDataFrame([], "x string, y string")
        for name, df in self.relations.items():
            if kinds[name] in ("aggregation", "composition"):
                out = out.union(df.select(F.col(df.columns[1]).cast("string"), F.col(df.columns[0]).cast("string")))
        return out

    def instance(self, df: DataFrame, cls: str, key: str) -> ConceptualModel:
        self.extents[cls] = (df, key)
        return self

    def subclass(self, sub: str, sup: str) -> ConceptualModel:
        self.rows["subclass"].append((sub, sup, self.src))
        return self

    def method(self, cls: str, name: str, result: str, multi: bool = False) -> ConceptualModel:
        self.rows["method"].append((cls, name, result, multi, self.src))
        return self

    def default(self, cls: str, method: str, value: str) -> ConceptualModel:
        self.defaults.append((cls, method, value))
        return self

    def relation(self, name: str, kind: str = "association", df: DataFrame | None = None, **roles: str) -> ConceptualModel:
        """roles: role=class in order; a bulk DataFrame has a column per role."""
        self.rows["relation"] += [(name, k, role, cls, kind, self.src) for k, (role, cls) in enumerate(roles.items())]
        if df is not None:
            self.relations[name] = df.select(*roles)
        return self

    def derived_method(self, cls: str, name: str, expr: Column) -> ConceptualModel:
        self.derived[(cls, name)] = expr
        return self

    def frame(self, form: str) -> DataFrame:
        return self.spark.createDataFrame(self.rows[form], FORMS[form])

    def classes(self) -> DataFrame:
        names = {c for r in self.rows["subclass"] for c in r[:2]} | {r[0] for r in self.rows["method"]} | {r[3] for r in self.rows["relation"]} | set(self.extents)
        return self.spark.createDataFrame([(n,) for n in sorted(names)], "cls string")

    def to_gcm(self) -> dict[str, DataFrame]:
        """The six forms as DataFrames: instances from the extents' keys, method values from their columns."""
        out = {f: self.frame(f).unionByName(self.given[f]) if f in self.given else self.frame(f) for f in FORMS}
        for cls, (df, key) in self.extents.items():
            out["instance"] = out["instance"].unionByName(df.select(F.col(key).cast("string").alias("obj"), F.lit(cls).alias("cls"), F.lit(self.src).alias("src")))
            names = [m for c, m, *_ in self.rows["method"] if c == cls and m in df.columns]
            if names:
                each = F.explode(F.array(*[F.struct(F.lit(n).alias("method"), F.col(n).cast("string").alias("value")) for n in names]))
                values = df.select(F.col(key).cast("string").alias("obj"), each.alias("m")).where("m.value is not null").select("obj", "m.method", "m.value", F.lit(self.src).alias("src"))
                out["method_inst"] = out["method_inst"].unionByName(values)
        for name, df in self.relations.items():
            pairs = F.create_map(*[x for c in df.columns for x in (F.lit(c), F.col(c).cast("string"))])
            out["relation_inst"] = out["relation_inst"].unionByName(df.select(F.lit(name).alias("rel"), pairs.alias("args"), F.lit(self.src).alias("src")))
        return out

    @staticmethod
    def from_gcm(spark: SparkSession, src: str, forms: dict[str, DataFrame]) -> ConceptualModel:
        """A model from its six forms: metadata are collected, the instance forms stay as they are."""
        m = ConceptualModel(spark, src, given={f: forms[f] for f in ("instance", "method_inst", "relation_inst") if f in forms})
        for f in ("subclass", "method", "relation"):
            m.rows[f] = [tuple(r) for r in forms[f].collect()]
        return m

    def evolve(self, cls: str, add: dict[str, str] = {}, drop: tuple[str, ...] = ()) -> ConceptualModel:  # noqa: B006
        """The model with methods added to or dropped from a class; rules read roles by name, so they hold on."""
        m = ConceptualModel(self.spark, self.src, {f: list(r) for f, r in self.rows.items()}, dict(self.extents), dict(self.relations), dict(self.derived), list(self.defaults))
        m.rows["method"] = [r for r in m.rows["method"] if not (r[0] == cls and r[1] in drop)]
        for name, result in add.items():
            m.method(cls, name, result)
        return m

    def publish(self) -> None:
        """Temp views gcm_<form> of the six forms, and ic of the model, for SQL users."""
        for form, df in self.to_gcm().items():
            df.createOrReplaceTempView(f"gcm_{form}")
        self.ic().createOrReplaceTempView(f"ic_{self.src}")

    def catalog(self, form: str) -> DataFrame:
        return self.classes() if form == "class" else self.frame(form)


def subclass_star(subclass: DataFrame, classes: DataFrame) -> DataFrame:
    """sub, sup: reflexive on the declared classes, and transitive."""
    up = transitive_closure(subclass.select(F.col("sub").alias("x"), F.col("sup").alias("y")))
    return up.union(classes.select(F.col("cls").alias("x"), F.col("cls").alias("y"))).distinct().select(F.col("x").alias("sub"), F.col("y").alias("sup"))


def class_counts(direct: DataFrame, star: DataFrame) -> DataFrame:
    """cls, n: members with those of subclasses, from (obj, cls) rows.  Objects in several subclasses count once."""
    return direct.join(star, direct.cls == star["sub"]).groupBy(F.col("sup").alias("cls")).agg(F.count_distinct("obj").alias("n"))


def instances_of(direct: DataFrame, star: DataFrame, cls: str) -> DataFrame:
    """obj of a class: its own extent and those of its subclasses, picked by filter."""
    return direct.join(star.where(F.col("sup") == cls).select(F.col("sub").alias("cls")), "cls", "left_semi").select("obj").distinct()


def effective_methods(model_methods: DataFrame, star: DataFrame) -> DataFrame:
    """cls, method, result_cls: a class has its own methods and those of all superclasses."""
    return star.join(model_methods.withColumnRenamed("cls", "sup"), "sup").select(F.col("sub").alias("cls"), "method", "result_cls").distinct()


def _near_defaults(subclass: DataFrame, defaults: DataFrame, classes: DataFrame) -> DataFrame:
    """cls, method, value, depth of the defaults at the least distance above each class."""
    from ..operators.closure import descend

    links = subclass.select(F.col("sub").alias("x"), F.col("sup").alias("y"))
    above = descend(links, classes.select(F.col("cls").alias("root"))).select(F.col("root").alias("cls"), F.col("node").alias("sup"), "depth")
    all_ = above.join(defaults.select(F.col("cls").alias("sup"), "method", "value"), "sup")
    least = all_.groupBy("cls", "method").agg(F.min("depth").alias("depth"))
    return all_.join(least, ["cls", "method", "depth"]).select("cls", "method", "value", "depth").distinct()


def inherited_defaults(subclass: DataFrame, defaults: DataFrame, classes: DataFrame) -> DataFrame:
    """cls, method, value: the nearest default; ties go to the least value (see inheritance_conflicts)."""
    return _near_defaults(subclass, defaults, classes).groupBy("cls", "method").agg(F.min("value").alias("value"))


def inheritance_conflicts(subclass: DataFrame, defaults: DataFrame, classes: DataFrame) -> DataFrame:
    """cls, method, n: classes with several nearest defaults that differ."""
    near = _near_defaults(subclass, defaults, classes)
    return near.groupBy("cls", "method").agg(F.count_distinct("value").alias("n")).where("n > 1")


def with_defaults(objects: DataFrame, cls: str, method: str, inherited: DataFrame) -> DataFrame:
    """objects with column method filled from the class's inherited default where it is null."""
    d = inherited.where((F.col("cls") == cls) & (F.col("method") == method)).select(F.col("value").alias("_default"))
    return objects.join(F.broadcast(d.limit(1)), F.lit(True), "left").withColumn(method, F.coalesce(method, "_default")).drop("_default")


def resolve_method(model: ConceptualModel, cls: str, name: str) -> Column:
    """The computed method of the nearest class above (or at) cls."""
    up: dict[str, list[str]] = {}
    for sub, sup, _ in model.rows["subclass"]:
        up.setdefault(sub, []).append(sup)
    front = [cls]
    while front:
        hit = [c for c in sorted(front) if (c, name) in model.derived]
        if hit:
            return model.derived[(hit[0], name)]
        front = [s for c in front for s in up.get(c, ())]
    raise KeyError((cls, name))


def ranked(df: DataFrame, by: list[str], order: list[Column]) -> DataFrame:
    return df.withColumn("k", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where("k = 1").drop("k")
