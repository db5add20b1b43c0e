"""XML as the wire format: rows to documents and back, and plug-in translators to the generic model."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StringType, StructField, StructType


def to_wire(df: DataFrame, row_tag: str = "row") -> DataFrame:
    """xml: one document per row."""
    return df.select(F.to_xml(F.struct(*df.columns), {"rowTag": row_tag}).alias("xml"))


def from_wire(df: DataFrame, schema: StructType | str, column: str = "xml") -> DataFrame:
    return df.select(F.from_xml(F.col(column), schema if isinstance(schema, str) else schema.simpleString()).alias("r")).select("r.*")


@dataclass(frozen=True)
class XmlRule:
    """One declarative mapping to a form: each element at path gives a row.

    columns: name -> what it is read from: "@attr" of the element, "child/@attr" of its first such child, "../@attr" of its
    parent (and so on up), "#" its place among its siblings, "=text" a constant, or
    ("map", spec, {from: to}, default), ("last", spec) the part behind the last dot.  An attribute that is missing gives null, or the map's default.
    where: spec -> value that it must have, or None for any.
    """

    form: str
    path: str
    columns: tuple[tuple[str, object], ...]
    where: tuple[tuple[str, str | None], ...] = ()


@dataclass(frozen=True)
class Plugin:
    """A formalism: its document element, and its rules.  The engine below knows no formalism."""

    name: str
    root: str
    rules: tuple[XmlRule, ...]


class UnknownFormalism(ValueError):
    pass


class MalformedDocument(ValueError):
    pass


def _paths(rule: XmlRule) -> list[tuple[str, ...]]:
    """Every attribute that a rule reads, as steps from the document element."""
    at = rule.path.strip("/").split("/")[1:]

    def of(spec) -> list[tuple[str, ...]]:
        if isinstance(spec, tuple):
            return of(spec[1])
        if spec[0] in "#=":
            return [(*at, "_place_")]
        up = spec.count("../")
        return [(*at[: len(at) - up], *spec[3 * up :].split("/"))]

    return [p for _, spec in rule.columns for p in of(spec)] + [p for spec, _ in rule.where for p in of(spec)]


def _schema(plugin: Plugin) -> StructType:
    """What Spark's XML reader must read for a plug-in: elements as arrays of structs, attributes as strings."""
    tree: dict = {}
    for rule in plugin.rules:
        for path in _paths(rule):
            node = tree
            for step in path[:-1]:
                node = node.setdefault(step, {})
            node[path[-1]] = None
    typed = lambda node: StructType([StructField(f"_{k[1:]}" if k[0] == "@" else k, StringType() if sub is None else ArrayType(typed(sub))) for k, sub in sorted(node.items())])
    return typed(tree)


def _rows(parsed: DataFrame, rule: XmlRule) -> DataFrame:
    """A row for each element at the rule's path, with its ancestors, and the rule's columns read from it."""
    steps = rule.path.strip("/").split("/")[1:]
    levels = parsed.select(F.col("doc").alias("n0"))
    for k, step in enumerate(steps):
        levels = levels.select(*[c for c in levels.columns if c != "_"], F.posexplode(F.col(f"n{k}")[step]).alias(f"p{k + 1}", f"n{k + 1}"))
    depth = len(steps)

    def read(spec) -> Column:
        if isinstance(spec, tuple) and spec[0] == "map":
            table = F.create_map(*[F.lit(x) for kv in spec[2].items() for x in kv])
            got = read(spec[1])
            return F.coalesce(F.try_element_at(table, got), got, F.lit(spec[3] if len(spec) > 3 else None))
        if isinstance(spec, tuple):
            return F.element_at(F.split(read(spec[1]), r"\."), -1)
        if spec == "#":
            return F.col(f"p{depth}").cast("string")
        if spec[0] == "=":
            return F.lit(spec[1:])
        up = spec.count("../")
        *children, attr = spec[3 * up :].split("/")
        node = F.col(f"n{depth - up}")
        for c in children:
            node = F.get(node[c], F.lit(0))
        return node[f"_{attr[1:]}"]

    for spec, value in rule.where:
        levels = levels.where(read(spec).isNotNull() if value is None else read(spec) == value)
    return levels.select(*[read(spec).alias(c) for c, spec in rule.columns])


def translate(docs: DataFrame, plugin: Plugin, source: str, column: str = "xml") -> dict[str, DataFrame]:
    """subclass, method and relation forms of documents (one model each) by a plug-in's rules.

    Each element is read on its own, with its parents, so attributes may be missing.  A document of another
    root, or one that does not end with its element, fails with a named error.
    """
    from ..plans.gcm import FORMS

    docs = docs.select(F.col(column).alias("doc"))
    roots = [r.root for r in docs.select(F.regexp_extract("doc", r"(?s)^(?:\s|<[?!].*?>)*<([A-Za-z_:][\w:.-]*)", 1).alias("root")).distinct().collect()]
    if any(r != plugin.root for r in roots):
        raise UnknownFormalism(f"{plugin.name} reads <{plugin.root}>, not {roots}")
    bad = docs.where(~F.col("doc").rlike(rf"(?s)(</{plugin.root}\s*>|<{plugin.root}[^>]*/>)\s*$")).limit(1)
    if not bad.isEmpty():
        raise MalformedDocument(bad.first().doc[:200])
    parsed = docs.select(F.from_xml(F.col("doc"), _schema(plugin), {"rowTag": plugin.root, "mode": "PERMISSIVE"}).alias("doc"))
    out = {}
    for form in ("subclass", "method", "relation"):
        kinds = dict(c.split() for c in FORMS[form].split(", "))
        out[form] = docs.sparkSession.createDataFrame([], FORMS[form])
        for rule in (r for r in plugin.rules if r.form == form):
            got = _rows(parsed, rule)
            out[form] = out[form].unionByName(got.select(*[(F.lit(source) if n == "src" else F.col(n).cast(kinds[n]) if n in got.columns else F.lit(None).cast(kinds[n])).alias(n) for n in kinds]))
        out[form] = out[form].distinct()
    return out


_TYPES = {f"{p}{a}": b for p in ("xs:", "xsd:", "http://www.w3.org/2001/XMLSchema#") for a, b in (("string", "string"), ("float", "float"), ("double", "float"), ("integer", "integer"), ("int", "integer"))} | {
    "String": "string", "Real": "float", "Integer": "integer", "VARCHAR": "string", "DOUBLE": "float", "INT": "integer"}
_MANY = {"*": "true", "unbounded": "true", "many": "true", "1": "false", "one": "false"}


def _rule(form: str, path: str, where: dict | None = None, **columns) -> XmlRule:
    return XmlRule(form, path, tuple(columns.items()), tuple((where or {}).items()))


# Where the documents of each formalism hold the three schema forms.
PLUGINS = {
    "native": Plugin("native", "gcm", (
        _rule("subclass", "/gcm/subclass", sub="@sub", sup="@sup"),
        _rule("method", "/gcm/method", cls="@class", method="@name", result_cls="@result", multi=("map", "@multi", {}, "false")),
        _rule("relation", "/gcm/relation/role", rel="../@name", pos="#", role="@name", cls="@class", kind=("map", "../@kind", {}, "association")))),
    "er": Plugin("er", "er-model", (
        _rule("subclass", "/er-model/isa", sub="@child", sup="@parent"),
        _rule("method", "/er-model/entity/attribute", cls="../@name", method="@name", result_cls=("map", "@domain", _TYPES, "string"), multi=("map", "@valued", _MANY, "false")),
        _rule("relation", "/er-model/relationship/participant", rel="../@name", pos="#", role="@role", cls="@entity", kind=("map", "../@kind", {}, "association")))),
    "uml": Plugin("uml", "uml:Model", (
        _rule("subclass", "/uml:Model/packagedElement/generalization", {"../@xmi:type": "uml:Class"}, sub="../@name", sup="@general"),
        _rule("method", "/uml:Model/packagedElement/ownedAttribute", {"../@xmi:type": "uml:Class"}, cls="../@name", method="@name", result_cls=("map", "@type", _TYPES, "string"), multi=("map", "upperValue/@value", _MANY, "false")),
        _rule("relation", "/uml:Model/packagedElement/ownedEnd", {"../@xmi:type": "uml:Association"}, rel="../@name", pos="#", role="@name", cls="@type", kind=("map", "@aggregation", {"shared": "aggregation", "composite": "composition", "none": "association"}, "association")))),
    "rdfs": Plugin("rdfs", "rdf:RDF", (
        _rule("subclass", "/rdf:RDF/rdfs:Class/rdfs:subClassOf", sub="../@rdf:about", sup="@rdf:resource"),
        _rule("method", "/rdf:RDF/rdf:Property", {"rdfs:domain/@rdf:resource": None}, cls="rdfs:domain/@rdf:resource", method=("last", "@rdf:about"), result_cls=("map", "rdfs:range/@rdf:resource", _TYPES, "string"), multi=("map", "gcm:cardinality/@gcm:value", _MANY, "false")),
        _rule("relation", "/rdf:RDF/gcm:Relation/gcm:role", rel="../@rdf:about", pos="#", role="@gcm:name", cls="@rdf:resource", kind=("map", "../@gcm:kind", {}, "association")))),
    "xsd": Plugin("xsd", "xs:schema", (
        _rule("subclass", "/xs:schema/xs:complexType/xs:complexContent/xs:extension", sub="../../@name", sup="@base"),
        _rule("method", "/xs:schema/xs:complexType/xs:sequence/xs:element", cls="../../@name", method="@name", result_cls=("map", "@type", _TYPES, "string"), multi=("map", "@maxOccurs", _MANY, "false")),
        _rule("method", "/xs:schema/xs:complexType/xs:complexContent/xs:extension/xs:sequence/xs:element", cls="../../../../@name", method="@name", result_cls=("map", "@type", _TYPES, "string"), multi=("map", "@maxOccurs", _MANY, "false")),
        _rule("relation", "/xs:schema/xs:element/xs:annotation/xs:appinfo/gcm:role", rel="../../../@name", pos="#", role="@gcm:name", cls="@gcm:class", kind=("map", "../@gcm:kind", {}, "association")))),
}


def schema_document(forms: dict[str, DataFrame], capabilities: DataFrame | None = None) -> DataFrame:
    """xml: a model's schema forms, and what its source can answer, in the native wire form, one document.

    Schema and capabilities are metadata, gathered in one group.
    """
    attr = lambda name, c: F.concat(F.lit(f' {name}="'), F.replace(F.replace(F.replace(F.col(c).cast("string"), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit('"'), F.lit("&quot;")), F.lit('"'))
    element = lambda tag, **cols: F.concat(F.lit(f"<{tag}"), *[attr(n, c) for n, c in cols.items()], F.lit("/>"))
    parts = [
        forms["subclass"].select(F.lit(1).alias("k"), element("subclass", sub="sub", sup="sup").alias("e")),
        forms["method"].select(F.lit(2), element("method", **{"class": "cls", "name": "method", "result": "result_cls", "multi": "multi"})),
    ]
    roles = forms["relation"].groupBy("rel", "kind").agg(F.sort_array(F.collect_list(F.struct("pos", element("role", **{"name": "role", "class": "cls"}).alias("e")))).alias("roles"))
    parts.append(roles.select(F.lit(3), F.concat(F.lit("<relation"), attr("name", "rel"), attr("kind", "kind"), F.lit(">"), F.array_join(F.transform("roles", lambda r: r["e"]), ""), F.lit("</relation>"))))
    if capabilities is not None:
        parts.append(capabilities.select(F.lit(4), element("capability", **{"class": "cls", "kind": "kind", "attr": "attr", "mode": "mode"})))
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.union(p)
    body = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "e"))), lambda r: r["e"]), "")
    return rows.agg(F.concat(F.lit("<gcm>"), body, F.lit("</gcm>")).alias("xml"))


def same_gcm(a: dict[str, DataFrame], b: dict[str, DataFrame]) -> bool:
    """Are the forms equal as bags?"""
    return all(a[f].exceptAll(b[f]).isEmpty() and b[f].exceptAll(a[f]).isEmpty() for f in a)


def documents(spark: SparkSession, *texts: str) -> DataFrame:
    return spark.createDataFrame([(t,) for t in texts], "xml string")
