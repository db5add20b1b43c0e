"""Plug-ins, the XML wire format, and lifting of semistructured sources."""

from pyspark.sql import functions as F

from ..operators.commerce import table
from ..plans import mediator as med
from ..sources import lifting, xmlio
from .registry import workload

# The schema of the given tables that every formalism describes.
SUBCLASSES = [("Nation", "Country"), ("Region", "Area")]
METHODS = [("Nation", "name", "string", False), ("Region", "name", "string", False), ("Customer", "balance", "float", False), ("Customer", "phones", "string", True), ("Order", "line", "integer", True)]
ROLES = [("located", 0, "nation", "Nation", "aggregation"), ("located", 1, "region", "Region", "aggregation"), ("places", 0, "customer", "Customer", "association"), ("places", 1, "order", "Order", "association")]
_VALUES = "SELECT * FROM (VALUES " + ", ".join(
    [f"('subclass', '{a}', '{b}', NULL, NULL)" for a, b in SUBCLASSES]
    + [f"('method', '{c}', '{m}', '{r}', '{str(x).lower()}')" for c, m, r, x in METHODS]
    + [f"('relation', '{r}', '{p}', '{o}', '{c}')" for r, p, o, c, _ in ROLES]
) + ") t(form, a, b, c, d)"


#: Documents of the five formalisms, as their users write them: attributes that have the default value are left out.
DOCUMENTS = {
    "native": """<gcm><subclass sub="Nation" sup="Country"/><subclass sub="Region" sup="Area"/>
<method class="Nation" name="name" result="string"/><method class="Region" name="name" result="string"/><method class="Customer" name="balance" result="float"/>
<method class="Customer" name="phones" result="string" multi="true"/><method class="Order" name="line" result="integer" multi="true"/>
<relation name="located" kind="aggregation"><role name="nation" class="Nation"/><role name="region" class="Region"/></relation>
<relation name="places"><role name="customer" class="Customer"/><role name="order" class="Order"/></relation></gcm>""",
    "er": """<?xml version="1.0"?><er-model><entity name="Country"/><entity name="Area"/><entity name="Nation"><attribute name="name"/></entity><entity name="Region"><attribute name="name" domain="VARCHAR"/></entity>
<entity name="Customer"><attribute name="balance" domain="DOUBLE"/><attribute name="phones" valued="many"/></entity><entity name="Order"><attribute name="line" domain="INT" valued="many"/></entity>
<isa child="Nation" parent="Country"/><isa parent="Area" child="Region"/>
<relationship name="located" kind="aggregation"><participant role="nation" entity="Nation"/><participant role="region" entity="Region"/></relationship>
<relationship name="places"><participant entity="Customer" role="customer"/><participant entity="Order" role="order"/></relationship></er-model>""",
    "uml": """<uml:Model xmlns:uml="http://www.eclipse.org/uml2/5.0.0/UML" xmlns:xmi="http://www.omg.org/XMI" name="m">
<packagedElement xmi:type="uml:Class" name="Nation"><generalization general="Country"/><ownedAttribute name="name" type="String"/></packagedElement>
<packagedElement xmi:type="uml:Class" name="Region"><generalization general="Area"/><ownedAttribute name="name"/></packagedElement>
<packagedElement xmi:type="uml:Class" name="Customer"><ownedAttribute name="balance" type="Real"/><ownedAttribute name="phones" type="String"><upperValue value="*"/></ownedAttribute></packagedElement>
<packagedElement xmi:type="uml:Class" name="Order"><ownedAttribute name="line" type="Integer"><upperValue value="*"/></ownedAttribute></packagedElement>
<packagedElement xmi:type="uml:Association" name="located"><ownedEnd name="nation" type="Nation" aggregation="shared"/><ownedEnd name="region" type="Region" aggregation="shared"/></packagedElement>
<packagedElement xmi:type="uml:Association" name="places"><ownedEnd name="customer" type="Customer"/><ownedEnd name="order" type="Order"/></packagedElement></uml:Model>""",
    "rdfs": """<rdf:RDF xmlns:rdf="http://www.w3.org/1999/02/22-rdf-syntax-ns#" xmlns:rdfs="http://www.w3.org/2000/01/rdf-schema#" xmlns:gcm="urn:gcm">
<rdfs:Class rdf:about="Country"/><rdfs:Class rdf:about="Nation"><rdfs:subClassOf rdf:resource="Country"/></rdfs:Class><rdfs:Class rdf:about="Region"><rdfs:subClassOf rdf:resource="Area"/></rdfs:Class>
<rdf:Property rdf:about="Nation.name"><rdfs:domain rdf:resource="Nation"/><rdfs:range rdf:resource="http://www.w3.org/2001/XMLSchema#string"/></rdf:Property>
<rdf:Property rdf:about="Region.name"><rdfs:domain rdf:resource="Region"/></rdf:Property>
<rdf:Property rdf:about="Customer.balance"><rdfs:range rdf:resource="http://www.w3.org/2001/XMLSchema#double"/><rdfs:domain rdf:resource="Customer"/></rdf:Property>
<rdf:Property rdf:about="Customer.phones"><rdfs:domain rdf:resource="Customer"/><gcm:cardinality gcm:value="many"/></rdf:Property>
<rdf:Property rdf:about="Order.line"><rdfs:domain rdf:resource="Order"/><rdfs:range rdf:resource="http://www.w3.org/2001/XMLSchema#integer"/><gcm:cardinality gcm:value="many"/></rdf:Property>
<rdf:Property rdf:about="seeAlso"/>
<gcm:Relation rdf:about="located" gcm:kind="aggregation"><gcm:role gcm:name="nation" rdf:resource="Nation"/><gcm:role gcm:name="region" rdf:resource="Region"/></gcm:Relation>
<gcm:Relation rdf:about="places"><gcm:role gcm:name="customer" rdf:resource="Customer"/><gcm:role gcm:name="order" rdf:resource="Order"/></gcm:Relation></rdf:RDF>""",
    "xsd": """<xs:schema xmlns:xs="http://www.w3.org/2001/XMLSchema" xmlns:gcm="urn:gcm">
<xs:complexType name="Nation"><xs:complexContent><xs:extension base="Country"><xs:sequence><xs:element name="name" type="xs:string"/></xs:sequence></xs:extension></xs:complexContent></xs:complexType>
<xs:complexType name="Region"><xs:complexContent><xs:extension base="Area"><xs:sequence><xs:element name="name"/></xs:sequence></xs:extension></xs:complexContent></xs:complexType>
<xs:complexType name="Customer"><xs:sequence><xs:element name="balance" type="xs:double"/><xs:element name="phones" type="xs:string" minOccurs="0" maxOccurs="unbounded"/></xs:sequence></xs:complexType>
<xs:complexType name="Order"><xs:sequence><xs:element name="line" type="xs:integer" maxOccurs="unbounded"/></xs:sequence></xs:complexType>
<xs:element name="located"><xs:annotation><xs:appinfo gcm:kind="aggregation"><gcm:role gcm:name="nation" gcm:class="Nation"/><gcm:role gcm:name="region" gcm:class="Region"/></xs:appinfo></xs:annotation></xs:element>
<xs:element name="places"><xs:annotation><xs:appinfo><gcm:role gcm:name="customer" gcm:class="Customer"/><gcm:role gcm:name="order" gcm:class="Order"/></xs:appinfo></xs:annotation></xs:element></xs:schema>""",
}


def _translated(name):
    def run(spark, d):
        g = xmlio.translate(xmlio.documents(spark, DOCUMENTS[name]), xmlio.PLUGINS[name], "S")
        return _rows(g)

    return run


def _rows(g):
    null = F.lit(None).cast("string")
    rows = g["subclass"].select(F.lit("subclass").alias("form"), F.col("sub").alias("a"), F.col("sup").alias("b"), null.alias("c"), null.alias("d"))
    rows = rows.union(g["method"].select(F.lit("method"), "cls", "method", "result_cls", F.col("multi").cast("string")))
    return rows.union(g["relation"].select(F.lit("relation"), "rel", F.col("pos").cast("string"), "role", "cls"))


@workload("plugin_wire_schema", _VALUES)
def wire_schema(spark, d):
    """A schema out in the native wire form, with capabilities, and in again."""
    g = xmlio.translate(xmlio.documents(spark, DOCUMENTS["uml"]), xmlio.PLUGINS["uml"], "S")
    sent = xmlio.schema_document(g, med.commerce_sources(spark, d)["T"].capabilities(spark))
    return _rows(xmlio.translate(sent, xmlio.PLUGINS["native"], "S"))


for _p in xmlio.PLUGINS:
    workload(f"plugin_{_p}", _VALUES)(_translated(_p))


@workload("xml_round_trip", "SELECT n_nationkey, n_name, n_regionkey FROM nation UNION ALL SELECT r_regionkey, r_name, NULL FROM region")
def round_trip(spark, d):
    schema = "n_nationkey int, n_name string, n_regionkey int"
    rows = table(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey").union(table(spark, d, "region").select("r_regionkey", "r_name", F.lit(None).cast("int")))
    return xmlio.from_wire(xmlio.to_wire(rows), schema)


@workload("lift_pages", r"""SELECT page_id, lower(regexp_extract(url, '://([^/?#]*)', 1)) AS host, regexp_extract(url, '://[^/]*/([^/?#]*)', 1) AS lang,
    regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, len(regexp_extract_all(html, '<a href='))::BIGINT AS n_links FROM pages""")
def pages(spark, d):
    return lifting.lift_pages(table(spark, d, "pages"))


def _props(variant):
    return lambda spark, d: lifting.lift_json(table(spark, d, "events"), variant)


for _v in (False, True):
    workload("lift_events_variant" if _v else "lift_events_props", "SELECT event_id, event_type, (props->>'$.k')::INTEGER AS k FROM events")(_props(_v))
