"""The commerce domain map over the given tables, and their extents as mediated classes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.terms import concept
from .domain_map import DomainMap

# The edges that no table holds.
ISA = (
    ("GermanicLang", "Language"), ("RomanceLang", "Language"), ("Product", "Good"), ("Country", "Area"), ("World", "Area"),
    ("PartType", "Attribute"), ("MarketSegment", "Attribute"), ("UserAction", "EventKind"), ("SystemSignal", "EventKind"),
)
HAS_A = (("Country", "MarketSegment"), ("Country", "Language"), ("MarketSegment", "UserAction"), ("MarketSegment", "Demand"), ("Product", "PartType"), ("World", "Good"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def commerce_map(spark: SparkSession, sf_dir: str) -> DomainMap:
    """The map, read off the tables at each call, so that no query answers from tables as they were; what follows works on metadata."""
    t = lambda name: table(spark, sf_dir, name)
    part, nation, region = t("part"), t("nation"), t("region")
    kind = concept("kind", F.split("p_name", " ")[1])
    derive, lit = DomainMap.derive, F.lit
    lang = F.when(F.col("lang").isin("en", "de"), "GermanicLang").when(F.col("lang").isin("fr", "es"), "RomanceLang")
    located = nation.join(region, nation.n_regionkey == region.r_regionkey)
    return DomainMap.from_rows(spark, [(a, "isa", b) for a, b in ISA] + [(a, "has_a", b) for a, b in HAS_A]).plus(
        derive(part, concept("item", F.col("p_name")), "isa", kind),
        derive(part, kind, "isa", lit("Product")),
        derive(part, concept("ptype", F.col("p_type")), "isa", lit("PartType")),
        derive(nation, concept("nation", F.col("n_name")), "isa", lit("Country")),
        derive(region, concept("region", F.col("r_name")), "isa", lit("Area")),
        derive(t("customer"), concept("segment", F.col("c_mktsegment")), "isa", lit("MarketSegment")),
        derive(t("documents"), concept("lang", F.col("lang")), "isa", lang),
        derive(t("events"), concept("event", F.col("event_type")), "isa", F.when(F.col("event_type") == "error", "SystemSignal").otherwise("UserAction")),
        derive(region, lit("World"), "has_a", concept("region", F.col("r_name"))),
        derive(located, concept("region", F.col("r_name")), "has_a", concept("nation", F.col("n_name"))),
    ).settled()


def geography(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of the map below World, as links (x, y)."""
    links = commerce_map(spark, sf_dir).role("has_a")
    return links.where("x = 'World' or x like 'region:%'").where("y like 'region:%' or y like 'nation:%'")


def shipments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Source T: organism, sending_unit, sending_place, receiving_place, receiving_kind, transmitter, item, and the base columns behind them."""
    t = lambda name: table(spark, sf_dir, name)
    n = t("nation")
    sender = t("supplier").join(n, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "s_name", F.col("n_name").alias("s_nation"))
    receiver = t("customer").join(n, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", F.col("n_name").alias("c_nation"))
    rows = t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag").join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(receiver, F.col("o_custkey") == F.col("c_custkey")).join(sender, F.col("l_suppkey") == F.col("s_suppkey")).join(t("part").select("p_partkey", "p_type", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.select(
        F.col("c_mktsegment").alias("organism"), F.col("s_name").alias("sending_unit"), concept("nation", F.col("s_nation")).alias("sending_place"),
        concept("nation", F.col("c_nation")).alias("receiving_place"), concept("ptype", F.col("p_type")).alias("receiving_kind"), F.col("l_returnflag").alias("transmitter"),
        F.col("p_brand").alias("item"), "c_mktsegment", "s_nation", "c_nation", "p_type",
    )


def measurements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Source P: item (brand), organism, place, kind, amount, flag, and the base columns behind the anchors."""
    t = lambda name: table(spark, sf_dir, name)
    receiver = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", F.col("n_name").alias("c_nation"))
    rows = t("lineitem").select("l_orderkey", "l_partkey", "l_quantity", "l_returnflag").join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(receiver, F.col("o_custkey") == F.col("c_custkey")).join(t("part").select("p_partkey", "p_brand", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    return rows.select(
        F.col("p_brand").alias("item"), F.col("c_mktsegment").alias("organism"), concept("nation", F.col("c_nation")).alias("place"),
        concept("ptype", F.col("p_type")).alias("kind"), F.col("l_quantity").alias("amount"), F.col("l_returnflag").alias("flag"), "c_mktsegment", "c_nation", "p_type", "l_partkey", "l_orderkey",
    )
