"""Semistructured sources lifted to class extents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def lift_pages(pages: DataFrame) -> DataFrame:
    """page_id, host, lang, title, n_links: html is not well formed, so patterns over the text."""
    host = F.lower(F.regexp_extract("url", r"://([^/?#]*)", 1))
    lang = F.regexp_extract("url", r"://[^/]*/([^/?#]*)", 1)
    return pages.select("page_id", host.alias("host"), lang.alias("lang"), F.regexp_extract("html", r"<title>([^<]*)</title>", 1).alias("title"), F.size(F.regexp_extract_all("html", F.lit(r"<a href="), 0)).cast("long").alias("n_links"))


def lift_json(events: DataFrame, variant: bool = False) -> DataFrame:
    """event_id, event_type, k from the JSON text in props, typed or through a variant."""
    k = F.variant_get(F.parse_json("props"), "$.k", "int") if variant else F.from_json("props", "k int")["k"]
    return events.select("event_id", "event_type", k.alias("k"))
