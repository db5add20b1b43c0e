"""Column functions of the rule language and of anchoring."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

COMMERCE_PREFIXES = ("region", "nation", "item", "kind", "ptype", "segment", "lang", "event")


def skolem(name: str, *args: Column) -> Column:
    """A function term as text: name(arg|arg)."""
    return F.concat(F.lit(f"{name}("), F.concat_ws("|", *[a.cast("string") for a in args]), F.lit(")"))


def term_key(term: Column) -> Column:
    """A 64-bit join key of a term."""
    return F.xxhash64(term)


def concept(prefix: str, value: Column) -> Column:
    """The concept prefix:value a base column is anchored at."""
    return F.concat(F.lit(f"{prefix}:"), value)


def base_value(name: str) -> tuple[str, str]:
    """Inverts concept(): a predicate on the concept becomes one on the base column, which scans can push down."""
    prefix, _, value = name.partition(":")
    return prefix, value


def joint(*concepts: Column) -> Column:
    """Canonical joint concept of an anchor set: sorted and without repeats."""
    return F.concat(F.lit("subc("), F.array_join(F.array_sort(F.array_distinct(F.array(*concepts))), "|"), F.lit(")"))


def has_member(collection: Column, value) -> Column:
    """Set-valued selection on an attribute; null sets hold nothing."""
    return F.coalesce(F.array_contains(collection, value), F.lit(False))


def allocate(amount: Column, fraction: Column) -> Column:
    """A measured amount's share that a compartment's fraction claims."""
    return amount * fraction


def money(value: Column) -> Column:
    """Exact addend for sums of amounts and quantities."""
    return value.cast("decimal(18,2)")


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
