"""Mediation over conceptual models and domain maps, as Spark plans."""
