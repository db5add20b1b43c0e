"""Small awkward tables for every operator."""

SPACES = " \t\n\x0b\x0c\r"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, rows, schema=DOCS):
    """rows: (doc_id, text[, lang[, source]])."""
    full = [(r[0], r[1], r[2] if len(r) > 2 else "en", r[3] if len(r) > 3 else "s", len(r[1] or "")) for r in rows]
    return spark.createDataFrame(full, schema)


def awkward(spark):
    long_text = "lorem ipsum dolor sit amet " * 4000
    rows = [(1, None, None, None), (2, "", "en", ""), (3, " \n\t ", "en", "s"), (4, "one two", None, "s"), (5, "one  two", "de", None), (6, long_text, "en", "t"), (7, "ÄÖ ß ’ 漢字 🙂 #", "fr", "t"), (None, "no id", "en", "s"), (4, "one two", None, "s")]
    return docs(spark, rows)


def clashing(df):
    """Extra columns whose names an operator may use inside."""
    from pyspark.sql import functions as F

    return df.select("*", *[F.lit(k).alias(c) for k, c in enumerate(("digest", "shard", "size", "mix_key", "a", "b", "component", "print", "hash", "n", "rank", "query_id"))])
