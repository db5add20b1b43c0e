"""A training corpus from documents: language, exact copies, near copies, mixture, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written and read
again as the next one's docs.  All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from conceptbridge.llm import exact_dedup, jaccard_join, language, mixing, packing
from conceptbridge.llm.common import forget, table, workspace, written

#: A document is rejected if no language has this share of it; texts without letters always are.
LEAST_SHARE = 0.4
#: Rows (16 bytes each) that a join may broadcast; above, it shuffles.
BROADCAST_ROWS = 1_000_000


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents in one language (mostly); lang becomes the predicted one where it was null.

    Null, empty and letterless texts go; each row is judged on its own, whether its id is null or
    repeated; without any labelled row no language is known and all go; an empty table stays empty.
    """
    others = [c for c in docs.columns if c != "text"]
    packed = docs.select("doc_id", "text", F.struct(*others).alias("row"))
    judged = language.predict(packed, language.fit(docs), carry=("text", "row"))
    kept = judged.where((F.col("lang_pred") != language.UNKNOWN) & (F.col("score") >= LEAST_SHARE))
    new = {"text": F.col("text"), "lang": F.coalesce("row.lang", "lang_pred")}
    return kept.select(*[new.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each text, of the document with the smallest id; one without an id only if no other has the text.

    Null counts as empty, and white space runs as one blank; of rows alike in id and text, the one
    with the smallest xxhash64 of the raw text stays.  An empty table stays empty.  Rows are judged by
    slim digests; texts meet only the list of rows that go, which is broadcast up to BROADCAST_ROWS.
    """
    where = workspace(spark)
    hashed = F.xxhash64("text")
    judged = written(exact_dedup.exact_dedup(docs.select("doc_id", "text", hashed.alias("text_hash")), ("text_hash",)), f"{where}/judged")
    kept = judged.where("kept")
    twice = kept.groupBy("doc_id", "text_sha256").agg(F.min("text_hash").alias("first"), F.count(F.lit(1)).alias("rows")).where("rows > 1")
    twice = written(twice.select(F.col("doc_id").alias("id"), F.col("text_sha256").alias("sha"), "first"), f"{where}/twice")
    others = kept.join(twice, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("text_sha256") == F.col("sha"))).where("text_hash <> first")
    gone = judged.where("not kept").select("doc_id", "text_hash").union(others.select("doc_id", "text_hash")).distinct().toDF("id", "hash")
    gone = written(gone, f"{where}/gone")
    at = lambda other, column: docs.doc_id.eqNullSafe(other.id) & (hashed == other[column])
    rest = docs.join(F.broadcast(gone) if gone.count() <= BROADCAST_ROWS else gone, at(gone, "hash"), "left_anti")
    if twice.isEmpty():
        return rest.select(*docs.columns)
    # rows that are there several times: one of each
    once = rest.join(twice, at(twice, "first"), "left_anti").select(*docs.columns)
    again = rest.join(twice, at(twice, "first"), "left_semi").select(*docs.columns)
    nth = F.row_number().over(Window.partitionBy("doc_id", hashed).orderBy(F.to_json(F.struct(*[c for c in docs.columns if c != "text"]))))
    return once.union(again.withColumn("nth row", nth).where("`nth row` = 1").select(*docs.columns))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each class of near-duplicate texts: the one with the smallest doc_id.

    Rows are judged by their own text, so a doc_id that comes with several texts loses only those
    that others repeat.  A row without an id stays only if no row of its class has one; rows without
    words stay; rows alike in doc_id and text stay or go together.  An empty table stays empty.
    Texts meet only the list of rows that go, which is broadcast up to BROADCAST_ROWS.
    """
    gone = jaccard_join.row_classes(docs).where("not stays").select(F.col("doc_id").alias("gone_id"), F.col("text_hash").alias("gone_text")).distinct()
    gone = written(gone, f"{workspace(spark)}/gone")
    same = F.col("doc_id").cast("long").eqNullSafe(F.col("gone_id")) & (F.xxhash64("text") == F.col("gone_text"))
    return docs.join(F.broadcast(gone) if gone.count() <= BROADCAST_ROWS else gone, same, "left_anti").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes each source's documents as often as its budget says; one per source is cut.

    Null and empty texts have no words and go; a null source is a source; rows without an id or with
    a repeated one are taken each on their own.  An empty table stays empty.
    """
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in training sequences, one row each; every row is packed, in packing.SCHEMA's columns."""
    return packing.pack_documents(docs)


STAGES = [
    ("language", identify_language),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("mix", mix_sources),
    ("pack", pack_sequences),
]

#: Language, near copies and packing are beyond SQL; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written to the shared folder."""
    docs, where, last = table(spark, sf_dir, "documents"), workspace(spark), None
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"{where}/{name}")
        if last:
            forget(spark, f"{where}/{last}")
        last = name
    return docs
