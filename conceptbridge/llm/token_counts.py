"""Tokens per document from flat token files that hold no index.

A file is a run of little-endian 32-bit ids in which every document ends with a separator.
Files come in blocks of any size, cut anywhere.  A block is searched for separators on its
own, all at once; what spans blocks is stitched by a prefix scan over block summaries in two
levels, so one huge file is no bottleneck: first in spans of neighbouring blocks, then over
the spans.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow.fs import FileSystem
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import tokens
from .common import ship, workspace, written

#: The vocabulary's end-of-document token; id 2 would not do, as "#" inside a word has it too.
SEPARATOR = 49407
#: A row each, so small: Spark reads 4,096 rows at a time.
BLOCK_TOKENS = 1 << 12
SPLIT_BYTES = 1 << 27
SPAN = 1024  # blocks
BLOCKS = "file string, block long, ids binary"
SUMMARY = "file string, block long, size long, ends array<long>"


def flat_blocks(docs: DataFrame, vocabulary: str | None = None, block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """Token files of docs, one per input partition, in blocks: BLOCKS and doc_ids.

    doc_ids is the manifest a writer keeps beside its files: the documents whose separator
    lies in the block, in order.  Counting never reads it.
    """
    ship(docs.sparkSession)
    path = vocabulary or tokens.vocabulary()
    kind = docs.schema["doc_id"].dataType.simpleString()

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        file, block, held, ended, most = f"part-{TaskContext.get().partitionId():06d}", 0, bytearray(), [], 4 * block_tokens

        def row(body: bytes, ids: list) -> pa.RecordBatch:
            return pa.record_batch([pa.array([file]), pa.array([block], pa.int64()), pa.array([body], pa.binary()), pa.array([ids], pa.list_(pa.int64()))], names=["file", "block", "ids", "doc_ids"])

        for batch in batches:
            for i, body in zip(batch.column(0).to_pylist(), tokens.encoded(batch.column(1).to_pylist(), path, SEPARATOR), strict=True):
                held += body
                while len(held) > most:  # the separator lies behind this block
                    yield row(bytes(held[:most]), ended)
                    del held[:most]
                    block, ended = block + 1, []
                ended.append(i)
        if held:
            yield row(bytes(held), ended)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(stream, f"{BLOCKS}, doc_ids array<long>").withColumn("doc_ids", F.col("doc_ids").cast(f"array<{kind}>"))


def read_flat_files(spark: SparkSession, path: str, block_tokens: int = BLOCK_TOKENS, split_bytes: int = SPLIT_BYTES) -> DataFrame:
    """Flat files of a folder in blocks.

    Spark lists the files; each is cut into ranges of whole blocks, and a task opens its range
    alone, so a file of any size is read by many tasks.  Stores that pyarrow cannot open (it knows
    local files, HDFS and the common object stores) are read by Spark, a file a row of at most 2 GB.
    """
    ship(spark)
    size = 4 * block_tokens
    found = spark.read.format("binaryFile").load(path)
    first = found.select("path").first()
    if first is None or not _openable(first.path):
        return found.select("path", "content").mapInArrow(_cut(size), BLOCKS)
    step = max(size, split_bytes // size * size)
    ranges = found.select("path", "length").withColumn("at", F.explode(F.sequence(F.lit(0), F.greatest(F.col("length") - 1, F.lit(0)), F.lit(step))))
    parts = max(1, ranges.count())

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, length, at in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                store, inside = FileSystem.from_uri(file)
                with store.open_input_file(inside) as f:
                    f.seek(at)
                    for k in range(at // size, -(-min(length, at + step) // size)):
                        yield pa.record_batch([pa.array([file]), pa.array([k], pa.int64()), pa.array([f.read(size)], pa.binary())], names=["file", "block", "ids"])

    return ranges.repartition(min(parts, 100_000), "path", "at").mapInArrow(read, BLOCKS)


def _openable(uri: str) -> bool:
    try:
        store, inside = FileSystem.from_uri(uri)
        return store.get_file_info(inside).is_file
    except (pa.ArrowException, OSError):
        return False


def _cut(size: int):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                view = memoryview(body.as_buffer())
                for k, at in enumerate(range(0, len(view), size)):
                    yield pa.record_batch([pa.array([file]), pa.array([k], pa.int64()), pa.array([bytes(view[at : at + size])], pa.binary())], names=["file", "block", "ids"])

    return cut


def scan_blocks(blocks: DataFrame, end_id: int = SEPARATOR, manifest: bool = False) -> DataFrame:
    """SUMMARY of each block: its ids, and where in it documents end (one past each separator)."""
    ship(blocks.sparkSession)
    keep = ["doc_ids"] if manifest else []

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bodies = [np.frombuffer(b.as_buffer(), "<u4") for b in batch.column(2)]
            ends = [np.flatnonzero(b == end_id) + 1 for b in bodies]
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array([len(b) for b in bodies], pa.int64()), pa.array(ends, pa.list_(pa.int64())), *batch.columns[3:]], names=["file", "block", "size", "ends", *keep])

    more = "".join(f", {c} {dict(blocks.dtypes)[c]}" for c in keep)
    return blocks.select("file", "block", "ids", *keep).mapInArrow(scan, SUMMARY + more)


def stitched(blocks: DataFrame) -> DataFrame:
    """Adds to each block summary: position (ids of the file before it), ordinal (documents ended before it), last_end (where the last of them ended, 0 if none)."""
    span = F.floor(F.col("block") / SPAN)
    slim = blocks.select("file", "block", span.alias("span"), "size", F.size("ends").cast("long").alias("n"), F.try_element_at("ends", F.lit(-1)).alias("last"))
    inside = Window.partitionBy("file", "span").orderBy("block")
    before, upto = inside.rowsBetween(Window.unboundedPreceding, -1), inside.rowsBetween(Window.unboundedPreceding, 0)
    local = slim.withColumns({"pos": F.coalesce(F.sum("size").over(before), F.lit(0)), "ord": F.coalesce(F.sum("n").over(before), F.lit(0))})
    local = local.withColumn("own_end", F.col("pos") + F.col("last")).withColumn("end_before", F.max("own_end").over(before))
    spans = local.groupBy("file", "span").agg(F.sum("size").alias("span_size"), F.sum("n").alias("span_n"), F.max("own_end").alias("span_end"))
    over = Window.partitionBy("file").orderBy("span").rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.withColumns({"span_pos": F.coalesce(F.sum("span_size").over(over), F.lit(0)), "span_ord": F.coalesce(F.sum("span_n").over(over), F.lit(0))})
    spans = spans.withColumn("abs_end", F.col("span_pos") + F.col("span_end")).withColumn("span_last", F.coalesce(F.max("abs_end").over(over), F.lit(0)))
    return local.join(spans.select("file", "span", "span_pos", "span_ord", "span_last"), ["file", "span"]).select(
        "file", "block", (F.col("span_pos") + F.col("pos")).alias("position"), (F.col("span_ord") + F.col("ord")).alias("ordinal"),
        F.coalesce(F.col("span_pos") + F.col("end_before"), F.col("span_last")).alias("last_end"),
    )


def count_tokens(summaries: DataFrame) -> DataFrame:
    """file, ordinal, start, n_tokens (without the separator) for each document of the files.

    Ids behind a file's last separator are no document and are left out.  Empty documents
    count 0; files without separators and empty tables give no rows; a document may span any
    number of blocks.  doc_id follows where the summaries carry a manifest.
    """
    placed = summaries.join(stitched(summaries), ["file", "block"])
    ends = F.transform("ends", lambda e: F.col("position") + e)
    rows = placed.withColumn("abs_ends", ends).select(
        "file", "ordinal", "last_end", "abs_ends", F.posexplode("abs_ends").alias("k", "end"), *(["doc_ids"] if "doc_ids" in summaries.columns else [])
    )
    start = F.when(F.col("k") == 0, F.col("last_end")).otherwise(F.expr("element_at(abs_ends, k)"))
    extra = [F.expr("doc_ids[k]").alias("doc_id")] if "doc_ids" in summaries.columns else []
    return rows.select(*extra, "file", (F.col("ordinal") + F.col("k")).alias("ordinal"), start.alias("start"), (F.col("end") - start - 1).alias("n_tokens"))


def document_tokens(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """doc_id, file, ordinal, start, n_tokens of every row of docs.

    The documents are laid out as flat files first, which are written in blocks to the shared
    folder; the counts come from scanning those.  Null, empty and blank texts count 0; rows with a
    null or repeated doc_id are counted each on their own; an empty table gives no rows; other columns are not read.
    """
    where = workspace(docs.sparkSession)
    files = written(flat_blocks(docs, vocabulary), f"{where}/files")
    return count_tokens(written(scan_blocks(files, manifest=True), f"{where}/summaries"))
