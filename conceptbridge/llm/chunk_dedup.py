"""Repeated passages by content-defined chunks.

A gear hash rolls over a text's bytes; where it falls below a limit a chunk ends.  A
boundary depends on the bytes just before it alone, so an insertion moves boundaries only
around itself, and a passage is cut alike in all documents.  Runs of white space count as one
blank, so passages that are only wrapped or set otherwise are the same.  Chunks with one digest form a
group whose first document (smallest id) owns the text; in the others the chunk is a repeat,
and repeats that follow one another make a span.  Digests have 128 bits.  Owners are found by an aggregate
that combines before the shuffle and go back to the chunks by a join, which Spark splits where a
digest is in very many documents.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ship
from .shingles import _IS_SPACE, mixed

WINDOW = 16  # bytes that decide on a boundary
ONE_IN = 20  # bytes between boundaries, on average
LEAST, MOST = 12, 512
#: Spans of fewer bytes are left alone, unless the text they may belong to has LEAST_WORDS words.
LEAST_SPAN = 192
LEAST_WORDS = 50
#: What lies before a boundary and decides on it: its window, and a boundary too close before.
_REACH = WINDOW + LEAST
_GEAR = mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))
_LENGTH_BITS = 31
_WORD_BITS = 10  # a chunk and _REACH bytes have fewer words
PLACE = pa.struct([("at", pa.int64()), ("words", pa.int32())])
CHUNKS = "digest long, check long, doc_id long, place struct<at:long,words:int>, more array<struct<at:long,words:int>>"


def boundaries(raw: np.ndarray) -> np.ndarray:
    """Ends of the chunks of a byte array, the last one its length.

    The gear hash of a window is built by doubling: a run of 2 w bytes from two of w.  Of
    boundaries closer than LEAST the first counts; chunks over MOST are cut at multiples.
    """
    n = len(raw)
    h, w = _GEAR[raw], 1
    while w < WINDOW:
        h[w:] += h[:-w] << np.uint64(w)
        w *= 2
    ends = np.flatnonzero(mixed(h) < np.uint64((1 << 64) // ONE_IN)) + 1
    ends = ends[ends >= WINDOW]
    if len(ends):
        ends = ends[np.concatenate(([True], np.diff(ends) >= LEAST))]
    ends = np.append(ends[ends < n], n) if n else np.zeros(0, np.int64)
    starts = np.concatenate(([0], ends[:-1])) if n else ends
    long = np.flatnonzero(ends - starts > MOST)
    if len(long):
        cuts = [np.arange(starts[k] + MOST, ends[k], MOST) for k in long]
        ends = np.sort(np.concatenate([ends, *cuts]))
    return ends


def unspaced(body: bytes) -> tuple[np.ndarray, np.ndarray]:
    """The bytes with each run of white space as one blank, and where each stands in body (with its length at the end)."""
    raw = np.frombuffer(body, np.uint8)
    space = _IS_SPACE[raw]
    keep = ~space
    keep[1:] |= ~space[:-1]
    keep[:1] = True
    return np.where(space, np.uint8(32), raw)[keep], np.append(np.flatnonzero(keep), len(raw))


def word_counts(plain: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """For each chunk, packed: the blanks in it, and in what a passage may hold before it and after it if the chunks there differ.

    The passage's first boundaries may be missed up to _REACH bytes after its start, so it
    starts at most that far before the chunk before; it ends before the next chunk does.
    """
    until = np.concatenate(([0], np.cumsum(plain == 32)))
    starts = np.concatenate(([0], ends[:-1]))
    first = np.maximum(np.concatenate(([0], starts[:-1])) - _REACH, 0)
    last = np.append(ends[1:], ends[-1])
    before, own, after = until[starts] - until[first], until[ends] - until[starts], until[last] - until[ends]
    return (before << 2 * _WORD_BITS | own << _WORD_BITS | after).astype(np.int32)


def chunks(docs: DataFrame) -> DataFrame:
    """CHUNKS: the distinct chunks of each document; at packs start and length in bytes, words is of word_counts, more holds further places in the document."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for some in (batch.slice(k, 256) for k in range(0, len(batch), 256)):
                digests, checks, ids, ats, words, mores = [], [], [], [], [], []
                for i, text in zip(some.column(0).to_pylist(), some.column(1).to_pylist(), strict=True):
                    body = (text or "").encode("utf-8", "surrogatepass")
                    if not body or i is None:
                        continue
                    plain, places = unspaced(body)
                    ends = boundaries(plain)
                    starts = np.concatenate(([0], ends[:-1]))
                    counts = word_counts(plain, ends)
                    plain = plain.tobytes()
                    both = np.frombuffer(b"".join([xxhash.xxh3_128_digest(plain[s:e]) for s, e in zip(starts.tolist(), ends.tolist(), strict=True)]), np.int64).reshape(-1, 2)
                    own = both[:, 0]
                    at = (places[starts] << _LENGTH_BITS) | (places[ends] - places[starts])
                    _, first, inverse = np.unique(own, return_index=True, return_inverse=True)
                    extra: list = [None] * len(first)
                    if len(first) < len(own):
                        for k in np.flatnonzero(first[inverse] != np.arange(len(own))):
                            extra[inverse[k]] = [*(extra[inverse[k]] or []), (int(at[k]), int(counts[k]))]
                    digests.append(own[first])
                    checks.append(both[first, 1])
                    ids.append(np.full(len(first), i))
                    ats.append(at[first])
                    words.append(counts[first])
                    mores += extra
                if digests:
                    place = pa.StructArray.from_arrays([pa.array(np.concatenate(ats)), pa.array(np.concatenate(words))], fields=list(PLACE))
                    yield pa.record_batch([pa.array(np.concatenate(digests)), pa.array(np.concatenate(checks)), pa.array(np.concatenate(ids)), place, pa.array(mores, pa.list_(PLACE))], names=["digest", "check", "doc_id", "place", "more"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, CHUNKS)


def repeats(found: DataFrame) -> DataFrame:
    """owner, doc_id, place, more of the chunks that an earlier document has.

    Chunks are cut twice, for the owners and for the join: that costs less than writing them, which takes as much
    disk as the texts.
    """
    owners = found.groupBy("digest", "check").agg(F.min("doc_id").alias("owner"), F.max("doc_id").alias("last")).where("owner < last").select("digest", "check", "owner")
    return found.join(owners, ["digest", "check"]).where("doc_id <> owner").select("owner", "doc_id", "place", "more")


def repeated_spans(docs: DataFrame, least_span: int = LEAST_SPAN, least_words: int = LEAST_WORDS) -> DataFrame:
    """doc_id, start, n_bytes (in UTF-8), n_chunks, keep_id of the spans that repeat an earlier document's text.

    keep_id is the smallest document that owns part of the span; the owner itself has no row.
    Whole copies come out as one span.  A span counts if it is long, or if it may be the middle
    of a passage of LEAST_WORDS words: its words and those up to the ends of the chunks around it,
    which differ.  So a passage of so many words is missed only if it holds no whole chunk.  Repeats inside one document count once another document
    has them.  Null and empty texts, rows without an id and empty tables give no rows; rows of
    one doc_id are one document.  Other columns are not read.
    """
    again = repeats(chunks(docs))
    every = F.concat(F.array("place"), F.coalesce("more", F.expr("cast(array() as array<struct<at:long,words:int>>)")))
    placed = again.select("doc_id", "owner", F.explode(every).alias("place")).select("doc_id", "owner", "place.*")
    word = lambda k: F.shiftright("words", k * _WORD_BITS).bitwiseAND((1 << _WORD_BITS) - 1)
    placed = placed.select("doc_id", "owner", F.shiftright("at", _LENGTH_BITS).alias("start"), F.col("at").bitwiseAND((1 << _LENGTH_BITS) - 1).alias("n"), word(2).alias("before"), word(1).alias("own"), word(0).alias("after"))
    in_doc = Window.partitionBy("doc_id").orderBy("start")
    gap = F.coalesce(F.lag(F.col("start") + F.col("n")).over(in_doc) != F.col("start"), F.lit(True))
    runs = placed.withColumn("gap", gap).withColumn("run", F.sum(F.col("gap").cast("int")).over(in_doc))
    words = F.min_by("before", "start") + F.sum("own") + F.max_by("after", "start") + 1
    spans = runs.groupBy("doc_id", "run").agg(F.min("start").alias("start"), F.sum("n").alias("n_bytes"), F.count(F.lit(1)).alias("n_chunks"), F.min("owner").alias("keep_id"), words.alias("words"))
    return spans.where((F.col("n_bytes") >= least_span) | (F.col("words") >= least_words)).drop("run", "words")


def without_repeats(docs: DataFrame, least_span: int = LEAST_SPAN, least_words: int = LEAST_WORDS) -> DataFrame:
    """docs with those spans cut out of text (and n_chars adjusted); rows without a span are untouched.

    Cuts at chunk ends fall between bytes of one character only if the character repeats too;
    broken bytes at a cut are dropped.
    """
    ship(docs.sparkSession)
    columns = docs.columns
    spans = repeated_spans(docs, least_span, least_words).groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("start", "n_bytes"))).alias("spans"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for text, found in zip(batch.column("text").to_pylist(), batch.column("spans").to_pylist(), strict=True):
                if found and text:
                    body, out, at = text.encode("utf-8", "surrogatepass"), b"", 0
                    for s in found:
                        out += body[at : s["start"]]
                        at = s["start"] + s["n_bytes"]
                    text = (out + body[at:]).decode("utf-8", "ignore")
                texts.append(text)
            cols = {c: batch.column(c) for c in columns} | {"text": pa.array(texts, pa.string())}
            if "n_chars" in cols:
                cols["n_chars"] = pa.array([None if t is None else len(t) for t in texts], batch.column("n_chars").type)
            yield pa.record_batch([cols[c] for c in columns], names=columns)

    return docs.join(spans, "doc_id", "left").select(*columns, "spans").mapInArrow(cut, docs.schema)
