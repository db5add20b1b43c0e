"""Packing documents into sequences by estimated attention cost.

A task packs the rows of its own input partition, a window of tokens at a time, so nothing
is shuffled and memory is bounded by the window.  In a window, pieces are placed in
descending cost, each in the sequence with the least cost so far among those whose free
capacity holds it; a piece that fits nowhere whole is cut.  Capacities sum to the window's
tokens exactly: full sequences, and powers of two for the remainder, which need no padding.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from . import tokens
from .common import give_back, ship, slices

CAPACITY = 4096
WINDOW_TOKENS = 1 << 20
#: Cost of a piece of n tokens: LINEAR * n + QUADRATIC * n * n.
LINEAR, QUADRATIC = 1.0, 1.0 / 2048
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def cost(n: int) -> float:
    return LINEAR * n + QUADRATIC * n * n


def capacities(total: int, most: int = CAPACITY) -> list[int]:
    """Full sequences, then the remainder's powers of two, the largest first."""
    rest = total % most
    return [most] * (total // most) + [1 << k for k in range(rest.bit_length() - 1, -1, -1) if rest >> k & 1]


def pack(lengths: list[int], most: int = CAPACITY) -> list[list[tuple[int, int, int]]]:
    """Sequences as lists of (document, start, length) that hold every token once.

    Documents longer than a sequence are first cut into full pieces and a rest.
    """
    pieces = []
    for d, n in enumerate(lengths):
        pieces += [(-min(most, n - s), d, s) for s in range(0, n, most)]
    heapq.heapify(pieces)
    room = capacities(sum(lengths), most)
    out: list[list[tuple[int, int, int]]] = [[] for _ in room]
    open_ = [(0.0, k) for k in range(len(room))]  # least cost first
    heapq.heapify(open_)
    while pieces:
        n, d, s = heapq.heappop(pieces)
        n, passed, widest = -n, [], None
        while open_:
            load, k = heapq.heappop(open_)
            if room[k] >= n:
                break
            passed.append((load, k))
            if widest is None or room[k] > room[widest[1]]:
                widest = (load, k)
        else:
            k = -1
        if k < 0:
            load, k = widest
            passed.remove(widest)
            heapq.heappush(pieces, (-(n - room[k]), d, s + room[k]))
            n = room[k]
        out[k].append((d, s, n))
        room[k] -= n
        for x in passed:
            heapq.heappush(open_, x)
        if room[k]:
            heapq.heappush(open_, (load + cost(n), k))
    return out


def pack_documents(docs: DataFrame, vocabulary: str | None = None, window: int = WINDOW_TOKENS) -> DataFrame:
    """One row per piece: SCHEMA.  Every id of every document lies in exactly one piece.

    A document's ids end with id 2, so null and empty texts are one token.  Documents of any
    length are cut where sequences end.  Repeated rows are packed each on their own; rows with
    a null doc_id too; an empty table gives no rows; other columns are not read.  sequence_id
    is the partition's number and a counter, so a task that runs again gives the same rows.
    """
    ship(docs.sparkSession)
    path = vocabulary or tokens.vocabulary()
    names = [f.split()[0] for f in SCHEMA.split(", ")]

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sequence = TaskContext.get().partitionId() << 32

        def flush(ids: list, bodies: list) -> pa.RecordBatch:
            nonlocal sequence
            cols: list[list] = [[] for _ in names]
            for pieces in pack([len(b) // 4 for b in bodies]):
                offset = 0
                for d, s, n in pieces:
                    body = bodies[d]
                    row = (ids[d], s, n, zlib.crc32(memoryview(body)[4 * s : 4 * (s + n)]), len(body) // 4, sequence, offset)
                    for c, v in zip(cols, row, strict=True):
                        c.append(v)
                    offset += n
                sequence += 1
            return pa.record_batch([pa.array(c, pa.int64()) for c in cols], names=names)

        ids, bodies, held = [], [], 0
        for batch in slices(batches):
            for i, body in zip(batch.column(0).to_pylist(), tokens.encoded(batch.column(1).to_pylist(), path), strict=True):
                ids.append(i)
                bodies.append(body)
                held += len(body) // 4
                if held >= window:
                    yield flush(ids, bodies)
                    ids, bodies, held = [], [], 0
        if ids:
            yield flush(ids, bodies)
            del ids, bodies
            give_back()

    return docs.select("doc_id", "text").mapInArrow(packed, SCHEMA)
