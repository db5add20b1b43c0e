"""Exact duplicates by a minimal perfect hash over historical digests.

An index of earlier documents has one row per shard of digests.  A shard holds a
hash-and-displace function (one pilot per small bucket of keys) that sends its n digests
to n slots without gaps; the slots hold the full 32-byte digests, the winner's locator
(its id) and how many documents had the digest.  A lookup computes a slot, compares all
bytes there, and so tells members from nonmembers without error.

Lookups take one row per distinct digest, after map-side combining, so a digest that a
third of all rows share costs one row; the rows of large groups, which can only be few
groups, get their winners back by broadcast, and all others in a shuffled join.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import join_groups, shards_for, ship, squeezed, workspace, written

DIGESTS_PER_SHARD = 200_000
KEYS_PER_BUCKET = 4
INDEX_SCHEMA = "shard int, n int, pilots binary, digests binary, winners binary, sizes binary"


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def _words(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent words of each digest; the shard comes from other bytes."""
    w = np.ascontiguousarray(raw).view("<u8").reshape(len(raw), 4)
    return w[:, 1], w[:, 2]


def _slots(b: np.ndarray, pilot: np.ndarray, n: int) -> np.ndarray:
    return (_mixed(b ^ _mixed(pilot + np.uint64(1))) % np.uint64(n)).astype(np.int64)


def build_function(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pilots of a minimal perfect hash over distinct digests (n x 32 bytes), and each key's slot.

    Buckets are placed from the fullest; a bucket tries pilots until its keys fall on
    free slots that differ.
    """
    n = len(raw)
    a, b = _words(raw)
    buckets = -(-n // KEYS_PER_BUCKET)
    of = (a % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(of, kind="stable")
    starts = np.searchsorted(of[order], np.arange(buckets + 1))
    pilots, slots, taken = np.zeros(buckets, "<u8"), np.zeros(n, np.int64), np.zeros(n, bool)
    for k in np.argsort(-np.diff(starts), kind="stable"):
        keys = order[starts[k] : starts[k + 1]]
        if not len(keys):
            break
        first, width = 0, 64
        while True:
            tried = np.arange(first, first + width, dtype=np.uint64)
            at = _slots(b[keys][None, :], tried[:, None], n)
            free = ~taken[at].any(axis=1)
            if len(keys) > 1:
                free &= (np.diff(np.sort(at, axis=1), axis=1) > 0).all(axis=1)
            hit = int(free.argmax())
            if free[hit]:
                break
            first, width = first + width, min(2 * width, 1 << 16)
        pilots[k], slots[keys] = tried[hit], at[hit]
        taken[at[hit]] = True
    return pilots, slots


def lookup(raw: np.ndarray, pilots: np.ndarray, digests: np.ndarray) -> np.ndarray:
    """Each probe's slot, or -1: the bytes in the slot decide."""
    if not len(digests) or not len(raw):
        return np.full(len(raw), -1)
    a, b = _words(raw)
    at = _slots(b, pilots[(a % np.uint64(len(pilots))).astype(np.int64)], len(digests))
    return np.where((digests[at] == raw).all(axis=1), at, -1)


def _raw(column: pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(column), np.uint8).reshape(-1, 32)


def _build_shard(pdf: pd.DataFrame) -> pd.DataFrame:
    raw = _raw(pdf.digest)
    pilots, slots = build_function(raw)
    back = np.argsort(slots)
    blob = lambda c: pdf[c].to_numpy("<i8")[back].tobytes()
    return pd.DataFrame({"shard": [pdf.shard.iloc[0]], "n": [len(raw)], "pilots": [pilots.tobytes()], "digests": [raw[back].tobytes()], "winners": [blob("winner")], "sizes": [blob("size")]})


def _probe_shard(probes: pd.DataFrame, index: pd.DataFrame) -> pd.DataFrame:
    out = probes[["digest"]].copy()
    out["known"], out["winner"], out["size"] = False, probes.winner, probes["size"]
    if len(index) and len(probes):
        row = index.iloc[0]
        at = lookup(_raw(probes.digest), np.frombuffer(row.pilots, "<u8"), np.frombuffer(row.digests, np.uint8).reshape(-1, 32))
        known = at >= 0
        out["known"] = known
        out["winner"] = np.where(known, np.minimum(np.frombuffer(row.winners, "<i8")[at], probes.winner), probes.winner)
        out["size"] = probes["size"].to_numpy() + np.where(known, np.frombuffer(row.sizes, "<i8")[at], 0)
    return out


def text_sha256(text: str) -> Column:
    """The digest, in hex, of a text column after white space is squeezed."""
    return F.sha2(F.encode(squeezed(F.col(text)), "UTF-8"), 256)


def digested(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, digest (32 bytes) of the text after white space is squeezed, and the carried columns."""
    return docs.select("doc_id", F.unhex(text_sha256("text")).alias("digest"), *carry)


def _groups(rows: DataFrame, shards: int) -> DataFrame:
    shard = F.pmod(F.conv(F.hex(F.substring("digest", 1, 4)), 16, 10).cast("long"), F.lit(shards)).cast("int")
    return rows.groupBy("digest").agg(F.min("doc_id").alias("winner"), F.count(F.lit(1)).alias("size")).withColumn("shard", shard)


def build_index(history: DataFrame, shards: int) -> DataFrame:
    """The index of digested() rows: a shard a row, fit to be written and used by later batches."""
    ship(history.sparkSession)
    groups = _groups(history, shards).where("winner is not null")
    return groups.groupBy("shard").applyInPandas(_build_shard, INDEX_SCHEMA)


def probe(batch: DataFrame, index: DataFrame, shards: int) -> DataFrame:
    """digest, known, winner, size for each distinct digest of a digested() batch.

    Digests in the index give their historical winner (or a smaller id of the batch);
    the others, grouped separately, give the smallest id of the batch.
    """
    ship(batch.sparkSession)
    groups = _groups(batch, shards).withColumn("winner", F.coalesce("winner", F.lit((1 << 63) - 1)))
    found = groups.groupBy("shard").cogroup(index.groupBy("shard")).applyInPandas(_probe_shard, "digest binary, known boolean, winner long, size long")
    return found.withColumn("winner", F.expr(f"nullif(winner, {(1 << 63) - 1}L)"))


def exact_dedup(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 (and the carried columns) for every row of docs.

    The lower half of the id range is history: its digests fill the index.  The rows above
    it, and rows without an id, are looked up as the arriving batch.  Of equal texts the
    smallest doc_id stays.  Null text counts as empty; a group whose ids are all null has
    keep_id null and keeps its rows; rows repeated with one doc_id are all kept if that id
    is the winner; an empty table gives an empty result; other columns are ignored.
    """
    spark = docs.sparkSession
    where = workspace(spark)
    rows = written(digested(docs, carry), f"{where}/rows")  # texts are read once; digests serve all that follows
    bounds = rows.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.count(F.lit(1)).alias("n")).first()
    cut = None if bounds.lo is None else (bounds.lo + bounds.hi) // 2
    shards = shards_for(spark, bounds.n, DIGESTS_PER_SHARD)
    old = F.coalesce(F.col("doc_id") <= F.lit(cut), F.lit(False)) if cut is not None else F.lit(False)
    index = build_index(rows.where(old), shards)
    arrived = probe(rows.where(~old), index, shards)
    history = _groups(rows.where(old), shards).select("digest", F.lit(False).alias("known"), "winner", "size")
    winners = history.unionByName(arrived).groupBy("digest").agg(F.min("winner").alias("keep_id"), F.max("size").alias("group_size"))
    winners = written(winners, f"{where}/winners")
    return join_groups(rows, winners, "digest", "group_size", bounds.n).select(
        "doc_id", "keep_id", "group_size",
        F.coalesce(F.col("doc_id") == F.col("keep_id"), F.col("keep_id").isNull()).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"), *carry,
    )
