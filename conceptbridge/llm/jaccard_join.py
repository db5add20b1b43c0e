"""Near-duplicate classes by a parity-sketch join of word-shingle sets.

A document's sketch has one bit group ("part") for each slot of a hash; every shingle flips
a 64-bit pattern in its part, so a part is the XOR of its shingles' patterns.  A shingle
that only one of two documents has changes one part of theirs at most: the number of parts
that differ is a lower bound of the sets' symmetric difference.

For sets of a and b shingles a similarity of t or more means a symmetric difference of at most
D = (a + b)(1 - t) / (1 + t).  Of a document's non-empty parts at most D differ from its partner's;
so in any order of parts that both share, the first D + 1 of either hold a part in common
(pigeonhole), and with k parts more the first D + 1 + k hold k + 1 in common.  k is an eighth of the
set, so documents that share a passage only, but too few parts for any similar partner, drop
out by a count.  Documents meet on those parts, per size band, since the number of parts goes
with the band; a document near a band's end takes part in the next as well.

The shared order puts parts made only of very frequent shingles last.  These shingles are found by counting
(see frequent_shingles); there are at most 1 / share times as many as a mean document has.

All joins run over distinct sets, named by a 64-bit print.  The sets of a meeting are linked to its
pivot, the one whose parts meet others most (in a group of edited copies: the least edited),
verified, and joined to components.  Two sets that meet stand around one pivot, so what is left
to compare are the pivots' circles that still hold several components.  Large circles are cut
into tiles.  A first pass over tiles of packed sketches names the sets that may be similar to one of another
component, a second the same by wider sketches of those; a third compares the whole sets of the rest, and gives out links that join components
in the tile, fewer than its sets.  That loses no link between components, and neither a group of n
near copies nor one of n that just fail gives out n * n pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import shingles
from .common import join_groups, ship, slices, workspace, written
from .components import connected_components

THRESHOLD_PERCENT = 75
BAND_FACTOR = 64
DENSE_FROM = 64
SPARE = 8
FREQUENT_SHARE = 0.001
SALTS = 32
#: Sets, and their shingles, in a block of a tile (which has two).
TILE, TILE_SHINGLES = 2048, 2_000_000
#: Ids that a join may broadcast (8 bytes each); above, it shuffles.
BROADCAST_IDS = 1_000_000
#: Times as many bits in the second sketch of the sets that the first one leaves: it is tight, and still an eighth of the set or less.
WIDE = 4


def widest_difference(n: int, percent: int = THRESHOLD_PERCENT) -> int:
    """Most shingles by which a set of n and any similar set may differ: the partner has up to n * 100 / percent."""
    return n * (100 - percent) // percent


def spare(n: int) -> int:
    """k: parts given out beyond the pigeonhole's, so that similar sets of n meet on k + 1."""
    return n // SPARE


def bands(n: int, percent: int = THRESHOLD_PERCENT) -> list[int]:
    """Bands a set of n shingles takes part in: its own, and the next if a similar set may lie there."""
    own = 0
    while BAND_FACTOR ** (own + 1) <= n:
        own += 1
    return [own, own + 1] if n * 100 >= percent * BAND_FACTOR ** (own + 1) else [own]


def parts(hashes: np.ndarray, band: int, frequent: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The sketch's non-empty parts as 64-bit prints of (band, part, bits), and which consist of frequent shingles only.

    Small bands have as many parts as there are hashes; larger ones twice the band's widest set.
    """
    patterns = shingles.mixed(hashes ^ np.uint64(0xA5A5A5A5A5A5A5A5))
    count = 2 * BAND_FACTOR ** (band + 1)
    part = hashes if count <= 2 * DENSE_FROM else (hashes >> np.uint64(11)) % np.uint64(count)
    order = np.argsort(part, kind="stable")
    part = part[order]
    first = np.flatnonzero(np.concatenate(([True], part[1:] != part[:-1]))) if len(part) else np.zeros(0, np.int64)
    if not len(first):
        return np.zeros(0, np.uint64), np.zeros(0, bool)
    bits = np.bitwise_xor.reduceat(patterns[order], first)
    hot = np.logical_and.reduceat(_in(hashes, frequent)[order], first)
    prints = shingles.mixed(shingles.mixed(part[first] + np.uint64(band + 1)) ^ bits)
    return prints, hot


def _in(values: np.ndarray, ordered: np.ndarray) -> np.ndarray:
    if not len(ordered):
        return np.zeros(len(values), bool)
    at = np.minimum(np.searchsorted(ordered, values), len(ordered) - 1)
    return ordered[at] == values


def emitted(hashes: np.ndarray, band: int, frequent: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """The first D + 1 + k parts in the shared order: rare before frequent, then by print."""
    prints, hot = parts(hashes, band, frequent)
    need = widest_difference(len(hashes), percent) + 1 + spare(len(hashes))
    if len(prints) < need:
        raise AssertionError(f"{len(hashes)} shingles fill only {len(prints)} parts of band {band}")
    order = np.lexsort((prints, hot))[:need]
    return prints[order], hot[order]


def sketch(hashes: np.ndarray, times: int = 1) -> bytes:
    """Parity bits of the whole set, packed: a power of two, at least times as many as the set has shingles.

    Sets of n that share nothing differ in about 0.49 n bits or more of these, above the D of 0.29 n.
    Smaller and larger sketches agree in the low bits of a place.
    """
    bits = max(1024, times << (len(hashes) - 1).bit_length()) if len(hashes) else 1024
    flips = np.bincount(((hashes >> np.uint64(7)) & np.uint64(bits - 1)).astype(np.int64), minlength=bits)
    return np.packbits((flips & 1).astype(np.uint8), bitorder="little").tobytes()


def folded(packed: np.ndarray, words: int) -> np.ndarray:
    """A sketch of fewer words: bits that fall together are XORed, which keeps the lower bound."""
    return np.bitwise_xor.reduce(packed.reshape(-1, words), axis=0)


def may_be_similar(n_a: int, sk_a: np.ndarray, n_b: np.ndarray, sk_b: np.ndarray, percent: int) -> np.ndarray:
    """Which sets b the sizes and the sketches' distances leave as possibly similar to a."""
    small, large = np.minimum(n_a, n_b), np.maximum(n_a, n_b)
    apart = np.bitwise_count(sk_a ^ sk_b).sum(axis=-1, dtype=np.int64)
    return (100 * small >= percent * large) & (apart * (100 + percent) <= (100 - percent) * (n_a + n_b))


def key_of(hashes: np.ndarray) -> int:
    """A signed 64-bit print of a set; 0 for none."""
    if not len(hashes):
        return 0
    both = np.bitwise_xor.reduce(hashes) ^ shingles.mixed(shingles.mixed(hashes).sum(dtype=np.uint64, keepdims=True) + np.uint64(len(hashes)))[0]
    return int(np.uint64(both).view(np.int64))


def survey(docs: DataFrame, share: float = FREQUENT_SHARE, width: int = shingles.WIDTH) -> DataFrame:
    """One pass over the texts (doc_id, text_hash, text) that gives two kinds of rows.

    For each document: doc_id, text_hash, n_shingles, the key of its set, and its sketch.  For each
    chunk of documents: hash and n of the shingles that at least half the share of the chunk's
    documents hold (three at least).  Summed, no more than 2 * sum(n_shingles) / (share * documents)
    of these can reach the share, whatever the number of documents.
    """
    ship(docs.sparkSession)
    names = ["doc_id", "text_hash", "n_shingles", "key", "sketch", "hash", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        docs_held = hashes_held = 0

        def report() -> pa.RecordBatch:
            hashes, n = np.unique(np.concatenate(held), return_counts=True)
            often = n >= max(3, share / 2 * docs_held)
            none = [pa.nulls(int(often.sum()), t) for t in (*[pa.int64()] * 4, pa.binary())]
            return pa.record_batch([*none, pa.array(hashes[often].view(np.int64)), pa.array(n[often].astype(np.int64))], names=names)

        for some in slices(batches):
            sets = [shingles.shingle_set(t, width) for t in some.column(2).to_pylist()]
            none = [pa.nulls(len(sets), pa.int64())] * 2
            yield pa.record_batch([some.column(0), some.column(1), pa.array([len(s) for s in sets], pa.int64()), pa.array([key_of(s) for s in sets], pa.int64()), pa.array([sketch(s) for s in sets], pa.binary()), *none], names=names)
            held += sets
            docs_held, hashes_held = docs_held + len(sets), hashes_held + sum(map(len, sets))
            if hashes_held >= 2_000_000:
                yield report()
                held, docs_held, hashes_held = [], 0, 0
        if held:
            yield report()

    return docs.select("doc_id", "text_hash", "text").mapInArrow(run, "doc_id long, text_hash long, n_shingles long, key long, sketch binary, hash long, n long")


def meetings(docs: DataFrame, frequent: np.ndarray, percent: int = THRESHOLD_PERCENT, width: int = shingles.WIDTH) -> DataFrame:
    """print, salt, key: the parts on which the sets of docs' texts may meet; parts of frequent shingles have a salt."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for some in slices(batches):
            keys, prints, salts = [], [], []
            for text in some.column(0).to_pylist():
                hashes = shingles.shingle_set(text, width)
                if widest_difference(len(hashes), percent) == 0:
                    continue  # only an equal set is similar, and those are one
                key = key_of(hashes)
                for band in bands(len(hashes), percent):
                    p, h = emitted(hashes, band, shared.value, percent)
                    prints.append(p)
                    salts.append(np.where(h, 1 + key % SALTS, 0).astype(np.int8))
                    keys.append(np.full(len(p), key, np.int64))
            if keys:
                yield pa.record_batch([pa.array(np.concatenate(prints).view(np.int64)), pa.array(np.concatenate(salts)), pa.array(np.concatenate(keys))], names=["print", "salt", "key"])

    return docs.select("text").mapInArrow(run, "print long, salt byte, key long")


def _met(rows: DataFrame) -> DataFrame:
    """print, key, distinct, of the meetings of two sets or more.

    Partitions are sorted and read as a stream.  Parts of frequent shingles are dealt
    out by set too, so that none is a bottleneck, and pass as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, last_key, waiting = None, None, None  # waiting: the last row, while it is alone
        for batch in batches:
            p, s, d = (batch.column(k).to_numpy() for k in range(3))
            if not len(p):
                continue
            again = np.concatenate(([p[0] == last and d[0] == last_key], (p[1:] == p[:-1]) & (d[1:] == d[:-1])))
            p, s, d = p[~again], s[~again], d[~again]
            if not len(p):
                continue
            fresh = np.concatenate(([last is None or p[0] != last], p[1:] != p[:-1]))
            alone = fresh & np.concatenate((fresh[1:], [True])) & (s == 0)
            out = [(p[~alone], d[~alone])]
            if waiting is not None and not fresh[0]:
                out.append(waiting)
            waiting = (p[-1:], d[-1:]) if alone[-1] else None
            last, last_key = p[-1], d[-1]
            cols = [np.concatenate([o[k] for o in out]) for k in (0, 1)]
            if len(cols[0]):
                yield pa.record_batch([pa.array(c) for c in cols], names=["print", "key"])

    dealt = rows.repartition("print", "salt").sortWithinPartitions("print", "salt", "key")
    return dealt.mapInArrow(run, "print long, key long")


def _named(sets: DataFrame, keys: DataFrame, where: str) -> DataFrame:
    """The rows of sets that keys name, so that no others are shuffled with their sketches; all of them where the keys are too many to broadcast."""
    keys = written(keys.distinct(), where)
    return sets.join(F.broadcast(keys), "key", "left_semi") if keys.count() <= BROADCAST_IDS else sets


def _keys(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("key")).union(pairs.select(F.col("b").alias("key")))


def _sketched(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) of keys that sizes and sketches leave."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for n_a, n_b, x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), batch.column(4), batch.column(5), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                words = min(len(x), len(y))
                keep.append(bool(may_be_similar(n_a, folded(x, words), np.int64(n_b), folded(y, words), percent)))
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    side = lambda c: sets.select(F.col("key").alias(c), F.col("n_shingles").alias(f"n_{c}"), F.col("sketch").alias(f"s_{c}"))
    sizes = pairs.join(side("a").drop("s_a"), "a").join(side("b"), "b").where(100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b"))
    full = sizes.join(side("a").drop("n_a"), "a")
    return full.select("a", "b", "n_a", "n_b", "s_a", "s_b").mapInArrow(run, "a long, b long")


def similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """Whether percent * union <= 100 * intersection, of whole sets."""
    small, large = (x, y) if len(x) <= len(y) else (y, x)
    if 100 * len(small) < percent * len(large):
        return False
    both = int(_in(small, large).sum())
    return 100 * both >= percent * (len(x) + len(y) - both)


def whole_sets(keys: DataFrame, sets: DataFrame, docs: DataFrame, width: int) -> DataFrame:
    """key, n_shingles, wide (sketch), hashes: the whole set of each key, from the texts of the documents that stand for them."""
    wanted = written(sets.join(keys.distinct(), "key", "left_semi").select(F.col("head").alias("id")).distinct(), workspace(docs.sparkSession))
    if wanted.count() <= BROADCAST_IDS:
        wanted = F.broadcast(wanted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for some in slices(batches):
            found = [shingles.shingle_set(t, width) for t in some.column(0).to_pylist()]
            columns = [pa.array([key_of(s) for s in found], pa.int64()), pa.array([len(s) for s in found], pa.int64()), pa.array([sketch(s, WIDE) for s in found], pa.binary()), pa.array([s.tobytes() for s in found], pa.binary())]
            yield pa.record_batch(columns, names=["key", "n_shingles", "wide", "hashes"])

    known = docs.join(wanted, docs.doc_id.eqNullSafe(wanted.id), "left_semi").select("text").mapInArrow(run, "key long, n_shingles long, wide binary, hashes binary")
    return written(known, workspace(docs.sparkSession))


def verified(pairs: DataFrame, sets: DataFrame, docs: DataFrame, percent: int = THRESHOLD_PERCENT, width: int = shingles.WIDTH) -> DataFrame:
    """The pairs (a, b) whose whole sets are similar; wide sketches go first, so that few sets travel in vain."""
    where = workspace(pairs.sparkSession)
    ids = written(pairs, f"{where}/pairs")
    known = whole_sets(_keys(ids), sets, docs, width)
    ids = written(_sketched(ids, known.select("key", "n_shingles", F.col("wide").alias("sketch")), percent), f"{where}/near")

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [similar(np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64), percent) for x, y in zip(batch.column(2), batch.column(3), strict=True)]
            yield batch.select([0, 1]).filter(pa.array(keep, pa.bool_()))

    left = ids.join(known.select(F.col("key").alias("b"), F.col("hashes").alias("set_b")), "b")
    full = left.join(known.select(F.col("key").alias("a"), F.col("hashes").alias("set_a")), "a")
    return full.select("a", "b", "set_a", "set_b").mapInArrow(check, "a long, b long")


def near_duplicates(docs: DataFrame, percent: int = THRESHOLD_PERCENT, width: int = shingles.WIDTH, share: float = FREQUENT_SHARE) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs.

    Documents link when percent * |union| <= 100 * |intersection| of their sets of width-word
    shingles; component_id is the smallest doc_id reachable.  Texts without words (null ones
    too) have n_shingles 0 and are alone.  Rows of one doc_id are one document: where their texts
    differ, it has the links of each.  A row with a null doc_id links as any other and has the smallest
    id that it reaches, null if there is none.  An empty table gives no rows; other columns are not read.
    """
    return _judged(docs, percent, width, share).select("doc_id", "n_shingles", "component_id")


def row_classes(docs: DataFrame, percent: int = THRESHOLD_PERCENT, width: int = shingles.WIDTH, share: float = FREQUENT_SHARE) -> DataFrame:
    """doc_id, text_hash, stays for every row of docs: of each class of similar texts, the row with the smallest doc_id stays.

    Here texts alone link, so rows of one doc_id with texts that differ are judged each on its own.
    A null doc_id comes last, ties go to the smallest xxhash64 of the text, and rows without words stay.
    """
    return _judged(docs, percent, width, share).select("doc_id", "text_hash", "stays")


def _judged(docs: DataFrame, percent: int, width: int, share: float) -> DataFrame:
    """doc_id, text_hash, n_shingles, component_id, stays for every row of docs."""
    spark, where = docs.sparkSession, workspace(docs.sparkSession)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text")
    seen = written(survey(docs, share, width), f"{where}/survey")
    rows = seen.where("n_shingles is not null").select("doc_id", "text_hash", "n_shingles", "key")
    full = rows.where("n_shingles > 0")
    place = F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "text_hash")
    sets = seen.where("n_shingles > 0").groupBy("key").agg(F.min(place).alias("place"), F.first("n_shingles").alias("n_shingles"), F.first("sketch").alias("sketch"), F.count(F.lit(1)).alias("rows"))
    sets = written(sets.withColumn("head", F.col("place.doc_id")), f"{where}/sets")
    total = sets.agg(F.coalesce(F.sum("rows"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("sets")).first()
    least = max(8.0, share * total.n)
    often = seen.where("hash is not null").groupBy("hash").agg(F.sum("n").alias("n")).where(F.col("n") >= F.lit(least)).select("hash").toPandas()
    frequent = np.sort(often["hash"].to_numpy(np.int64).view(np.uint64)) if len(often) else np.zeros(0, np.uint64)
    met = written(_met(meetings(_heads(docs, full, sets, total.n, total.n - total.sets), frequent, percent, width)), f"{where}/met")
    # a similar set has percent of the shingles at least, and so its k
    fewest = F.floor(F.floor((F.col("n_shingles") * percent + 99) / 100) / SPARE) + 1
    meet = F.col("met") / (F.floor(F.col("n_shingles") * (100 - percent) / percent) + 1 + F.floor(F.col("n_shingles") / SPARE))
    # meetings move once, by set, to be counted and weighed there; a set has fewer of them than twice its shingles
    counted = met.withColumn("met", F.count(F.lit(1)).over(Window.partitionBy("key"))).join(sets.select("key", "n_shingles"), "key")
    ranked = written(counted.where(F.col("met") >= fewest).select("print", "key", meet.alias("score")), f"{where}/ranked")
    pivots = ranked.groupBy("print").agg(F.max(F.struct("score", "key")).alias("top"), F.count(F.lit(1)).alias("df")).where("df > 1").select("print", F.col("top.key").alias("pivot"))
    circles = written(ranked.join(pivots, "print").select("pivot", "key").distinct(), f"{where}/circles")
    stars = circles.where("key <> pivot").select(F.least("pivot", "key").alias("a"), F.greatest("pivot", "key").alias("b")).distinct()
    stars = written(stars, f"{where}/stars")
    near = _sketched(stars, _named(sets, _keys(stars), f"{where}/starred"), percent)
    links = written(verified(near, sets, docs, percent, width), f"{where}/links")
    final = connected_components(links)
    more = written(_apart(circles, sets, final, docs, percent, width), f"{where}/more")
    if not more.isEmpty():
        links = links.union(more)
        final = connected_components(links)
    shared = full.where("doc_id is not null").groupBy("doc_id").agg(F.min("key").alias("lo"), F.max("key").alias("hi")).where("lo < hi")
    shared = written(full.join(shared, "doc_id").where("key > lo").select(F.col("lo").alias("a"), F.col("key").alias("b")).distinct(), f"{where}/shared")
    by_id = final if shared.isEmpty() else connected_components(links.union(shared))
    firsts = lambda of, value: of.join(sets, of.node == sets.key).groupBy("component").agg(F.min(value).alias("least"))
    named = sets.select("key", "place", "head", "rows").join(by_id.join(firsts(by_id, F.col("head")), "component").select(F.col("node").alias("key"), F.col("least").alias("reach")), "key", "left")
    named = named.join(final.join(firsts(final, F.col("place")), "component").select(F.col("node").alias("key"), F.col("least").alias("first")), "key", "left")
    # a set without links reaches its own rows; one that no id reaches has none
    named = written(named.select("key", "rows", F.coalesce("reach", "head").alias("component_id"), F.coalesce("first", "place").alias("first")), f"{where}/named")
    some = join_groups(full, named, "key", "rows", total.n).select("doc_id", "text_hash", "n_shingles", "component_id", place.eqNullSafe(F.col("first")).alias("stays"))
    none = rows.where("n_shingles = 0").select("doc_id", "text_hash", "n_shingles", F.col("doc_id").alias("component_id"), F.lit(True).alias("stays"))
    return some.union(none)


def _heads(docs: DataFrame, full: DataFrame, sets: DataFrame, rows: int, copies: int) -> DataFrame:
    """docs without most rows whose set another row stands for; all of them where the ids are too many to broadcast (it only spares work)."""
    if not 0 < copies <= BROADCAST_IDS:
        return docs
    heads = sets.select(F.col("head").alias("doc_id"))
    ids = join_groups(full, sets.select("key", "head", "rows"), "key", "rows", rows).where("doc_id <> head").select("doc_id").distinct().join(heads, "doc_id", "left_anti")
    return docs.join(F.broadcast(ids), "doc_id", "left_anti")


def _apart(circles: DataFrame, sets: DataFrame, first: DataFrame, docs: DataFrame, percent: int, width: int) -> DataFrame:
    """Links (a, b) between the components that circles still hold: fewer than sets in each tile."""
    where = workspace(docs.sparkSession)
    labelled = circles.join(first, circles.key == first.node, "left").select("pivot", "key", F.coalesce("component", "key").alias("component"))
    labelled = written(labelled.join(sets.select("key", "n_shingles"), "key"), f"{where}/labelled")
    group = labelled.groupBy("pivot").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("df"), F.sum("n_shingles").alias("mass"))
    group = group.where("lo < hi and df > 2").select("pivot", F.greatest(F.ceil(F.col("df") / TILE), F.ceil(F.col("mass") / TILE_SHINGLES)).alias("blocks"))
    group = written(group, f"{where}/groups")
    if group.count() <= BROADCAST_IDS:  # then no pivot's circle meets its group in one task
        group = F.broadcast(group)
    apart = written(labelled.join(group, "pivot").select("pivot", "blocks", "key", "component", "n_shingles"), f"{where}/apart")
    held = _named(sets.select("key", F.col("sketch").alias("body")), apart.select("key"), f"{where}/held")
    near = _tiles(apart.join(held, "key"), lambda *x: _possible(*x, percent), "pivot long, key long, component long, n_shingles long")
    near = written(near.distinct(), f"{where}/near")
    if near.isEmpty():
        return near.select(F.col("key").alias("a"), F.col("key").alias("b")).limit(0)
    known = whole_sets(near.select("key"), sets, docs, width)
    wide = known.select("key", F.col("wide").alias("body"))
    near = _tiles(_dealt(near).join(wide, "key"), lambda *x: _possible(*x, percent), "pivot long, key long, component long, n_shingles long")
    near = written(near.distinct(), f"{where}/nearer")
    whole = known.select("key", F.col("hashes").alias("body"))
    return _tiles(_dealt(near).join(whole, "key"), lambda *x: _joining(*x, percent), "a long, b long")


def _dealt(near: DataFrame) -> DataFrame:
    """near with the number of blocks of each pivot's circle, by sets and shingles."""
    sizes = near.groupBy("pivot").agg(F.greatest(F.ceil(F.count(F.lit(1)) / TILE), F.ceil(F.sum("n_shingles") / TILE_SHINGLES)).alias("blocks"))
    return near.join(sizes, "pivot").select("pivot", "blocks", "key", "component", "n_shingles")


def _sides(keys: np.ndarray, comps: np.ndarray, side: np.ndarray, sizes: np.ndarray, sketches: list[np.ndarray], percent: int) -> Iterator[tuple[int, np.ndarray]]:
    """For each set of a tile's first block: the sets of the second that sizes and sketches leave, of other components."""
    words = min(map(len, sketches))
    sk = np.stack([folded(x, words) for x in sketches])
    a_at, b_at = np.flatnonzero(side != 1), np.flatnonzero(side != 0)
    for i in a_at:
        at = b_at[(comps[b_at] != comps[i]) & ((keys[b_at] > keys[i]) | (side[b_at] == 1))]
        if len(at):
            yield i, at[may_be_similar(sizes[i], sk[i], sizes[at], sk[at], percent)]


def _possible(pivot: int, keys: np.ndarray, comps: np.ndarray, side: np.ndarray, sizes: np.ndarray, bodies: list[np.ndarray], percent: int) -> list[np.ndarray]:
    """The sets of a tile (bodies: sketches) that may be similar to one of another component."""
    named = np.zeros(len(keys), bool)
    for i, at in _sides(keys, comps, side, sizes, bodies, percent):
        named[at] = True
        named[i] |= len(at) > 0
    return [np.full(int(named.sum()), pivot), keys[named], comps[named], sizes[named]]


def _joining(pivot: int, keys: np.ndarray, comps: np.ndarray, side: np.ndarray, sizes: np.ndarray, bodies: list[np.ndarray], percent: int) -> list[np.ndarray]:
    """Links of similar sets of a tile (bodies: whole sets) that join components not joined before."""
    root = {int(c): int(c) for c in comps}

    def find(c: int) -> int:
        while root[c] != c:
            root[c] = c = root[root[c]]
        return c

    links = []
    sketches = [np.frombuffer(sketch(b, WIDE), np.uint64) for b in bodies]
    for i, at in _sides(keys, comps, side, sizes, sketches, percent):
        for j in at.tolist():
            x, y = find(int(comps[i])), find(int(comps[j]))
            if x != y and similar(bodies[i], bodies[j], percent):
                root[max(x, y)] = min(x, y)
                links.append((min(keys[i], keys[j]), max(keys[i], keys[j])))
    return [np.array([x[k] for x in links], np.int64) for k in (0, 1)]


def _tiles(rows: DataFrame, compare: Callable, schema: str) -> DataFrame:
    """compare() on each two blocks of each pivot's circle; rows: pivot, blocks, key, component, n_shingles, body.

    Sets are dealt into blocks by key, so no circle is in one task.
    """
    names = [f.split()[0] for f in schema.split(", ")]

    def compared(key: tuple, tile: list) -> pa.RecordBatch | None:
        ordered = sorted({r[1]: r for r in tile}.values(), key=lambda r: r[1])  # a set once
        side, keys, comps, sizes = (np.array([r[k] for r in ordered]) for k in range(4))
        out = compare(key[0], keys, comps, side, sizes, [np.frombuffer(r[4], np.uint64) for r in ordered])
        return pa.record_batch([pa.array(c.astype(np.int64)) for c in out], names=names) if len(out[0]) else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile: list = []
        key: tuple | None = None
        for some in slices(batches):
            for row in zip(*(some.column(k).to_pylist() for k in range(8)), strict=True):
                if row[:3] != key:
                    if len(tile) > 1 and (got := compared(key, tile)) is not None:
                        yield got
                    key, tile = row[:3], []
                tile.append(row[3:])
        if len(tile) > 1 and (got := compared(key, tile)) is not None:
            yield got

    dealt = rows.withColumn("own", F.pmod(F.xxhash64("key"), F.col("blocks"))).withColumn("other", F.explode(F.expr("sequence(0L, blocks - 1)")))
    tiles = dealt.select("pivot", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), F.expr("case when own = other then 2 when own < other then 0 else 1 end").alias("side"), "key", "component", "n_shingles", "body")
    keys = ["pivot", "i", "j"]
    return tiles.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, schema)
